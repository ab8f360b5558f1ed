"""Registered queries and the DuckDB SQL that each must equal."""

from . import builders, joins, measures, relational, streams


def queries() -> dict:
    return {**joins.QUERIES, **measures.QUERIES, **builders.QUERIES, **relational.QUERIES, **streams.QUERIES}


def oracle_sql() -> dict:
    return {**joins.SQL, **measures.SQL, **builders.SQL, **relational.SQL, **streams.SQL}
