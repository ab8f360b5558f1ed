"""Registered queries against their SQL, on the smallest tables."""

import math
from pathlib import Path

import duckdb
import pytest

from setcontain import queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
QUERIES, SQL = queries.queries(), queries.oracle_sql()


@pytest.fixture(scope="module")
def con(small):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{Path(small) / t}.parquet'")
    return c


def _value(x):
    return None if x is None or isinstance(x, float) and math.isnan(x) else x


def same(spark, con, run, sql, folder):
    got, want = run(spark, folder), con.execute(sql)
    names = sorted(got.columns)
    titles = [d[0] for d in want.description]
    assert names == sorted(titles)
    order = [titles.index(n) for n in names]
    key = lambda row: tuple((x is not None, str(type(x)), x) for x in row)
    a = sorted((tuple(_value(r[n]) for n in names) for r in got.collect()), key=key)
    b = sorted((tuple(_value(r[i]) for i in order) for r in want.fetchall()), key=key)
    assert a == b


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_sql(spark, con, small, name):
    same(spark, con, QUERIES[name], SQL[name], small)


@pytest.mark.parametrize("name", sorted(set(QUERIES) - set(SQL)))
def test_query_runs(spark, small, name):
    assert QUERIES[name](spark, small).count() > 0


def test_flagship(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 5
