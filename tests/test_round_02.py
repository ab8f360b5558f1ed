"""Odd rows that the given tables have too few of."""

import datetime as dt

import duckdb
import pytest

from setcontain import queries

from .test_queries import same

QUERIES, SQL = queries.queries(), queries.oracle_sql()


@pytest.fixture
def made(spark, tmp_path):
    """A folder and a DuckDB connection that have the tables given as (rows, schema)."""

    def make(**tables):
        con = duckdb.connect()
        for name, (rows, schema) in tables.items():
            path = f"{tmp_path}/{name}.parquet"
            spark.createDataFrame(rows, schema).coalesce(1).write.parquet(path)
            con.execute(f"CREATE VIEW {name} AS SELECT * FROM '{path}/*.parquet'")
        return str(tmp_path), con

    return make


TEXTS = [(1, ""), (2, None), (3, "中文 !"), (4, "--"), (5, "İstanbul x"), (6, "x istanbul"), (7, "i stanbul x"), (8, "X x y"), (9, "y x")]


@pytest.mark.parametrize("name", ["equal_doc_words", "proper_subset_documents"])
def test_texts_without_words_and_dotted_capital_i(spark, made, name):
    folder, con = made(documents=(TEXTS, "doc_id long, text string"))
    same(spark, con, QUERIES[name], SQL[name], folder)


def test_sliding_windows_count_whole_seconds(spark, made):
    at = [dt.datetime(2024, 1, 5, 5, 59, 59, u) for u in (499_999, 500_000, 700_000)] + [dt.datetime(2024, 1, 5, 6, 0, 0, 500_000), dt.datetime(2024, 1, 5, 11, 59, 58, 500_000)]
    rows = [(i, t, i, "click", 1.0, "{}") for i, t in enumerate(at)]
    folder, con = made(events=(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"))
    same(spark, con, QUERIES["window_sets_sliding"], SQL["window_sets_sliding"], folder)


def test_signatures_call_python_by_batch(spark):
    """The Arrow twin equals the native signature, negative codes too, and has no grouped Python aggregate, which costs a call for each group."""
    from setcontain.functions import signature
    from setcontain.udfs import signatures

    rows = spark.range(5000).selectExpr("id % 700 id", "pmod(xxhash64(id), 4000) - 500 elem").repartition(5)
    want = {r["id"]: r["sig"]["w0"] for r in signature.of_rows(rows, "id", "elem", 60).collect()}
    assert {r["id"]: r["sig"] for r in signatures(rows, 60).collect()} == want
    plan = QUERIES["udaf_signature"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "MapInArrow" in plan and "AggregateInPandas" not in plan and "ArrowAggregate" not in plan


def test_sql_subset_is_an_equi_join(spark):
    """As the function itself says, empty sets too, and without a nested loop over the filled ones."""
    from setcontain import sql

    from .fixtures import PAIRS, R1, R2, rel, rows

    sql.register(spark, {"rs_r1": rel(spark, R1), "rs_r2": rel(spark, R2)})
    assert rows(spark.sql(sql.rewrite_subset("rs_r1", "rs_r2"))) == PAIRS
    assert rows(spark.sql("SELECT a.id, b.id FROM rs_r1 a JOIN rs_r2 b ON subset_of(a.elems, b.elems)")) == PAIRS
    plan = QUERIES["sql_surface_subset"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert "shared" in plan and "array_except" not in plan
