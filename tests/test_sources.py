import pytest
from pyspark.sql import functions as F

from setcontain.functions import build
from setcontain.sources import io

from .fixtures import R1, rel, rows


@pytest.mark.parametrize("fmt", ["parquet", "orc", "json"])
def test_set_relations_round_trip(spark, tmp_path, fmt):
    df = rel(spark, R1)
    io.write_as(df, str(tmp_path / fmt), fmt)
    got = io.read_as(spark, str(tmp_path / fmt), fmt, df.schema)
    assert {r["id"]: list(r["elems"]) for r in got.collect()} == R1


def test_csv_and_text(spark, tmp_path):
    df = spark.createDataFrame([(1, "a b"), (2, "c")], "id long, words string")
    io.write_as(df, str(tmp_path / "csv"), "csv", header=True)
    got = build.from_delimited(io.read_as(spark, str(tmp_path / "csv"), "csv", df.schema, header=True), "id", "words")
    assert {r["id"]: sorted(r["elems"]) for r in got.collect()} == {1: ["a", "b"], 2: ["c"]}
    io.write_as(df.select("words"), str(tmp_path / "text"), "text")
    assert io.read_as(spark, str(tmp_path / "text"), "text").count() == 2
    with pytest.raises(ValueError):
        io.read_as(spark, "x", "jdbc")


def test_partitioned_sink_prunes(spark, tmp_path):
    df = spark.range(10).withColumn("k", F.col("id") % 2)
    io.write_as(df, str(tmp_path / "p"), "parquet", partition_by=["k"])
    plan = spark.read.parquet(str(tmp_path / "p")).where("k = 1")._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(k" in plan


def test_scan_pushes_down(spark, small):
    plan = io.load(spark, small, "lineitem", ["l_orderkey"], F.col("l_quantity") > 45)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThan(l_quantity" in plan and "l_shipdate" not in plan.split("ReadSchema")[1]


def test_signed_store_joins_without_exchange(spark):
    io.save_signed(rel(spark, R1), "signed_r1", 8, 3, 4)
    got = io.load_signed(spark, "signed_r1")
    assert {r["id"]: r["sig"]["w0"] for r in got.collect()} == {1: 2, 2: 12, 3: 0, 4: 14, 5: 2, 6: 16}
    plan = got.hint("merge").join(got.select("part", F.col("id").alias("other")), "part")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    spark.sql("DROP TABLE signed_r1")


def test_builders(spark):
    df = spark.createDataFrame([(1, "The cat, the CAT!", "<p>a<b>b</b></p>", {"x": 1}, [0.5, 2.0, 2.0]), (2, None, None, None, None)], "id long, t string, h string, m map<string,int>, v array<float>")
    pick = lambda d: {r["id"]: sorted(r["elems"]) for r in d.collect()}
    assert pick(build.from_text(df, "id", "t")) == {1: ["cat", "the"]}
    assert pick(build.from_text(df, "id", "t", min_len=4)) == {1: []}
    assert pick(build.from_html(df, "id", "h")) == {1: ["a", "b"]}
    assert pick(build.from_map(df, "id", "m")) == {1: ["x"]}
    assert build.from_vector(df, "id", "v", 2).first()["elems"] == [1, 2]
    assert pick(build.from_shingles(df, "id", "t", 2)) == {1: ["cat the", "the cat"]}
    assert pick(build.from_shingles(df, "id", "t", 9)) == {1: []}
    flat = spark.createDataFrame([(1, 5), (1, 5), (1, None), (2, None)], "id long, e long")
    assert pick(build.from_rows(flat, "id", "e")) == {1: [5]}
    assert pick(build.from_rows(flat, "id", "e", keep_empty=True)) == {1: [5], 2: []}
    js = spark.createDataFrame([(1, '{"k": 3}'), (1, '{"k": "x"}'), (1, "no")], "id long, j string")
    assert pick(build.from_json(js, "id", "j", "$.k")) == {1: [3]}
    assert pick(build.renest(build.unnest(rel(spark, R1)))) == {k: sorted(v) for k, v in R1.items() if v}
    assert rows(build.from_array(rel(spark, {1: [2, None, 2], 2: None}), "id", "elems").select("id", F.size("elems"))) == {(1, 1)}
