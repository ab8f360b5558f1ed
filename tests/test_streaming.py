import datetime as dt

from pyspark.sql import functions as F

from setcontain.sources import io
from setcontain.streaming import sets as st
from setcontain.streaming.state import growing_sets

from .fixtures import R1, rel, rows

T0 = dt.datetime(2024, 1, 1)


def _at(hours):
    return T0 + dt.timedelta(hours=hours)


def _file(spark, path, data, schema):
    spark.createDataFrame(data, schema).coalesce(1).write.mode("append").parquet(path)


def test_windows_and_rules_in_a_stream(spark, tmp_path):
    path, schema = str(tmp_path / "in"), "u long, ts timestamp, e string"
    _file(spark, path, [(1, _at(1), "a"), (1, _at(2), "b"), (1, _at(30), "a"), (2, _at(3), "b"), (2, _at(80), "z")], schema)
    stream = spark.readStream.schema(schema).parquet(path)
    rules = spark.createDataFrame([(1, ["a"]), (2, ["a", "b"]), (3, [])], "id long, elems array<string>")
    sets = st.window_sets(stream, "tumbling", "u", "e", watermark="1 hour")
    got = st.run_available(st.contain_static(sets, rules, keep=("u", "win_start")), "t-rules")
    assert rows(got.select("u", F.hour("win_start"), F.dayofmonth("win_start"), "rule")) == {(1, 0, 1, 1), (1, 0, 1, 2), (1, 0, 1, 3), (1, 0, 2, 1), (1, 0, 2, 3), (2, 0, 1, 3)}


def test_late_rows_are_dropped(spark, tmp_path):
    path, schema, out = str(tmp_path / "in"), "u long, ts timestamp, e string", str(tmp_path / "out")

    def run():
        stream = spark.readStream.schema(schema).parquet(path)
        sets = st.window_sets(stream, "tumbling", "u", "e", watermark="1 hour")
        sets.writeStream.format("parquet").outputMode("append").option("checkpointLocation", out + "-c").option("path", out).trigger(availableNow=True).start().awaitTermination()

    _file(spark, path, [(1, _at(1), "a"), (1, _at(60), "b")], schema)
    run()
    _file(spark, path, [(1, _at(2), "late"), (1, _at(100), "c")], schema)
    run()
    _file(spark, path, [(1, _at(200), "d")], schema)
    run()
    found = {(r["win_start"].day, tuple(sorted(r["elems"]))) for r in spark.read.parquet(out).collect()}
    assert found == {(1, ("a",)), (3, ("b",)), (5, ("c",))}


def test_stream_stream_containment(spark, tmp_path):
    schema = "id long, u long, ts timestamp, elems array<long>"
    _file(spark, str(tmp_path / "l"), [(1, 7, _at(1), [1]), (2, 7, _at(1), [9]), (3, 8, _at(1), [1])], schema)
    _file(spark, str(tmp_path / "r"), [(10, 7, _at(2), [1, 2]), (20, 7, _at(30), [1, 9])], schema)
    left, right = (spark.readStream.schema(schema).parquet(str(tmp_path / n)) for n in "lr")
    got = st.run_available(st.contain_stream(left, right, "u", "ts", "1 day", "1 hour"), "t-pairs")
    assert rows(got) == {(1, 10)}


def test_batch_windows(spark):
    df = spark.createDataFrame([(1, _at(0), "a"), (1, _at(1), "b"), (1, _at(10), "c")], "u long, ts timestamp, e string")
    sliding = st.window_sets(df, "sliding", "u", "e", size="12 hours", slide="6 hours")
    assert rows(sliding.select(F.hour("win_start"), F.size("elems"))) == {(18, 2), (0, 3), (6, 1)}
    session = st.window_sets(df, "session", "u", "e", gap="2 hours")
    assert sorted(r["n"] for r in session.select(F.size("elems").alias("n")).collect()) == [1, 2]


def test_signed_upsert(spark, tmp_path):
    _file(spark, str(tmp_path / "in"), list(R1.items()), "id long, elems array<long>")
    stream = spark.readStream.schema("id long, elems array<long>").parquet(str(tmp_path / "in"))
    st.signed_upsert(stream, str(tmp_path / "store"), str(tmp_path / "c"), 8, 3).awaitTermination()
    got = spark.read.parquet(str(tmp_path / "store"))
    assert {r["id"]: r["sig"]["w0"] for r in got.collect()} == {1: 2, 2: 12, 3: 0, 4: 14, 5: 2, 6: 16}


def test_dedupe_within_watermark(spark, tmp_path):
    _file(spark, str(tmp_path / "in"), [(1, _at(0)), (1, _at(0)), (2, _at(0))], "k long, ts timestamp")
    stream = spark.readStream.schema("k long, ts timestamp").parquet(str(tmp_path / "in"))
    assert st.run_available(st.distinct_events(stream, ["k"], "ts", "1 hour"), "t-dedupe").count() == 2


def test_state_plan(spark):
    stream = spark.readStream.format("rate").load().selectExpr("value % 3 AS key", "cast(value AS string) AS elem")
    assert growing_sets(stream).columns == ["key", "added", "card"]


def test_shared_folder(spark):
    a, b = io.shared_folder(spark, "x"), io.shared_folder(spark, "x")
    assert a != b and spark.sparkContext.applicationId in a


def test_rules_in_batch(spark):
    assert rows(st.contain_static(rel(spark, {10: [1, 2, 3, 9]}), rel(spark, R1), b=8, d=4, keep=("id",))) == {(10, i) for i in (1, 2, 3, 4)}
