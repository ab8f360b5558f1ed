"""Windowed sets and streaming containment joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import compare, signature, submasks
from ..operators.signed import code_of, ready, side, sign
from ..sources.io import shared_folder


def event_time(df: DataFrame, ts: str = "ts") -> DataFrame:
    """Watermarks need TIMESTAMP; zone-less times are taken in the session's zone."""
    return df.withColumn(ts, F.col(ts).cast("timestamp"))


def window_sets(df: DataFrame, kind: str, by: str, elem: str, ts: str = "ts", size: str = "1 day", slide: str | None = None, gap: str | None = None, watermark: str | None = None) -> DataFrame:
    """win_start, win_end, by, elems: the set of elements in each window; batch or stream.

    kind: tumbling (``size``), sliding (``size``, ``slide``), session (``gap``).
    """
    rows = df.withWatermark(ts, watermark) if watermark else df
    windows = {"tumbling": lambda: F.window(ts, size), "sliding": lambda: F.window(ts, size, slide), "session": lambda: F.session_window(ts, gap)}
    got = rows.groupBy(windows[kind]().alias("w"), by).agg(F.collect_set(elem).alias("elems"))
    return got.select(F.col("w.start").alias("win_start"), F.col("w.end").alias("win_end"), by, "elems")


def contain_static(sets: DataFrame, rules: DataFrame, b: int = 32, d: int = 5, keep: tuple[str, ...] = ()) -> DataFrame:
    """``keep`` columns and rule: rules (id, elems) whose set each row's ``elems`` contains.

    The rules are the hashed side; each row probes them by its submasks.  Works on batches and streams alike: no aggregation, no state.
    """
    left = side(sign(ready(rules), b), 1)
    left = left.withColumn("addr1", signature.partial(F.col("sig1"), d))
    sig = signature.of_array(F.col("elems"), b, code=code_of(sets))
    right = sets.withColumn("sig2", sig)
    right = right.withColumn("addr2", F.explode(submasks.expand(signature.partial(F.col("sig2"), d), d)))
    met = right.join(F.broadcast(left) if left.limit(100_001).count() <= 100_000 else left, F.col("addr1") == F.col("addr2"))
    passed = signature.contained(F.col("sig1"), F.col("sig2"), b) & compare.indexed(F.col("elems1"), F.col("elems"))
    return met.where(passed).select(*keep, F.col("id1").alias("rule"))


def contain_stream(left: DataFrame, right: DataFrame, by: str, ts: str, width: str, watermark: str) -> DataFrame:
    """left_id, right_id: set rows of two streams (id, by, ts, elems) in one window and key, left contained in right.

    The window and the key are the equality that lets state expire; both sides have a watermark.
    """
    a = left.withWatermark(ts, watermark).select(F.col("id").alias("left_id"), F.col(by).alias("l_by"), F.window(ts, width).alias("l_w"), F.col("elems").alias("l_elems"))
    b = right.withWatermark(ts, watermark).select(F.col("id").alias("right_id"), F.col(by).alias("r_by"), F.window(ts, width).alias("r_w"), F.col("elems").alias("r_elems"))
    return a.join(b, (F.col("l_by") == F.col("r_by")) & (F.col("l_w") == F.col("r_w")) & compare.indexed(F.col("l_elems"), F.col("r_elems"))).select("left_id", "right_id")


def distinct_events(df: DataFrame, keys: list[str], ts: str, watermark: str) -> DataFrame:
    """A stream without repeats of ``keys`` within the watermark."""
    return df.withWatermark(ts, watermark).dropDuplicatesWithinWatermark(keys)


def signed_upsert(stream: DataFrame, path: str, checkpoint: str, b: int, d: int, msig: str = "mod"):
    """Append every micro-batch of a stream of (id, elems), signed, to a store partitioned by nothing but batches; returns the query.

    A batch is written to a folder of its own number, so a batch that runs again replaces itself.
    """

    def write(batch: DataFrame, number: int) -> None:
        signed = sign(ready(batch), b, msig).withColumn("part", signature.partial(F.col("sig"), d))
        signed.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def run_available(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run a stream over what is there, into Parquet in the shared folder; its rows."""
    spark = stream.sparkSession
    out = shared_folder(spark, name)
    query = stream.writeStream.format("parquet").outputMode(mode).option("checkpointLocation", f"{out}-checkpoint").option("path", out).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def folder_of(spark, path: str) -> str:
    """The folder a file source reads for ``path``: itself, or for a single file a glob of that name in its folder."""
    jvm = spark._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    status = at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).getFileStatus(at)
    return path if status.isDirectory() else path.rpartition("/")[0] + "/" + path.rpartition("/")[2].replace(".", "[.]")
