"""Maps from set elements to integers, the input of signatures."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def identity(col: Column) -> Column:
    """Integer elements stand for themselves."""
    return col.cast("bigint")


def fold(col: Column, how: str = "xxhash64") -> Column:
    """Any atomic element to an integer; not injective, which signatures don't need.  ``md5`` has twins in other engines."""
    if how == "xxhash64":
        return F.xxhash64(col)
    if how == "md5":
        return F.conv(F.substring(F.md5(col.cast("string")), 1, 15), 16, 10).cast("bigint")
    raise ValueError(how)


def dictionary(frames: list[DataFrame], col: str = "elems") -> list[DataFrame]:
    """Set relations on injective dense codes 0, 1, ...: one dictionary over all frames.

    Codes come from a range-partitioned sort with per-partition offsets, so no window spans the whole dictionary.
    """
    values = None
    for df in frames:
        one = df.select(F.explode(col).alias("value"))
        values = one if values is None else values.unionByName(one)
    parts = values.where("value is not null").distinct().repartitionByRange("value").sortWithinPartitions("value").withColumn("part", F.spark_partition_id())
    counts = parts.groupBy("part").agg(F.count("*").alias("n"))
    # One row a partition: the window over them is bounded by the number of partitions.
    offsets = counts.withColumn("offset", F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "offset")
    codes = parts.withColumn("place", F.row_number().over(Window.partitionBy("part").orderBy("value")) - 1).join(F.broadcast(offsets), "part").select("value", (F.col("place") + F.col("offset")).alias("code"))
    out = []
    for df in frames:
        others = [c for c in df.columns if c != col]
        rows = df.select(*others, F.explode_outer(col).alias("value")).join(codes, "value", "left")
        out.append(rows.groupBy(*others).agg(F.array_sort(F.collect_set("code")).alias(col)))
    return out
