"""Relational operators around the set joins."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def range_join(left: DataFrame, right: DataFrame, by: list[str], point: str, low: str, high: str, width: int) -> DataFrame:
    """Rows with left.point in [right.low, right.high] (longs): both sides meet in buckets of ``width``, each interval in all that it touches."""
    bucket = lambda c: F.floor(F.col(c) / width)
    a = left.withColumn("rj_bucket", bucket(point))
    b = right.withColumn("rj_bucket", F.explode(F.sequence(bucket(low), bucket(high))))
    return a.join(b, [*by, "rj_bucket"]).where(F.col(point).between(F.col(low), F.col(high))).drop("rj_bucket")


def asof(left: DataFrame, right: DataFrame, by: str, ts: str, value: str) -> DataFrame:
    """``left`` with the latest ``value`` of ``right`` at or before its time, as ``asof_value``: one union and one window, no join."""
    a = left.withColumn("ao_value", F.lit(None).cast(right.schema[value].dataType)).withColumn("ao_left", F.lit(1))
    missing = [c for c in left.columns if c not in (by, ts)]
    b = right.select(by, ts, F.col(value).alias("ao_value")).withColumns({c: F.lit(None).cast(left.schema[c].dataType) for c in missing}).withColumn("ao_left", F.lit(0))
    last = Window.partitionBy(by).orderBy(ts, "ao_left").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    out = a.unionByName(b).withColumn("asof_value", F.last("ao_value", ignorenulls=True).over(last))
    return out.where("ao_left = 1").drop("ao_value", "ao_left")


def tightest(pairs: DataFrame, r2: DataFrame, k: int = 1) -> DataFrame:
    """Of every row's partners the k with the smallest sets; ties by id."""
    sized = pairs.join(r2.select(F.col("id").alias("id2"), F.size("elems").cast("long").alias("card2")), "id2")
    best = Window.partitionBy("id1").orderBy("card2", "id2")
    return sized.withColumn("rank", F.row_number().over(best).cast("long")).where(F.col("rank") <= k).select("id1", "id2", "card2", "rank")


def salted_join(left: DataFrame, right: DataFrame, key: str, salts: int) -> DataFrame:
    """Equi join for hot keys of ``left``: its rows are dealt over ``salts`` copies of ``right``'s."""
    a = left.withColumn("sj_salt", F.pmod(F.xxhash64(*left.columns), F.lit(salts)))
    b = right.withColumn("sj_salt", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(salts - 1).cast("bigint"))))
    return a.join(b, [key, "sj_salt"]).drop("sj_salt")


def hinted(df: DataFrame, strategy: str) -> DataFrame:
    """Ask for a physical join: broadcast, shuffle_hash, merge, shuffle_replicate_nl."""
    if strategy not in ("broadcast", "shuffle_hash", "merge", "shuffle_replicate_nl"):
        raise ValueError(strategy)
    return df.hint(strategy)


def card(elems: str = "elems") -> Column:
    return F.size(elems).cast("long")
