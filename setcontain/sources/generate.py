"""Uniform set relations of any size, generated where they are used."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def uniform_sets(spark: SparkSession, n: int, low: int, high: int, universe: int, seed: int = 1, partitions: int | None = None) -> DataFrame:
    """(id, elems): n sets of uniform size in low..high with uniform elements below ``universe``; the same for the same seed.

    Elements are hashes of (seed, id, place); a few spare draws make up for repeats, so sizes can fall short only where the universe is nearly used up.
    """
    rows = spark.range(0, n, 1, partitions) if partitions else spark.range(n)
    size = (F.lit(low) + F.pmod(F.xxhash64(F.lit(seed), F.lit("size"), "id"), F.lit(high - low + 1))).cast("int")
    draws = F.transform(F.sequence(F.lit(1), F.lit(2 * high + 8)), lambda i: F.pmod(F.xxhash64(F.lit(seed), F.col("id"), i), F.lit(universe).cast("bigint")))
    return rows.select("id", F.slice(F.array_distinct(draws), F.lit(1), size).alias("elems"))


def planted_subsets(r2: DataFrame, card: int, every: int, seed: int = 2) -> DataFrame:
    """(id, elems): subsets of ``card`` elements of every ``every``-th set of ``r2``, to give a join known matches."""
    picked = r2.where(F.pmod(F.xxhash64(F.lit(seed), "id"), F.lit(every)) == 0)
    order = F.array_sort(F.transform("elems", lambda x: F.struct(F.xxhash64(F.lit(seed), F.col("id"), x).alias("key"), x.alias("elem"))))
    return picked.where(F.size("elems") >= card).select("id", F.transform(F.slice(order, 1, card), lambda s: s["elem"]).alias("elems"))
