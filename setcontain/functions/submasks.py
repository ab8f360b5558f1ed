"""Enumeration of all submasks of a bit mask, zero and the mask itself included."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def expand(mask: Column, d: int) -> Column:
    """Array of the 2^popcount submasks of the low d bits of ``mask``: every set bit doubles what there is."""
    weights = F.filter(F.array(*(F.lit(1 << i).cast("bigint") for i in range(d))), lambda w: mask.bitwiseAND(w) != 0) if d else F.array().cast("array<bigint>")
    start = F.array(F.lit(0).cast("bigint"))
    return F.aggregate(weights, start, lambda acc, w: F.concat(acc, F.transform(acc, lambda x: x.bitwiseOR(w))))


def addresses(mask: Column, d: int, slots: int | None = None) -> Column:
    """Addresses to probe: submasks, or their distinct remainders, since two submasks may share one."""
    masks = expand(mask, d)
    return masks if slots is None else F.array_distinct(F.transform(masks, lambda m: F.pmod(m, F.lit(slots).cast("bigint"))))


def pair_table(subs: DataFrame, sups: DataFrame, d: int) -> DataFrame:
    """sub, sup, n_sub, n_sup: pairs of distinct masks with sub contained in sup and the rows of either; at most 3^d rows whatever the relations' sizes."""
    wide = sups.toDF("sup").groupBy("sup").agg(F.count("*").alias("n_sup")).select("sup", "n_sup", F.explode(expand(F.col("sup"), d)).alias("sub"))
    return wide.join(subs.toDF("sub").groupBy("sub").agg(F.count("*").alias("n_sub")), "sub").select("sub", "sup", "n_sub", "n_sup")
