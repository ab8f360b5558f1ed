"""Containment by replicating every subset: exact matching of whole sets, for very small sets only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .signed import ready, side


def powerset_hash(r1: DataFrame, r2: DataFrame, max_card: int = 12, strict: bool = False) -> DataFrame:
    """(id1, id2): all subsets of R2's sets meet R1's sets by equality.  Raises where R2 has a set larger than ``max_card``."""
    r1, r2 = ready(r1), ready(r2)
    largest = r2.agg(F.max(F.size("elems"))).first()[0]
    if largest is not None and largest > max_card:
        raise ValueError(f"a set of {largest} elements has too many subsets; max_card is {max_card}")
    kind = r2.schema["elems"].dataType
    none = F.array(F.array().cast(kind))
    subsets = F.aggregate(F.array_sort("elems"), none, lambda acc, x: F.concat(acc, F.transform(acc, lambda s: F.concat(s, F.array(x)))))
    right = side(r2.select("id", F.explode(F.filter(subsets, lambda s: F.size(s) < F.size("elems")) if strict else subsets).alias("key")), 2)
    left = side(r1.select("id", F.array_sort("elems").alias("key")), 1)
    return left.join(right, F.col("key1") == F.col("key2")).select("id1", "id2")
