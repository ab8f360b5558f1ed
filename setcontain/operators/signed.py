"""Signed relations: what every signature join reads of a set relation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import encode, signature


def ready(rel: DataFrame) -> DataFrame:
    """id, elems as the joins take them: no null set, no null element, no duplicate."""
    return rel.where("elems is not null").select("id", F.array_distinct(F.array_compact("elems")).alias("elems"))


def code_of(rel: DataFrame, how: str | None = None):
    """Identity for integers, folding for all else."""
    kind = rel.schema["elems"].dataType.elementType.typeName()
    if how is None:
        how = "identity" if kind in ("byte", "short", "integer", "long") else "xxhash64"
    return encode.identity if how == "identity" else lambda x: encode.fold(x, how)


def sign(rel: DataFrame, b: int, msig: str = "mod", k: int = 1, code: str | None = None) -> DataFrame:
    """id, elems, card, sig."""
    got = signature.of_array(F.col("elems"), b, msig, k, code_of(rel, code))
    return rel.select("id", "elems", F.size("elems").alias("card"), got.alias("sig"))


def side(rel: DataFrame, number: int) -> DataFrame:
    return rel.select(*(F.col(c).alias(f"{c}{number}") for c in rel.columns))
