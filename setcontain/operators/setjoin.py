"""The joins by name: any set operator, method and outer form."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import division as _division
from .equality import set_equal
from .nested import nested_loop, nested_overlap
from .powerset import powerset_hash
from .sighash import signature_hash
from .signed import ready

OPS = ("subset", "proper_subset", "superset", "proper_superset", "equal", "overlap")
METHODS = {
    "nested_naive": lambda a, b, **o: nested_loop(a, b, "naive", **o),
    "nested_sorted": lambda a, b, **o: nested_loop(a, b, "sorted", **o),
    "nested_signature": lambda a, b, **o: nested_loop(a, b, "signature", **o),
    "signature_hash": signature_hash,
    "division": _division.division,
    "rarest_element": _division.rarest_element,
    "powerset": powerset_hash,
}


def set_join(r1: DataFrame, r2: DataFrame, op: str = "subset", method: str = "auto", how: str = "inner", **options) -> DataFrame:
    """Pairs (id1, id2) for which set 1 stands in relation ``op`` to set 2.

    ``how``: inner pairs; left_semi, left_anti: rows of R1 with or without a partner; left: pairs and lonely rows of R1; count: partners
    of each row of R1.  Supersets swap the sides, strict forms compare sizes.
    """
    if op not in OPS:
        raise ValueError(op)
    if op == "overlap":
        if method in ("nested_naive", "nested_signature"):
            pairs = nested_overlap(r1, r2, method.removeprefix("nested_"), **options)
        else:
            pairs = _division.overlap(r1, r2, options.pop("min_common", 1)).select("id1", "id2")
    elif op == "equal":
        pairs = set_equal(r1, r2, **options)
    elif op.endswith("superset"):
        inner = set_join(r2, r1, "proper_subset" if op.startswith("proper") else "subset", method, **options)
        pairs = inner.select(F.col("id2").alias("id1"), F.col("id1").alias("id2"))
    else:
        if method == "auto":
            from ..plans.planner import pick

            method, found = pick(ready(r1), ready(r2))
            options = found | options
        pairs = METHODS[method](r1, r2, strict=op == "proper_subset", **options)
    return shaped(pairs, r1, how)


def shaped(pairs: DataFrame, r1: DataFrame, how: str) -> DataFrame:
    """The outer forms of a pair table."""
    if how == "inner":
        return pairs
    rows = r1.select(F.col("id").alias("id1"))
    if how in ("left_semi", "left_anti", "left"):
        return rows.join(pairs, "id1", how)
    if how == "count":
        return match_counts(pairs, rows)
    raise ValueError(how)


def match_counts(pairs: DataFrame, rows: DataFrame) -> DataFrame:
    """id1, matches: partners of every row, zero included."""
    counts = pairs.groupBy("id1").agg(F.count("*").alias("n"))
    return rows.join(counts, "id1", "left").select("id1", F.coalesce("n", F.lit(0)).cast("long").alias("matches"))


def lookup(rel: DataFrame, literal: list, op: str = "superset", b: int = 64) -> DataFrame:
    """Rows of one relation whose set stands in relation ``op`` to a constant set; a scan with a filter."""
    from ..functions import compare, signature
    from .signed import code_of

    kind = rel.schema["elems"].dataType
    const = F.array(*(F.lit(x) for x in literal)).cast(kind) if literal else F.array().cast(kind)
    elems = F.col("elems")
    tests = {"superset": compare.indexed(const, elems), "subset": compare.indexed(elems, const), "equal": compare.equal(elems, const), "overlap": compare.overlaps(elems, const)}
    out = ready(rel)
    if op == "superset":
        out = out.where(signature.contained(signature.of_array(const, b, code=code_of(rel)), signature.of_array(elems, b, code=code_of(rel)), b))
    return out.where(tests[op])
