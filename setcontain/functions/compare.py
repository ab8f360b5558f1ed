"""Predicates on two array columns taken as sets."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from . import signature


def naive(a: Column, b: Column) -> Column:
    """Each element of a is looked for among the elements of b."""
    return F.forall(a, lambda x: F.exists(b, lambda y: y == x))


def naive_contains(a: Column, b: Column) -> Column:
    """As :func:`naive` with the built-in search."""
    return F.forall(a, lambda x: F.array_contains(b, x))


def sorted_merge(a: Column, b: Column, presorted: bool = False) -> Column:
    """Sizes first; then one pass over sorted b that moves on in sorted a at each match."""
    s, t = (a, b) if presorted else (F.array_sort(a), F.array_sort(b))
    walk = F.aggregate(t, F.lit(0), lambda at, y: F.when(F.get(s, at) == y, at + 1).otherwise(at))
    return (F.size(a) <= F.size(b)) & (walk == F.size(a))


def indexed(a: Column, b: Column) -> Column:
    """Hash lookup: nothing of a is left without b.  The production check."""
    return F.size(F.array_except(a, b)) == 0


#: Elements up to which each is searched for by itself: hashing a large set for every pair costs more.
FEW = 8


def looked_up(a: Column, b: Column) -> Column:
    """As :func:`indexed` for sets without nulls; the elements of a small a are searched for one by one in generated code."""
    each = F.lit(True)
    for i in range(FEW):
        each = each & ((F.size(a) <= i) | F.array_contains(b, F.get(a, F.lit(i))))
    return F.when(F.size(a) <= FEW, each).otherwise(indexed(a, b))


CHECKS = {"naive": naive, "contains": naive_contains, "sorted": sorted_merge, "presorted": lambda a, b: sorted_merge(a, b, True), "indexed": indexed}


def signature_then(a: Column, b: Column, sig_a: Column, sig_b: Column, bits: int, verify: str = "naive") -> Column:
    """Signatures first, sets only where they pass; AND is evaluated from the left and stops early."""
    return signature.contained(sig_a, sig_b, bits) & CHECKS[verify](a, b)


def equal(a: Column, b: Column) -> Column:
    return (F.size(a) == F.size(b)) & indexed(a, b)


def proper(a: Column, b: Column) -> Column:
    return (F.size(a) < F.size(b)) & indexed(a, b)


def superset(a: Column, b: Column) -> Column:
    return indexed(b, a)


def proper_superset(a: Column, b: Column) -> Column:
    return proper(b, a)


def overlaps(a: Column, b: Column) -> Column:
    return F.coalesce(F.arrays_overlap(a, b), F.lit(False))


def coverage(a: Column, b: Column) -> Column:
    """Share of a that lies in b; null for an empty a."""
    return F.size(F.array_intersect(a, b)) / F.nullif(F.size(a), F.lit(0))


def jaccard(a: Column, b: Column) -> Column:
    return F.size(F.array_intersect(a, b)) / F.nullif(F.size(F.array_union(a, b)), F.lit(0))
