"""Nested-loop joins, the baselines: every pair is compared.

Spark runs them as a broadcast nested loop where one side is small, else as a Cartesian product.  Overlaps of sets of few distinct elements
loop over bits instead of sets, a long way cheaper for a pair.  Where comparing the sets themselves would
cost over ``LOOP_STEPS`` a guarded join loops in blocks: a set of R1 is compared with those sets of R2 only that have its rarest element.
``max_pairs`` guards against sizes at which neither can end; None asks for the plain loop.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import compare, signature
from ..plans import tuning
from .division import _few, _met, empties, meets
from .sighash import verified
from .signed import code_of, ready, side, sign

PREDICATES = ("naive", "sorted", "signature")
MAX_PAIRS = 10**12
#: Steps over elements, of pairs that are not ruled out by signatures, from which on a loop goes by blocks.
LOOP_STEPS = 200_000_000
#: Pairs from which on a loop for overlaps is worth the jobs that look for bits.
BIT_PAIRS = 20_000_000


def _sizes(r1: DataFrame, r2: DataFrame) -> tuple[int, float, float]:
    """Pairs, and mean cardinalities."""
    (n1, c1), (n2, c2) = (r.agg(F.count("*"), F.avg(F.size("elems"))).first() for r in (r1, r2))
    return n1 * n2, c1 or 0.0, c2 or 0.0


def _blocks(r1: DataFrame, r2: DataFrame, pred: str, b: int, msig: str, k: int, verify: str, code: str | None, strict: bool) -> DataFrame:
    """The loop over pairs of a block, where sizes and signatures go first; sets are fetched for what passes unless the signatures are the sets."""
    if pred == "signature":
        met, exact = meets(r1, r2, strict, b, msig, k, (code_of(r1, code), code_of(r2, code))), False
    else:
        met, exact = _met(r1, r2, strict)
    if not exact:
        met = verified(met, r1, r2, verify if pred == "signature" else pred)
    return met.select("id1", "id2").unionByName(empties(r1, r2, strict))


def nested_loop(r1: DataFrame, r2: DataFrame, pred: str = "signature", b: int = 64, msig: str = "mod", k: int = 1, verify: str = "naive", code: str | None = None, max_pairs: int | None = MAX_PAIRS, strict: bool = False) -> DataFrame:
    """(id1, id2) with set 1 contained in set 2, and smaller with ``strict``."""
    r1, r2 = ready(r1), ready(r2)
    if max_pairs is not None:
        n, c1, c2 = _sizes(r1, r2)
        if n > max_pairs:
            raise ValueError(f"{n} pairs are more than max_pairs")
        passing = tuning.false_drop(b, k, c1, c2) if pred == "signature" else 1.0
        if n * passing * (c1 + c2) > LOOP_STEPS:
            return _blocks(r1, r2, pred, b, msig, k, verify, code, strict)
    if pred == "signature":
        left, right = side(sign(r1, b, msig, k, code), 1), side(sign(r2, b, msig, k, code), 2)
        test = signature.contained(F.col("sig1"), F.col("sig2"), b) & compare.CHECKS[verify](F.col("elems1"), F.col("elems2"))
    else:
        left, right = side(r1, 1), side(r2, 2)
        test = compare.CHECKS[pred](F.col("elems1"), F.col("elems2"))
    if strict:
        test = (F.size("elems1") < F.size("elems2")) & test
    return left.crossJoin(right).where(test).select("id1", "id2")


def _overlap_by_bits(r1: DataFrame, r2: DataFrame, known: list, first_smaller: bool) -> DataFrame:
    """The loop over rows of ids and bits, one bit for each of ``known``, R1's elements; bit 0, of all others, is never set in R1.

    The smaller side, which ``max_pairs`` keeps below its square root, is broadcast; the other is dealt out, as it is small for its pairs.
    """
    values, b = F.array(*(F.lit(x) for x in known)).cast(r1.schema["elems"].dataType), len(known) + 1

    def bits(rel: DataFrame, n: int) -> DataFrame:
        sig = signature.of_array(F.col("elems"), b, "mod", 1, lambda x: F.array_position(values, x))
        return rel.select(F.col("id").alias(f"id{n}"), sig.alias("sig")).select(f"id{n}", *(F.col("sig")[w].alias(f"{w}_{n}") for w in words))

    words = [f"w{w}" for w in range(signature.n_words(b))]
    left, right = bits(r1, 1), bits(r2, 2)
    n = int(r1.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    left, right = (F.broadcast(left), right.repartition(n, "id2")) if first_smaller else (left.repartition(n, "id1"), F.broadcast(right))
    test = F.lit(False)
    for w in words:
        test = test | (F.col(f"{w}_1").bitwiseAND(F.col(f"{w}_2")) != 0)
    return left.join(right, test).select("id1", "id2")


def nested_overlap(r1: DataFrame, r2: DataFrame, pred: str = "signature", b: int = 64, msig: str = "mod", code: str | None = None, max_pairs: int | None = MAX_PAIRS) -> DataFrame:
    """(id1, id2) of sets that share an element; with ``signature`` only sets whose signatures share a bit are compared."""
    r1, r2 = ready(r1), ready(r2)
    if max_pairs is not None:
        n1, n2 = r1.count(), r2.count()
        if n1 * n2 > max_pairs:
            raise ValueError(f"{n1 * n2} pairs are more than max_pairs")
        if n1 * n2 > BIT_PAIRS and (known := _few(r1.select(F.explode("elems").alias("elem")), r1)):
            return _overlap_by_bits(r1, r2, known, n1 <= n2)
    test = compare.overlaps(F.col("elems1"), F.col("elems2"))
    if pred == "signature":
        left, right = side(sign(r1, b, msig, 1, code), 1), side(sign(r2, b, msig, 1, code), 2)
        test = signature.meets(F.col("sig1"), F.col("sig2"), b) & test
    else:
        left, right = side(r1, 1), side(r2, 2)
    return left.crossJoin(right).where(test).select("id1", "id2")
