"""Signature-hash joins: the inequality of containment becomes an equality on partial signatures.

The low d bits of a contained set's signature are a submask of the low d bits of the containing set's.  Every row of R2 is
expanded into its submasks and meets R1 by an ordinary hash or sort-merge join on the mask, with full
signatures and sizes compared in the join's own condition and sets verified after it.

Addresses are not alike: every row of R2 visits address 0, and masks of few bits are visited by most.  So addresses are salted by the pairs that meet there: the rows of R2 that
visit a busy one are dealt over several salts, and its chain in R1 is copied to each.  Chain lengths come from a count by mask (at most 2^d rows, broadcast while d
is small), which also lets probes of empty addresses go before the shuffle.  Where d is small, pairs of distinct masks are enumerated instead of
probes of rows (``group_masks``), and the rows of R2 stay single.

Where addresses are short for the relations, so that a row of R2 visits most chains and many words or sets are compared in vain, chains are split by
their sets' rarest elements, and a row of R2 visits those of its own elements; the address is then the first part of the signature test.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import compare, signature, submasks
from ..plans import tuning
from .division import empties, meets
from .signed import code_of, ready, side, sign

#: Cardinality beyond which a set's elements are fetched only for surviving pairs.
CARRY_CARD = 32
#: Largest d for the mask-grouped form, whose pair table has up to 3^d rows, and up to which it is the default.
MAX_GROUPED_BITS, GROUPED_BITS = 16, 8
#: Largest d at which a table by mask, of up to 2^d rows of 24 bytes, or by pair of masks, of up to 3^d, is broadcast.
BROADCAST_BITS, BROADCAST_PAIR_BITS = 18, 12
#: Pairs that a salt is worth, and estimated bytes of the larger relation up to which addresses aren't salted: their counts would cost more than the join.
LEAST_VISITS, SMALL_BYTES = 250_000, 64 << 20
#: Modelled steps over further words and sets from which on chains are split by rarest elements, and product of the relations' estimated bytes up to which they can't come to that.
SPLIT_STEPS, TINY_BYTES = 2_000_000_000, 10**11


def _sized(r1: DataFrame, r2: DataFrame, b: int | None, d: int | None) -> tuple[int, int]:
    if b is None or d is None:
        n1, avg1 = r1.agg(F.count("*"), F.avg(F.size("elems"))).first()
        avg2 = r2.agg(F.avg(F.size("elems"))).first()[0]
        got = tuning.choose(n1, 0, avg1 or 1.0, avg2 or 1.0)
        b = got["b"] if b is None else b
        d = got["d"] if d is None else d
    d = min(d, b, signature.MAX_PART_BITS)
    return b, d


def _small(*rels: DataFrame) -> bool:
    """Whether the optimizer's estimates, which need no job, are all small."""
    return all(int(r._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()) <= SMALL_BYTES for r in rels)


def _salted(load: DataFrame) -> DataFrame:
    """``load`` with ``visits`` replaced by ``salts``: a key gets as many as its visits exceed an even share of all."""
    parts = int(load.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    whole = load.agg(F.sum("visits").cast("double")).scalar()
    even = F.greatest(F.lit(float(LEAST_VISITS)), whole / (4 * parts))
    return load.withColumn("salts", F.ceil(F.col("visits") / even).cast("int")).drop("visits")


def _dealt(rows: DataFrame, by: str) -> DataFrame:
    """Rows of R2, each with one of its key's salts."""
    return rows.withColumn("salt2", F.pmod(F.xxhash64("id2", F.col(by)), F.col("salts")).cast("int")).drop("salts")


def _copied(rows: DataFrame) -> DataFrame:
    """Rows of R1, one for each of their key's salts."""
    return rows.withColumn("salt1", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).drop("salts")


def _chains(left: DataFrame, right: DataFrame, d: int, slots: int | None) -> DataFrame:
    """addr, salts of the addresses that R1 has.  How many rows of R2 visit an address is estimated from how many have each of its bits."""
    chains = left.groupBy(F.col("addr1").alias("addr")).agg(F.count("*").alias("chain"))
    n = right.agg(F.count("*").cast("double")).scalar()
    share = F.lit(1.0)
    if slots is None and d:
        often = right.agg(F.array(*(F.avg(F.shiftright("part2", i).bitwiseAND(F.lit(1).cast("bigint")).cast("double")) for i in range(d)))).scalar()
        has = lambda i: F.call_function("shiftright", F.col("addr"), i).bitwiseAND(F.lit(1).cast("bigint")) == 1
        share = F.aggregate(F.sequence(F.lit(0), F.lit(d - 1)), F.lit(1.0), lambda p, i: F.when(has(i), p * F.coalesce(F.get(F.col("often"), i), F.lit(0.0))).otherwise(p))
        chains = chains.withColumn("often", often)
    return _salted(chains.select("addr", (F.col("chain") * n * share).alias("visits")))


def by_address(left: DataFrame, right: DataFrame, d: int, slots: int | None) -> DataFrame:
    """Pairs that meet at an address, from (id1, part1, ...) and (id2, part2, ...)."""
    left = left.withColumn("addr1", signature.address(F.col("part1"), slots))
    probes = right.withColumn("addr2", F.explode(submasks.addresses(F.col("part2"), d, slots)))
    if d > BROADCAST_BITS or _small(left, right):
        return left.join(probes, F.col("addr1") == F.col("addr2")).drop("addr1", "addr2", "part1", "part2")
    chains = F.broadcast(_chains(left, right, d, slots))
    a = _copied(left.join(chains, F.col("addr1") == F.col("addr")).drop("addr"))
    b = _dealt(probes.join(chains, F.col("addr2") == F.col("addr")).drop("addr"), "addr2")
    return a.join(b, (F.col("addr1") == F.col("addr2")) & (F.col("salt1") == F.col("salt2"))).drop("addr1", "addr2", "salt1", "salt2", "part1", "part2")


def _by_mask(left: DataFrame, right: DataFrame, d: int) -> DataFrame:
    """As :func:`by_address`, over pairs of distinct masks."""
    if d > MAX_GROUPED_BITS:
        raise ValueError(f"group_masks needs d <= {MAX_GROUPED_BITS}")
    pairs = submasks.pair_table(left.select("part1"), right.select("part2"), d)
    if _small(left, right):
        met = left.join(pairs.select("sub", "sup"), F.col("part1") == F.col("sub")).join(right, F.col("sup") == F.col("part2"))
        return met.drop("sub", "sup", "part1", "part2")
    salts = _salted(pairs.groupBy("sup").agg((F.sum("n_sub") * F.first("n_sup")).alias("visits")))
    rows = pairs.select("sub", "sup").join(F.broadcast(salts), "sup")
    met = left.join(F.broadcast(rows) if d <= BROADCAST_PAIR_BITS else rows, F.col("part1") == F.col("sub"))
    a = _copied(met.drop("sub"))
    b = _dealt(right.join(F.broadcast(salts.withColumnRenamed("sup", "mask")), F.col("part2") == F.col("mask")).drop("mask"), "part2")
    return a.join(b, (F.col("sup") == F.col("part2")) & (F.col("salt1") == F.col("salt2"))).drop("sup", "salt1", "salt2", "part1", "part2")


def _futile(r1: DataFrame, r2: DataFrame, b: int, d: int, k: int) -> bool:
    """Whether visits to addresses would take over SPLIT_STEPS beyond a first word each: further words, and sets that pass as false drops."""
    estimate = lambda r: int(r._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())
    if estimate(r1) * estimate(r2) <= TINY_BYTES:
        return False
    (n1, c1), (n2, c2) = (r.agg(F.count("*"), F.avg(F.size("elems"))).first() for r in (r1, r2))
    if not n1 or not n2:
        return False
    f1, f2 = (tuning.bits_set(b, k * c) / b for c in (c1, c2))
    return n2 * tuning.visited(n1, d, f1, f2) * (signature.n_words(b) - 1 + tuning.false_drop(b, k, c1, c2) * (c1 + c2)) > SPLIT_STEPS


def candidates(r1: DataFrame, r2: DataFrame, b: int, d: int, slots: int | None = None, msig: str = "mod", k: int = 1, code: str | None = None, group_masks: bool = False, carry: bool = True, filtered: bool = True, strict: bool = False) -> DataFrame:
    """Pairs that meet at an address; with ``filtered`` those whose full signatures and sizes pass.  Keeps ids, cards, sigs (and sets with ``carry``)."""
    left, right = side(sign(r1, b, msig, k, code), 1), side(sign(r2, b, msig, k, code), 2)
    if not carry:
        left, right = left.drop("elems1"), right.drop("elems2")
    left, right = left.withColumn("part1", signature.partial(F.col("sig1"), d)), right.withColumn("part2", signature.partial(F.col("sig2"), d))
    met = _by_mask(left, right, d) if group_masks else by_address(left, right, d, slots)
    if not filtered:
        return met
    sizes = F.col("card1") < F.col("card2") if strict else F.col("card1") <= F.col("card2")
    return met.where(signature.contained(F.col("sig1"), F.col("sig2"), b) & sizes)


def verified(found: DataFrame, r1: DataFrame, r2: DataFrame, verify: str = "indexed") -> DataFrame:
    """(id1, id2) of candidates whose sets are contained; sets are joined back by id where the candidates don't carry them."""
    if "elems1" not in found.columns:
        found = found.select("id1", "id2").join(side(r1, 1), "id1").join(side(r2, 2), "id2")
    check = compare.looked_up if verify == "indexed" else compare.CHECKS[verify]
    return found.where(check(F.col("elems1"), F.col("elems2"))).select("id1", "id2")


def signature_hash(r1: DataFrame, r2: DataFrame, b: int | None = None, d: int | None = None, addressing: str = "direct", slots: int | None = None, msig: str = "mod", k: int = 1, verify: str = "indexed", code: str | None = None, group_masks: bool | None = None, carry: bool = True, strict: bool = False) -> DataFrame:
    """(id1, id2) with set 1 contained in set 2, and smaller with ``strict``."""
    if (addressing == "mod") != (slots is not None):
        raise ValueError("slots belong to addressing='mod'")
    r1, r2 = ready(r1), ready(r2)
    b, d = _sized(r1, r2, b, d)
    if _futile(r1, r2, b, d, k):
        found = meets(r1, r2, strict, b, msig, k, (code_of(r1, code), code_of(r2, code)))
        return verified(found, r1, r2, verify).unionByName(empties(r1, r2, strict))
    if group_masks is None:
        group_masks = slots is None and d <= GROUPED_BITS
    return verified(candidates(r1, r2, b, d, slots, msig, k, code, group_masks, carry, strict=strict), r1, r2, verify)
