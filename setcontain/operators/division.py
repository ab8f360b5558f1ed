"""Containment by counting shared elements; the way for large sets, since no array is compared."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import compare, signature
from ..sources.io import kept
from .equality import RUN, chunks, listed
from .signed import code_of, ready, side

#: Bits of the signatures that go with sets where they meet.
FILTER_BITS = 256
#: Bits of the buckets by which elements are counted and met (their table is broadcast), and parts in which sets of more elements than that go to their buckets.
BUCKET_BITS, PARTS = 18, 64
#: Estimated bytes of a relation from which on it is built once and kept, as it is read several times.
KEEP_BYTES = 8 << 20


def _matches(r1: DataFrame, r2: DataFrame) -> DataFrame:
    left = r1.select(F.col("id").alias("id1"), F.size("elems").alias("card1"), F.explode("elems").alias("elem"))
    right = r2.select(F.col("id").alias("id2"), F.size("elems").alias("card2"), F.explode("elems").alias("elem"))
    return left.join(right, "elem").groupBy("id1", "id2").agg(F.count("*").alias("common"), F.first("card1").alias("card1"), F.first("card2").alias("card2"))


def empties(r1: DataFrame, r2: DataFrame, strict: bool = False) -> DataFrame:
    """The pairs of empty sets: each with every row of R2 (with ``strict`` every one that isn't empty)."""
    others = r2.where(F.size("elems") > 0) if strict else r2
    return side(r1.where(F.size("elems") == 0).select("id"), 1).crossJoin(side(others.select("id"), 2))


def _few(rows1: DataFrame, r1: DataFrame) -> list:
    """The distinct elements of R1 where they are fewer than FILTER_BITS, else none.  A few rows mostly show that there are more."""
    distinct = lambda rows: [r[0] for r in rows.select("elem").distinct().limit(FILTER_BITS).collect()]
    if len(distinct(r1.limit(FILTER_BITS).select(F.explode("elems").alias("elem")))) == FILTER_BITS:
        return []
    known = distinct(rows1)
    return known if len(known) < FILTER_BITS else []


def _filled(rel: DataFrame) -> DataFrame:
    return rel.where("id is not null and size(elems) > 0")


def _same(a: DataFrame, b: DataFrame) -> bool:
    plan = lambda df: df._jdf.queryExecution().optimizedPlan()
    return plan(a).sameResult(plan(b))


def _kept(rel: DataFrame) -> DataFrame:
    """The relation, kept where building it again for each reading (words from text, signatures) costs more than to store it."""
    large = int(rel._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()) > KEEP_BYTES
    return kept(rel, "sets") if large else rel


def _once(r1: DataFrame, r2: DataFrame) -> tuple[DataFrame, DataFrame, bool]:
    """Both relations, kept, and whether their filled sets are the same rows: R1 is R2 or R2's filled sets, from the same frame."""
    some = "size(elems) > 0"
    if _same(r1, r2):
        one = _kept(r2)
        return one, one, True
    if _same(r1, r2.where(some)):
        one = _kept(r2)
        return one.where(some), one, True
    return _kept(r1), _kept(r2), False


def _buckets(rel: DataFrame):
    code = code_of(rel)
    return F.array_distinct(F.transform("elems", lambda x: F.xxhash64(code(x)).bitwiseAND(F.lit((1 << BUCKET_BITS) - 1).cast("bigint"))))


def meets(r1: DataFrame, r2: DataFrame, strict: bool, b: int, msig: str, k: int, codes, same: bool | None = None) -> DataFrame:
    """id1, id2, card1 of filled sets that meet at set 1's rarest element and whose sizes and ``b``-bit signatures allow containment.  Unless ``same`` is None signatures are kept, and once if it says that both have the same filled sets.

    Elements are counted, ranked and met by bucket, a few bits of their hash: a containing set has the contained set's rarest bucket
    too, so no pair is lost, and strings and signatures stay out of the counting.  Sets of R2 go to the buckets that some set of R1 needs.
    Large ones that most of their elements are needed of go there in parts, since a signature for each of their elements would be many times the sets themselves.
    """
    words = [f"w{w}" for w in range(signature.n_words(b))]

    def signed(rel: DataFrame, code) -> DataFrame:
        got = _filled(rel).select("id", "elems", signature.of_array(F.col("elems"), b, msig, k, code).alias("sig"))
        return got.select("id", F.size("elems").alias("card"), *(F.col("sig")[w].alias(w) for w in words), _buckets(rel).alias("buckets"))

    def named(rel: DataFrame, n: int) -> DataFrame:
        return rel.select(F.col("id").alias(f"id{n}"), F.col("card").alias(f"card{n}"), *(F.col(w).alias(f"{w}_{n}") for w in words), "buckets")

    signed2 = signed(r2, codes[1]) if same is None else _kept(signed(r2, codes[1]))
    signed1 = signed2 if same else signed(r1, codes[0]) if same is None else _kept(signed(r1, codes[0]))
    often = signed2.select(F.explode("buckets").alias("bucket")).groupBy("bucket").agg(F.count("*").alias("n"))
    rows1 = named(signed1, 1).withColumn("bucket", F.explode("buckets")).drop("buckets").join(F.broadcast(often), "bucket", "left")
    at = F.shiftleft(F.coalesce("n", F.lit(0).cast("bigint")), BUCKET_BITS).bitwiseOR(F.col("bucket"))
    least = rows1.groupBy("id1").agg(F.min(at).alias("at"), *(F.first(c).alias(c) for c in ("card1", *(f"{w}_1" for w in words))))
    keys = least.where(F.col("at") >= 1 << BUCKET_BITS).withColumn("bucket", F.col("at").bitwiseAND(F.lit((1 << BUCKET_BITS) - 1).cast("bigint"))).drop("at")
    wide = named(signed2, 2)
    part = lambda x: x.bitwiseAND(F.lit(PARTS - 1).cast("bigint"))
    mean2 = r2.limit(1000).agg(F.avg(F.size("elems"))).first()[0] or 0
    parted = mean2 > PARTS
    if parted:
        # Which way has fewer rows: one for each needed bucket of a set, or one for each part.
        hit = often.join(F.broadcast(keys.select("bucket").distinct().withColumn("hit", F.lit(1))), "bucket", "left")
        total, needed = hit.agg(F.sum("n"), F.sum(F.when(F.col("hit") == 1, F.col("n")))).first()
        parted = (needed or 0) > (total or 0) * PARTS / mean2
    if parted:
        n = int(r1.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        here = F.filter("buckets", lambda x: part(x) == F.col("part"))
        split = wide.withColumn("part", F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(PARTS - 1).cast("bigint")))).withColumn("buckets", here).where("size(buckets) > 0")
        # Both sides are dealt out by part, and only there do the sets become rows of a bucket.
        right = split.repartition(n, "part").withColumn("bucket", F.explode("buckets")).drop("buckets")
        left, on = keys.withColumn("part", part(F.col("bucket"))).repartition(n, "part"), ["part", "bucket"]
    else:
        needed = F.broadcast(keys.select("bucket").distinct())
        left, on = keys, ["bucket"]
        right = wide.withColumn("bucket", F.explode("buckets")).drop("buckets").join(needed, "bucket", "left_semi")
    test = F.col("card1") < F.col("card2") if strict else F.col("card1") <= F.col("card2")
    for w in words:
        test = test & (F.col(f"{w}_1").bitwiseAND(F.bitwise_not(F.col(f"{w}_2"))) == 0)
    return left.join(right, on).where(test).select("id1", "id2", "card1")


def _met(r1: DataFrame, r2: DataFrame, strict: bool, same: bool | None = None) -> tuple[DataFrame, bool]:
    """As :func:`meets` with signatures of FILTER_BITS, and whether these are the result.

    If the sets of R1 have few distinct elements, each has a bit of its own (bit 0 stands for all that R1 lacks) and nothing remains to be checked.
    """
    known = _few(r1.select(F.explode("elems").alias("elem")), r1)
    if not known:
        return meets(r1, r2, strict, FILTER_BITS, "mix", 1, (code_of(r1), code_of(r2)), same), False
    values = F.array(*(F.lit(x) for x in known)).cast(r1.schema["elems"].dataType)
    code = lambda x: F.array_position(values, x)
    return meets(r1, r2, strict, len(known) + 1, "mod", 1, (code, code), same), True


def division(r1: DataFrame, r2: DataFrame, with_empty: bool = True, strict: bool = False) -> DataFrame:
    """(id1, id2) with set 1 contained in set 2, and smaller with ``strict``; elements are counted for pairs that :func:`_met` leaves only."""
    r1, r2 = ready(r1), ready(r2)
    met, exact = _met(r1, r2, strict)
    if not exact:
        rows1, rows2 = (r.select(F.col("id").alias(f"id{n}"), F.explode("elems").alias("elem")) for n, r in ((1, r1), (2, r2)))
        shared = met.join(rows1, "id1").join(rows2, ["id2", "elem"])
        met = shared.groupBy("id1", "id2").agg(F.count("*").alias("common"), F.first("card1").alias("card1")).where("common = card1")
    pairs = met.select("id1", "id2")
    return pairs.unionByName(empties(r1, r2, strict)) if with_empty else pairs


def rarest_element(r1: DataFrame, r2: DataFrame, strict: bool = False) -> DataFrame:
    """(id1, id2) as :func:`division`, but whole sets are compared: for vocabularies with very common elements, of which every pair shares some."""
    r1, r2, same = _once(r1, r2)
    r1, r2 = ready(r1), ready(r2)
    met, exact = _met(r1, r2, strict, same)
    if not exact:
        sets = met.join(side(r1, 1), "id1").join(side(r2, 2), "id2")
        met = sets.where(compare.indexed(F.col("elems1"), F.col("elems2")))
    return met.select("id1", "id2").unionByName(empties(r1, r2, strict))


def overlap(r1: DataFrame, r2: DataFrame, min_common: int = 1, below: bool = False) -> DataFrame:
    """(id1, id2, common) of pairs that share at least ``min_common`` elements, with ``below`` those with id1 < id2 only.

    Where R1 has few distinct elements, each has a bit, and classes of sets with equal bits are compared (those of R2 are broadcast); the ids are listed
    after that.  Else shared elements are counted for all pairs that have any.
    """
    least = max(min_common, 1)
    r1, r2 = (ready(r).where(F.size("elems") >= least) for r in (r1, r2))
    known = _few(r1.select(F.explode("elems").alias("elem")), r1)
    if not known:
        pairs = _matches(r1, r2).where(F.col("common") >= least).select("id1", "id2", F.col("common").cast("long").alias("common"))
        return pairs.where("id1 < id2") if below else pairs
    values, b = F.array(*(F.lit(x) for x in known)).cast(r1.schema["elems"].dataType), len(known) + 1
    words = [f"w{w}" for w in range(signature.n_words(b))]

    def classes(rel: DataFrame, n: int) -> DataFrame:
        sig = signature.of_array(F.col("elems"), b, "mod", 1, lambda x: F.array_position(values, x))
        rows = rel.where("id is not null").select("id", sig.alias("sig")).select("id", *(F.col("sig")[w].alias(f"{w}_{n}") for w in words))
        # Generated code keeps what a chunk meets, so chunks are small.
        return chunks(rows.groupBy(*(f"{w}_{n}" for w in words)).agg(F.collect_list("id").alias("ids")), n, RUN)

    n = int(r1.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    shared = sum((F.bit_count(F.col(f"{w}_1").bitwiseAND(F.col(f"{w}_2"))) for w in words[1:]), F.bit_count(F.col("w0_1").bitwiseAND(F.col("w0_2"))))
    # Bit 0, of elements that R1 lacks, is never set on its side.
    met = classes(r1, 1).repartition(n, F.get("ids1", F.lit(0))).join(F.broadcast(classes(r2, 2)), shared >= least)
    return listed(met.select("ids1", "ids2", shared.cast("long").alias("common")), below).select("id1", "id2", "common")
