"""What joins do: counts over the candidate stages."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import compare, signature
from ..operators import nested
from ..operators.division import _few, division
from ..operators.nested import MAX_PAIRS
from ..operators.sighash import candidates
from ..operators.signed import code_of, ready, side, sign

#: Sets whose signatures are compared at once, of R1 and of R2.
CHUNKS = (8192, 65536)


def contained_pairs(sig1: list[np.ndarray], sig2: list[np.ndarray], set1: list[np.ndarray], set2: list[np.ndarray]) -> tuple[int, int]:
    """Pairs whose signatures pass, and those whose sets do: each a list of words, arrays by set.

    A signature is compared only with those that have the one of its bits that fewest of ``sig2`` have.
    """
    n2, found, right = len(sig2[0]), 0, 0
    todo, by_bit = np.ones(len(sig1[0]), bool), []
    for w, word in enumerate(sig2):
        by_bit += [(np.count_nonzero(word & bit), w, bit) for bit in (np.int64(1) << np.arange(64, dtype=np.int64))]
    for _, w, bit in sorted(by_bit, key=lambda x: x[0]):
        rows = np.flatnonzero(todo & (sig1[w] & bit != 0))
        if not rows.size:
            continue
        todo[rows] = False
        at = np.flatnonzero(sig2[w] & bit)
        lack, lack_set = [~x[at] for x in sig2], [~x[at] for x in set2]
        left, passed = np.empty(len(at), np.int64), np.empty(len(at), bool)
        for i in rows:
            np.bitwise_and(lack[0], sig1[0][i], out=left)
            for x, y in zip(lack[1:], sig1[1:], strict=True):
                left |= x & y[i]
            np.equal(left, 0, out=passed)
            hits = np.flatnonzero(passed)
            if hits.size:
                found += hits.size
                right += hits.size - np.count_nonzero(np.bitwise_or.reduce([x[hits] & y[i] for x, y in zip(lack_set, set1, strict=True)]))
    none = np.count_nonzero(todo)  # of empty sets
    return int(found + none * n2), int(right + none * n2)


def _drops_by_chunks(r1: DataFrame, r2: DataFrame, n1: int, n2: int, known: list, b: int, k: int, msig: str, code: str | None) -> DataFrame:
    """As :func:`drops`, by chunks of sets whose elements are bits, too: one for each of ``known``, R1's elements, bit 0 for all others."""
    values, size = F.array(*(F.lit(x) for x in known)).cast(r1.schema["elems"].dataType), len(known) + 1
    words, exact = signature.n_words(b), signature.n_words(size)

    def chunked(rel: DataFrame, n: int, rows: int) -> DataFrame:
        sig = signature.of_array(F.col("elems"), b, msig, k, code_of(rel, code))
        bits = signature.of_array(F.col("elems"), size, "mod", 1, lambda x: F.array_position(values, x))
        signed = rel.select("id", sig.alias("sig"), bits.alias("bits"))
        flat = signed.select("id", *(F.col("sig")[f"w{w}"].alias(f"s{w}_{n}") for w in range(words)), *(F.col("bits")[f"w{w}"].alias(f"x{w}_{n}") for w in range(exact)))
        names = flat.columns[1:]
        deal = F.pmod(F.xxhash64("id", *names), F.lit(-(-rows // CHUNKS[n - 1]))).alias(f"chunk{n}")
        return flat.groupBy(deal).agg(F.collect_list(F.struct(*names)).alias("sets")).select(f"chunk{n}", *(F.col(f"sets.{c}").alias(c) for c in names))

    def count(batches):
        for batch in batches:
            sides = [[batch.column(f"{c}{w}_{n}") for c, of in (("s", words), ("x", exact)) for w in range(of)] for n in (1, 2)]
            out = []
            for row in range(batch.num_rows):
                one, two = ([c[row].values.to_numpy() for c in side] for side in sides)
                out.append((len(one[0]) * len(two[0]), *contained_pairs(one[:words], two[:words], one[words:], two[words:])))
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*out, strict=True)] if out else [pa.array([], pa.int64())] * 3, ["pairs", "drops", "right_drops"])

    left, right = chunked(r1, 1, n1), chunked(r2, 2, n2)
    # The smaller side, which max_pairs keeps below its square root, is broadcast; of the other, a task has a chunk or a few.
    parts = int(r1.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    if n1 <= n2:
        met = right.repartition(max(parts, -(-n2 // CHUNKS[1])), "chunk2").crossJoin(F.broadcast(left))
    else:
        met = left.repartition(max(parts, -(-n1 // CHUNKS[0])), "chunk1").crossJoin(F.broadcast(right))
    counted = met.drop("chunk1", "chunk2").mapInArrow(count, "pairs long, drops long, right_drops long")
    return counted.agg(*(F.sum(c).alias(c) for c in ("pairs", "drops", "right_drops")))


def drops(r1: DataFrame, r2: DataFrame, b: int, k: int = 1, msig: str = "mod", code: str | None = None, max_pairs: int = MAX_PAIRS) -> DataFrame:
    """pairs, drops, right_drops: all pairs, those whose signatures pass, those contained.  A count over all pairs: refused beyond ``max_pairs``."""
    r1, r2 = ready(r1), ready(r2)
    n1, n2 = r1.count(), r2.count()
    if n1 * n2 > max_pairs:
        raise ValueError(f"{n1 * n2} pairs are more than max_pairs")
    if n1 * n2 > nested.BIT_PAIRS and (known := _few(r1.select(F.explode("elems").alias("elem")), r1)):
        return _drops_by_chunks(r1, r2, n1, n2, known, b, k, msig, code)
    met = side(sign(r1, b, msig, k, code), 1).crossJoin(side(sign(r2, b, msig, k, code), 2))
    passed = signature.contained(F.col("sig1"), F.col("sig2"), b)
    right = passed & compare.indexed(F.col("elems1"), F.col("elems2"))
    return met.agg(F.count("*").alias("pairs"), F.sum(passed.cast("long")).alias("drops"), F.sum(right.cast("long")).alias("right_drops"))


def partial_signatures(rel: DataFrame, grid: list[tuple[int, int]], msig: str = "mod") -> DataFrame:
    """b, d, id, part for every point of a (b, d) grid: one aggregation, no loop over the grid on the driver."""
    from ..functions.encode import identity

    spark = rel.sparkSession
    points = F.broadcast(spark.createDataFrame(grid, "b long, d long"))
    rows = rel.select("id", F.explode("elems").alias("elem")).crossJoin(points)
    bits = {"mod": F.pmod(identity(F.col("elem")), F.col("b"))}
    if msig == "lcg":
        step = (F.col("elem").cast("bigint").bitwiseAND(F.lit(0x7FFFFFFF).cast("bigint")) * F.lit(1103515245).cast("bigint") + F.lit(12345)).bitwiseAND(F.lit(0x7FFFFFFF).cast("bigint"))
        bits["lcg"] = F.pmod(F.shiftright(step, 8), F.col("b"))
    if msig == "md5":
        bits["md5"] = F.pmod(F.conv(F.substring(F.md5(F.col("elem").cast("string")), 1, 15), 16, 10).cast("bigint"), F.col("b"))
    if msig == "mix":
        bits["mix"] = F.pmod(F.xxhash64(F.col("elem").cast("bigint")), F.col("b"))
    low = F.when(bits[msig] < F.col("d"), F.call_function("shiftleft", F.lit(1).cast("bigint"), F.least(bits[msig], F.lit(62).cast("bigint")).cast("int"))).otherwise(F.lit(0).cast("bigint"))
    return rows.groupBy("b", "d", "id").agg(F.bit_or(low).alias("part"))


def bits_in_partial(parts: DataFrame) -> DataFrame:
    """b, d, tuples, bits_total."""
    return parts.groupBy("b", "d").agg(F.count("*").alias("tuples"), F.sum(F.bit_count("part").cast("long")).alias("bits_total"))


def chains(parts: DataFrame) -> DataFrame:
    """b, d, slots_used, longest_chain."""
    return parts.groupBy("b", "d", "part").agg(F.count("*").alias("n")).groupBy("b", "d").agg(F.count("*").alias("slots_used"), F.max("n").alias("longest_chain"))


def histogram(rel: DataFrame, b: int, d: int, msig: str = "mod", slots: int | None = None) -> DataFrame:
    """part (address), tuples."""
    signed = sign(ready(rel), b, msig)
    return signed.select(signature.address(signature.partial(F.col("sig"), d), slots).alias("part")).groupBy("part").agg(F.count("*").alias("tuples"))


def lookups(rel: DataFrame, b: int, depths: list[int], msig: str = "mod") -> DataFrame:
    """d, probes, lookups_total: submasks that the rows of a containing side enumerate."""
    signed = sign(ready(rel), b, msig).select("sig")
    per_d = F.explode(F.array(*(F.struct(F.lit(d).cast("long").alias("d"), F.bit_count(signature.partial(F.col("sig"), d)).alias("bits")) for d in depths))).alias("p")
    return signed.select(per_d).groupBy(F.col("p.d").alias("d")).agg(F.count("*").alias("probes"), F.sum(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("p.bits"))).alias("lookups_total"))


def visited(r1: DataFrame, r2: DataFrame, b: int, depths: list[int], msig: str = "mod") -> DataFrame:
    """d, visited, drops, right_drops: rows joined at an address, those whose signatures pass, those contained; one pass for each d."""
    out = None
    for d in depths:
        met = candidates(ready(r1), ready(r2), b, d, msig=msig, filtered=False)
        passed = signature.contained(F.col("sig1"), F.col("sig2"), b)
        right = passed & compare.indexed(F.col("elems1"), F.col("elems2"))
        one = met.agg(F.count("*").alias("visited"), F.coalesce(F.sum(passed.cast("long")), F.lit(0)).alias("drops"), F.coalesce(F.sum(right.cast("long")), F.lit(0)).alias("right_drops")).select(F.lit(d).cast("long").alias("d"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def selectivity(r1: DataFrame, r2: DataFrame) -> DataFrame:
    """pairs, matches, per_million (rounded down)."""
    n1, n2 = r1.agg(F.count("*").alias("n1")), r2.agg(F.count("*").alias("n2"))
    found = division(r1, r2).agg(F.count("*").alias("matches"))
    return n1.crossJoin(n2).crossJoin(found).select((F.col("n1") * F.col("n2")).alias("pairs"), "matches", F.expr("matches * 1000000 div (n1 * n2)").alias("per_million"))


def cost_terms(r1: DataFrame, r2: DataFrame, b: int, d: int) -> DataFrame:
    """method, n1, n2, created, inserted, sig_compared, set_compared: the counts in the cost formulas, measured."""
    n1, n2 = r1.agg(F.count("*").alias("n1")), r2.agg(F.count("*").alias("n2"))
    seen = visited(r1, r2, b, [d])
    base = n1.crossJoin(n2).crossJoin(seen)
    nested = base.select(F.lit("nested").alias("method"), "n1", "n2", (F.col("n1") + F.col("n2")).alias("created"), F.lit(0).cast("long").alias("inserted"), (F.col("n1") * F.col("n2")).alias("sig_compared"), F.col("drops").alias("set_compared"))
    hashed = base.select(F.lit("hash").alias("method"), "n1", "n2", (F.col("n1") + F.col("n2")).alias("created"), F.col("n1").alias("inserted"), F.col("visited").alias("sig_compared"), F.col("drops").alias("set_compared"))
    return nested.unionByName(hashed)
