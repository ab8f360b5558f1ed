"""Mixing sources to target weights by subset-sum budget fitting.

Sizes are exact word counts.  Per source the target is met in three steps: whole passes over
all documents, a proportional part of every length class, and a bounded knapsack over what is
left of the budget.  The knapsack sees only (length, count) classes, never documents; which
documents of a class are taken follows a seeded hash order.

The knapsack table spans `KNAPSACK_WORDS`; of a larger rest whole documents are taken first, the longest lengths before the shorter ones, until it fits.

Defined results: null text has size 0; null source is a source of its own, ordered last; an empty
table gives no rows; a source of size 0 has target 0; documents of size 0 may be taken without effect;
null doc_id is an id like others; repeated rows, and rows that share a doc_id, count and are chosen separately; other columns are ignored by :func:`mix` and kept, whatever their names
(but ``mix_copies`` and ``mix_row``, which would be replaced), by :func:`mixed_documents`.
"""

from __future__ import annotations

import math
from collections.abc import Sequence

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD, checked_broadcast, staged

#: Hash buckets of a length class; only the bucket in which the quota ends needs ranks inside it.
BUCKETS = 4096
#: Words of budget that the knapsack table spans.
KNAPSACK_WORDS = 16_384
#: Sources whose totals the driver handles at once; far more than any mixture names.
MAX_SOURCES = 100_000
#: Rows of (doc_id, copies) that may be broadcast to the texts: 24 bytes each.
BROADCAST_ROWS = 1_000_000
SEED = 20_240_501


def targets(totals: dict[str | None, int], weights: Sequence[float], max_epochs: float) -> dict[str | None, float]:
    """Share the sum of sizes by weight; a target stops at ``max_epochs`` sizes and its excess is shared anew."""
    order = sorted((s for s in totals if s is not None), key=lambda s: [ord(c) for c in s]) + [None] * (None in totals)
    weight = {s: weights[i % len(weights)] for i, s in enumerate(order)}
    budget, out, open_ = float(sum(totals.values())), {}, list(order)
    while open_:
        whole = sum(weight[s] for s in open_)
        over = [s for s in open_ if budget * weight[s] / whole > max_epochs * totals[s]]
        if not over:
            return out | {s: budget * weight[s] / whole for s in open_}
        for s in over:
            out[s] = max_epochs * float(totals[s])
        budget -= sum(out[s] for s in over)
        open_ = [s for s in open_ if s not in out]
    return out


def knapsack(lengths: Sequence[int], counts: Sequence[int], budget: int) -> list[int]:
    """How many of each length to take so that the words come nearest to ``budget`` from below.

    Bounded knapsack over a bit set of reachable sums: a class of c equal lengths enters as
    pieces of 1, 2, 4, ... of them.  Larger budgets are first lowered by long documents.
    """
    take = [0] * len(lengths)
    order = sorted(range(len(lengths)), key=lambda i: -lengths[i])
    for i in order:
        if budget <= KNAPSACK_WORDS:
            break
        if lengths[i]:
            take[i] = min(counts[i], (budget - KNAPSACK_WORDS // 2) // lengths[i])
            budget -= take[i] * lengths[i]
    if not 0 < budget <= KNAPSACK_WORDS:
        return take
    mask, reach, steps = (1 << (budget + 1)) - 1, 1, []
    for i in reversed(order):
        left, piece = counts[i] - take[i], 1
        while left > 0 and 0 < lengths[i] * min(piece, left) <= budget and not reach >> budget & 1:
            k = min(piece, left)
            steps.append((reach, i, k))
            reach |= reach << (k * lengths[i]) & mask
            left, piece = left - k, piece * 2
    at = reach.bit_length() - 1
    for before, i, k in reversed(steps):
        if not before >> at & 1:
            take[i] += k
            at -= k * lengths[i]
    return take


def plan_counts(lengths: Sequence[int], counts: Sequence[int], budget: int) -> list[int]:
    """Documents to take of each length: a proportional part of all, then :func:`knapsack` on the rest."""
    total = sum(n * c for n, c in zip(lengths, counts, strict=True))
    if budget <= 0 or not total:
        return [0] * len(lengths)
    base = [c * budget // total for c in counts]
    rest = budget - sum(n * b for n, b in zip(lengths, base, strict=True))
    extra = knapsack(lengths, [c - b for c, b in zip(counts, base, strict=True)], rest)
    return [b + e for b, e in zip(base, extra, strict=True)]


def sizes(docs: DataFrame, *extra: str) -> DataFrame:
    """doc_id, source, size (exact words of whole texts) and mark (hash of the text), with the columns ``extra``."""
    words = F.coalesce(F.regexp_count(F.col("text"), F.lit(WORD)), F.lit(0)).cast("long")
    return docs.select("doc_id", "source", words.alias("size"), F.xxhash64("text").alias("mark"), *extra)


def mix(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), max_epochs: int = 3, seed: int = SEED) -> DataFrame:
    """doc_id, source, size, source_size, target, copies, taken: how often the mixture takes each document."""
    return _planned(_sized(docs, seed), weights, max_epochs, seed)


def _sized(docs: DataFrame, seed: int, *extra: str) -> DataFrame:
    return staged(sizes(docs, *extra).withColumn("bucket", F.pmod(F.xxhash64(F.lit(seed), "doc_id", "mark"), F.lit(BUCKETS))), "mix-sizes")


def _planned(rows: DataFrame, weights: Sequence[float], max_epochs: int, seed: int, *extra: str) -> DataFrame:
    spark = rows.sparkSession
    found = rows.groupBy("source").agg(F.sum("size").alias("n")).limit(MAX_SOURCES + 1).collect()
    if len(found) > MAX_SOURCES:
        raise ValueError(f"more than {MAX_SOURCES} sources")
    totals = {r["source"]: r["n"] for r in found}
    goal = targets(totals, weights, max_epochs)
    whole = {s: min(max_epochs, int(goal[s] // n)) if n else 0 for s, n in totals.items()}
    left = {s: 0 if whole[s] == max_epochs else max(0, math.floor(goal[s] - whole[s] * n + 0.5)) for s, n in totals.items()}
    per_source = spark.createDataFrame([(s, n, float(goal[s]), whole[s], min(left[s], n)) for s, n in totals.items()], "p_source string, source_size long, target double, passes long, budget long")
    same = lambda a, b: F.col(a).eqNullSafe(F.col(b))

    classes = rows.groupBy("source", "size").agg(F.count("*").alias("n")).join(F.broadcast(per_source.select("p_source", "budget")), same("source", "p_source")).select("source", "size", "n", "budget")

    def fit(group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values("size")
        take = plan_counts(group["size"].tolist(), group["n"].tolist(), int(group["budget"].iloc[0]))
        return pd.DataFrame({"c_source": group["source"], "c_size": group["size"], "quota": take})

    quotas = classes.groupBy("source").applyInPandas(fit, "c_source string, c_size long, quota long")
    ordered = Window.partitionBy("b_source", "b_size").orderBy("b_bucket").rowsBetween(Window.unboundedPreceding, -1)
    buckets = (
        rows.groupBy(F.col("source").alias("b_source"), F.col("size").alias("b_size"), F.col("bucket").alias("b_bucket")).agg(F.count("*").alias("n"))
        .withColumn("before", F.coalesce(F.sum("n").over(ordered), F.lit(0)))
        .join(quotas, same("b_source", "c_source") & (F.col("b_size") == F.col("c_size")))
        .select("b_source", "b_size", "b_bucket", F.greatest(F.lit(0), F.least("n", F.col("quota") - F.col("before"))).alias("chosen"))
    )
    ranked = Window.partitionBy("source", "size", "bucket").orderBy(F.xxhash64(F.lit(seed + 1), "doc_id", "mark"), "doc_id", "mark")
    return (
        rows.withColumn("place", F.row_number().over(ranked))
        .join(buckets, same("source", "b_source") & (F.col("size") == F.col("b_size")) & (F.col("bucket") == F.col("b_bucket")), "left")
        .join(F.broadcast(per_source), same("source", "p_source"))
        .withColumn("copies", F.col("passes") + F.when(F.col("place") <= F.col("chosen"), 1).otherwise(0))
        .select("doc_id", "source", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"), *extra)
    )


def mixed_documents(docs: DataFrame, weights: Sequence[float] = (5, 2, 1), max_epochs: int = 3, seed: int = SEED) -> DataFrame:
    """The documents that the mixture takes at least once, with their columns and ``mix_copies``."""
    rows = staged(docs.withColumn("mix_row", F.monotonically_increasing_id()), "mix-rows")
    picked = _planned(_sized(rows, seed, "mix_row"), weights, max_epochs, seed, "mix_row").where("copies > 0").select("mix_row", F.col("copies").alias("mix_copies"))
    picked = checked_broadcast(staged(picked, "mix-picked"), BROADCAST_ROWS)
    return rows.join(picked, "mix_row").select(*(rows[c] for c in docs.columns if c != "mix_copies"), "mix_copies")


def op10_mixing(spark, sf_dir: str) -> DataFrame:
    from .common import table

    return mix(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken", "copies")
