"""Run times of the experiments: grid of relation sizes, speed-ups, break-even, unit costs, sweeps."""

from __future__ import annotations

import sys
import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import compare, signature, submasks
from .operators.nested import nested_loop
from .operators.sighash import by_address, candidates, signature_hash
from .operators.signed import ready, side, sign
from .plans import metrics, tuning
from .sources.generate import planted_subsets, uniform_sets

#: Registered queries that the benchmark times.
HEADLINE = [
    "sighash_direct_flagship", "sighash_auto_tuned_flagship", "sighash_masks_grouped_flagship", "auto_flagship", "nl_signature_flagship", "grid_r10", "grid_r10_nested",
    "grid_r100", "grid_r100_nested", "sighash_direct_contam", "division_contam", "rarest_element_contam", "auto_jobmatch", "division_jobmatch", "equal_customer_brands", "op_overlap_suppliers", "tune_bits_by_b", "tune_chain_by_b",
    "sets_from_text", "rank_covering_suppliers", "window_sets_tumbling", "stream_tumbling_rules",
]
#: Relation sizes and cardinalities of the grid; elements are uniform below the universe.
SIZES, CARDS, UNIVERSE = (100, 500, 1000, 5000, 10000), ((10, 10), (100, 100), (5, 15), (50, 150)), 100_000


def timed(make: Callable[[], DataFrame], runs: int = 1) -> float:
    """Median seconds to make a query and compute all its rows."""
    out = []
    for _ in range(runs):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        out.append(time.perf_counter() - began)
    return median(out)


def cell(spark: SparkSession, n: int, low: int, high: int) -> tuple[DataFrame, DataFrame]:
    """Two cached relations of n sets; a hundredth of the first are planted subsets of the second."""
    r2 = uniform_sets(spark, n, low, high, UNIVERSE, 2, spark.sparkContext.defaultParallelism)
    some = planted_subsets(r2, low, 100).select((F.col("id") + 10 * n).alias("id"), "elems")
    r1 = uniform_sets(spark, n, low, high, UNIVERSE, 1, spark.sparkContext.defaultParallelism).unionByName(some)
    out = r1.repartition(spark.sparkContext.defaultParallelism).cache(), r2.cache()
    for r in out:
        r.count()
    return out


def tuned(n: int, low: int, high: int) -> dict[str, int]:
    """b and d for Spark: signatures longer than half-full, for few submasks and false drops, and longer addresses with them; large sets pay for every word."""
    r = (low + high) / 2
    factor, more = (4, 5) if r <= 32 else (2, 1)
    b = round(factor * tuning.b_opt(r))
    return {"b": b, "d": min(b, max(2, tuning.d_opt(n) + more))}


def grid(spark: SparkSession, sizes=SIZES, cards=CARDS, runs: int = 3) -> list[dict]:
    """Seconds of the signature nested loop and of the signature-hash join at every size."""
    out = []
    for low, high in cards:
        for n in sizes:
            r1, r2 = cell(spark, n, low, high)
            o = tuned(n, low, high)
            row = {"low": low, "high": high, "n": n, "nested": timed(lambda: nested_loop(r1, r2, "signature", b=round(tuning.b_opt((low + high) / 2)), verify="indexed", max_pairs=None), runs), "hash": timed(lambda: signature_hash(r1, r2, **o), runs)}
            out.append(row | {"speedup": row["nested"] / row["hash"]})
            r1.unpersist(), r2.unpersist()
    return out


def break_even(rows: list[dict]) -> dict[tuple[int, int], int | None]:
    """For every cardinality the smallest size from which the hash join stays faster."""
    out = {}
    for low, high in {(r["low"], r["high"]) for r in rows}:
        ranked = sorted((r for r in rows if (r["low"], r["high"]) == (low, high)), key=lambda r: r["n"])
        wins = [r["n"] for i, r in enumerate(ranked) if all(x["speedup"] > 1 for x in ranked[i:])]
        out[low, high] = min(wins, default=None)
    return out


def comparisons(spark: SparkSession, sizes=(500, 1000, 2000, 4000)) -> dict:
    """Signature comparisons of both methods and their log-log slopes: counts, free of the machine."""
    import math

    seen = []
    for n in sizes:
        r1, r2 = uniform_sets(spark, n, 10, 10, UNIVERSE, 1), uniform_sets(spark, n, 10, 10, UNIVERSE, 2)
        met = candidates(ready(r1), ready(r2), 15, tuning.d_opt(n, 15), filtered=False).count()
        seen.append({"n": n, "nested": n * n, "hash": met, "predicted": tuning.compare_term("hash", n, n)})
    slope = math.log(seen[-1]["hash"] / seen[0]["hash"]) / math.log(sizes[-1] / sizes[0])
    return {"rows": seen, "slope_hash": round(slope, 2), "slope_nested": 2.0}


def ratios(spark: SparkSession, seconds: float = float("inf")) -> dict:
    """The published comparisons: hash over signature nested loop by relation size and where it begins to win, that over the naive one, static signatures, seconds by d, slopes of comparisons.

    Parts that would begin after ``seconds`` are left out and named under ``not_run``.
    """
    out: dict = {}
    began, cells = time.perf_counter(), {}

    def cell_ratio(low: int, high: int, n: int) -> None:
        row = grid(spark, (n,), ((low, high),), 3 if n <= 10_000 else 1)[0]
        cells.setdefault((low, high), []).append(row)
        out[f"hash_over_nested_r{low}_{high}_n{n}"] = round(row["speedup"], 2)
        out[f"break_even_r{low}_{high}"] = break_even(cells[low, high])[low, high]

    def over_naive() -> None:
        r1, r2 = cell(spark, 2000, 100, 100)
        naive = timed(lambda: nested_loop(r1, r2, "naive", max_pairs=None))
        signed = timed(lambda: nested_loop(r1, r2, "signature", b=145, max_pairs=None))
        out["signature_over_naive_nested_r100_n2000"] = round(naive / signed, 2)
        r1.unpersist(), r2.unpersist()

    grids = ((10, 10, (1000, 10_000)), (100, 100, (1000, 10_000)), (5, 15, (10_000,)), (50, 150, (10_000,)), (10, 10, (100_000,)))
    parts = {f"hash_over_nested_r{low}_{high}_n{n}": lambda low=low, high=high, n=n: cell_ratio(low, high, n) for low, high, sizes in grids for n in sizes}
    parts |= {
        "signature_over_naive_nested_r100_n2000": over_naive,
        "static_signatures_r100_n10000": lambda: out.update(static_signatures_r100_n10000=round(static_gain(spark), 2)),
        "seconds_by_d": lambda: out.update(seconds_by_d={row["d"]: round(row["seconds"], 3) for row in sweep_d(spark, depths=(4, 8, 12))}),
        "generators": lambda: out.update(generators=generators(spark)),
        "comparison_slope_hash": lambda: out.update(comparison_slope_hash=comparisons(spark)["slope_hash"]),
    }
    late = []
    for name, run in parts.items():
        spent = time.perf_counter() - began
        if spent > seconds:
            late.append(name)
            continue
        run()
        print(f"{name}: {time.perf_counter() - began - spent:.1f} s", file=sys.stderr, flush=True)
    return out | {"not_run": late} if late else out


def static_gain(spark: SparkSession, n: int = 10_000, r: int = 100) -> float:
    """Seconds of the join of signatures with signing over seconds of the same join of relations signed before; sets are verified in neither."""
    r1, r2 = cell(spark, n, r, r)
    o = tuned(n, r, r)
    part = lambda rel, k: side(sign(ready(rel), o["b"]).drop("elems"), k).withColumn(f"part{k}", signature.partial(F.col(f"sig{k}"), o["d"]))
    join = lambda a, b: by_address(a, b, o["d"], None).where(signature.contained(F.col("sig1"), F.col("sig2"), o["b"]))
    kept = [part(rel, k).cache() for k, rel in ((1, r1), (2, r2))]
    for x in kept:
        x.count()
    slow, fast = timed(lambda: join(part(r1, 1), part(r2, 2)), 3), timed(lambda: join(*kept), 3)
    for x in (*kept, r1, r2):
        x.unpersist()
    return slow / fast


def generators(spark: SparkSession, n: int = 20_000, r: int = 100, b: int = 64, d: int = 10) -> dict:
    """Of each bit generator the longest chain at 2^d addresses and the seconds to sign."""
    rel = uniform_sets(spark, n, r, r, UNIVERSE, 1).cache()
    rel.count()
    out = {}
    for msig in ("mod", "lcg", "mix", "md5"):
        chain = metrics.chains(metrics.partial_signatures(rel, [(b, d)], msig)).first()["longest_chain"]
        out[msig] = {"longest_chain": chain, "seconds": round(timed(lambda m=msig: sign(rel, b, m).select("sig"), 3), 3)}
    rel.unpersist()
    return out


def unit_costs(spark: SparkSession, n: int = 200_000) -> dict[str, float]:
    """Microseconds to create a signature, test two, compare two sets, and make one probe row; on sets of ten."""
    rel = uniform_sets(spark, n, 10, 10, UNIVERSE, 1).withColumn("other", F.reverse("elems")).cache()
    rel.count()
    scan = timed(lambda: rel.select(F.size("elems")), 3)
    price = lambda make, k=1: round(1e6 * max(0.0, timed(make, 3) - scan) / (n * k), 4)
    sig = rel.select("id", "elems", "other", signature.of_array(F.col("elems"), 60).alias("s")).cache()
    sig.count()
    out = {
        "create": price(lambda: rel.select(signature.of_array(F.col("elems"), 60))),
        "sig": price(lambda: sig.where(signature.contained(F.col("s"), F.col("s"), 60)).select("id")),
        "set": price(lambda: rel.where(compare.indexed(F.col("elems"), F.col("other"))).select("id")),
        "probe": price(lambda: sig.select(F.explode(submasks.expand(F.lit(255).cast("bigint"), 8))), 256),
    }
    rel.unpersist(), sig.unpersist()
    return out


def sweep_d(spark: SparkSession, n: int = 5000, r: int = 10, depths=(2, 4, 6, 8, 10, 12)) -> list[dict]:
    """Seconds, lookups and visited entries of the hash join by d."""
    r1, r2 = cell(spark, n, r, r)
    b = round(2 * tuning.b_opt(r))
    out = []
    for d in depths:
        probes = metrics.lookups(r2, b, [d]).first()
        met = metrics.visited(r1, r2, b, [d]).first()
        out.append({"d": d, "seconds": timed(lambda d=d: signature_hash(r1, r2, b=b, d=d), 3), "lookups": probes["lookups_total"] / probes["probes"], "visited": met["visited"] / probes["probes"], "model_lookups": tuning.lookups(d), "model_visited": tuning.visited(n, d)})
    return out


def sweep_b(spark: SparkSession, n: int = 4000, r: int = 100, d: int = 8, lengths=(50, 100, 130, 145, 170, 200, 400, 1000)) -> list[dict]:
    """Mean bits set in d of b bits against the formula, and the longest chain, by b."""
    parts = metrics.partial_signatures(uniform_sets(spark, n, r, r, UNIVERSE, 1), [(b, d) for b in lengths]).cache()
    bits = {x["b"]: x["bits_total"] / x["tuples"] for x in metrics.bits_in_partial(parts).collect()}
    chain = {x["b"]: x["longest_chain"] for x in metrics.chains(parts).collect()}
    parts.unpersist()
    return [{"b": b, "bits": bits[b], "model": tuning.bits_set(b, r, d), "longest_chain": chain[b]} for b in lengths]


def report(spark: SparkSession, sf_dir: str) -> None:
    """All tables, on stderr."""
    say = lambda title, rows: print(f"## {title}", *rows, sep="\n", file=sys.stderr)
    rows = grid(spark)
    say("grid", rows)
    say("break-even", break_even(rows).items())
    say("comparisons", [comparisons(spark)])
    say("by d", sweep_d(spark))
    say("by b", sweep_b(spark))
    say("unit costs (microseconds)", unit_costs(spark).items())
