"""Statistics, choice of a method, and rewrites that make a set join smaller without changing its result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import tuning

#: Modelled cost of one row of an element-count join against a signature test.
DIVISION_ROW = 60.0
#: Modelled cost of one step of building a signature.
SIGN_STEP = 10.0
#: Relations of at most this many pairs are compared pair by pair.
NESTED_PAIRS = 10_000
#: Modelled cost beyond which a join isn't started unless forced.
REFUSE_COST = 1e18


def stats(rel: DataFrame) -> dict:
    """n, mean and largest cardinality, empty sets, distinct elements (approximate): one job."""
    each = rel.select(F.size("elems").alias("c"), F.posexplode_outer("elems").alias("pos", "e"))
    first = F.coalesce(F.col("pos"), F.lit(0)) == 0  # one row of every set
    row = each.agg(F.count_if(first).alias("n"), F.count("e").alias("elements"), F.max("c").alias("most"), F.count_if(F.col("c") == 0).alias("empty"), F.approx_count_distinct("e").alias("universe")).first()
    return {"n": row["n"], "r": row["elements"] / max(row["n"], 1), "most": row["most"] or 0, "empty": row["empty"], "universe": max(row["universe"], 1)}


def modelled(s1: dict, s2: dict) -> dict[str, dict]:
    """Cost and parameters of each method."""
    got = tuning.choose(s1["n"], s2["n"], s1["r"], s2["r"])
    pairs, elements, words = s1["n"] * s2["n"], s1["n"] * s1["r"] + s2["n"] * s2["r"], -(-got["b"] // 64)
    # Signing walks every set once for each word; tests take a step a word, checks one an element.
    prices = {"create": 0.0, "sig": float(words), "set": s1["r"] + s2["r"]}
    signing = SIGN_STEP * words * elements
    shared = s1["n"] * s1["r"] * s2["n"] * s2["r"] / max(s1["universe"], s2["universe"])
    return {
        "signature_hash": {"cost": signing + tuning.cost_hash(s1["n"], s2["n"], got["d"], got["hit"], prices, got["f1"], got["f2"])["total"], "options": {"b": got["b"], "d": got["d"], "carry": s2["r"] <= 64}},
        "division": {"cost": DIVISION_ROW * (shared + elements), "options": {}},
        "nested_signature": {"cost": signing + tuning.cost_nl(s1["n"], s2["n"], got["hit"], prices)["total"] if pairs > NESTED_PAIRS else 0.0, "options": {"verify": "indexed"}},
    }


def pick(r1: DataFrame, r2: DataFrame, force: bool = False) -> tuple[str, dict]:
    """Method of least modelled cost and its options."""
    costs = modelled(stats(r1), stats(r2))
    name = min(costs, key=lambda m: costs[m]["cost"])
    if costs[name]["cost"] > REFUSE_COST and not force:
        raise ValueError(f"the cheapest method, {name}, has a modelled cost of {costs[name]['cost']:.3g}; force=True runs it")
    return name, costs[name]["options"]


def reduce_universe(r1: DataFrame, r2: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Drop from R2 the elements that no set of R1 has, and from R1 the sets with an element that no set of R2 has."""
    e1, e2 = (r.select(F.explode("elems").alias("elem")).distinct() for r in (r1, r2))
    lost = r1.select("id", F.explode("elems").alias("elem")).join(e2, "elem", "left_anti").select("id").distinct()
    kept1 = r1.join(lost, "id", "left_anti")
    rows = r2.select("id", F.explode_outer("elems").alias("elem")).join(e1.withColumn("hit", F.lit(1)), "elem", "left")
    kept2 = rows.groupBy("id").agg(F.collect_set(F.when(F.col("hit") == 1, F.col("elem"))).alias("elems"))
    return kept1, kept2


def compressed(r1: DataFrame, r2: DataFrame, join: Callable[[DataFrame, DataFrame], DataFrame]) -> DataFrame:
    """Join distinct sets only, then give their pairs back to all ids: each distinct set is named by its smallest id."""
    out = []
    for n, rel in ((1, r1), (2, r2)):
        keyed = rel.select("id", F.array_sort("elems").alias("key"))
        first = keyed.groupBy("key").agg(F.min("id").alias("rep"))
        out.append((first.select(F.col("rep").alias("id"), F.col("key").alias("elems")), keyed.join(first, "key").select(F.col("id").alias(f"id{n}"), F.col("rep").alias(f"rep{n}"))))
    (small1, ids1), (small2, ids2) = out
    pairs = join(small1, small2).select(F.col("id1").alias("rep1"), F.col("id2").alias("rep2"))
    return pairs.join(ids1, "rep1").join(ids2, "rep2").select("id1", "id2")


def dense_split(r1: DataFrame, r2: DataFrame, b: int, d: int, most_bits: int, sparse: Callable, dense: Callable) -> DataFrame:
    """Rows of R2 whose address has more than ``most_bits`` set go to ``dense`` (they would probe 2^most_bits masks and more), the others to ``sparse``."""
    from ..functions import signature
    from ..operators.signed import code_of

    bits = F.bit_count(signature.partial(signature.of_array(F.col("elems"), b, code=code_of(r2)), d))
    marked = r2.withColumn("dense", bits > most_bits)
    return sparse(r1, marked.where("not dense").drop("dense")).unionByName(dense(r1, marked.where("dense").drop("dense")))
