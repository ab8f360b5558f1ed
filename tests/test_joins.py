import pytest
from pyspark.sql import functions as F

from setcontain.functions import build, compare
from setcontain.operators import division, equality, nested, powerset, relational, sighash
from setcontain.operators.setjoin import lookup, set_join
from setcontain.plans import metrics, planner
from setcontain.sources import generate

from .fixtures import PAIRS, R1, R2, brute, random_sets, rel, rows

JOINS = {
    "nested_naive": lambda a, b: nested.nested_loop(a, b, "naive"),
    "nested_sorted": lambda a, b: nested.nested_loop(a, b, "sorted"),
    "nested_signature": lambda a, b: nested.nested_loop(a, b, "signature", b=8),
    "nested_signature_sorted": lambda a, b: nested.nested_loop(a, b, "signature", b=70, verify="sorted"),
    "hash_direct": lambda a, b: sighash.signature_hash(a, b, b=8, d=8),
    "hash_d0": lambda a, b: sighash.signature_hash(a, b, b=8, d=0),
    "hash_tuned": lambda a, b: sighash.signature_hash(a, b),
    "hash_wide": lambda a, b: sighash.signature_hash(a, b, b=130, d=5, carry=False),
    "hash_slots1": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, addressing="mod", slots=1),
    "hash_slots2": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, addressing="mod", slots=2),
    "hash_slots97": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, addressing="mod", slots=97),
    "hash_ungrouped": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, group_masks=False),
    "hash_grouped": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, group_masks=True),
    "hash_lcg": lambda a, b: sighash.signature_hash(a, b, b=8, d=6, msig="lcg"),
    "hash_mix_k3": lambda a, b: sighash.signature_hash(a, b, b=20, d=6, msig="mix", k=3),
    "hash_mod_k2": lambda a, b: sighash.signature_hash(a, b, b=20, d=6, k=2, verify="naive"),
    "hash_far": lambda a, b: sighash.signature_hash(a, b, b=60, d=20),
    "division": division.division,
    "rarest_element": division.rarest_element,
    "powerset": lambda a, b: powerset.powerset_hash(a, b, 12),
    "auto": lambda a, b: set_join(a, b),
    "compressed": lambda a, b: planner.compressed(a, b, division.division),
    "reduced": lambda a, b: division.division(*planner.reduce_universe(a, b)),
    "split": lambda a, b: planner.dense_split(a, b, 8, 6, 2, lambda x, y: sighash.signature_hash(x, y, b=8, d=6), division.division),
}


@pytest.mark.parametrize("name", JOINS)
def test_hand_made(spark, name):
    got = JOINS[name](rel(spark, R1), rel(spark, R2)).collect()
    assert {tuple(r) for r in got} == PAIRS and len(got) == len(PAIRS)


@pytest.mark.parametrize("name", JOINS)
def test_random(spark, name):
    a, b = random_sets(25, 5, 12, 1), random_sets(25, 9, 12, 2, 100)
    got = JOINS[name](rel(spark, a), rel(spark, b)).collect()
    assert {tuple(r) for r in got} == brute(a, b) and len(got) == len(brute(a, b))


@pytest.mark.parametrize("name", ["nested_naive", "nested_signature", "hash_direct", "hash_ungrouped", "hash_grouped", "division", "rarest_element", "auto"])
def test_nulls_duplicates_and_empty_relations(spark, name):
    a = {1: None, 2: [None, 1, 1], 3: [], 4: [None], 5: [-1, 64]}
    b = {10: [1, None, 2, 2], 20: None, 30: [], 40: [-1, 64, 63, 127]}
    assert rows(JOINS[name](rel(spark, a), rel(spark, b))) == brute(a, b)
    assert rows(JOINS[name](rel(spark, {}), rel(spark, b))) == set()
    assert rows(JOINS[name](rel(spark, a), rel(spark, {}))) == set()


@pytest.mark.parametrize("method", ["nested_naive", "nested_signature", "signature_hash", "division", "rarest_element", "powerset"])
def test_strict_forms(spark, method):
    a, b = random_sets(25, 5, 12, 1), random_sets(25, 9, 12, 2, 100)
    b |= {200 + i: x for i, x in a.items()}
    got = set_join(rel(spark, a), rel(spark, b), op="proper_subset", method=method).collect()
    want = {(i, j) for i, j in brute(a, b) if len(set(a[i])) < len(set(b[j]))}
    assert {tuple(r) for r in got} == want and len(got) == len(want)


@pytest.mark.parametrize("o", [{"group_masks": True}, {"group_masks": False}, {"addressing": "mod", "slots": 7}])
def test_busy_addresses_are_salted(spark, monkeypatch, o):
    """The same pairs under many salts, and no key of the join with more than a small part of the visits."""
    monkeypatch.setattr(sighash, "LEAST_VISITS", 20)
    monkeypatch.setattr(sighash, "SMALL_BYTES", -1)
    a, b = random_sets(60, 3, 20, 1), random_sets(120, 12, 20, 2, 1000)
    got = sighash.signature_hash(rel(spark, a), rel(spark, b), b=16, d=6, **o).collect()
    assert {tuple(r) for r in got} == brute(a, b) and len(got) == len(brute(a, b))
    left, right = (spark.createDataFrame([(i, 0) for i in range(200)], f"id{n} long, part{n} long") for n in (1, 2))
    dealt = sighash._salted(spark.createDataFrame([(0, 40_000.0)], "addr long, visits double")).first()["salts"]
    assert dealt >= 8
    pairs = sighash.by_address(left, right.withColumn("task", F.lit(0)), 6, None)
    assert pairs.count() == 40_000


def test_strings(spark):
    a, b = {1: ["x"], 2: ["x", "y"], 3: ["é"]}, {10: ["x", "z"], 20: ["y", "x", "é"]}
    for join in (lambda p, q: sighash.signature_hash(p, q, b=32, d=5), lambda p, q: nested.nested_loop(p, q, "signature"), division.division):
        assert rows(join(rel(spark, a, "string"), rel(spark, b, "string"))) == brute(a, b)


@pytest.mark.parametrize(("op", "test"), [("subset", lambda x, y: x <= y), ("proper_subset", lambda x, y: x < y), ("superset", lambda x, y: x >= y), ("proper_superset", lambda x, y: x > y), ("equal", lambda x, y: x == y), ("overlap", lambda x, y: bool(x & y))])
def test_operators(spark, op, test):
    a, b = random_sets(20, 4, 6, 3), random_sets(20, 4, 6, 4, 100)
    assert rows(set_join(rel(spark, a), rel(spark, b), op=op)) == brute(a, b, test)


def test_overlap_by_nested_loops(spark):
    a, b = {**random_sets(20, 3, 40, 3), 90: []}, {**random_sets(20, 3, 40, 4, 100), 190: []}
    want = brute(a, b, lambda x, y: bool(x & y))
    assert 0 < len(want) < 400
    for method, options in (("nested_naive", {}), ("nested_signature", {"b": 7}), ("nested_signature", {"b": 70, "msig": "md5"})):
        assert rows(set_join(rel(spark, a), rel(spark, b), op="overlap", method=method, **options)) == want
    with pytest.raises(ValueError, match="max_pairs"):
        nested.nested_overlap(rel(spark, a), rel(spark, b), max_pairs=10)


def test_equality_forms(spark):
    a = random_sets(40, 3, 4, 5)
    want = brute(a, a, lambda x, y: x == y)
    df = rel(spark, a)
    assert rows(equality.set_equal(df, df)) == want and rows(equality.set_equal(df, df, "signature")) == want
    assert sum(len(r["ids"]) ** 2 for r in equality.groups(df).collect()) == len(want)


def test_outer_forms(spark):
    a, b = rel(spark, R1), rel(spark, {k: v for k, v in R2.items() if k in (30, 50)})
    pairs = {p for p in PAIRS if p[1] in (30, 50)}
    left = {x for x, _ in pairs}
    assert {r[0] for r in set_join(a, b, how="left_semi").collect()} == left
    assert {r[0] for r in set_join(a, b, how="left_anti").collect()} == set(R1) - left
    assert rows(set_join(a, b, how="left")) == pairs | {(i, None) for i in set(R1) - left}
    assert rows(set_join(a, b, how="count")) == {(i, sum(x == i for x, _ in pairs)) for i in R1}


def test_guards(spark):
    a, b = rel(spark, R1), rel(spark, R2)
    with pytest.raises(ValueError):
        powerset.powerset_hash(a, b, 3)
    with pytest.raises(ValueError):
        nested.nested_loop(a, b, max_pairs=10)
    with pytest.raises(ValueError):
        sighash.signature_hash(a, b, b=40, d=20, group_masks=True)
    with pytest.raises(ValueError):
        sighash.signature_hash(a, b, b=8, d=4, slots=7)
    with pytest.raises(TypeError):
        build.check_set_column(spark.sql("select array(map(1, 2)) as elems"))


@pytest.mark.parametrize("check", sorted(compare.CHECKS))
def test_predicates(spark, check):
    a, b = random_sets(15, 4, 6, 6), random_sets(15, 6, 6, 7, 100)
    sort = (lambda s: {k: sorted(v) for k, v in s.items()}) if check == "presorted" else (lambda s: s)
    pairs = rel(spark, sort(a)).toDF("i", "x").crossJoin(rel(spark, sort(b)).toDF("j", "y"))
    assert rows(pairs.where(compare.CHECKS[check](F.col("x"), F.col("y"))).select("i", "j")) == brute(a, b)


def test_other_predicates(spark):
    df = spark.createDataFrame([([1, 2], [2, 3]), ([], [1]), ([1], [1])], "a array<long>, b array<long>")
    got = df.select(compare.overlaps(F.col("a"), F.col("b")), compare.equal(F.col("a"), F.col("b")), compare.coverage(F.col("a"), F.col("b")), compare.jaccard(F.col("a"), F.col("b"))).collect()
    assert [tuple(r) for r in got] == [(True, False, 0.5, 1 / 3), (False, False, None, 0.0), (True, True, 1.0, 1.0)]


def test_lookup(spark):
    df = rel(spark, R2)
    assert {r["id"] for r in lookup(df, [1, 2]).collect()} == {10, 20, 50}
    assert {r["id"] for r in lookup(df, [1, 2, 9, 17], "subset").collect()} == {10, 30, 40}
    assert {r["id"] for r in lookup(df, [2, 1], "equal").collect()} == {10}
    assert {r["id"] for r in lookup(df, [17, 4], "overlap").collect()} == {20, 30}


def test_measures(spark):
    a, b = rel(spark, R1), rel(spark, R2)
    assert tuple(metrics.drops(a, b, 8).first()) == (30, 18, 12)
    seen = {r["d"]: tuple(r)[1:] for r in metrics.visited(a, b, 8, [0, 8]).collect()}
    assert seen[0] == (30, 18, 12) and seen[8][0] == 18
    assert {r["part"]: r["tuples"] for r in metrics.histogram(a, 8, 2).collect()} == {0: 3, 2: 3}
    assert {(r["d"], r["probes"], r["lookups_total"]) for r in metrics.lookups(b, 8, [0, 5]).collect()} == {(0, 5, 5), (5, 5, 4 + 16 + 2 + 1 + 8)}
    assert tuple(metrics.selectivity(a, b).first()) == (30, 12, 400_000)


def test_hash_visits_grow_slower_than_pairs(spark):
    visits = []
    for n in (100, 400):
        a, b = generate.uniform_sets(spark, n, 10, 10, 100_000, 1), generate.uniform_sets(spark, n, 10, 10, 100_000, 2)
        visits.append(metrics.visited(a, b, 15, [6 if n == 100 else 8]).first()["visited"])
    assert visits[0] < 100 * 100 / 3 and visits[1] < 400 * 400 / 4 and visits[1] / visits[0] < 16


def test_generated_sets(spark):
    got = generate.uniform_sets(spark, 200, 5, 15, 1000, 3)
    again = generate.uniform_sets(spark, 200, 5, 15, 1000, 3)
    assert rows(got.select("id", F.sort_array("elems").cast("string"))) == rows(again.select("id", F.sort_array("elems").cast("string")))
    assert got.where(~F.size("elems").between(5, 15)).count() == 0
    planted = generate.planted_subsets(got, 3, 4)
    assert 20 < planted.count() < 90
    assert division.division(planted, got).where("id1 = id2").count() == planted.count()


def test_planner_prefers_division_for_large_sets(spark):
    small, large = {"n": 15_000, "r": 4.0, "most": 13, "empty": 0, "universe": 2000}, {"n": 100, "r": 517.0, "most": 558, "empty": 0, "universe": 2000}
    costs = planner.modelled(small, large)
    assert min(costs, key=lambda m: costs[m]["cost"]) == "division"
    huge = {"n": 10**12, "r": 500.0, "most": 900, "empty": 0, "universe": 10**3}
    assert min(v["cost"] for v in planner.modelled(huge, huge).values()) > planner.REFUSE_COST


def test_relational_helpers(spark):
    left = spark.createDataFrame([(1, 10), (1, 25), (2, 5)], "k long, t long")
    right = spark.createDataFrame([(1, 8, 12, "a"), (1, 0, 100, "b"), (2, 6, 9, "c")], "k long, lo long, hi long, v string")
    assert rows(relational.range_join(left, right, ["k"], "t", "lo", "hi", 10).select("k", "t", "v")) == {(1, 10, "a"), (1, 10, "b"), (1, 25, "b")}
    past = spark.createDataFrame([(1, 9, "x"), (1, 10, "y"), (2, 6, "z")], "k long, t long, v string")
    assert rows(relational.asof(left, past, "k", "t", "v")) == {(1, 10, "y"), (1, 25, "y"), (2, 5, None)}
    assert rows(relational.salted_join(left, spark.createDataFrame([(1, "p")], "k long, w string"), "k", 3)) == {(1, 10, "p"), (1, 25, "p")}
    with pytest.raises(ValueError):
        relational.hinted(left, "magic")


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark):
    a, b = generate.uniform_sets(spark, 50, 5, 8, 100, 1), generate.uniform_sets(spark, 50, 5, 8, 100, 2)
    assert "NestedLoopJoin" in _plan(nested.nested_loop(a, b, "naive")) or "Cartesian" in _plan(nested.nested_loop(a, b, "naive"))
    plan = _plan(sighash.signature_hash(a, b, b=16, d=4))
    assert "Generate explode" in plan and ("HashJoin" in plan or "SortMergeJoin" in plan) and "Cartesian" not in plan and "NestedLoop" not in plan
    assert plan.index(".w0") < plan.index("array_except")
    signed = [generate.uniform_sets(spark, 50, 5, 8, 100, n).select("id", F.array_sort("elems").alias("elems")) for n in (1, 2)]
    wide, light = (sighash.candidates(*signed, 16, 4, carry=c).columns for c in (True, False))
    assert "elems1" in wide and not any(c.startswith("elems") for c in light)
