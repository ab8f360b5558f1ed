import random

import pytest
from pyspark.sql import functions as F

from setcontain.functions import encode, signature, submasks

from .fixtures import FALSE_DROPS, PAIRS, R1, R2, rel


def _numbers(row, b):
    return sum((w & (2**64 - 1)) << (64 * i) for i, w in enumerate(row)) if b else 0


def test_hand_made_signatures(spark):
    got = {r["id"]: r["s"]["w0"] for r in rel(spark, R1).select("id", signature.of_array(F.col("elems"), 8).alias("s")).collect()}
    assert got == {1: 0b10, 2: 0b1100, 3: 0, 4: 0b1110, 5: 0b10, 6: 0b10000}


def test_hand_made_drops(spark):
    sign = lambda s, n: rel(spark, s).select(F.col("id").alias(f"id{n}"), signature.of_array(F.col("elems"), 8).alias(f"s{n}"))
    met = sign(R1, 1).crossJoin(sign(R2, 2)).where(signature.contained(F.col("s1"), F.col("s2"), 8)).select("id1", "id2")
    assert {tuple(r) for r in met.collect()} == PAIRS | FALSE_DROPS


@pytest.mark.parametrize("msig", ["mod", "lcg", "mix", "md5"])
@pytest.mark.parametrize(("b", "k"), [(7, 1), (63, 2), (64, 1), (65, 3), (130, 1)])
def test_subset_implies_signature(spark, msig, b, k):
    r = random.Random(b * 10 + k)
    rows = []
    for i in range(60):
        t = r.sample(range(-500, 5000), r.randint(0, 20))
        rows.append((i, [x for x in t if r.random() < 0.5], t))
    df = spark.createDataFrame(rows, "id long, s array<long>, t array<long>")
    sig = lambda c: signature.of_array(F.col(c), b, msig, k)
    signed = df.select("id", "s", "t", sig("s").alias("a"), sig("t").alias("b"))
    assert signed.where(~signature.contained(F.col("a"), F.col("b"), b)).count() == 0
    for row in signed.collect():
        assert 0 <= _numbers(row["b"], b) < 1 << b
        assert (_numbers(row["b"], b) == 0) == (not row["t"])


def test_rows_and_arrays_agree(spark):
    sets = {1: [1, 64, 127, 200], 2: [-1, 63], 3: [5]}
    df = rel(spark, sets)
    flat = df.select("id", F.explode("elems").alias("e")).union(spark.createDataFrame([(4, None)], "id long, e long"))
    a = {r["id"]: tuple(r["s"]) for r in df.select("id", signature.of_array(F.col("elems"), 130).alias("s")).collect()}
    b = {r["id"]: (tuple(r["sig"]), r["card"]) for r in signature.of_rows(flat, "id", "e", 130).collect()}
    assert {i: s for i, (s, _) in b.items() if i != 4} == a and b[4] == ((0, 0, 0), 0) and b[1][1] == 4


@pytest.mark.parametrize("d", [0, 1, 5, 10])
def test_all_submasks(spark, d):
    masks = spark.range(1 << d).select(F.col("id"), submasks.expand(F.col("id"), d).alias("m"))
    for r in masks.collect():
        assert sorted(r["m"]) == [x for x in range(1 << d) if x & ~r["id"] == 0]


@pytest.mark.parametrize("slots", [1, 2, 97])
def test_addresses_are_distinct(spark, slots):
    for r in spark.range(256).select("id", submasks.addresses(F.col("id"), 8, slots).alias("m")).collect():
        assert len(set(r["m"])) == len(r["m"]) and set(r["m"]) == {x % slots for x in range(256) if x & ~r["id"] == 0}


def test_pair_table(spark):
    masks = spark.createDataFrame([(x,) for x in (0, 1, 3, 6, 6)], "m long")
    got = {tuple(r) for r in submasks.pair_table(masks, masks, 3).collect()}
    assert got == {(a, b, 1 + (a == 6), 1 + (b == 6)) for a in (0, 1, 3, 6) for b in (0, 1, 3, 6) if a & ~b == 0}


def test_partial_bounds():
    with pytest.raises(ValueError):
        signature.partial(None, 31)


def test_subset_capable():
    hash_ = lambda s: sum({1 << (x % 8) for x in s})
    sets = [frozenset(x) for x in ([1], [1, 2], [1, 2, 9], [], [7, 15])]
    assert signature.is_subset_capable(hash_, sets, list(range(256)))
    assert not signature.is_subset_capable(len, sets, [255])


def test_dictionary_is_injective_and_ordered(spark):
    a, b = rel(spark, {1: ["x", "b", None], 2: []}, "string"), rel(spark, {3: ["b", "c"]}, "string")
    one, two = encode.dictionary([a, b])
    assert {r["id"]: r["elems"] for r in one.collect()} == {1: [0, 2], 2: []}
    assert {r["id"]: r["elems"] for r in two.collect()} == {3: [0, 1]}
