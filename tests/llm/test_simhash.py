import random

import numpy as np
import pytest
import xxhash

from setcontain.llm import components as cc
from setcontain.llm import simhash as s

from .util import Groups, awkward, docs, lower, prose, words


def brute_print(text, n=3):
    ws = words(lower(text))
    grams = [" ".join(ws[i : i + n]) for i in range(len(ws) - n + 1)] if len(ws) >= n else [" ".join(ws)] if ws else []
    hashes = [xxhash.xxh64_intdigest(g.encode(), 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_code_covers_space():
    r = np.random.default_rng(0)
    points = r.integers(0, 1 << 31, 2000).astype(np.uint64)
    home, near = s.anchors_of(points)
    assert (np.bitwise_count(home ^ points) <= 1).all() and (np.bitwise_count(near ^ points[:, None]) <= 2).all()
    again, _ = s.anchors_of(home)
    assert (again == home).all() and (s.anchors_of(near.reshape(-1))[0] == near.reshape(-1)).all()
    # A point one bit away visits the other's home.
    other = points ^ (np.uint64(1) << r.integers(0, 31, 2000).astype(np.uint64))
    assert (s.anchors_of(other)[1] == home[:, None]).any(1).all()


@pytest.mark.parametrize("hot", [20_000, 3])
def test_links_keep_all_components(spark, monkeypatch, hot):
    monkeypatch.setattr(s, "HOT_ANCHOR", hot)
    r = random.Random(1)
    values = {r.getrandbits(64) for _ in range(60)}
    for v in list(values):
        for _ in range(4):
            values.add(v ^ sum(1 << b for b in r.sample(range(64), r.randint(1, 5))))
    points = dict(enumerate(sorted(values)))
    groups, links = Groups(points), 0
    for i, a in points.items():
        for j, b in points.items():
            if i < j and (a ^ b).bit_count() <= 3:
                groups.join(i, j)
                links += 1
    df = spark.createDataFrame([(i, v - (v >> 63 << 64)) for i, v in points.items()], "rep long, lane0 long")
    found = s.links(df, 1, 3)
    assert all((points[r["a"]] ^ points[r["b"]]).bit_count() <= 3 for r in found.collect())
    roots = {r["node"]: r["root"] for r in cc.components(found).collect()}
    assert {i: roots.get(i, i) for i in points} == {i: groups.find(i) for i in points} and links > 60
    with pytest.raises(ValueError):
        s.links(df, 1, 4)


def test_components(spark):
    r = random.Random(2)
    chain = [(i, i + 1) for i in range(100, 160)]
    star = [(500, i) for i in range(501, 540)]
    other = [(r.randrange(1000, 1100), r.randrange(1000, 1100)) for _ in range(60)]
    groups = Groups(range(2000))
    for a, b in chain + star + other:
        groups.join(a, b)
    rows = chain + star + other + [(7, 7), (None, 3)]
    got = {x["node"]: x["root"] for x in cc.components(spark.createDataFrame(rows, "a long, b long")).collect()}
    assert got == {n: groups.find(n) for n in range(2000) if groups.find(n) != n}
    assert cc.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_query_form_equals_brute_force(spark):
    base = prose(3, 200).split()
    rows = awkward() + [(100 + i, " ".join(base[:i] + ["zz"] + base[i + 1 :])) for i in range(0, 60, 3)] + [(200, "")]
    prints = {i: brute_print(t) for i, t in rows if i is not None}
    groups = Groups(prints)
    for i in prints:
        for j in prints:
            if i < j and (prints[i] ^ prints[j]).bit_count() <= 3:
                groups.join(i, j)
    got = s.simhash_components(docs(spark, rows).withColumnRenamed("lang", "component_id")).collect()
    assert len(got) == len(rows)
    assert {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in got if r["doc_id"] is not None} == {i: (f"{p:016x}", groups.find(i)) for i, p in prints.items()}
    assert s.simhash_components(docs(spark, [])).count() == 0


def test_near_duplicates(spark):
    base = prose(3, 200).split()
    near = [(100 + i, " ".join(base[: 5 * i] + ["zz"] + base[5 * i + 1 :])) for i in range(6)]
    rows = [(50 + i, prose(60 + i, 100)) for i in range(20)] + near + [(90, " ".join(base)), (120, " ".join(base[:60]) + " " + prose(9, 140))] + awkward()
    df = docs(spark, rows)
    kept = s.drop_near_duplicates(df)
    assert kept.columns == df.columns
    sets = {i: set(s.shingles((t or "").encode().lower().split(), 5) or [b""]) for i, t in rows if i is not None}
    groups = Groups(sets)
    for i in sets:
        for j in sets:
            if i < j and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                groups.join(i, j)
    want = sorted(i for i in sets if groups.find(i) == i)
    # Texts that differ only in case or white space are near-duplicates, too.
    assert sorted(r["doc_id"] for r in kept.collect() if r["doc_id"] is not None) == want
    assert kept.where("doc_id is null").count() == 1 and s.drop_near_duplicates(docs(spark, [])).count() == 0


def _kept(rows):
    """Documents that brute force keeps, and the similarities of the pairs that it links."""
    sets = {i: set(s.shingles((t or "").encode().lower().split(), 5) or [b""]) for i, t in rows}
    groups, linked = Groups(sets), []
    for i in sets:
        for j in sets:
            both = len(sets[i] & sets[j])
            if i < j and both >= 0.8 * (len(sets[i]) + len(sets[j]) - both):
                groups.join(i, j)
                linked.append(both / (len(sets[i]) + len(sets[j]) - both))
    return sorted(i for i in sets if groups.find(i) == i), linked


@pytest.mark.parametrize("pairs_per_row", [4, 0])
def test_contiguous_edits(spark, monkeypatch, pairs_per_row):
    """Near copies of similarity 0.80 to 0.95 whose tail was replaced or that got a paragraph."""
    monkeypatch.setattr(s, "PAIRS_PER_ROW", pairs_per_row)
    rows = []
    for k in range(60):
        base, other = prose(1000 + k, 120 + 4 * k, 4000).split(), prose(2000 + k, 120, 4000).split()
        part = (k % 12 * 1.5 + 4) / 100
        cut = int(len(base) * (1 - part / 2))
        edited = base[:cut] + other[: len(base) - cut] if k % 2 else base + other[: int(len(base) * part)]
        rows += [(2 * k, " ".join(base)), (2 * k + 1, " ".join(edited))]
    want, linked = _kept(rows)
    assert sum(x < 0.85 for x in linked) >= 5 and sum(x > 0.85 for x in linked) >= 30
    assert sorted(r["doc_id"] for r in s.drop_near_duplicates(docs(spark, rows)).collect()) == want


@pytest.mark.parametrize("pairs_per_row", [4, 0])
def test_reordered_words_hide_no_pair(spark, monkeypatch, pairs_per_row):
    """Documents 3 and 4 are near copies; 1 and 2 hold the words of 4 in another order, and so are like neither."""
    monkeypatch.setattr(s, "PAIRS_PER_ROW", pairs_per_row)
    base = list(dict.fromkeys(prose(77, 300, 4000).split()))
    order = lambda seed: " ".join(random.Random(seed).sample(base, len(base)))
    shared = " ".join(base[:12])  # all four meet at these shingles
    rows = [(1, order(1) + " " + shared), (2, order(2) + " " + shared), (3, " ".join(base + base[-1:])), (4, " ".join(base))]
    assert _kept(rows)[0] == [1, 2, 3]
    assert sorted(r["doc_id"] for r in s.drop_near_duplicates(docs(spark, rows)).collect()) == [1, 2, 3]


def test_fingerprints_give_near_duplicates_their_first_links(spark):
    """SimHash connects near copies by itself; the prefix filter is for what it misses."""
    base = prose(3, 400).split()
    rows = [(i, " ".join(base[: 9 * i] + ["zz"] + base[9 * i + 1 :])) for i in range(12)] + [(50 + i, prose(60 + i, 100)) for i in range(20)]
    reps = docs(spark, rows).select("doc_id")
    got = {(r["a"], r["b"]) for r in s._fingerprint_pairs(docs(spark, rows).select("doc_id", "text"), reps).collect()}
    prints = {i: brute_print(t) for i, t in rows}
    want, have = Groups(prints), Groups(prints)
    for i in prints:
        for j in prints:
            if i < j and (prints[i] ^ prints[j]).bit_count() <= 3:
                want.join(i, j)
    for a, b in got:
        assert a < b and (prints[a] ^ prints[b]).bit_count() <= 3
        have.join(a, b)
    assert {i: have.find(i) for i in prints} == {i: want.find(i) for i in prints} and got


def test_keys_cross_the_shuffle_once(spark):
    """Shared keys by packed parts are those that a count of every key finds, with rows of many batches."""
    r = random.Random(5)
    vocabulary = [r.randrange(1 << s.KEY_BITS) for _ in range(300)]
    lists = {i: r.sample(vocabulary, r.randint(1, 8)) + [r.randrange(1 << s.KEY_BITS)] for i in range(-20, 400)}
    packed = [(i, 10 + i % 7, b"".join(k.to_bytes(s.KEY_BITS // 8, "little") for k in keys)) for i, keys in lists.items()]
    df = spark.createDataFrame(packed, "rep long, size int, keys binary").repartition(5)
    count = {}
    for keys in lists.values():
        for k in keys:
            count[k] = count.get(k, 0) + 1
    want = sorted((k, i, 10 + i % 7, at) for i, keys in lists.items() for at, k in enumerate(keys) if count[k] > 1)
    assert sorted(tuple(x) for x in s._shared_rows(df).collect()) == want and len(want) > 500


def test_dealt_keys_are_small_and_bounded_by_task(spark, monkeypatch):
    """What a task gets of the keys may come as one Arrow batch: few bytes a key, and more tasks for more keys."""
    r = np.random.default_rng(2)
    lists = [(int(rep), int(n), r.integers(0, 256, 5 * (n // 5 + 1)).astype(np.uint8).tobytes()) for rep, n in zip(r.permutation(3000) * 1000 + 7, r.integers(100, 900, 3000), strict=True)]
    df = spark.createDataFrame(lists, "rep long, size int, keys binary").coalesce(1)
    held = sum(len(x[2]) for x in lists) // 5
    size = s._dealt_keys(df).selectExpr("sum(length(keys) + length(reps) + length(sizes) + length(places))").first()[0]
    assert size < 18 * held
    monkeypatch.setattr(s, "DEAL_KEYS", 10_000)
    assert s._deal_tasks(df) == -(-held // 10_000) == s._shared_rows(df).rdd.getNumPartitions()


def test_planes_keep_all_integers():
    for values in ([5], [0, 0, 0], [-(1 << 62), 1 << 61, -3, 7], list(range(1000)), [1 << 40, 3, 1 << 39]):
        assert s._from_planes(s._planes(np.array(values)), len(values)).tolist() == values
