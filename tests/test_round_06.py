"""Lists of pairs that are written, and counts over all pairs."""

import pytest

from setcontain.operators import division, equality, nested
from setcontain.plans import metrics

from .fixtures import brute, random_sets, rel, rows
from .test_round_04 import _plan


@pytest.mark.parametrize("below", [False, True])
def test_pairs_of_a_class_are_listed_in_runs(spark, monkeypatch, below):
    """generated code must not hold the product of two chunks, so only a run of ids is exploded in it."""
    monkeypatch.setattr(equality, "CHUNK", 7)
    monkeypatch.setattr(equality, "RUN", 3)
    a = random_sets(150, 2, 4, 5) | {900: [], 901: None, 902: [None, 1, 1]}
    got = equality.set_equal(rel(spark, a), rel(spark, a), below=below)
    want = {p for p in brute(a, a, lambda s, t: s == t) if not below or p[0] < p[1]}
    assert rows(got) == want and got.count() == len(want)
    assert _plan(got).count("Generate explode(transform(") >= 4 and "Generate explode(ids2" in _plan(got)


@pytest.mark.parametrize("below", [False, True])
def test_overlapping_classes_are_listed_in_runs(spark, monkeypatch, below):
    """F8: what a chunk of ids meets stays small, and only a run of ids is exploded in generated code."""
    monkeypatch.setattr(division, "RUN", 2)
    monkeypatch.setattr(equality, "RUN", 3)
    a, b = random_sets(80, 6, 12, 1), random_sets(80, 9, 12, 2, 40)
    got = division.overlap(rel(spark, a), rel(spark, b), 2, below)
    want = {(i, j, len({*x} & {*y})) for i, x in a.items() for j, y in b.items() if len({*x} & {*y}) >= 2 and (i < j or not below)}
    assert rows(got) == want and got.count() == len(want)
    assert _plan(got).count("Generate explode(transform(") >= 4 and ", 2)" in _plan(got)


@pytest.mark.parametrize("swap", [False, True])
@pytest.mark.parametrize("o", [{"b": 8}, {"b": 60, "k": 3, "msig": "md5"}, {"b": 130, "k": 2, "msig": "mix"}])
def test_drops_of_many_pairs_are_counted_by_chunks(spark, monkeypatch, o, swap):
    """every pair counts, but sets aren't compared pair by pair."""
    a, b = random_sets(70, 6, 90, 1) | {900: [], 901: [], 902: [None, 3, 3]}, random_sets(50, 30, 120, 2, 200) | {950: [], 951: None}
    a, b = (rel(spark, x) for x in ((b, a) if swap else (a, b)))
    want = tuple(metrics.drops(a, b, **o).first())
    monkeypatch.setattr(nested, "BIT_PAIRS", 0)
    monkeypatch.setattr(metrics, "CHUNKS", (20, 16))
    got = metrics.drops(a, b, **o)
    assert tuple(got.first()) == want and want[1] >= want[2] > 0 and want[0] > want[1]
    assert "array_except" not in _plan(got) and "MapInArrow" in _plan(got)


@pytest.mark.parametrize("strict", [False, True])
@pytest.mark.parametrize("own", [False, True])
def test_large_relations_are_built_once(spark, monkeypatch, strict, own):
    """sets and signatures are kept, and one relation stands for both sides where these are the same."""
    monkeypatch.setattr(division, "KEEP_BYTES", -1)
    made, kept = [], division.kept
    monkeypatch.setattr(division, "kept", lambda *a: made.append(a) or kept(*a))
    a = random_sets(150, 9, 600, 1) | {500: [], 501: [None, 1, 1], 502: [10**9], 503: None, 504: [None], 505: list(range(-40, 250))}
    b = random_sets(120, 14, 600, 2, 1000) | {2000: [], 2001: [1, None, 2, 2], 2002: None}
    right = rel(spark, a if own else b)
    left = right.where("size(elems) > 0") if own else rel(spark, a)
    got = division.rarest_element(left, right, strict).collect()
    sets = {i: x for i, x in a.items() if x or not own}
    want = brute(sets, a if own else b, (lambda x, y: x < y) if strict else (lambda x, y: x <= y))
    assert {tuple(r) for r in got} == want and len(got) == len(want)
    assert len(made) == (2 if own else 4)
