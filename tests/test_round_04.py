"""Joins that compared or listed too many pairs at size."""

import pytest

from setcontain.operators import division, equality, nested, sighash

from .fixtures import brute, random_sets, rel, rows


def _plan(df):
    return df._jdf.queryExecution().optimizedPlan().toString()


def _sides(universe):
    """Some sets have nulls and duplicates, some are empty, some hold elements that the other side lacks."""
    a, b = random_sets(120, 5, universe, 1), random_sets(120, 14, universe, 2, 1000)
    a |= {500: [], 501: [None, 1, 1], 502: [10**9], 503: None}
    return a, b | {2000: [], 2001: [1, None, 2, 2], 2002: None, 2003: list(range(-40, 90))}


@pytest.mark.parametrize("universe", [30, 600])
@pytest.mark.parametrize("pred", nested.PREDICATES)
@pytest.mark.parametrize("strict", [False, True])
def test_long_nested_loops_go_by_blocks(spark, monkeypatch, universe, pred, strict):
    """only sets that share a rarest element are compared, in small parts too."""
    monkeypatch.setattr(nested, "LOOP_STEPS", -1)
    monkeypatch.setattr(division, "PARTS", 4)
    a, b = _sides(universe)
    got = nested.nested_loop(rel(spark, a), rel(spark, b), pred, b=70, strict=strict)
    want = brute(a, b, (lambda x, y: x < y) if strict else (lambda x, y: x <= y))
    found = got.collect()
    assert {tuple(r) for r in found} == want and len(found) == len(want)
    assert "bucket" in _plan(got)


@pytest.mark.parametrize("o", [{"d": 3}, {"d": 3, "addressing": "mod", "slots": 7}, {"d": 8, "carry": False, "k": 2, "msig": "mix"}])
@pytest.mark.parametrize("strict", [False, True])
def test_long_chains_are_split_by_rarest_elements(spark, monkeypatch, o, strict):
    """an address that most rows visit doesn't compare every pair."""
    monkeypatch.setattr(sighash, "SPLIT_STEPS", -1)
    monkeypatch.setattr(sighash, "TINY_BYTES", -1)
    a, b = _sides(600)
    got = sighash.signature_hash(rel(spark, a), rel(spark, b), b=200, strict=strict, **o).collect()
    want = brute(a, b, (lambda x, y: x < y) if strict else (lambda x, y: x <= y))
    assert {tuple(r) for r in got} == want and len(got) == len(want)
    pairs = division.meets(rel(spark, {i: [0, i] for i in range(1, 300)}), rel(spark, {i: [0, i, i + 1] for i in range(1, 300)}), False, 8, "mod", 1, (lambda x: x, lambda x: x)).count()
    assert pairs < 2000


def test_elements_of_different_integer_types_meet(spark):
    a, b = {1: [1, 2], 2: [70]}, {10: [1, 2, 3], 20: [70, 1]}
    assert rows(division.division(rel(spark, a, "int"), rel(spark, b))) == {(1, 10), (2, 20)} == rows(division.rarest_element(rel(spark, a), rel(spark, b, "int")))


@pytest.mark.parametrize("least", [1, 3])
def test_overlaps_of_few_elements_compare_classes(spark, least):
    """no row for each shared element of each pair."""
    a, b = random_sets(80, 6, 12, 1), random_sets(80, 9, 20, 2, 40) | {500: [], 501: None, 502: [None, 1, 2, 3, 3]}
    got = division.overlap(rel(spark, a), rel(spark, b), least)
    clean = lambda v: {e for e in v or [] if e is not None}
    want = {(i, j, len(clean(x) & clean(y))) for i, x in a.items() for j, y in b.items() if len(clean(x) & clean(y)) >= least}
    assert rows(got) == want and got.count() == len(want)
    assert rows(division.overlap(rel(spark, a), rel(spark, b), least, below=True)) == {p for p in want if p[0] < p[1]}
    assert "common" in _plan(got) and "count(1)" not in _plan(got) and "bit_count" in _plan(got)


@pytest.mark.parametrize("below", [False, True])
def test_equal_sets_are_listed_by_chunks_of_a_class(spark, monkeypatch, below):
    """the join meets classes, not rows, and a class is cut into pieces of work."""
    monkeypatch.setattr(equality, "CHUNK", 7)
    a = random_sets(150, 2, 4, 5) | {900: [], 901: None, 902: [None, 1, 1]}
    b = random_sets(90, 2, 4, 6, 100)
    for x, y in ((a, a), (a, b)):
        got = equality.set_equal(rel(spark, x), rel(spark, y), below=below)
        want = {p for p in brute(x, y, lambda s, t: s == t) if not below or p[0] < p[1]}
        assert rows(got) == want and got.count() == len(want)
        assert "Generate explode(ids2" in _plan(got)
