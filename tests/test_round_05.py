"""Overlaps by bits."""

import pytest

from setcontain.operators import nested

from .fixtures import random_sets, rel, rows
from .test_round_04 import _plan


@pytest.mark.parametrize("pred", ["naive", "signature"])
@pytest.mark.parametrize("swap", [False, True])
def test_long_overlap_loops_compare_bits(spark, monkeypatch, pred, swap):
    """sets of few elements are bits for the loop; no array is compared for a pair."""
    monkeypatch.setattr(nested, "BIT_PAIRS", 0)
    a, b = random_sets(80, 6, 90, 1), random_sets(50, 9, 140, 2, 40) | {500: [], 501: None, 502: [None, 1, 2, 3, 3], 503: [999]}
    a, b = (b, a) if swap else (a, b)
    got = nested.nested_overlap(rel(spark, a), rel(spark, b), pred, b=16)
    clean = lambda v: {e for e in v or [] if e is not None}
    want = {(i, j) for i, x in a.items() for j, y in b.items() if clean(x) & clean(y)}
    assert rows(got) == want and got.count() == len(want)
    assert "arrays_overlap" not in _plan(got) and "strategy=broadcast" in _plan(got)
