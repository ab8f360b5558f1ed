"""Joins that listed far more rows inside than they return."""

import pytest

from setcontain.operators import division

from .fixtures import brute, rel, rows


@pytest.mark.parametrize("universe", [40, 2000])
@pytest.mark.parametrize("strict", [False, True])
def test_pairs_that_only_share_a_common_element_never_leave_the_join(spark, universe, strict):
    """Every two sets share element 0; with few distinct elements the signatures are the sets, with many they are counted."""
    a = {i: [0, 1 + i % universe, 1 + i * 7 % universe] for i in range(600)} | {-1: [], -2: [10**9]}
    b = {i: [0, *range(i % universe, min(i % universe + 9, universe))] for i in range(600)} | {-3: [], -4: [0, -5]}
    r1, r2 = rel(spark, a), rel(spark, b)
    want = brute(a, b, (lambda x, y: x < y) if strict else (lambda x, y: x <= y))
    assert rows(division.division(r1, r2, strict=strict)) == want == rows(division.rarest_element(r1, r2, strict=strict))
    met, exact = division._met(r1, r2, strict)
    assert exact == (universe == 40)
    assert met.count() < sum(bool(a[i]) for i, _ in want) + (600 * 600 // 50 if universe > 40 else 1)
