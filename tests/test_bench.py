from setcontain import bench


def test_sweep_by_b_has_its_minimum_at_half_full(spark):
    rows = {r["b"]: r for r in bench.sweep_b(spark, n=1500)}
    assert all(abs(r["bits"] - r["model"]) <= 0.03 * r["model"] + 0.05 for r in rows.values())
    assert 3.8 < rows[145]["bits"] < 4.2
    assert min(rows, key=lambda b: rows[b]["longest_chain"]) in (130, 145, 170) and rows[50]["longest_chain"] > 5 * rows[145]["longest_chain"]


def test_comparisons_grow_slower_than_pairs(spark):
    got = bench.comparisons(spark, (250, 500, 1000))
    assert 1.2 < got["slope_hash"] < 1.85 and all(r["hash"] < r["nested"] for r in got["rows"])


def test_break_even():
    rows = [{"low": 1, "high": 1, "n": n, "speedup": s} for n, s in ((10, 1.2), (20, 0.9), (40, 1.5), (80, 3))]
    assert bench.break_even(rows) == {(1, 1): 40}


def test_sweep_by_d(spark):
    rows = bench.sweep_d(spark, n=200, depths=(2, 6))
    assert rows[0]["lookups"] < rows[1]["lookups"] and rows[0]["visited"] > rows[1]["visited"]


def test_ratios_name_what_time_left_out(spark):
    late = bench.ratios(spark, -1.0)["not_run"]
    assert {"hash_over_nested_r10_10_n100000", "generators", "comparison_slope_hash"} <= set(late) and len(late) == len(set(late)) == 12
