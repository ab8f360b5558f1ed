import random

import pytest

from setcontain.llm import mixing as m

from .util import awkward, docs, prose, words


def test_targets():
    assert m.targets({"a": 100, "b": 100, None: 100}, (5, 2, 1), 3) == pytest.approx({"a": 187.5, "b": 75, None: 37.5})
    got = m.targets({"a": 10, "b": 100, "c": 100}, (5, 2, 1), 3)
    assert got["a"] == 30 and got["b"] == pytest.approx(120) and got["c"] == pytest.approx(60)
    assert m.targets({"a": 0, "b": 0}, (5, 2, 1), 3) == {"a": 0, "b": 0}
    assert m.targets({"b": 1, "B": 1, "é": 1}, (5, 2, 1), 9) == pytest.approx({"B": 15 / 8, "b": 6 / 8, "é": 3 / 8})


def test_knapsack_is_best():
    r = random.Random(1)
    for _ in range(200):
        lengths = r.sample(range(1, 40), r.randint(1, 6))
        counts = [r.randint(0, 3) for _ in lengths]
        budget = r.randint(0, 80)
        take = m.knapsack(lengths, counts, budget)
        reach = {0}
        for n, c in zip(lengths, counts, strict=True):
            reach = {x + k * n for x in reach for k in range(c + 1)}
        assert all(0 <= t <= c for t, c in zip(take, counts, strict=True))
        assert sum(t * n for t, n in zip(take, lengths, strict=True)) == max(x for x in reach if x <= budget)


def test_plan_meets_large_budgets():
    lengths, counts = list(range(1, 400)), [50] * 399
    for budget in (0, 1, 12_345, 1_999_999, sum(n * c for n, c in zip(lengths, counts, strict=True))):
        take = m.plan_counts(lengths, counts, budget)
        assert sum(t * n for t, n in zip(take, lengths, strict=True)) == budget and all(t <= c for t, c in zip(take, counts, strict=True))
    assert m.plan_counts([0, 5], [3, 0], 10) == [0, 0]


def _rows():
    rows = [(i, prose(i, random.Random(i).randint(1, 90)), f"s{i % 3}") for i in range(300)]
    rows += [(1000 + i, prose(5, 30), "s0") for i in range(200)]
    return rows + [(i + 5000 if i is not None else None, t, "odd") for i, t in awkward()] + [(9000, "lonely words", None), (9001, None, "zz")]


def test_mixture(spark):
    rows = _rows()
    got = m.mix(docs(spark, rows).withColumnRenamed("lang", "size_")).collect()
    assert len(got) == len(rows)
    size = {}
    for _, text, source in rows:
        size[source] = size.get(source, 0) + len(words(text))
    goal = m.targets(size, (5, 2, 1), 3)
    taken = {}
    for r in got:
        assert r["source_size"] == size[r["source"]] and r["target"] == pytest.approx(goal[r["source"]]) and 0 <= r["taken"] <= 3 * r["size"] and r["taken"] == r["copies"] * r["size"]
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    for s in ("s0", "s1", "s2"):
        assert abs(taken[s] - goal[s]) <= 1
    again = m.mix(docs(spark, rows)).collect()
    key = lambda r: (str(r["doc_id"]), r["size"], r["taken"])
    assert sorted(map(key, got)) == sorted(map(key, again))
    assert m.mix(docs(spark, [])).count() == 0


def test_documents_keep_their_columns(spark):
    df = docs(spark, _rows())
    got = m.mixed_documents(df)
    assert got.columns == [*df.columns, "mix_copies"] and 0 < got.count() <= len(_rows()) and got.where("mix_copies < 1").count() == 0


def test_rows_that_share_an_id_are_chosen_by_themselves(spark):
    """Null ids and ids that occur in several sources: every row gets its own copies, and the words meet the targets."""
    rows = [(None, prose(i, 20 + i % 7), f"s{i % 3}") for i in range(60)] + [(i % 5, prose(100 + i, 30), f"s{i % 2}") for i in range(60)] + [(7, "same row again", "s2")] * 5
    df = docs(spark, rows).selectExpr("*", "1 AS copies", "2 AS taken", "3 AS bucket", "4 AS place", "5 AS mark")
    got = m.mixed_documents(df).collect()
    one = {(r["doc_id"], r["source"], r["size"], r["copies"]) for r in m.mix(df).collect() if r["copies"]}
    assert {(r["doc_id"], r["source"], len(words(r["text"])), r["mix_copies"]) for r in got} == one
    size, taken = {}, {}
    for _, text, source in rows:
        size[source] = size.get(source, 0) + len(words(text))
    for r in got:
        assert (r["copies"], r["taken"], r["bucket"], r["place"], r["mark"]) == (1, 2, 3, 4, 5)
        taken[r["source"]] = taken.get(r["source"], 0) + r["mix_copies"] * len(words(r["text"]))
    goal = m.targets(size, (5, 2, 1), 3)
    assert all(abs(taken[s] - goal[s]) <= 20 for s in size)


def test_choice_equals_a_plain_version(spark):
    """Whole passes and counts per length from the plan, documents of a length in seeded hash order."""
    from pyspark.sql import functions as F

    rows = _rows()
    df = docs(spark, rows)
    keyed = m.sizes(df).select("*", F.pmod(F.xxhash64(F.lit(m.SEED), "doc_id", "mark"), F.lit(m.BUCKETS)).alias("b"), F.xxhash64(F.lit(m.SEED + 1), "doc_id", "mark").alias("h")).collect()
    totals, classes = {}, {}
    for r in keyed:
        totals[r["source"]] = totals.get(r["source"], 0) + r["size"]
        classes.setdefault(r["source"], {}).setdefault(r["size"], []).append(r)
    goal, want = m.targets(totals, (5, 2, 1), 3), []
    for s, by_size in classes.items():
        n = totals[s]
        whole = min(3, int(goal[s] // n)) if n else 0
        budget = 0 if whole == 3 else min(n, max(0, int(goal[s] - whole * n + 0.5)))
        lengths = sorted(by_size)
        for length, k in zip(lengths, m.plan_counts(lengths, [len(by_size[x]) for x in lengths], budget), strict=True):
            for place, r in enumerate(sorted(by_size[length], key=lambda r: (r["b"], r["h"]))):
                want.append((str(r["doc_id"]), str(s), length, whole + (place < k)))
    assert sorted((str(r["doc_id"]), str(r["source"]), r["size"], r["copies"]) for r in m.mix(df).collect()) == sorted(want)
