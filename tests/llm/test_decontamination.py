import collections

import pytest

from setcontain.llm import decontamination as d

from .util import awkward, docs, prose


def _words(text):
    return (text or "").encode().lower().split()


def _grams(words, n):
    return [tuple(words[i : i + n]) for i in range(len(words) - n + 1)]


def brute(rows, items, least=0.8):
    out = {}
    for item, text in items:
        ws = _words(text)
        if not ws:
            continue
        k = min(5, len(ws))
        want = collections.Counter(_grams(ws, k))
        size = sum(want.values())
        for doc, body in rows:
            grams, best = _grams(_words(body), k), None
            for s in range(len(grams) - size + 1):
                c = sum((collections.Counter(grams[s : s + size]) & want).values())
                if c and (best is None or c > best[0]):
                    best = (c, s)
            if best and best[0] / (2 * size - best[0]) >= least:
                out[doc, item] = (best[1], round(best[0] / (2 * size - best[0]), 9))
    return out


ITEMS = [(1, prose(800, 40)), (2, prose(801, 20)), (3, "Three words only"), (4, None), (5, ""), (6, prose(800, 40)), (7, "aa bb aa bb aa bb aa bb aa bb cc dd ee")]


def _rows():
    one, two = ITEMS[0][1].split(), ITEMS[1][1].split()
    around = lambda seed, mid: prose(seed, 30) + " " + " ".join(mid) + " " + prose(seed + 1, 25)
    rows = [(100, around(1, one)), (101, around(3, [w.upper() for w in two])), (102, around(5, one[:20] + ["CHANGED"] + one[21:])), (103, around(7, one[:2] + ["new"] + one[2:]))]
    rows += [(104, around(9, one[:30])), (105, around(11, one[:10] + ["x"] + one[11:20] + ["y"] + one[21:])), (106, "so three words only here"), (107, " ".join(one)), (108, "aa bb " * 20), (109, ITEMS[6][1])]
    rows += [(110, around(13, two) + " " + " ".join(two)), (111, around(15, one[20:] + one[:20]))]
    return rows + awkward()


def _got(spark, rows, items, **kw):
    bench = spark.createDataFrame(items, "item_id long, text string").selectExpr("*", "1 AS doc_id")
    found = d.contaminated(docs(spark, rows), bench, **kw).collect()
    assert all(r["distance"] <= d.radius_for(0.8) for r in found) and len({(r["doc_id"], r["item_id"]) for r in found}) == len(found)
    return {(r["doc_id"], r["item_id"]): (r["start"], round(r["similarity"], 9)) for r in found}


@pytest.mark.parametrize("limit", [None, 0])
def test_equals_brute_force(spark, monkeypatch, limit):
    if limit is not None:
        monkeypatch.setattr(d, "BROADCAST_ROWS", limit)
    want = brute(_rows(), ITEMS)
    assert _got(spark, _rows(), ITEMS) == want
    assert {(100, 1), (100, 6), (101, 2), (103, 1), (106, 3), (107, 1)} <= set(want) and not {(102, 1), (104, 1)} & set(want)


def test_empty_tables(spark):
    assert _got(spark, [], ITEMS) == {} and _got(spark, _rows(), []) == {} and _got(spark, _rows(), [(1, None), (2, " ")]) == {}


def test_radius():
    assert d.radius_for(0.8) == 62 and d.radius_for(1.0) == 0 and d.radius_for(0.01) <= 255 and d.radius_for(0.8, 64) == 22


def test_clean_documents_stay(spark):
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    df = docs(spark, _rows())
    bad = {doc for doc, _ in brute(_rows(), ITEMS)}
    left = d.drop_contaminated(df, bench)
    assert left.columns == df.columns and sorted(map(str, (r["doc_id"] for r in left.collect()))) == sorted(str(i) for i, _ in _rows() if i not in bad)


def test_no_python_in_the_plan(spark):
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    plan = d.contaminated(docs(spark, _rows()), bench)._jdf.queryExecution().executedPlan().toString()
    assert not any(x in plan for x in ("Python", "Arrow", "Pandas", "Cartesian"))


def test_documents_shorter_than_the_item(spark):
    """An item with its end or start cut off as a whole document: one window, the whole text."""
    item = prose(900, 59).split()
    rows = [(k, " ".join(item[:-k])) for k in range(1, 16)] + [(20 + k, " ".join(item[k:])) for k in range(1, 16)]
    rows += [(50, " ".join(item[:20] + ["x"] + item[20:56])), (51, " ".join(item[:4])), (52, " ".join(item[:-2] + ["more"])), (53, " ".join(item[:-2] + ["a", "few", "more"]))]
    small = [(1, " ".join(item)), (2, "aa bb aa bb aa bb aa bb aa bb aa bb"), (3, "four words in all")]
    rows += [(60, "aa bb aa bb aa bb aa bb aa bb aa"), (61, "aa bb aa bb aa bb"), (62, "four words in")]
    want = dict(brute(rows, small))
    for key, text in small:
        k = min(5, len(_words(text)))
        full = collections.Counter(_grams(_words(text), k))
        for doc, body in rows:
            own = collections.Counter(_grams(_words(body), k))
            if own.total() < full.total() and own and (own & full).total() >= 0.8 * (own | full).total():
                want[doc, key] = (0, round((own & full).total() / (own | full).total(), 9))
    assert {(1, 1), (2, 1), (11, 1), (31, 1), (50, 1), (60, 2)} <= set(want) and not {(12, 1), (32, 1), (51, 1), (61, 2), (62, 3)} & set(want)
    assert _got(spark, rows, small) == want


def test_index_finds_all_within_the_radius(spark):
    """Against all pairs of one length, and far fewer pairs meet than there are."""
    import random

    from pyspark.sql import functions as F

    r = random.Random(4)
    prints = [[r.getrandbits(64) for _ in range(4)] for _ in range(60)]
    near = []
    for i, p in enumerate(prints):
        whole = sum(x << 64 * k for k, x in enumerate(p))
        for b in r.sample(range(256), r.choice([0, 5, 50, 60, 62, 63, 70])):
            whole ^= 1 << b
        near.append((i, [whole >> 64 * k & (2**64 - 1) for k in range(4)]))
    signed = lambda p: [x - (1 << 64) if x >> 63 else x for x in p]
    items = spark.createDataFrame([(i, 30 + i % 2, signed(p)) for i, p in enumerate(prints)], "i_id long, length int, i_print array<long>")
    unique = spark.createDataFrame([(i, 30 + i % 2, signed(p)) for i, p in near], "u_id long, length int, w_print array<long>")
    got = {(x["u_id"], x["i_id"], x["distance"]) for x in d.fingerprint_pairs(unique, items, 62).collect()}
    gap = lambda p, q: sum((x ^ y).bit_count() for x, y in zip(p, q, strict=True))
    want = {(i, j, gap(p, q)) for i, p in near for j, q in enumerate(prints) if i % 2 == j % 2 and gap(p, q) <= 62}
    assert got == want and len(want) > 20
    keys = [set(unique.where(F.col("u_id") == i).select(F.explode(F.expr(d._block_keys("w_print", "length", 3)))).toPandas()["col"]) for i in range(0, 10, 2)]
    far = [set(items.where(F.col("i_id") == j).select(F.explode(F.expr(d._block_keys("i_print", "length", 0)))).toPandas()["col"]) for j in range(10, 60, 2)]
    met = [bool(a & b) for a in keys for b in far]
    assert sum(met) < 0.35 * len(met)


def test_fingerprints_and_bags(spark):
    row = spark.sql(f"SELECT {d._print('a')} AS p, {d._print('b')} AS q, {d._bag('a')} AS x, {d._bag('c')} AS y FROM (SELECT array(1L, 2L, 2L, 3L) AS a, array(3L, 2L, 1L, 2L) AS b, array(2L, 2L, 2L, 3L) AS c)").first()
    assert row["p"] == row["q"] and len(set(row["p"])) == 4 and len(set(row["x"])) == 4 and len(set(row["x"]) & set(row["y"])) == 3


def test_rows_that_share_an_id(spark):
    """Null and repeated ids: only the rows go whose text is contaminated."""
    bench = spark.createDataFrame(ITEMS, "item_id long, text string")
    dirty = prose(1, 30) + " " + ITEMS[0][1]
    df = docs(spark, [(None, dirty), (None, prose(2, 60)), (None, None), (1, prose(3, 60)), (1, dirty), (1, dirty), (2, prose(4, 10))]).selectExpr("*", "1 AS mark", "2 AS bad_doc")
    left = d.drop_contaminated(df, bench)
    assert left.columns == df.columns and sorted(str((r["doc_id"], r["text"] == dirty)) for r in left.collect()) == sorted(map(str, [(None, False), (None, False), (1, False), (2, False)]))
    assert sorted((str(r["doc_id"]), r["item_id"]) for r in d.contaminated(df, bench).collect()) == [("1", 1), ("1", 6), ("None", 1), ("None", 6)]
