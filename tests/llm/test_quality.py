import collections

import numpy as np
import pytest

from setcontain.llm import quality as q

from .util import awkward, docs, prose, words


def brute(text):
    ws = words(text)
    seen, lines, dup = collections.defaultdict(list), set(), 0
    for i in range(len(ws) - 4):
        seen[tuple(ws[i : i + 5])].append(i)
    for line in (text or "").split("\n"):
        if words(line):
            dup += line in lines
            lines.add(line)
    covered = {j for at in seen.values() if len(at) > 1 for i in at for j in range(i, i + 5)}
    return [len(ws), sum(map(len, ws)), sum((text or "").count(c) for c in "#*$%&|<>"), dup, len(covered)]


TEXTS = [t for _, t in awkward()] + ["x y z " * 40, "a b c d e a b c d e", "# $$ | <b>", "same line\nsame line\n \n\n", "a " * 6]


def test_counts_equal_brute_force():
    for text in TEXTS:
        assert q.measure((text or "").encode())[0] == brute(text)


def test_path_lengths():
    rng = np.random.default_rng(0)
    rows = np.r_[rng.normal(0, 1, (500, 3)), [[9, 9, 9]]]
    scores = q.Forest(rows, trees=50, sample=128).scores(rows)
    assert scores.argmax() == 500 and 0 < scores.min() < scores.max() < 1
    assert q.Forest.normal(2) == 1 and q.Forest.normal(256) == pytest.approx(10.24, abs=0.01)
    assert q.Forest(np.zeros((5, 2))).paths(np.zeros((1, 2)))[0] == pytest.approx(q.Forest.normal(5))


def test_threshold_keeps_the_good():
    scores, good = np.r_[np.linspace(0.3, 0.5, 100), [0.7, 0.8]], np.r_[np.ones(100, bool), [False, False]]
    cut = q.calibrate(scores, good, 0.99)
    assert (scores[good] <= cut).mean() >= 0.99 and (scores[~good] > cut).all()
    assert q.calibrate(scores, np.zeros(102, bool), 0.99) == 1.0


def _labelled(spark):
    """Junk is one row in twenty: a forest takes what is rare for an anomaly, and junk that a sixth of all rows share isn't rare."""
    rows = [(i, prose(i, 80)) for i in range(100)] + [(1000 + i, prose(1000 + i, 80)) for i in range(300)] + [(200 + i, " ".join(w + "$$$" for w in prose(500 + i, 80).split())) for i in range(20)]
    labels = spark.createDataFrame([(i, 1) for i in range(0, 100, 2)] + [(200 + i, 0) for i in range(0, 20, 2)] + [(None, 1), (3, None)], "doc_id long, quality int")
    return rows, labels


def test_junk_is_rejected_and_clean_text_kept(spark):
    rows, labels = _labelled(spark)
    got = {r["doc_id"]: r for r in q.assess(docs(spark, rows), labels).collect()}
    assert not any(got[i]["kept"] for i in range(200, 220))
    assert sum(got[i]["kept"] for i in range(100)) >= 97
    kept = q.keep_good_documents(docs(spark, rows), labels)
    assert kept.columns == docs(spark, rows).columns and {r["doc_id"] for r in kept.collect()} == {i for i, r in got.items() if r["kept"]}


def test_forest_decides_and_labels_only_set_the_threshold(spark):
    rows, labels = _labelled(spark)
    df = docs(spark, rows)
    model, other = q.fit(df, labels), q.fit(df, labels.where("doc_id % 4 = 0"))
    same = [np.array_equal(x, y) for a, b in zip(model["forest"]["trees"], other["forest"]["trees"], strict=True) for x, y in zip(a, b, strict=True)]
    assert all(same) and set(model) == {"forest", "cut"}


def test_held_out_labels(spark):
    """Threshold from one half of the labels, precision and recall on the other."""
    folder = "/root/testdata/sf0.1"
    labels = spark.read.parquet(f"{folder}/labels.parquet")
    got = q.assess(spark.read.parquet(f"{folder}/documents.parquet"), labels.where("crc32(cast(doc_id as string)) % 2 = 0"))
    rows = got.join(labels.where("crc32(cast(doc_id as string)) % 2 = 1"), "doc_id").where("not base_failed").select("kept", "quality").collect()
    bad, rejected = sum(r["quality"] == 0 for r in rows), sum(not r["kept"] for r in rows)
    hit = sum(r["quality"] == 0 and not r["kept"] for r in rows)
    assert len(rows) > 1500 and hit >= 0.95 * bad and hit >= 0.9 * rejected


def test_kept_equals_a_plain_version(spark):
    """Every row's verdict by walking the trees one row at a time."""
    rows, labels = _labelled(spark)
    rows += [(5000 + k, t) for k, (_, t) in enumerate(awkward())]
    df = docs(spark, rows)
    model = q.fit(df, labels)

    def path(rates):
        total = 0.0
        for feature, cut, left, value in model["forest"]["trees"]:
            node = 0
            while feature[node] >= 0:
                node = left[node] + (rates[feature[node]] > cut[node])
            total += value[node]
        return total / len(model["forest"]["trees"])

    texts = dict(rows)
    size = model["forest"]["size"]
    for r in q.assess(df, labels).collect():
        counts, rates = q.measure((texts[r["doc_id"]] or "").encode())
        score = 2 ** (-path(rates) / q.Forest.normal(size))
        assert r["anomaly"] == pytest.approx(score) and r["kept"] == (not (counts[0] < 10 or 100 * counts[4] > 20 * counts[0]) and r["anomaly"] <= model["cut"])


def test_awkward_rows(spark):
    rows, labels = _labelled(spark)
    odd = docs(spark, awkward()).withColumnRenamed("lang", "kept").withColumnRenamed("source", "anomaly")
    got = q.assess(odd, labels).collect()
    assert len(got) == len(awkward())
    for r in got:
        text = next((t for i, t in awkward() if i == r["doc_id"]), None)
        assert [r[c] for c in q.COUNTS] == brute(text)
        assert r["base_failed"] == (r["n_words"] < 10 or 100 * r["n_repeat_words"] > 20 * r["n_words"]) and not (r["base_failed"] and r["kept"])
    assert q.assess(docs(spark, []), labels).count() == 0
    none = q.assess(docs(spark, rows), labels.where("false")).collect()
    assert all(r["kept"] == (not r["base_failed"]) for r in none)


def test_query(spark, small):
    got = q.op1_quality(spark, small).toPandas()
    assert list(got.columns[:8]) == ["doc_id", *q.COUNTS, "base_failed", "kept"] and len(got) == 200


def test_every_document_and_label_counts(spark, monkeypatch):
    """Trees draw from the whole table, and each labelled row moves the threshold: no bounded sample stands before either."""
    r = np.random.default_rng(3)
    stats = [(i, 50, 200, 0, 0, 0, [float(x) for x in r.random(3)]) for i in range(3000)]
    rows = spark.createDataFrame(stats, "doc_id long, " + ", ".join(f"{c} long" for c in q.COUNTS) + ", rates array<double>").repartition(7)
    samples = q._samples(rows)
    assert len(samples) == q.TREES and {len(x) for x in samples} == {q.SAMPLE}
    drawn = {tuple(x) for s in samples for x in s}
    assert drawn <= {tuple(x[-1]) for x in stats} and len(drawn) > 2500  # 8,192 draws leave about 65 in 1,000 undrawn
    assert all(np.array_equal(a, b) for a, b in zip(samples, q._samples(rows.repartition(3)), strict=True))
    seen = []
    monkeypatch.setattr(q, "calibrate", lambda scores, good, keep, n: seen.append((n[good].sum(), n[~good].sum())) or 1.0)
    q._fit(rows, spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(2400)], "doc_id long, quality int"), 0.99)
    assert seen == [(1600, 800)]
