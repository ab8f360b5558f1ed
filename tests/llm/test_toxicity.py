import zlib

from setcontain.llm import toxicity as t

from .util import awkward, docs, prose


def test_folding():
    assert t.folded("You M0r0n! $tupid, idіоt (с) 2024") == " you moron stupid idiot c "
    assert t.folded("") == "  " or t.folded("") == " "
    assert t.folded("ｆｕｌｌ width") == " full width "


def test_lexicon_counts_places_once_and_spares_exceptions():
    lex = t.Lexicon({" moron ": 3.0, " moro": 2.0, " scum ": 4.0}, [" pond scum "])
    total, density, top = lex.features(" a moron b ")
    assert (total, top) == (3.0, 3.0) and density == 100.0
    assert lex.features(" the pond scum grows ") == (0.0, 0.0, 0.0)
    assert lex.features(" pond scum scum ")[0] == 4.0
    assert lex.features(" morose ")[0] == 2.0 and t.Lexicon({}, []).features(" x ") == (0.0, 0.0, 0.0)


def _corpus():
    bad = ["vilewort", "grubnak", "m0ldhead", "scrumble"]
    rows, toxic = [], {}
    for i in range(400):
        words = prose(i, 40).split()
        toxic[i] = int(i % 5 == 0)
        if toxic[i]:
            word = bad[i // 5 % 4]
            words.insert(i % 30, word if i % 2 else word.replace("o", "0").upper())
        rows.append((i, " ".join(words)))
    return rows, toxic


def test_held_out_accuracy(spark):
    rows, toxic = _corpus()
    labels = spark.createDataFrame([*toxic.items(), (None, 1), (3, None)], "doc_id long, toxic int")
    got = t.score_documents(docs(spark, rows + [(1000 + i or 0, x) for i, x in awkward() if i is not None] + [(None, "x")]).withColumnRenamed("lang", "score"), labels).collect()
    assert len(got) == len(rows) + len(awkward())
    for r in got:
        i = r["doc_id"]
        assert r["held_out"] == (i is not None and zlib.crc32(str(i).encode()) % 4 == 2) and 0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.3)
    held = [r for r in got if r["held_out"] and r["doc_id"] in toxic]
    assert len(held) > 60 and [r["doc_id"] for r in held if r["predicted"] != toxic[r["doc_id"]]] == []


def test_scores_equal_a_plain_version(spark):
    """Entries looked for one by one instead of by the automaton."""
    import math

    rows, toxic = _corpus()
    rows = rows + [(5000 + k, x) for k, (_, x) in enumerate(awkward())] + [(6000, "the vilewort grows"), (6001, "vilewort " * 3000)]
    labels = spark.createDataFrame(list(toxic.items()), "doc_id long, toxic int")
    state = t.learn(docs(spark, rows), labels)
    texts = dict(rows)
    assert state["entries"] and state["calibration"]

    def plain(text):
        text = t.folded(text or "")
        places = lambda x: {i for i in range(len(text)) if text.startswith(x, i)}
        spared = {k for e in state["exceptions"] for i in places(e) for k in range(i, i + len(e) - 1)}
        hits = {}
        for e, w in state["entries"].items():
            for i in places(e):
                if i not in spared:
                    hits[i] = max(w, hits.get(i, 0))
        total = sum(hits.values())
        x = [math.log1p(total), math.log1p(100 * total / max(text.count(" ") - 1, 1)), max(hits.values(), default=0) / 4, 1]
        return 1 / (1 + math.exp(-sum(a * b for a, b in zip(x, state["calibration"], strict=True))))

    chosen = [r for r in t.score_documents(docs(spark, rows), labels).collect() if r["doc_id"] % 7 == 0 or r["doc_id"] >= 5000 and len(texts[r["doc_id"]] or "") < 50_000]
    assert len(chosen) > 60
    for r in chosen:
        assert abs(r["score"] - plain(texts[r["doc_id"]])) < 1e-9


def test_scores_do_not_read_held_out_labels(spark):
    rows, toxic = _corpus()
    flipped = {i: y if zlib.crc32(str(i).encode()) % 4 != 2 else 1 - y for i, y in toxic.items()}
    a, b = ({r["doc_id"]: r["score"] for r in t.score_documents(docs(spark, rows), spark.createDataFrame(list(x.items()), "doc_id long, toxic int")).collect()} for x in (toxic, flipped))
    assert a == b


def test_no_labels_and_empty(spark):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    got = t.score_documents(docs(spark, awkward()), none).collect()
    assert len(got) == len(awkward()) and all(r["score"] == 0 and r["predicted"] == 0 for r in got)
    rows, toxic = _corpus()
    assert t.score_documents(docs(spark, []), spark.createDataFrame(list(toxic.items()), "doc_id long, toxic int")).count() == 0


def test_real_labels(spark):
    folder = "/root/testdata/sf0.01"
    truth = {r["doc_id"]: r["toxic"] for r in spark.read.parquet(f"{folder}/labels.parquet").collect()}
    got = [r for r in t.op9_toxicity(spark, folder).collect() if r["held_out"] and r["doc_id"] in truth]
    hits = sum(r["predicted"] == truth[r["doc_id"]] for r in got)
    assert hits >= 0.85 * len(got)
