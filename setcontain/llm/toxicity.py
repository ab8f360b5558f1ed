"""Toxicity by a weighted lexicon.

Texts are folded first: lower case, look-alike letters of other scripts and digits or signs in place of letters become Latin letters, everything
else becomes a space.  One Aho-Corasick automaton then finds all entries: whole words, word beginnings, and exception phrases,
inside which hits don't count.  Weights are smoothed log odds of document frequencies, counted over
all training labels; an entry's hits count once with the largest weight at a place.  The score is a logistic function of the
sum, the sum over the length, and the largest weight, calibrated on at most `CALIBRATION_ROWS` training rows (bounded sample by hash order).

Defined results: null text is empty, and an empty text gets the score of a text without hits; null doc_id is scored and counts as held out = false; no
training labels: score 0; labels with null doc_id or toxic are ignored; repeated rows get equal scores; empty table, no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, checked_broadcast, slices, staged, table

#: Entries of the lexicon and of its exceptions beyond which the job stops instead of dropping any (about 100 bytes each are broadcast), and rows for the calibration.
MAX_ENTRIES, MAX_EXCEPTIONS, CALIBRATION_ROWS = 200_000, 200_000, 20_000
#: Rows of (doc_id, toxic) that may be broadcast to the texts: 24 bytes each.
BROADCAST_ROWS = 1_000_000
MIN_DOCS, MIN_LOG_ODDS = 3, 2.0
#: Of the logarithm of the number of units, how much an entry's likelihood ratio must reach.
CAUTION = 0.6
PREFIXES = (4, 5, 6)
SEED = 11

# Letters that look like Latin ones, and signs that stand for letters.
_LOOKS = {"а": "a", "е": "e", "о": "o", "р": "p", "с": "c", "у": "y", "х": "x", "і": "i", "ј": "j", "ѕ": "s", "ԁ": "d", "һ": "h", "к": "k", "м": "m", "т": "t", "в": "b", "н": "h", "α": "a", "β": "b", "ε": "e", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "ı": "i"}
_SIGNS = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "8": "b", "@": "a", "$": "s", "!": "i"}


_EDGE = "\"'.,;:?()[]{}*#%&|<>-_=+/~^`"


class _Folding(dict):
    """Translation table that fills itself: a letter stays (lower case), what is none becomes a space."""

    def __missing__(self, code: int):
        c = chr(code).lower()
        c = _LOOKS.get(c, c)
        if 0xFF01 <= code <= 0xFF5E:  # full-width forms
            c = chr(code - 0xFEE0).lower()
        self[code] = out = _SIGNS.get(c, c if c.isalpha() else " ")
        return out


_FOLD = _Folding()


def folded(text: str) -> str:
    """Words separated by single spaces, with one space at either end.  A sign at a word's end is punctuation."""
    out = []
    for w in text.split():
        core = w if w.isalpha() else w.lstrip(_EDGE).rstrip(_EDGE + "!$@")
        if core and not core.isdigit():
            out.append(core)
    return " " + " ".join(" ".join(out).translate(_FOLD).split()) + " "


def units(words: list[str]) -> set[str]:
    """Whole words and word beginnings, marked by spaces as the automaton finds them."""
    out = set()
    for w in set(words):
        out.add(f" {w} ")
        out.update(f" {w[:k]}" for k in PREFIXES if len(w) > k)
    return out


def _labelled(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, text, toxic of training rows."""
    marks = labels.where("doc_id is not null and toxic is not null").where(F.crc32(F.col("doc_id").cast("string")) % 4 != 2).groupBy(F.col("doc_id").alias("l_doc")).agg(F.max("toxic").alias("toxic"))
    marks = checked_broadcast(staged(marks, "tox-labels"), BROADCAST_ROWS)
    return docs.select("doc_id", "text").join(marks, F.col("doc_id") == F.col("l_doc")).select("doc_id", "text", "toxic")


def _frequencies(rows: DataFrame, of) -> DataFrame:
    """unit, n0, n1: documents of either label that hold it; counted per task before the shuffle."""
    schema = pa.schema([("unit", pa.string()), ("n0", pa.int64()), ("n1", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = (Counter(), Counter())

        def flush():
            keys = list(counts[0].keys() | counts[1].keys())
            out = batch(schema, keys, [counts[0][k] for k in keys], [counts[1][k] for k in keys])
            counts[0].clear(), counts[1].clear()
            return out

        for b in slices(batches):
            for text, toxic in zip(b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
                counts[int(toxic > 0)].update(of(folded(text or "")))
            if len(counts[0]) + len(counts[1]) > 200_000:
                yield flush()
        yield flush()

    return rows.mapInArrow(run, "unit string, n0 long, n1 long").groupBy("unit").agg(F.sum("n0").alias("n0"), F.sum("n1").alias("n1"))


class Lexicon:
    """Automaton over entries (weight) and exception phrases (weight None)."""

    def __init__(self, entries: dict[str, float], exceptions: list[str]):
        self.found = ahocorasick.Automaton()
        for e, w in entries.items():
            self.found.add_word(e, (len(e), w))
        for e in exceptions:
            self.found.add_word(e, (len(e), None))
        self.empty = not entries
        if not self.empty:
            self.found.make_automaton()

    def features(self, text: str) -> tuple[float, float, float]:
        """Sum of weights, sum per hundred words, largest weight."""
        if self.empty:
            return 0.0, 0.0, 0.0
        hits: dict[int, float] = {}
        spared = []
        for end, (size, weight) in self.found.iter(text):
            start = end - size + 1
            if weight is None:
                spared.append((start, end))
            else:
                hits[start] = max(weight, hits.get(start, 0.0))
        if spared:
            hits = {s: w for s, w in hits.items() if not any(a <= s < b for a, b in spared)}
        total = sum(hits.values())
        return total, 100 * total / max(text.count(" ") - 1, 1), max(hits.values(), default=0.0)


def _surprise(of: str, other: str, n_of: int, n_other: int):
    """Log likelihood ratio of a unit's documents lying with one label as they do, against lying as all documents do.

    Held against the logarithm of the number of units: of so many, some lie oddly by chance.
    """
    a, b = F.col(of).cast("double"), F.col(other).cast("double")
    share = n_of / (n_of + n_other)
    part = lambda x, p: F.when(x > 0, x * F.log(x / ((a + b) * p))).otherwise(0.0) if p > 0 else F.lit(0.0)
    return part(a, share) + part(b, 1 - share)


def learn(docs: DataFrame, labels: DataFrame) -> dict:
    """Entries with weights, exceptions and the calibration."""
    rows = staged(_labelled(docs, labels), "tox-training")
    sizes = {r["bad"]: r["n"] for r in rows.groupBy((F.col("toxic") > 0).alias("bad")).agg(F.count("*").alias("n")).collect()}
    n0, n1 = sizes.get(False, 0), sizes.get(True, 0)
    if not n1:
        return {"entries": {}, "exceptions": [], "calibration": None}
    odds = F.log((F.col("n1") + 0.5) / (n1 + 1)) - F.log((F.col("n0") + 0.5) / (n0 + 1))
    seen = staged(_frequencies(rows, lambda t: units(t.split())), "tox-units")
    enough = CAUTION * math.log(max(seen.count(), 1))
    kept = seen.where((F.col("n1") >= MIN_DOCS) & (_surprise("n1", "n0", n1, n0) >= enough)).withColumn("weight", odds).where(F.col("weight") >= MIN_LOG_ODDS)
    entries = {r["unit"]: r["weight"] for r in _all(kept.select("unit", "weight"), MAX_ENTRIES)}
    # A phrase is an exception if its documents are harmless clearly more often than all are.
    spare = F.log((F.col("n0") + 0.5) / (n0 + 1)) - F.log((F.col("n1") + 0.5) / (n1 + 1))
    found = _frequencies(rows, _Phrases(entries)).where((F.col("n0") >= MIN_DOCS) & (_surprise("n0", "n1", n0, n1) >= enough)).where(spare >= MIN_LOG_ODDS)
    exceptions = sorted(r["unit"] for r in _all(found.select("unit"), MAX_EXCEPTIONS))
    state = {"entries": entries, "exceptions": exceptions, "calibration": None}
    share = max(1, (n0 + n1) // CALIBRATION_ROWS)
    sample = rows.where(F.pmod(F.xxhash64(F.lit(SEED), "doc_id", "text"), F.lit(share)) == 0)
    names = ["doc_id", "toxic", "total", "density", "top"]
    points = _features(sample, state, keep=True).orderBy(F.xxhash64(F.lit(SEED), *names), *names).limit(CALIBRATION_ROWS).toPandas()
    state["calibration"] = logistic(points[["total", "density", "top"]].to_numpy(), points["toxic"].to_numpy() > 0)
    return state


def _all(rows: DataFrame, most: int) -> list:
    """All rows; more than so many stop the job."""
    got = rows.limit(most + 1).collect()
    if len(got) > most:
        raise ValueError(f"more than {most} entries")
    return got


class _Phrases:
    """Word pairs and triples around lexicon hits; builds its automaton where it runs."""

    def __init__(self, entries: dict[str, float]):
        self.entries, self.lexicon = entries, None

    def __call__(self, text: str) -> set[str]:
        if self.lexicon is None:
            self.lexicon = Lexicon(self.entries, [])
        out: set[str] = set()
        if self.lexicon.empty:
            return out
        for end, (size, _) in self.lexicon.found.iter(text):
            start = end - size + 1
            stop = text.index(" ", start + 1) + 1
            before = text.rfind(" ", 0, start) if start else -1
            after = text.find(" ", stop)
            out.update([text[before:stop]] if before >= 0 else [])
            out.update([text[start : after + 1]] if after >= 0 else [])
            out.update([text[before : after + 1]] if before >= 0 and after >= 0 else [])
        return out


def _scaled(x: np.ndarray) -> np.ndarray:
    return np.column_stack([np.log1p(x[:, 0]), np.log1p(x[:, 1]), x[:, 2] / 4, np.ones(len(x))])


def logistic(x: np.ndarray, y: np.ndarray, steps: int = 60, ridge: float = 1e-2) -> list[float]:
    """Weights by Newton's method with a small ridge."""
    z, w = _scaled(x), np.zeros(4)
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        grad = z.T @ (p - y) + ridge * w
        step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + ridge * np.eye(4), grad)
        w -= step
        if np.abs(step).max() < 1e-9:
            break
    return w.tolist()


def _features(rows: DataFrame, state: dict, keep: bool = False) -> DataFrame:
    names = ["doc_id"] + ["toxic"] * keep + ["total", "density", "top"]
    schema = pa.schema([("doc_id", pa.int64())] + [("toxic", pa.int32())] * keep + [(n, pa.float64()) for n in ("total", "density", "top")])
    shared = rows.sparkSession.sparkContext.broadcast(state)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon = Lexicon(shared.value["entries"], shared.value["exceptions"])
        for b in slices(batches):
            found = np.array([lexicon.features(folded(t or "")) for t in b.column(1).to_pylist()])
            yield batch(schema, b.column(0).cast(pa.int64()), *([b.column(2).cast(pa.int32())] if keep else []), *(pa.array(found[:, i]) for i in range(3)))

    return rows.mapInArrow(run, ", ".join(f"{n} {'long' if n == 'doc_id' else 'int' if n == 'toxic' else 'double'}" for n in names))


def score_documents(docs: DataFrame, labels: DataFrame, threshold: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every row of ``docs``."""
    state = learn(docs, labels)
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 4 == 2, F.lit(False))
    rows = _features(docs.select("doc_id", "text"), state)
    if state["calibration"] is None:
        score = F.lit(0.0)
    else:
        a, b, c, d = (F.lit(float(w)) for w in state["calibration"])
        score = 1 / (1 + F.exp(-(a * F.log1p("total") + b * F.log1p("density") + c * F.col("top") / 4 + d)))
    return rows.select("doc_id", held.alias("held_out"), score.alias("score")).withColumn("predicted", (F.col("score") >= threshold).cast("int"))


def op9_toxicity(spark, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
