"""Quality rules: an isolation forest over rule statistics.

Every document gets counts by fixed rules and rates made of them: signs a word, distinct words and the most frequent word against what the length leads one to expect
(repeated passages have a rule of their own, the base rule).  Trees are random splits of small
samples of the documents that pass the base rule; a document that they isolate on short paths is an anomaly.

The forest grows without labels: each tree on the `SAMPLE` documents that its own hash order puts first among all that pass the base rule. All
labelled rows only set the threshold: the score, in steps of 1 / `STEPS`, that keeps at least ``keep_good`` of the good ones and best separates the bad ones.
Counts, statistics and scores cover every document and whole texts.

Defined results: null or empty text has no words, so it fails the base rule; rows with null doc_id are scored like others; no labelled rows, none of them good, or
no documents that pass the base rule: only base rules decide; labels of one doc_id that differ count as the lowest, and of its texts the one whose statistics come first is judged; repeated rows get equal
results; empty table, no rows; other columns are ignored by :func:`assess` and kept by :func:`keep_good_documents`.
"""

from __future__ import annotations

import itertools
import math
from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import batch, bytes_of, slices, staged, table

TREES, SAMPLE, SEED = 128, 64, 7
#: Steps of the threshold between 0 and 1.
STEPS = 1 << 14
_SYMBOLS = b"#*$%&|<>"
_NOT_SYMBOL = bytes(set(range(256)) - set(_SYMBOLS))
_CONT = bytes(range(0x80, 0xC0))
_SPACES = b" \t\n\r\x0b\x0c"

COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
RATES = ["symbol_rate", "distinct_rate", "top_word_rate"]


def repeated_words(ids: np.ndarray, width: int = 5) -> int:
    """Words inside ``width``-word windows that occur twice or more; exact: windows are compared by names of names."""
    n = len(ids)
    if n <= width:
        return 0
    # Names of triples, then of two triples that share a word: equal pairs are equal windows of five.
    base = int(ids.max()) + 1
    _, pair = np.unique(ids[:-1] * base + ids[1:], return_inverse=True)
    _, triple = np.unique(pair[:-1] * base + ids[2:], return_inverse=True)
    _, window = np.unique(triple[:-2] * (int(triple.max()) + 1) + triple[2:], return_inverse=True)
    if len(window) != n - width + 1:
        raise ValueError("windows of five words only")
    twice = np.bincount(window)[window] > 1
    if not twice.any():
        return 0
    edge = np.zeros(n + 1, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + width, -1)
    return int((np.cumsum(edge)[:n] > 0).sum())


def measure(text: bytes) -> tuple[list[int], list[float]]:
    """Counts and rates of one text."""
    words = text.split()
    n = len(words)
    glyphs = len(text.translate(None, _CONT))
    spaces = sum(text.count(c.to_bytes()) for c in _SPACES)
    chars = glyphs - spaces
    symbols = len(text.translate(None, _NOT_SYMBOL))
    seen, dup_lines = set(), 0
    for line in text.split(b"\n"):
        if line.strip(_SPACES):
            dup_lines += line in seen
            seen.add(line)
    ids: defaultdict = defaultdict(itertools.count().__next__)
    coded = np.fromiter((ids[w] for w in words), np.int64, n)
    repeat = repeated_words(coded)
    m = max(n, 1)
    top = int(np.bincount(coded).max()) if n else 0
    # Long texts repeat their words more; the distinct share is taken against what the length leads one to expect.
    distinct = len(ids) / m ** 0.85
    rates = [symbols / m, distinct, top / m**0.9]
    return [n, chars, symbols, dup_lines, repeat], rates


def statistics(docs: DataFrame) -> DataFrame:
    """doc_id, the counts, rates (array of double) for every row."""
    schema = pa.schema([("doc_id", pa.int64())] + [(c, pa.int64()) for c in COUNTS] + [("rates", pa.list_(pa.float64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            counts, rates = zip(*map(measure, bytes_of(b.column(1))), strict=True)
            yield batch(schema, b.column(0).cast(pa.int64()), *map(list, zip(*counts, strict=True)), list(rates))

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", rates array<double>")


class Forest:
    """Isolation trees as arrays; ``paths`` gives the mean path length of each row."""

    def __init__(self, rows: np.ndarray, trees: int = TREES, sample: int = SAMPLE, seed: int = SEED):
        rng = np.random.default_rng(seed)
        size = min(sample, len(rows))
        self._plant((rows[rng.choice(len(rows), size, replace=False)] for _ in range(trees)), size, rng)

    def _plant(self, samples, size: int, rng) -> None:
        self.size = size
        self.depth = max(1, math.ceil(math.log2(max(2, size))))
        self.trees = [self._grow(rows, rng) for rows in samples]

    @classmethod
    def on(cls, samples: list[np.ndarray], seed: int = SEED) -> Forest:
        """A tree for each of the samples, which have one size."""
        out = cls.__new__(cls)
        out._plant(samples, len(samples[0]), np.random.default_rng(seed))
        return out

    @classmethod
    def of(cls, state: dict) -> Forest:
        """From ``vars()`` of another: plain arrays travel to executors."""
        out = cls.__new__(cls)
        out.__dict__.update(state)
        return out

    @staticmethod
    def normal(n: int) -> float:
        """Mean path length of an unsuccessful search in a tree of n points."""
        return 0.0 if n < 2 else 1.0 if n == 2 else 2 * (math.log(n - 1) + 0.5772156649015329) - 2 * (n - 1) / n

    def _grow(self, rows: np.ndarray, rng) -> tuple[np.ndarray, ...]:
        feature, cut, left, value = [], [], [], []
        work = [(rows, 0)]
        place = 0
        while place < len(work):
            part, depth = work[place]
            low, high = part.min(0), part.max(0)
            open_ = np.flatnonzero(high > low)
            if depth >= self.depth or len(part) < 2 or not len(open_):
                feature.append(-1), cut.append(0.0), left.append(0), value.append(depth + self.normal(len(part)))
            else:
                f = int(rng.choice(open_))
                at = float(rng.uniform(low[f], high[f]))
                feature.append(f), cut.append(at), left.append(len(work)), value.append(0.0)
                work += [(part[part[:, f] <= at], depth + 1), (part[part[:, f] > at], depth + 1)]
            place += 1
        return np.array(feature), np.array(cut), np.array(left), np.array(value)

    def paths(self, rows: np.ndarray) -> np.ndarray:
        total = np.zeros(len(rows))
        every = np.arange(len(rows))
        for feature, cut, left, value in self.trees:
            node = np.zeros(len(rows), np.int64)
            for _ in range(self.depth):
                f = feature[node]
                inner = f >= 0
                go = rows[every, np.maximum(f, 0)] > cut[node]
                node = np.where(inner, left[node] + go, node)
            total += value[node]
        return total / len(self.trees)

    def scores(self, rows: np.ndarray) -> np.ndarray:
        """0 to 1; near 1: isolated early."""
        return 2.0 ** (-self.paths(rows) / max(self.normal(self.size), 1.0)) if len(rows) else np.zeros(0)


def base_failed(n_words, n_repeat):
    return (n_words < 10) | (100 * n_repeat > 20 * n_words)


def calibrate(scores: np.ndarray, good: np.ndarray, keep_good: float, n: np.ndarray | None = None) -> float:
    """Threshold with the best difference of reject rates among those that keep ``keep_good`` of the good rows; ``n``: rows of each score."""
    n = np.ones(len(scores), np.int64) if n is None else n
    if not n[good].sum():
        return 1.0
    cuts, at = np.unique(scores, return_inverse=True)
    kept = [np.cumsum(np.bincount(at[rows], n[rows], len(cuts))) for rows in (good, ~good)]
    share = kept[0] / kept[0][-1]
    fine = kept[0] >= math.floor(keep_good * (kept[0][-1] - 1)) + 1  # the lower of the two rows at the quantile
    if not kept[1][-1]:
        return float(cuts[np.argmax(fine)])
    gain = np.where(fine, share - kept[1] / kept[1][-1], -np.inf)
    return float(cuts[int(np.argmax(gain))])


def _samples(rows: DataFrame) -> list[np.ndarray]:
    """For each tree the rates of the first `SAMPLE` rows, in an order by hash of its own, of all that pass the base rule."""
    fine = rows.where(~base_failed(F.col("n_words"), F.col("n_repeat_words"))).select(F.xxhash64(F.lit(SEED), "doc_id", "rates").alias("h"), "rates")
    schema = pa.schema([("tree", pa.int32()), ("place", pa.int64()), ("rates", pa.list_(pa.float64()))])

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = [(np.zeros(0, np.uint64), np.zeros((0, len(RATES)))) for _ in range(TREES)]
        for b in batches:
            if not b.num_rows:
                continue
            h = b.column(0).to_numpy(zero_copy_only=False).view(np.uint64)
            rates = np.array(b.column(1).to_pylist())
            for tree in range(TREES):
                # A finalizer of 64-bit mixing: every tree has its own permutation of the hashes.
                x = h + np.uint64((tree + 1) * 0x9E3779B97F4A7C15 % (1 << 64))
                x = (x ^ x >> np.uint64(30)) * np.uint64(0xBF58476D1CE4E5B9)
                x = (x ^ x >> np.uint64(27)) * np.uint64(0x94D049BB133111EB)
                x ^= x >> np.uint64(31)
                keys, values = np.r_[held[tree][0], x], np.r_[held[tree][1], rates]
                at = np.argpartition(keys, SAMPLE - 1)[:SAMPLE] if len(keys) > SAMPLE else slice(None)
                held[tree] = keys[at], values[at]
        for tree, (keys, values) in enumerate(held):
            if len(keys):
                yield batch(schema, [tree] * len(keys), (keys >> np.uint64(1)).astype(np.int64), values.tolist())

    near = fine.mapInArrow(first, "tree int, place long, rates array<double>")
    order = Window.partitionBy("tree").orderBy("place", "rates")
    got = near.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= SAMPLE).toPandas().sort_values(["tree", "rank"])
    return [np.stack(g["rates"].to_numpy()) for _, g in got.groupby("tree")]


def fit(docs: DataFrame, labels: DataFrame, keep_good: float = 0.99) -> dict | None:
    """Forest from all documents, threshold from all labelled ones; None where either lacks."""
    return _fit(staged(statistics(docs), "quality-statistics"), labels, keep_good)


def _fit(rows: DataFrame, labels: DataFrame, keep_good: float) -> dict | None:
    """As :func:`fit`, from the documents' statistics."""
    samples = _samples(rows)
    if not samples:
        return None
    forest = vars(Forest.on(samples))
    marks = labels.where("doc_id is not null and quality is not null").groupBy(F.col("doc_id").alias("l_doc")).agg((F.min("quality") > 0).alias("good"))
    first = rows.join(marks, F.col("doc_id") == F.col("l_doc")).groupBy("doc_id", "good").agg(F.min(F.struct(*COUNTS, "rates")).alias("s")).select("good", "s.*")
    fine = first.where(~base_failed(F.col("n_words"), F.col("n_repeat_words"))).select("good", "rates")
    shared = rows.sparkSession.sparkContext.broadcast(forest)
    schema = pa.schema([("good", pa.bool_()), ("step", pa.int32())])

    def steps(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                score = Forest.of(shared.value).scores(np.array(b.column(1).to_pylist()))
                yield batch(schema, b.column(0), np.ceil(score * STEPS).astype(np.int32))

    found = fine.mapInArrow(steps, "good boolean, step int").groupBy("good", "step").agg(F.count("*").alias("n")).toPandas()
    good, n = found["good"].to_numpy(bool), found["n"].to_numpy(np.int64)
    if n[good].sum() < 2:
        return None
    return {"forest": forest, "cut": calibrate(found["step"].to_numpy() / STEPS, good, keep_good, n)}


def _verdict(model: dict | None, counts: np.ndarray, rates: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """base_failed, anomaly score and kept by counts and rates."""
    failed = base_failed(counts[:, 0], counts[:, 4])
    score = Forest.of(model["forest"]).scores(rates) if model else np.zeros(len(counts))
    return failed, score, ~failed & (score <= (model["cut"] if model else 1.0))


def judge(model: dict | None, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Counts, base_failed, anomaly score and kept of each text."""
    counts, rates = (np.array(x) for x in zip(*map(measure, texts), strict=True))
    return counts, *_verdict(model, counts, rates)


def assess(docs: DataFrame, labels: DataFrame, keep_good: float = 0.99) -> DataFrame:
    """doc_id, counts, base_failed, kept, anomaly (score) for every row of ``docs``; texts are measured once."""
    rows = staged(statistics(docs), "quality-statistics")
    model = docs.sparkSession.sparkContext.broadcast(_fit(rows, labels, keep_good))
    spec = "doc_id long, " + ", ".join(f"{c} long" for c in COUNTS) + ", base_failed boolean, kept boolean, anomaly double"
    schema = pa.schema([("doc_id", pa.int64())] + [(c, pa.int64()) for c in COUNTS] + [("base_failed", pa.bool_()), ("kept", pa.bool_()), ("anomaly", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                counts = np.stack([b.column(1 + i).to_numpy(zero_copy_only=False) for i in range(len(COUNTS))], 1)
                failed, score, kept = _verdict(model.value, counts, np.array(b.column(1 + len(COUNTS)).to_pylist()))
                yield batch(schema, *(b.column(i) for i in range(1 + len(COUNTS))), pa.array(failed), pa.array(kept), pa.array(score))

    return rows.mapInArrow(run, spec)


def keep_good_documents(docs: DataFrame, labels: DataFrame, keep_good: float = 0.99) -> DataFrame:
    """The documents, all columns, without those that the rules reject; rows without doc_id are judged by text too."""
    model = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, keep_good))
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, place):
            yield b.filter(pa.array(judge(model.value, bytes_of(b.column(place)))[3]))

    return docs.mapInArrow(run, docs.schema)


def op1_quality(spark, sf_dir: str) -> DataFrame:
    return assess(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))
