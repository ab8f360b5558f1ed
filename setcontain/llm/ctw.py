"""Language-model scores by context-tree weighting over binary-decomposed bytes.

A text is lower-cased (A-Z) and its UTF-8 bytes, ended by one end byte, are coded bit by bit, most significant first.  A
context is the `DEPTH` bytes before; at every depth from none to all of them there is a node for each of the 255 bit prefixes of the next byte.  A node's
Krichevsky-Trofimov estimate and the product of its children are mixed half and half at all depths, which gives each bit's probability.

What the model holds grows with the corpus, so it is a table and never a broadcast:

1. Texts are dealt into chunks of about `CHUNK` bytes where they lie.  Each chunk is staged with its distinct grams (context and next byte in one long,
   the nearest byte highest, so that a subtree is a range) and how often its training texts have them.
2. Grams are added up over all chunks and brought together by the `SPLIT` nearest bytes; each such subtree has at most 256^(DEPTH - SPLIT + 1) grams whatever
   the corpus.  It is weighted bottom-up and mixed top-down, depth by depth, in arrays.
3. The subtrees' roots are added up to the nodes of the `SPLIT` upper depths: at most 256^(SPLIT - 1) x 255 rows at the deepest, a proven bound, which the driver
   weights and broadcasts.  Grams get their final log probability.
4. Each chunk asks for the grams it holds, once each, and adds them up over its texts.

The base score is a unigram model with add-one smoothing over words.  Its vocabulary grows with the corpus too, so only
its `HEAD_WORDS` most frequent words are broadcast; the other words of a text meet their counts in a shuffled join.

Defined results: null text is empty; an empty text has the end token and the end byte; null doc_id counts as training (no remainder is 2);
repeated rows are counted and scored separately; no training rows: every bit has probability one half, base counts 0; empty table, no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, bytes_of, discard, slices, staged, table

#: Context bytes, and the nearest of them by which subtrees are dealt out.
DEPTH, SPLIT, END = 5, 3, 0xFF
#: Bytes of text in a chunk, bytes coded at once, grams of whole subtrees weighted at once.
CHUNK, PIECE, GROUP = 32 << 20, 1 << 20, 200_000
HEAD_WORDS = 100_000
#: The end token: no word holds a space.
END_TOKEN = b" "
_FLUSH = 250_000


def grams(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """One gram for each coded byte of the texts, and where each text's begin; before a text stand line ends."""
    start = b"\n" * DEPTH
    data = np.frombuffer(b"".join(x for t in texts for x in (start, t, bytes([END]))), np.uint8).astype(np.int64)
    n = len(data) - DEPTH
    out = data[DEPTH - 1 : DEPTH - 1 + n].copy()
    for back in range(2, DEPTH + 1):
        out <<= 8
        out |= data[DEPTH - back : DEPTH - back + n]
    out <<= 8
    out |= data[DEPTH:]
    sizes = np.array([len(t) + 1 for t in texts], np.int64)
    begins = np.cumsum(sizes) - sizes
    # What lies at the line ends before the second and later texts is none of theirs.
    keep = np.ones(n, bool)
    for back in range(1, DEPTH + 1):
        keep[begins[1:] + np.arange(1, len(texts)) * DEPTH - back] = False
    return out[keep], begins


class Lookup:
    """Numbers of keys that are all known: keys in the order of a hash, and where each hash begins."""

    def __init__(self, keys: np.ndarray, values: np.ndarray):
        self.shift = np.uint64(64 - min(24, max(1, len(keys).bit_length() + 2)))
        hashed = self._hash(keys)
        order = np.argsort(hashed, kind="stable")
        self.keys, self.values = keys[order], values[order]
        self.begin = np.searchsorted(hashed[order], np.arange(1 << (64 - int(self.shift))))

    def _hash(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.view(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)

    def __getitem__(self, keys: np.ndarray) -> np.ndarray:
        at = self.begin[self._hash(keys)]
        far = np.flatnonzero(self.keys[at] != keys)
        while len(far):
            at[far] += 1
            far = far[self.keys[at[far]] != keys[far]]
        return self.values[at]


def _pieces(texts: list[bytes]) -> Iterator[list[bytes]]:
    """Texts in lists of about `PIECE` bytes."""
    held, size = [], 0
    for t in texts:
        held.append(t)
        size += len(t)
        if size >= PIECE:
            yield held
            held, size = [], 0
    if held:
        yield held


def _add_up(keys: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, ascending, with the sums of their counts."""
    order = np.argsort(keys, kind="stable")
    keys, n = keys[order], n[order]
    head = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]])
    return keys[head], np.add.reduceat(n, head)


_CHUNKS = "chunk long, doc_id long, text binary, grams array<long>, counts array<long>"
_CHUNK_SCHEMA = pa.schema([("chunk", pa.int64()), ("doc_id", pa.int64()), ("text", pa.binary()), ("grams", pa.list_(pa.int64())), ("counts", pa.list_(pa.int64()))])


def chunked(docs: DataFrame) -> DataFrame:
    """Rows of texts (doc_id, lower-cased text) and rows of distinct grams with training counts, both under their chunk's number.

    ``docs`` has doc_id, text and train (boolean).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chunk, size = TaskContext.get().partitionId() << 24, 0
        found: list[tuple[np.ndarray, np.ndarray]] = []

        def close() -> Iterator[pa.RecordBatch]:
            if found:
                keys, n = _add_up(*(np.concatenate(x) for x in zip(*found, strict=True)))
                for at in range(0, len(keys), 1 << 16):
                    part = slice(at, at + (1 << 16))
                    yield batch(_CHUNK_SCHEMA, [chunk], [None], [None], [keys[part]], [n[part]])

        for b in slices(batches):
            texts = [t.lower() for t in bytes_of(b.column(1))]
            train = b.column(2).to_numpy(zero_copy_only=False).astype(bool)
            yield batch(_CHUNK_SCHEMA, [chunk] * len(texts), b.column(0).cast(pa.int64()), texts, [None] * len(texts), [None] * len(texts))
            for learn in (False, True):
                for piece in _pieces([t for t, x in zip(texts, train, strict=True) if x == learn]):
                    keys, n = np.unique(grams(piece)[0], return_counts=True)
                    found.append((keys, n if learn else np.zeros(len(keys), np.int64)))
            if len(found) > 16:
                found = [_add_up(*(np.concatenate(x) for x in zip(*found, strict=True)))]
            size += sum(map(len, texts))
            if size >= CHUNK:
                yield from close()
                chunk, size, found = chunk + 1, 0, []
        yield from close()

    return docs.select("doc_id", "text", "train").mapInArrow(run, _CHUNKS)


_SMALL = 1 << 12
_LOG_HALF = np.r_[0.0, np.cumsum(np.log(np.arange(_SMALL) + 0.5))]
_LOG_FACT = np.r_[0.0, np.cumsum(np.log(np.arange(_SMALL) + 1.0))]


def _log_gamma(x: np.ndarray) -> np.ndarray:
    """log gamma for large arguments, by Stirling's series."""
    return (x - 0.5) * np.log(x) - x + 0.5 * math.log(2 * math.pi) + 1 / (12 * x) - 1 / (360 * x**3)


def log_estimate(zeros: np.ndarray, ones: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of so many zeros and ones."""

    def half(n):
        return np.where(n <= _SMALL, _LOG_HALF[np.minimum(n, _SMALL)], _log_gamma(n + 0.5) - math.lgamma(0.5))

    total = zeros + ones
    return half(zeros) + half(ones) - np.where(total <= _SMALL, _LOG_FACT[np.minimum(total, _SMALL)], _log_gamma(total + 1.0))


class Level:
    """Nodes of one depth and one bit: ascending ids (context and bit prefix), zeros, ones, and each gram's node."""

    def __init__(self, keys: np.ndarray, n: np.ndarray, bit: int):
        byte = keys & 255
        node = keys >> 8 << 8 | 1 << bit | byte >> (8 - bit)
        head = np.r_[True, node[1:] != node[:-1]]
        self.first = np.flatnonzero(head)
        self.of = np.cumsum(head) - 1
        self.ids = node[self.first]
        one = byte >> (7 - bit) & 1
        self.ones = np.add.reduceat(n * one, self.first)
        self.zeros = np.add.reduceat(n, self.first) - self.ones

    def weigh(self, below: np.ndarray | None) -> None:
        """Log weighted probability, and the share of the own estimate in it; ``below`` is the children's sum, None at the deepest."""
        own = log_estimate(self.zeros, self.ones)
        if below is None:
            self.log, self.share = own, np.ones(len(own))
        else:
            self.log = np.logaddexp(own, below) - math.log(2)
            self.share = np.exp(own - math.log(2) - self.log)

    def estimate(self, bits: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Probability of the given bits at the nodes of the given grams."""
        node = self.of[at]
        return (np.where(bits, self.ones[node], self.zeros[node]) + 0.5) / (self.zeros[node] + self.ones[node] + 1.0)


def weigh_subtrees(keys: np.ndarray, n: np.ndarray, depth: int, top: int) -> tuple[np.ndarray, list[Level]]:
    """From grams of ``depth`` context bytes (ascending, with counts, whole subtrees at ``top``): the probability of each gram's eight
    bits mixed from ``depth`` up to ``top``, and the eight levels of nodes at ``top``."""
    rows = [(keys, n, np.arange(len(keys)))]  # per depth: grams, counts, and the place there of each gram of the deepest
    down: list[np.ndarray] = []
    for _ in range(depth - top):
        key, count, place = rows[-1]
        up, at = np.unique(key >> 16 << 8 | key & 255, return_inverse=True)
        rows.append((up, np.bincount(at, count, len(up)).astype(np.int64), at[place]))
        down.append(at)
    mixed = np.empty((len(keys), 8), np.float64)
    roots = []
    for bit in range(8):
        levels = []
        for k, (key, count, _) in enumerate(rows):
            level = Level(key, count, bit)
            if k:
                child = levels[-1]
                level.weigh(np.bincount(level.of[down[k - 1][child.first]], child.log, len(level.ids)))
            else:
                level.weigh(None)
            levels.append(level)
        bits = keys >> (7 - bit) & 1
        p = levels[0].estimate(bits, rows[0][2])
        for level, (_, _, place) in zip(levels[1:], rows[1:], strict=True):
            share = level.share[level.of[place]]
            p = share * level.estimate(bits, place) + (1 - share) * p
        mixed[:, bit] = p
        roots.append(levels[-1])
    return mixed, roots


_TREE = "gram long, mixed array<float>, node long, zeros long, ones long, log double"
_TREE_SCHEMA = pa.schema([("gram", pa.int64()), ("mixed", pa.list_(pa.float32())), ("node", pa.int64()), ("zeros", pa.int64()), ("ones", pa.int64()), ("log", pa.float64())])


def subtrees(counts: DataFrame) -> DataFrame:
    """From (gram, n): rows (gram, mixed) and rows of what the subtrees' roots add to the nodes above them."""

    def solve(keys: np.ndarray, n: np.ndarray) -> Iterator[pa.RecordBatch]:
        mixed, roots = weigh_subtrees(keys, n, DEPTH, SPLIT)
        for at in range(0, len(keys), 1 << 16):
            part = mixed[at : at + (1 << 16)].astype(np.float32)
            m = len(part)
            offsets = pa.array(np.arange(0, 8 * m + 1, 8, dtype=np.int32))
            null = pa.nulls(m, pa.int64())
            yield batch(_TREE_SCHEMA, pa.array(keys[at : at + m]), pa.ListArray.from_arrays(offsets, pa.array(part.reshape(-1))), null, null, null, pa.nulls(m, pa.float64()))
        ids, zeros, ones, log = (np.concatenate([getattr(r, name) for r in roots]) for name in ("ids", "zeros", "ones", "log"))
        up, at = np.unique(ids >> 16 << 8 | ids & 255, return_inverse=True)
        add = lambda x: np.bincount(at, x, len(up))
        yield batch(_TREE_SCHEMA, pa.nulls(len(up), pa.int64()), pa.nulls(len(up), pa.list_(pa.float32())), pa.array(up), pa.array(add(zeros).astype(np.int64)), pa.array(add(ones).astype(np.int64)), pa.array(add(log)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, np.ndarray]] = []
        size = 0
        for b in batches:
            if not b.num_rows:
                continue
            held.append(tuple(b.column(i).to_numpy(zero_copy_only=False) for i in range(2)))
            size += b.num_rows
            if size >= GROUP:
                keys, n = (np.concatenate(x) for x in zip(*held, strict=True))
                top = keys >> 8 * (DEPTH - SPLIT + 1)
                end = int(np.searchsorted(top, top[-1]))  # the last subtree may go on in the next batch
                if end:
                    yield from solve(keys[:end], n[:end])
                held, size = [(keys[end:], n[end:])], 0
        if held:
            yield from solve(*(np.concatenate(x) for x in zip(*held, strict=True)))

    dealt = counts.select("gram", "n").repartition(F.shiftright("gram", 8 * (DEPTH - SPLIT + 1))).sortWithinPartitions("gram")
    return dealt.mapInArrow(run, _TREE)


def upper_nodes(sums: tuple[np.ndarray, ...]) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(ids, share of the own estimate, estimate of a one) for depths SPLIT - 1 down to 0, from the nodes of depth SPLIT - 1: ids, zeros, ones, children's logs."""
    ids, zeros, ones, below = sums
    out = []
    while True:
        own = log_estimate(zeros, ones)
        log = np.logaddexp(own, below) - math.log(2)
        out.append((ids, np.exp(own - math.log(2) - log), (ones + 0.5) / (zeros + ones + 1.0)))
        if len(out) == SPLIT:
            return out
        ids, at = np.unique(ids >> 16 << 8 | ids & 255, return_inverse=True)
        zeros, ones, below = (np.bincount(at, x, len(ids)) for x in (zeros, ones, log))
        zeros, ones = zeros.astype(np.int64), ones.astype(np.int64)


def gram_scores(tree: DataFrame) -> DataFrame:
    """gram, score: log10 of the next byte's probability, for every gram of the staged :func:`subtrees`."""
    sums = tree.where("node is not null").groupBy("node").agg(F.sum("zeros").alias("zeros"), F.sum("ones").alias("ones"), F.sum("log").alias("log")).orderBy("node").toArrow()
    upper = upper_nodes(tuple(sums.column(c).to_numpy() for c in ("node", "zeros", "ones", "log"))) if sums.num_rows else []
    shared = tree.sparkSession.sparkContext.broadcast(upper)
    schema = pa.schema([("gram", pa.int64()), ("score", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        levels = shared.value
        for b in batches:
            if not b.num_rows:
                continue
            keys = b.column(0).to_numpy()
            mixed = b.column(1).flatten().to_numpy().reshape(-1, 8).astype(np.float64)
            total = np.zeros(len(keys))
            for bit in range(8):
                ones, p = keys >> (7 - bit) & 1, mixed[:, bit]
                prefix = 1 << bit | (keys & 255) >> (8 - bit)
                for depth, (ids, share, one) in zip(range(SPLIT - 1, -1, -1), levels, strict=True):
                    at = np.searchsorted(ids, keys >> 8 * (DEPTH - depth + 1) << 8 | prefix)
                    p = share[at] * np.where(ones, one[at], 1 - one[at]) + (1 - share[at]) * p
                total += np.log10(p)
            yield batch(schema, pa.array(keys), pa.array(total))

    return tree.where("gram is not null").select("gram", "mixed").mapInArrow(run, "gram long, score double")


def word_counts(docs: DataFrame) -> DataFrame:
    """word (binary), c: tokens of all rows of ``docs``, one end token for each row; added up per task first."""
    schema = pa.schema([("word", pa.binary()), ("c", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts: Counter = Counter()
        for b in slices(batches, 0):
            for text in bytes_of(b.column(0)):
                counts.update(text.lower().split())
            counts[END_TOKEN] += b.num_rows
            if len(counts) > _FLUSH:
                yield batch(schema, list(counts.keys()), list(counts.values()))
                counts.clear()
        if counts:
            yield batch(schema, list(counts.keys()), list(counts.values()))

    return docs.select("text").mapInArrow(run, "word binary, c long").groupBy("word").agg(F.sum("c").alias("c"))


_ROWS = "doc_id long, n_bytes long, n_tokens long, n_known long, base_score double, score double, rest array<struct<word:binary,n:int>>"


def score_documents(docs: DataFrame, held_remainder: int = 2, folds: int = 7) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte for every row of ``docs``."""
    spark = docs.sparkSession
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % folds == held_remainder, F.lit(False))
    chunks = staged(chunked(docs.select("doc_id", "text", (~held).alias("train"))), "ctw-chunks")
    found = chunks.where("grams is not null").select("chunk", F.explode(F.arrays_zip("grams", "counts")).alias("g")).select("chunk", F.col("g.grams").alias("gram"), F.col("g.counts").alias("n"))
    tree = staged(subtrees(found.groupBy("gram").agg(F.sum("n").alias("n"))), "ctw-tree")
    scores = staged(gram_scores(tree), "ctw-grams")
    discard(tree)
    texts = chunks.where("grams is null").select("chunk", "doc_id", "text")

    vocabulary = staged(word_counts(texts.where(~held)), "ctw-words")
    sums = vocabulary.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("n"), F.count("*").alias("v")).first()
    n, v = sums["n"], sums["v"]
    top = vocabulary.orderBy(F.col("c").desc(), "word").limit(HEAD_WORDS)
    head = {bytes(r["word"]): r["c"] for r in top.toLocalIterator()}
    least = min(head.values(), default=0)
    shared = spark.sparkContext.broadcast(head)
    log_unit = math.log10(n + v + 1)
    rest = pa.list_(pa.struct([("word", pa.binary()), ("n", pa.int32())]))
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_tokens", pa.int64()), ("n_known", pa.int64()), ("base_score", pa.float64()), ("score", pa.float64()), ("rest", rest)])

    def solve(mine: pa.Table, known: pa.Table) -> pa.Table:
        """All rows of one chunk."""
        logs = Lookup(known.column("gram").to_numpy(), known.column("score").to_numpy())
        scale = {w: math.log10(c + 1) for w, c in shared.value.items()}
        out = []
        for b in slices(iter(mine.select(["doc_id", "text"]).to_batches()), max_bytes=PIECE):
            texts = b.column(1).to_pylist()
            here, starts = grams(texts)
            cols: tuple[list, ...] = ([], [], [], [], [], [])
            for text, score in zip(texts, np.add.reduceat(logs[here], starts).tolist(), strict=True):
                words = text.split()
                tokens = Counter(words)
                tokens[END_TOKEN] += 1
                n_known, base, others = 0, 0.0, []
                for w, k in tokens.items():
                    s = scale.get(w)
                    if s is None:
                        others.append({"word": w, "n": k})
                    else:
                        n_known += k
                        base += k * s
                total = len(words) + 1
                for c, x in zip(cols, (len(text), total, n_known, base - total * log_unit, score, others), strict=True):
                    c.append(x)
            out.append(batch(schema, b.column(0), *cols))
        return pa.Table.from_batches(out, schema)

    asked = found.select("chunk", "gram").join(scores, "gram").select(F.col("chunk").alias("g_chunk"), "gram", "score")
    # Twice as many partitions as chunks, so that few hold more than one or two.
    parts = 2 * chunks.select("chunk").distinct().count() + 1
    numbered = texts.repartition(parts, "chunk").groupBy("chunk").cogroup(asked.groupBy("g_chunk")).applyInArrow(solve, _ROWS).withColumn("row", F.monotonically_increasing_id())
    rows = staged(numbered, "ctw-rows")
    discard(chunks, scores)
    tail = vocabulary.where(F.col("c") <= least).select(F.col("word").alias("t_word"), "c")
    known = rows.select("row", F.explode("rest").alias("w")).select("row", "w.word", "w.n").join(tail, F.col("word") == F.col("t_word"))
    added = known.groupBy(F.col("row").alias("a_row")).agg(F.sum("n").alias("more"), F.sum(F.col("n") * F.log10(F.col("c") + 1)).alias("gain"))
    more, gain = F.coalesce("more", F.lit(0)), F.coalesce("gain", F.lit(0.0))
    return rows.drop("rest").join(added, F.col("row") == F.col("a_row"), "left").select(
        "doc_id", held.alias("held_out"), "n_tokens", (F.col("n_known") + more).alias("n_known"), F.lit(n).cast("long").alias("train_tokens"), (F.col("base_score") + gain).alias("base_score"), "score",
        (-F.col("score") * math.log2(10) / F.greatest("n_bytes", F.lit(1))).alias("bits_per_byte"),
    )


def op7_ctw(spark, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"))
