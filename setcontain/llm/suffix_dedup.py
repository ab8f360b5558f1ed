"""Exact substring dedup: bytes covered by a string of `width` bytes that also starts earlier are removed.

Suffixes are compared by the difference-cover algorithm (positions not divisible by three are sampled, their triples sorted and
named, the sequence of names sorted in the same way, the other suffixes sorted by one byte and the rank of the next, both merged),
then neighbours in suffix order that share a prefix of `width` bytes form the groups of equal strings.

Sorting all suffixes of a corpus at once would move every byte many times, so the work is first distributed without loss.  A window of `width`
bytes belongs to its anchor, the leftmost smallest hash among the `GRAM`-byte grams inside it.  Equal windows have equal
anchors at equal offsets, so

0. documents whose whole text an earlier one has go at once;
1. only anchors whose gram occurs more than once can matter (one shuffle of about 2.5 % of the positions);
2. anchors with equal surroundings (the bytes of all their windows) are one case: the earliest stands for them, the windows of all others go;
3. where one gram has several surroundings, their windows are brought together by the stretch that a range of windows shares, and their suffixes sorted.

A stretch that very many surroundings share is never gathered in one task: its windows are grouped one by one, with map-side partial
aggregation.  Hashes have 64 bits for grams and, beside the gram's, 64 for surroundings; strings in step 3 are compared byte by byte.

Defined results: null text is empty; texts shorter than the width lose nothing; rows with null doc_id lose nothing and don't count as earlier ones; rows that
share a doc_id are taken as the same row repeated and lose the same bytes; empty table, no rows; other columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, bytes_of, checked_broadcast, discard, hot_split_join, slices, small_enough, staged, table

WIDTH, GRAM = 100, 24
#: Window starts that are hashed at once in a long text.
PIECE = 1 << 18
#: Bytes of surroundings that are suffix-sorted at once, and surroundings of one stretch beyond which it is split.
CHUNK, HOT_KEY = 1 << 19, 4_000
#: Ranges of window offsets; the windows of a range share a stretch of about width - (width - GRAM) / SIDES bytes.
SIDES = 4
#: Anchors or removed runs that may be broadcast to the texts: 40 bytes each.
BROADCAST_ROWS = 1_000_000


_RNG = np.random.default_rng(20_240_607)
_BYTE = _RNG.integers(0, 1 << 63, 256, np.int64).astype(np.uint64) << np.uint64(1) | np.uint64(1)
_BASE = int(_RNG.integers(1 << 61, 1 << 62)) * 8 + 3
_LEVELS = 19  # PIECE and a window fit into so many bits


def _powers(base: int, n: int) -> np.ndarray:
    """base^0 .. base^(n-1) modulo 2^64."""
    out = np.ones(n, np.uint64)
    k, step = 1, base
    while k < n:
        out[k : 2 * k] = out[: min(k, n - k)] * np.uint64(step & (2**64 - 1))
        k, step = 2 * k, step * step
    return out


_UP = _powers(_BASE, PIECE + 2 * WIDTH)
_DOWN = _powers(pow(_BASE, -1, 1 << 64), PIECE + 2 * WIDTH)


def _finish(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(29))


def _window_minima(h: np.ndarray, size: int) -> np.ndarray:
    m, k = h, 1
    while 2 * k <= size:
        m, k = np.minimum(m[:-k], m[k:]), 2 * k
    return m if k == size else np.minimum(m[: len(m) - (size - k)], m[size - k :])


def anchors(texts: list[bytes], width: int = WIDTH) -> Iterator[tuple[np.ndarray, ...]]:
    """(text number, gram hash, hash of the surroundings, first window start, last less first, anchor less first) of all anchors.

    The texts are hashed as one string in pieces; windows that would cross from one text into the next are left out.  Prefix sums of a
    polynomial give the hash of any stretch of bytes; a gram's place in the piece stands in its hash's lowest
    bits, so that the least value of a window is its leftmost smallest gram.
    """
    lengths = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(lengths)
    data = np.frombuffer(b"".join(texts), np.uint8)
    for at in range(0, max(0, len(data) - width + 1), PIECE):
        part = data[at : at + PIECE + width - 1]
        n = len(part) - width + 1
        if n <= 0:
            break
        starts = np.arange(at, at + n)
        which = np.searchsorted(ends, starts, side="right")
        valid = np.flatnonzero(starts + width <= ends[which])
        if not len(valid):
            continue
        sums = np.zeros(len(part) + 1, np.uint64)
        np.cumsum(_BYTE[part] * _UP[: len(part)], out=sums[1:])
        gram = _finish((sums[GRAM:] - sums[:-GRAM]) * _DOWN[: len(part) - GRAM + 1])
        low = np.uint64((1 << _LEVELS) - 1)
        place = (_window_minima(gram & ~low | np.arange(len(gram), dtype=np.uint64), width - GRAM + 1) & low).astype(np.int64)[valid]
        cut = np.flatnonzero(np.r_[True, place[1:] != place[:-1]])
        first, last, place = valid[cut], valid[np.r_[cut[1:], len(valid)] - 1], place[cut]
        shape = (last - first) << 8 | (place - first)
        around = _finish((sums[last + width] - sums[first]) * _DOWN[first] + shape.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        text = which[first]
        yield text, gram[place], around, first + at - (ends[text] - lengths[text]), last - first, place - first


def anchor_table(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """gram, around (hash of the surroundings), doc_id, lo (first window start), shape (last start less first, anchor less first; a byte each)."""
    schema = pa.schema([("gram", pa.int64()), ("around", pa.int64()), ("doc_id", pa.int64()), ("lo", pa.int32()), ("shape", pa.int32())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, max_bytes=1 << 20):
            ids = b.column(0).to_numpy(zero_copy_only=False)
            for text, gram, around, lo, span, ahead in anchors(bytes_of(b.column(1)), width):
                yield batch(schema, pa.array(gram.view(np.int64)), pa.array(around.view(np.int64)), pa.array(ids[text]), pa.array(lo.astype(np.int32)), pa.array((span << 8 | ahead).astype(np.int32)))

    rows = docs.where("doc_id is not null").select("doc_id", "text")
    return rows.mapInArrow(run, "gram long, around long, doc_id long, lo int, shape int")


def suffix_order(codes: np.ndarray) -> np.ndarray:
    """Positions in the order of their suffixes, by a difference cover modulo 3."""
    n = len(codes)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: codes[i:].tolist()), np.int64)
    padded = np.concatenate([codes.astype(np.int64) + 1, np.zeros(4, np.int64)])
    base = int(padded.max()) + 1
    # A sampled place at the very end keeps the two halves of the sample apart.
    sample = np.concatenate([np.arange(1, n + (n % 3 == 1), 3), np.arange(2, n, 3)])
    _, pair = np.unique(padded[sample] * base + padded[sample + 1], return_inverse=True)
    found, name = np.unique(pair * base + padded[sample + 2], return_inverse=True)
    order = sample[suffix_order(name) if len(found) < len(sample) else np.argsort(name, kind="stable")]
    rank = np.zeros(n + 4, np.int64)
    rank[order] = np.arange(1, len(order) + 1)
    order = order[order < n]
    top = len(sample) + 1
    zeros = np.arange(0, n, 3)
    key0 = padded[zeros] * top + rank[zeros + 1]
    by = np.argsort(key0, kind="stable")
    zeros, key0 = zeros[by], key0[by]
    of_one = order % 3 == 1
    o1, o2 = order[of_one], order[~of_one]
    # Against places of remainder 1 one symbol and the rank after it decide, against remainder 2 two symbols and the rank.
    before1 = np.searchsorted(padded[o1] * top + rank[o1 + 1], key0)
    _, two = np.unique(np.concatenate([padded[zeros] * base + padded[zeros + 1], padded[o2] * base + padded[o2 + 1]]), return_inverse=True)
    before2 = np.searchsorted(two[len(zeros) :] * top + rank[o2 + 2], two[: len(zeros)] * top + rank[zeros + 2])
    place0 = np.arange(len(zeros)) + before1 + before2
    out, free = np.empty(n, np.int64), np.ones(n, bool)
    out[place0], free[place0] = zeros, False
    out[free] = order
    return out


def equal_windows(data: np.ndarray, starts: np.ndarray, width: int = WIDTH) -> np.ndarray:
    """Group number of every window start: equal numbers for equal strings of ``width`` bytes."""
    valid = np.zeros(len(data), bool)
    valid[starts] = True
    order = suffix_order(data)
    order = order[valid[order]]
    # Adjacent prefixes: eight bytes at a time, the far end first, where most pairs differ.
    wide = np.zeros(len(data), np.uint64)
    for k in range(8):
        wide[: len(data) - k] |= data[k:].astype(np.uint64) << np.uint64(8 * k)
    left, right = order[:-1], order[1:]
    same = np.ones(len(left), bool)
    for off in [width - 8, *range(0, width - 8, 8)]:
        at = np.flatnonzero(same)
        same[at] = wide[left[at] + off] == wide[right[at] + off]
    number = np.zeros(len(data), np.int64)
    number[order] = np.cumsum(np.r_[True, ~same]) if len(order) else 0
    return number[starts]


def _repeats(doc: np.ndarray, lo: np.ndarray, span: np.ndarray, texts: list[bytes], width: int) -> list[tuple[int, int, int]]:
    """(doc, start, end) runs whose windows also start earlier, among the surroundings given."""
    lengths = np.array([len(t) for t in texts])
    data = np.frombuffer(b"".join(texts), np.uint8)
    base = np.cumsum(lengths) - lengths
    many = span + 1
    which = np.repeat(np.arange(len(texts)), many)
    shift = np.arange(len(which)) - np.repeat(np.cumsum(many) - many, many)
    group = equal_windows(data, base[which] + shift, width)
    d, s = doc[which], lo[which] + shift
    order = np.lexsort((s, d, group))
    g, d, s, which = group[order], d[order], s[order], which[order]
    head = np.r_[True, g[1:] != g[:-1]]
    first = np.flatnonzero(head)[np.cumsum(head) - 1]
    late = (d != d[first]) | (s != s[first])
    if not late.any():
        return []
    d, s = d[late], s[late]
    order = np.lexsort((s, d))
    d, s = d[order], s[order]
    cut = np.flatnonzero(np.r_[True, (d[1:] != d[:-1]) | (s[1:] > s[:-1] + width)])
    ends = np.r_[cut[1:], len(d)] - 1
    return list(zip(d[cut].tolist(), s[cut].tolist(), (s[ends] + width).tolist(), strict=True))


def _sides(text: bytes, lo: int, span: int, ahead: int, width: int) -> Iterator[tuple[int, int, int]]:
    """(key, first start, last start): the windows of an anchor in `SIDES` ranges of their offset.

    All windows of a range hold the same stretch around the anchor, whose hash is the key: equal windows have
    equal keys, and a key that occurs once has no equal windows.
    """
    step = -(-(width - GRAM + 1) // SIDES)
    place = lo + ahead
    for side in range(SIDES):
        near, far = side * step, side * step + step - 1
        s, e = max(lo, place - far), min(lo + span, place - near)
        if s <= e:
            yield xxhash.xxh64_intdigest(text[place - near : place - far + width], side) >> 1, s, e


def _surroundings(docs: DataFrame, reps: DataFrame, width: int) -> DataFrame:
    """gram, sub, doc_id, lo, span, bytes of the surroundings in ``reps``, by ranges of the window offset."""
    wanted = reps.groupBy(F.col("doc_id").alias("w_doc")).agg(F.collect_list(F.struct("gram", "lo", "shape")).alias("wanted"))
    if small_enough(reps, 2 * BROADCAST_ROWS):
        wanted = F.broadcast(wanted)
    joined = docs.select("doc_id", "text").join(wanted, F.col("doc_id") == F.col("w_doc")).select("doc_id", "text", "wanted")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, max_bytes=1 << 20):
            out: tuple[list, ...] = ([], [], [], [], [], [])
            for doc, text, want in zip(b.column(0).to_pylist(), bytes_of(b.column(1)), b.column(2).to_pylist(), strict=True):
                for w in want:
                    lo, span, ahead = w["lo"], w["shape"] >> 8, w["shape"] & 255
                    if lo + span + width > len(text):
                        continue
                    for sub, s, e in _sides(text, lo, span, ahead, width):
                        for c, x in zip(out, (w["gram"], sub, doc, s, e - s, text[s : e + width]), strict=True):
                            c.append(x)
            if out[0]:
                yield batch(_AROUND, *out)

    return joined.mapInArrow(run, _AROUND_SQL)


_AROUND = pa.schema([("gram", pa.int64()), ("sub", pa.int64()), ("doc_id", pa.int64()), ("lo", pa.int32()), ("span", pa.int32()), ("bytes", pa.binary())])
_AROUND_SQL = "gram long, sub long, doc_id long, lo int, span int, bytes binary"


def _window_rows(around: DataFrame, width: int) -> DataFrame:
    """The same surroundings window by window, under a hash of the window."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 1000):
                out: tuple[list, ...] = ([], [], [], [], [], [])
                for gram, _, doc, lo, span, data in zip(*(c.to_pylist() for c in whole.slice(at, 1000).columns), strict=True):
                    for k in range(span + 1):
                        window = data[k : k + width]
                        for c, x in zip(out, (gram, xxhash.xxh64_intdigest(window, SIDES) >> 1, doc, lo + k, 0, window), strict=True):
                            c.append(x)
                yield batch(_AROUND, *out)

    # Equal windows of a very common stretch: the earliest in each task stands for the task, and then for all.
    rows = around.mapInArrow(run, _AROUND_SQL)
    return rows.groupBy("gram", "sub", "bytes").agg(F.min(F.struct("doc_id", "lo")).alias("first"), F.count("*").alias("n"))


def sorted_repeats(docs: DataFrame, reps: DataFrame, width: int) -> DataFrame:
    """doc_id, start, stop of windows in ``reps`` that also start earlier."""
    around = staged(_surroundings(docs, reps, width), "sa-around")
    keys = staged(around.groupBy(F.col("gram").alias("k_gram"), F.col("sub").alias("k_sub")).agg(F.count("*").alias("k_n")).where("k_n > 1"), "sa-keys")
    met = lambda few: around.join(checked_broadcast(keys.where(F.col("k_n") <= HOT_KEY if few else F.col("k_n") > HOT_KEY), BROADCAST_ROWS), (F.col("gram") == F.col("k_gram")) & (F.col("sub") == F.col("k_sub"))).select(*around.columns)
    found = _sorted_repeats(met(True), width)
    if not keys.where(F.col("k_n") > HOT_KEY).limit(1).count():
        return found
    hot = staged(met(False), "sa-hot")
    heads = _window_rows(hot, width).where("n > 1").select(F.col("gram").alias("h_gram"), F.col("bytes").alias("h_bytes"), "first")
    each = hot.select("gram", "doc_id", F.explode(F.expr(f"transform(sequence(0, span), k -> struct(lo + k as lo, substring(bytes, k + 1, {width}) as bytes))")).alias("w")).select("gram", "doc_id", "w.lo", "w.bytes")
    late = each.join(heads, (F.col("gram") == F.col("h_gram")) & (F.col("bytes") == F.col("h_bytes"))).where("doc_id <> first.doc_id or lo <> first.lo")
    return found.unionByName(late.select("doc_id", F.col("lo").cast("long").alias("start"), (F.col("lo") + width).cast("long").alias("stop")))


def _sorted_repeats(around: DataFrame, width: int) -> DataFrame:
    """doc_id, start, stop of windows that also start earlier: grams are brought together and their suffixes sorted."""
    schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("stop", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list] = [[], [], [], []]
        size, last = 0, None

        def solve():
            if len(held[0]) < 2:
                return None
            found = _repeats(np.array(held[0]), np.array(held[1]), np.array(held[2]), held[3], width)
            return batch(schema, *map(list, zip(*found, strict=True))) if found else None

        for b in batches:
            for gram, sub, *row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if size >= CHUNK and (gram, sub) != last:
                    if (out := solve()) is not None:
                        yield out
                    held, size = [[], [], [], []], 0
                last = (gram, sub)
                for c, x in zip(held, row, strict=True):
                    c.append(x)
                size += len(row[3])
        if (out := solve()) is not None:
            yield out

    dealt = around.repartition("gram", "sub").sortWithinPartitions("gram", "sub")
    return dealt.mapInArrow(run, "doc_id long, start long, stop long")


def later_copies(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """copy_doc, copy_bytes: documents whose whole text, of at least ``width`` bytes, an earlier document has."""
    rows = docs.where("doc_id is not null").select("doc_id", F.octet_length("text").cast("long").alias("size"), F.unhex(F.sha2("text", 256)).alias("digest")).where(F.col("size") >= width)
    rows = staged(rows, "sa-digests")
    first = rows.groupBy(F.col("digest").alias("f_digest")).agg(F.min("doc_id").alias("f_doc"), F.count("*").alias("f_n")).where("f_n > 1")
    first = staged(first, "sa-firsts")
    return hot_split_join(rows, first, [("digest", "f_digest")], "f_n", rows.count()).where("doc_id <> f_doc").select(F.col("doc_id").alias("copy_doc"), F.col("size").alias("copy_bytes")).distinct()


def removed_runs(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, start, stop: byte runs to remove; runs of one document may overlap or touch."""
    copies = staged(later_copies(docs, width), "sa-copies")
    docs = docs.join(checked_broadcast(copies.select("copy_doc"), BROADCAST_ROWS), F.col("doc_id") == F.col("copy_doc"), "left_anti")
    found = staged(anchor_table(docs, width), "sa-anchors")
    shared = staged(found.groupBy(F.col("gram").alias("s_gram")).agg(F.count("*").alias("s_n")).where("s_n > 1"), "sa-grams")
    alike = staged(hot_split_join(found, shared, [("gram", "s_gram")], "s_n", found.count()).drop("s_gram", "s_n"), "sa-shared")
    discard(found, shared)
    # Equal surroundings: the earliest stands for all; the others' windows all have an earlier equal.
    cases = staged(alike.groupBy("gram", "around", "shape").agg(F.min(F.struct("doc_id", "lo")).alias("first"), F.count("*").alias("n")), "sa-cases")
    several = cases.groupBy(F.col("gram").alias("m_gram")).agg(F.count("*").alias("m")).where("m > 1").select("m_gram")
    reps = staged(cases.join(several, F.col("gram") == F.col("m_gram")).select("gram", "first.doc_id", "first.lo", "shape"), "sa-reps")
    heads = cases.where("n > 1").select(F.col("gram").alias("c_gram"), F.col("around").alias("c_around"), F.col("shape").alias("c_shape"), "first", F.col("n").alias("c_n"))
    later = hot_split_join(alike, heads, [("gram", "c_gram"), ("around", "c_around"), ("shape", "c_shape")], "c_n", alike.count()).where("doc_id <> first.doc_id or lo <> first.lo")
    whole = later.select("doc_id", F.col("lo").cast("long").alias("start"), (F.col("lo") + F.shiftright("shape", 8) + width).cast("long").alias("stop"))
    copied = copies.select(F.col("copy_doc").alias("doc_id"), F.lit(0).cast("long").alias("start"), F.col("copy_bytes").alias("stop"))
    return whole.unionByName(sorted_repeats(docs, reps, width)).unionByName(copied)


def remove_repeats(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept (binary), kept_sha256 for every row of ``docs``."""
    runs = staged(removed_runs(docs, width), "sa-runs")
    per_doc = runs.groupBy(F.col("doc_id").alias("r_doc")).agg(F.collect_list(F.struct("start", "stop")).alias("runs"))
    if small_enough(runs, BROADCAST_ROWS):
        per_doc = F.broadcast(per_doc)
    rows = docs.select("doc_id", "text").join(per_doc, F.col("doc_id") == F.col("r_doc"), "left").select("doc_id", "text", "runs")
    schema = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("n_removed", pa.int64()), ("n_spans", pa.int64()), ("kept", pa.binary()), ("kept_sha256", pa.string())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            out: tuple[list, ...] = ([], [], [], [], [])
            for text, cuts in zip(bytes_of(b.column(1)), b.column(2).to_pylist(), strict=True):
                merged: list[list[int]] = []
                for s, e in sorted((c["start"], c["stop"]) for c in cuts or ()):
                    if merged and s <= merged[-1][1]:
                        merged[-1][1] = max(e, merged[-1][1])
                    else:
                        merged.append([s, e])
                kept, at = [], 0
                for s, e in merged:
                    kept.append(text[at:s])
                    at = e
                rest = b"".join([*kept, text[at:]])
                for c, x in zip(out, (len(text), len(text) - len(rest), len(merged), rest, hashlib.sha256(rest).hexdigest()), strict=True):
                    c.append(x)
            yield batch(schema, b.column(0).cast(pa.int64()), *out)

    return rows.mapInArrow(run, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary, kept_sha256 string")


def op4_suffix_dedup(spark, sf_dir: str) -> DataFrame:
    return remove_repeats(table(spark, sf_dir, "documents")).drop("kept")
