"""SimHash near-duplicates by anchor-point covering.

Fingerprints have 64 bits a lane, cut into blocks of 32.  If two fingerprints differ in fewer bits
than twice the number of blocks, some block differs in one bit at most.  The first 31 bits of each
block are covered by the perfect single-error code of length 31: its 2^26 code words are the anchors and every
point has one anchor within radius 1, its home.  A fingerprint is copied to every anchor within
covering radius plus threshold, 1 + 1 = 2 (16 at most), so a pair within one bit meets at the home anchor of either.
Each anchor compares its home points with its visitors over all bits.

Equal fingerprints are one point.  Inside an anchor only a spanning forest of the links leaves the task,
not all pairs.  Anchors with very many points are split by further exact sub-blocks of the other bits.

Defined results: null or empty text has fingerprint zero, linked like any other; null doc_id gets a
fingerprint but is never a component's name (its component is null where all of it is null); repeated rows share
a component; empty table, no rows; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import batch, bytes_of, checked_broadcast, discard, hot_split_join, slices, staged, table
from .components import components

SEED = 42
#: Points at one anchor beyond which it is split by sub-blocks.
HOT_ANCHOR = 20_000
#: Rows of (anchor, count) that may be broadcast.
BROADCAST_ROWS = 500_000


def shingles(words: list[bytes], n: int) -> list[bytes]:
    """All n-word shingles, repeats included; fewer words: the whole sequence; none: none."""
    if len(words) <= n:
        return [b" ".join(words)] if words else []
    return words if n == 1 else list(map(b" ".join, zip(*(words[i:] for i in range(n)))))


def fingerprint(features: list[bytes], lanes: int = 1) -> list[int]:
    """Unsigned 64-bit lanes: a bit is 1 if it is set in over half the features' hashes."""
    out = []
    for lane in range(lanes):
        ones = np.zeros(64, np.int64)
        for at in range(0, len(features), 1 << 15):
            part = features[at : at + (1 << 15)]
            h = np.fromiter(map(xxhash.xxh64_intdigest, part, repeat(SEED + lane)), np.uint64, len(part))
            ones += np.unpackbits(h.astype(">u8").view(np.uint8)).reshape(-1, 64).sum(0, dtype=np.int64)
        out.append(int.from_bytes(np.packbits(2 * ones > len(features)).tobytes(), "big"))
    return out


def fingerprints(docs: DataFrame, n: int = 3, lanes: int = 1, distinct: bool = False) -> DataFrame:
    """fp_doc, lane0, lane1, ... (as signed longs) for every row of ``docs``."""
    schema = pa.schema([("fp_doc", pa.int64())] + [(f"lane{i}", pa.int64()) for i in range(lanes)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            rows = []
            for text in bytes_of(b.column(1)):
                s = shingles(text.lower().split(), n)
                rows.append(fingerprint(list(dict.fromkeys(s)) if distinct else s, lanes))
            got = np.array(rows, dtype=np.uint64).reshape(-1, lanes).view(np.int64)
            yield batch(schema, b.column(0).cast(pa.int64()), *(pa.array(got[:, i]) for i in range(lanes)))

    spec = "fp_doc long" + "".join(f", lane{i} long" for i in range(lanes))
    return docs.select("doc_id", "text").mapInArrow(run, spec)


def _flips() -> np.ndarray:
    """For each syndrome the changes that lead to the code words within distance 2; row 0: none needed."""
    out = np.zeros((32, 16), np.uint64)
    for s in range(1, 32):
        out[s, 0] = 1 << (s - 1)
        pairs = [(i, i ^ s) for i in range(1, 32) if i < i ^ s and i ^ s]
        out[s, 1:] = [1 << (i - 1) | 1 << (j - 1) for i, j in pairs]
    return out


def anchors_of(points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Home anchor of each 31-bit point, and the 16 anchors within distance 2 (a code word repeats itself)."""
    syndrome = np.zeros(len(points), np.int64)
    for k in range(5):
        mask = np.uint64(sum(1 << (p - 1) for p in range(1, 32) if p >> k & 1))
        syndrome |= (np.bitwise_count(points & mask).astype(np.int64) & 1) << k
    near = points[:, None] ^ _flips()[syndrome]
    return near[:, 0], near


def _visits(points: DataFrame, lanes: int) -> DataFrame:
    """A row for each point and anchor that it visits: key (block and anchor), home, rep, lanes."""
    schema = pa.schema([("key", pa.int64()), ("home", pa.bool_()), ("rep", pa.int64())] + [(f"lane{i}", pa.int64()) for i in range(lanes)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for at in range(0, whole.num_rows, 2000):
                b = whole.slice(at, 2000)
                rep = b.column(0).to_numpy(zero_copy_only=False)
                words = [b.column(1 + i).to_numpy(zero_copy_only=False).view(np.uint64) for i in range(lanes)]
                for block in range(2 * lanes):
                    half = words[block // 2] >> np.uint64(32 * (block % 2))
                    home, near = anchors_of(half & np.uint64(0x7FFFFFFF))
                    real = np.ones(near.shape, bool)
                    real[:, 1:] = near[:, 1:] != near[:, :1]
                    row = np.nonzero(real)[0]
                    key = near[real].astype(np.int64) | block << 40
                    yield batch(schema, pa.array(key), pa.array(near[real] == home[row]), pa.array(rep[row]), *(pa.array(w.view(np.int64)[row]) for w in words))

    spec = "key long, home boolean, rep long" + "".join(f", lane{i} long" for i in range(lanes))
    return points.select("rep", *(f"lane{i}" for i in range(lanes))).mapInArrow(run, spec)


def _sub_blocks(lanes: int, radius: int) -> list[list[tuple[int, int]]]:
    """radius + 1 groups of (lane, bit): two points within radius agree on one group in full."""
    bits = [(i, j) for i in range(lanes) for j in range(64)]
    return [bits[k :: radius + 1] for k in range(radius + 1)]


def _with_sub_keys(visits: DataFrame, lanes: int, radius: int) -> DataFrame:
    """Split the anchors that hold very many points: their rows get one copy for each sub-block, with its value as ``sub``."""
    hot = staged(visits.groupBy(F.col("key").alias("hot_key")).agg(F.count("*").alias("n")).where(F.col("n") > HOT_ANCHOR).select("hot_key"), "hot-anchors")
    if not hot.limit(1).count():
        return visits.withColumn("sub", F.lit(0).cast("long"))
    marked = visits.join(checked_broadcast(hot, BROADCAST_ROWS), F.col("key") == F.col("hot_key"), "left")
    masks = []
    for k, group in enumerate(_sub_blocks(lanes, radius)):
        by_lane = [sum(1 << j for lane, j in group if lane == i) for i in range(lanes)]
        signed = [m - (1 << 64) if m >> 63 else m for m in by_lane]
        masks.append(F.xxhash64(F.lit(k + 1), *(F.col(f"lane{i}").bitwiseAND(F.lit(m)) for i, m in enumerate(signed))))
    subs = F.when(F.col("hot_key").isNull(), F.array(F.lit(0).cast("long"))).otherwise(F.array(*masks))
    return marked.withColumn("sub", F.explode(subs)).drop("hot_key")


def _links_at_anchor(rep: np.ndarray, words: np.ndarray, home: np.ndarray, radius: int) -> list[tuple[int, int]]:
    """Links among the points of one anchor: a spanning forest."""
    order = np.argsort(rep, kind="stable")
    rep, words, home = rep[order], words[order], home[order]
    out, label = [], np.arange(len(rep))
    for i in np.flatnonzero(home):
        gap = np.bitwise_count(words ^ words[i]).sum(1, dtype=np.int64)
        near = gap <= radius
        near[i] = False
        if not near.any():
            continue
        others = np.flatnonzero(near & (label != label[i]))
        if len(others):
            _, at = np.unique(label[others], return_index=True)
            out += [(rep[i], rep[j]) for j in others[at]]
            label[np.isin(label, label[others])] = label[i]
    return [(int(min(a, b)), int(max(a, b))) for a, b in out if a != b]


def links(points: DataFrame, lanes: int, radius: int) -> DataFrame:
    """a, b (a < b): links between points (rep, lane0, ...) that differ in ``radius`` bits or fewer, a forest that keeps the components."""
    if radius >= 4 * lanes:
        raise ValueError("the covering guarantees radii below twice the number of blocks")
    visits = _with_sub_keys(_visits(points, lanes), lanes, radius)
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest = None

        def solve(cols: list[np.ndarray]) -> pa.RecordBatch | None:
            key, sub, home, rep, words = cols
            cut = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (sub[1:] != sub[:-1])])
            ends = np.r_[cut[1:], len(key)]
            busy = (ends - cut >= 2) & (np.add.reduceat(home.astype(np.int64), cut) > 0)
            found = set()
            for s, e in zip(cut[busy], ends[busy], strict=True):
                found.update(_links_at_anchor(rep[s:e], words[s:e], home[s:e], radius))
            if found:
                pairs = np.array(sorted(found), np.int64)
                return batch(schema, pa.array(pairs[:, 0]), pa.array(pairs[:, 1]))
            return None

        for b in batches:
            if not b.num_rows:
                continue
            get = lambda name: b.column(b.schema.get_field_index(name)).to_numpy(zero_copy_only=False)  # noqa: E731, B023
            cols = [get("key"), get("sub"), get("home"), get("rep"), np.stack([get(f"lane{i}").view(np.uint64) for i in range(lanes)], 1)]
            if rest is not None:
                cols = [np.concatenate(x) for x in zip(rest, cols, strict=True)]
            key, sub = cols[0], cols[1]
            open_ = np.flatnonzero((key != key[-1]) | (sub != sub[-1]))
            at = open_[-1] + 1 if len(open_) else 0  # the last run may go on in the next batch
            if at and (out := solve([x[:at] for x in cols])) is not None:
                yield out
            rest = [x[at:] for x in cols]
        if rest is not None and (out := solve(rest)) is not None:
            yield out

    dealt = visits.repartition("key", "sub").sortWithinPartitions("key", "sub")
    return dealt.mapInArrow(run, "a long, b long").distinct()


def simhash_components(docs: DataFrame, n: int = 3, radius: int = 3) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits), component_id for every row of ``docs``."""
    prints = staged(fingerprints(docs, n), "fingerprints")
    points = staged(prints.groupBy("lane0").agg(F.min("fp_doc").alias("rep"), F.count("*").alias("p_n")), "points")
    roots = components(links(points.where("rep is not null"), 1, radius))
    named = staged(points.join(roots, F.col("rep") == F.col("node"), "left").select(F.col("lane0").alias("p_lane"), F.coalesce("root", "rep").alias("component_id"), "p_n"), "named-points")
    hexed = F.lower(F.lpad(F.hex("lane0"), 16, "0"))
    return hot_split_join(prints, named, [("lane0", "p_lane")], "p_n", prints.count()).select(F.col("fp_doc").alias("doc_id"), hexed.alias("fingerprint"), "component_id")


def op8_simhash(spark, sf_dir: str) -> DataFrame:
    return simhash_components(table(spark, sf_dir, "documents"))


#: Texts, shingles in that many of them, and number of shingles, from which the common ones are known.
SAMPLE_DOCS, COMMON_DOCS, COMMON_SHINGLES = 20_000, 3, 200_000
#: Pairs for each row at which keys are compared in full, and rounds of stars before that is done in any case.
PAIRS_PER_ROW, STAR_ROUNDS = 4, 6
#: Bits of a set's parity bitmap, of a key, and of the part of it by which keys are dealt out.  Keys that agree by chance only add pairs to verify.
BITMAP, KEY_BITS, DEAL_BITS = 1024, 40, 10
#: Bytes of keys that are dealt out at once, at about ten times that in memory, and keys that a task counts unless one part of the range holds more.
DEAL_BYTES, DEAL_KEYS = 2 << 20, 1_000_000


def near_duplicate_links(docs: DataFrame, n: int = 5, similarity: float = 0.8) -> DataFrame:
    """a, b, similarity: verified links between different texts, named by their smallest doc_id, that keep all components.

    Candidates come from SimHash fingerprints, as in :func:`simhash_components`, and for what these don't connect from an exact
    prefix filter: of two sets of shingles in one global order, rare ones first, that are similar enough, the first few meet in at
    least one.  All are verified by the exact Jaccard similarity of the sets of n-word shingles.
    """
    texts = docs.select("doc_id", "text").where("doc_id is not null")
    return _verified_links(texts, _text_groups(texts).select(F.col("group_rep").alias("rep")).distinct(), n, similarity)


def _text_groups(texts: DataFrame) -> DataFrame:
    """group_doc, group_rep: for every doc_id the smallest one with an equal text."""
    digests = staged(texts.select(F.col("doc_id").alias("group_doc"), F.unhex(F.sha2(F.coalesce("text", F.lit("")), 256)).alias("digest")), "near-digests")
    first = staged(digests.groupBy(F.col("digest").alias("f_digest")).agg(F.min("group_doc").alias("group_rep"), F.count("*").alias("f_n")), "near-first")
    met = hot_split_join(digests, first, [("digest", "f_digest")], "f_n", digests.count())
    return staged(met.select("group_doc", "group_rep").distinct(), "near-groups")


def _common_shingles(texts: DataFrame, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes, ascending, and counts of the shingles that a sample of the texts often has.  They only shape the order, so any sample is right."""
    share = max(1, texts.count() // SAMPLE_DOCS)
    some = shingle_sets(texts.where(F.pmod(F.xxhash64("doc_id"), F.lit(share)) == 0), n).select(F.explode("set").alias("shingle"))
    often = some.groupBy("shingle").agg(F.count("*").alias("n")).where(F.col("n") >= COMMON_DOCS).orderBy(F.desc("n"), "shingle").limit(COMMON_SHINGLES).collect()
    hashes, counts = (np.array([r[i] for r in often], np.int64) for i in range(2))
    order = np.argsort(hashes)
    return hashes[order], counts[order]


def _prefixes(texts: DataFrame, n: int, similarity: float) -> DataFrame:
    """rep, size, keys, bits: number of distinct shingles, the first of them (their low bits, packed), common ones last, of which similar sets share one, and their parity bitmap."""
    known = texts.sparkSession.sparkContext.broadcast(_common_shingles(texts, n))
    schema = pa.schema([("rep", pa.int64()), ("size", pa.int32()), ("keys", pa.binary()), ("bits", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, counts = known.value
        for b in slices(batches):
            sizes, keys, bits = [], [], []
            for text in bytes_of(b.column(1)):
                own = _shingle_set(text, n)
                odd = np.bincount(own >> 20 & (BITMAP - 1), minlength=BITMAP) & 1
                bits.append(np.packbits(odd.astype(np.uint8)).view(np.int64))
                if len(hashes):
                    at = np.minimum(np.searchsorted(hashes, own), len(hashes) - 1)
                    own = own[np.argsort(np.where(hashes[at] == own, counts[at], 0), kind="stable")]
                sizes.append(len(own))
                first = own[: len(own) - math.ceil(similarity * len(own) - 1e-9) + 1]
                keys.append(first.view(np.uint8).reshape(-1, 8)[:, : KEY_BITS // 8].tobytes())
            yield batch(schema, b.column(0).cast(pa.int64()), sizes, keys, pa.array(bits, type=pa.list_(pa.int64())))

    return texts.select("doc_id", "text").mapInArrow(run, "rep long, size int, keys binary, bits array<long>")


def _planes(values: np.ndarray) -> bytes:
    """First integer and the signed differences to the next ones, byte by byte of their places, as many bytes as the largest needs."""
    step = np.diff(values.astype(np.int64))
    folded = (step << 1 ^ step >> 63).view(np.uint64)
    width = (int(folded.max()).bit_length() + 7) // 8 if len(folded) else 0
    return int(values[0]).to_bytes(8, "little", signed=True) + folded.view(np.uint8).reshape(-1, 8).T[:width].tobytes()


def _from_planes(data: bytes | memoryview, n: int) -> np.ndarray:
    """The ``n`` integers of :func:`_planes`."""
    out = np.empty(n, np.int64)
    out[0] = np.frombuffer(data, np.int64, 1)[0]
    if n > 1:
        wide = np.zeros((n - 1, 8), np.uint8)
        planes = np.frombuffer(data, np.uint8, offset=8).reshape(-1, n - 1)
        wide[:, : len(planes)] = planes.T
        folded = wide.view(np.uint64).ravel()
        out[1:] = (folded >> np.uint64(1)).view(np.int64) ^ -(folded & np.uint64(1)).view(np.int64)
    return np.cumsum(out)


def _dealt_keys(lists: DataFrame) -> DataFrame:
    """part, keys, reps, sizes, places: a row for each part of the keys' range and each slice of the lists, about 12 bytes a key."""
    schema = pa.schema([("part", pa.int32()), *((c, pa.binary()) for c in ("keys", "reps", "sizes", "places"))])
    width, low = KEY_BITS // 8, KEY_BITS - DEAL_BITS

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches, 2, DEAL_BYTES):
            b = b.take(pa.compute.sort_indices(b.column(0)))
            reps, sizes = (b.column(i).to_numpy(zero_copy_only=False) for i in range(2))
            blobs = b.column(2).to_pylist()
            n = np.array([len(x) // width for x in blobs], np.int64)
            data = np.frombuffer(b"".join(blobs), np.uint8).reshape(-1, width)
            del blobs
            if not len(data):
                continue
            part = (data[:, -1].astype(np.uint16) << 8 | data[:, -2]) >> 16 - DEAL_BITS
            order = np.argsort(part, kind="stable")  # lists come by rep, keys by place
            part = part[order]
            cut = np.flatnonzero(np.r_[True, part[1:] != part[:-1]])
            ends = np.r_[cut[1:], len(part)]
            short = np.ascontiguousarray(data[:, :4]).view(np.uint32).ravel() & np.uint32((1 << low) - 1)
            owner = np.repeat(np.arange(len(n), dtype=np.int32), n)
            starts = np.cumsum(n) - n
            columns = [[], [], [], []]
            for s, e in zip(cut, ends, strict=True):
                at = order[s:e]
                own = owner[at]
                for column, blob in zip(columns, (short[at].tobytes(), _planes(reps[own]), _planes(sizes[own]), _planes(at - starts[own])), strict=True):
                    column.append(blob)
            yield batch(schema, part[cut].astype(np.int32), *columns)

    return lists.select("rep", "size", "keys").mapInArrow(deal, "part int, keys binary, reps binary, sizes binary, places binary")


def _deal_tasks(lists: DataFrame) -> int:
    """Tasks that count keys: a task's rows may come to Python as one Arrow batch, so their bytes are bounded, not their number."""
    held = (lists.agg(F.sum(F.length("keys"))).first()[0] or 0) // (KEY_BITS // 8)
    return max(1, min(1 << DEAL_BITS, -(-held // DEAL_KEYS)))


def _shared_rows(lists: DataFrame) -> DataFrame:
    """key, rep, size, pos of the keys that two lists or more hold.

    Keys cross the shuffle once, many in a row: each slice of the lists makes a row for each part of the keys' range, and a task counts the keys of whole parts.
    """
    schema = pa.schema([("key", pa.int64()), ("rep", pa.int64()), ("size", pa.int32()), ("pos", pa.int32())])
    low = KEY_BITS - DEAL_BITS

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def solve(part: int, held: list[list]) -> Iterator[pa.RecordBatch]:
            runs = [np.frombuffer(h[0], np.uint32) for h in held]
            keys = np.concatenate(runs)
            order = np.argsort(keys, kind="stable")
            ranked = keys[order]
            same = ranked[1:] == ranked[:-1]
            order = order[np.r_[False, same] | np.r_[same, False]]
            rows = [keys[order].astype(np.int64) | part << low, *(np.concatenate([_from_planes(h[i], len(r)) for h, r in zip(held, runs, strict=True)])[order] for i in (1, 2, 3))]
            for at in range(0, len(order), 100_000):
                key, rep, size, pos = (x[at : at + 100_000] for x in rows)
                yield batch(schema, key, rep, size.astype(np.int32), pos.astype(np.int32))

        part, held = None, []
        for b in batches:
            columns = [b.column(i) for i in range(1, 5)]
            for row, at in enumerate(b.column(0).to_pylist()):
                if at != part:
                    if held:
                        yield from solve(part, held)
                    part, held = at, []
                held.append([c[row].as_buffer() for c in columns])
        if held:
            yield from solve(part, held)

    dealt = _dealt_keys(lists).repartition(_deal_tasks(lists), "part").sortWithinPartitions("part")
    return dealt.mapInArrow(count, "key long, rep long, size int, pos int")


def _fingerprint_pairs(texts: DataFrame, reps: DataFrame, n: int = 3, radius: int = 3) -> DataFrame:
    """a, b (a < b): texts that SimHash links, as in :func:`simhash_components`; those of one fingerprint with its smallest, and a forest between fingerprints."""
    prints = fingerprints(texts, n).join(reps.toDF("only"), F.col("fp_doc") == F.col("only"), "left_semi").dropDuplicates(["fp_doc"])
    prints = staged(prints, "near-prints")
    points = staged(prints.groupBy("lane0").agg(F.min("fp_doc").alias("rep"), F.count("*").alias("p_n")), "near-points")
    twins = hot_split_join(prints, points.where("p_n > 1").select(F.col("lane0").alias("p_lane"), "rep", "p_n"), [("lane0", "p_lane")], "p_n", prints.count())
    return twins.where("fp_doc <> rep").select(F.col("rep").alias("a"), F.col("fp_doc").alias("b")).unionByName(links(points, 1, radius))


def _near_by_bits(found: DataFrame, lists: DataFrame, similarity: float) -> DataFrame:
    """The pairs (a, b) whose parity bitmaps allow the similarity.

    A shingle that only one of two sets has flips one bit, so they differ in at least as many shingles as their bitmaps differ in bits: no similar pair is lost.
    """
    a, b = (lists.select(F.col("rep").alias(x), F.col("size").alias(f"size_{x}"), F.col("bits").alias(f"bits_{x}")) for x in "ab")
    whole = F.col("size_a") + F.col("size_b")
    most = whole - 2 * F.ceil(whole * (similarity / (1 + similarity)) - 1e-9)
    gap = F.expr(" + ".join(f"bit_count(bits_a[{i}] ^ bits_b[{i}])" for i in range(BITMAP // 64)))
    return found.join(a, "a").join(b, "b").where(gap <= most).select("a", "b")


def _open_rows(rows: DataFrame, roots: DataFrame, turn: int) -> DataFrame:
    """The rows of keys whose texts aren't all of one component, with ``comp``, rows of the key ``k_n``, and a ``pivot`` that changes with the turn."""
    named = rows.join(roots, F.col("rep") == F.col("node"), "left").select("key", "rep", "size", "pos", F.coalesce("root", "rep").alias("comp"))
    named = staged(named, "near-named")
    # The first shared shingle stands early in a text that has few of its own: what lies in the middle of a group has most links.
    chosen = F.min(F.struct(F.col("pos").alias("at"), F.xxhash64("rep", F.lit(turn)).alias("h"), "rep", "size", "pos", "comp")).alias("pivot")
    keys = named.groupBy(F.col("key").alias("k_key")).agg(F.count("*").alias("k_n"), chosen, F.min("comp").alias("lo"), F.max("comp").alias("hi"))
    keys = staged(keys.where("lo < hi").drop("lo", "hi"), "near-keys")
    out = staged(hot_split_join(named, keys, [("key", "k_key")], "k_n", named.count()).drop("k_key"), "near-open")
    discard(named, keys)
    return out


def _may_be_similar(a: str, b: str, similarity: float):
    """Whether two sets whose first shared shingle is at these places can be similar enough: they share what follows at most."""
    need = (F.col(f"{a}size") + F.col(f"{b}size")) * (similarity / (1 + similarity)) - 1e-9
    return F.least(F.col(f"{a}size") - F.col(f"{a}pos"), F.col(f"{b}size") - F.col(f"{b}pos")) >= need


def _verified_links(texts: DataFrame, reps: DataFrame, n: int, similarity: float) -> DataFrame:
    """SimHash's pairs are verified first; then every pair that shares a key, unless verified links connect it already.

    While keys hold too many texts to compare them all with each other, one of each key's is compared with the others and leaves
    the key; what that connects needs no further comparison.
    """
    lists = staged(_prefixes(texts, n, similarity).join(reps.toDF("only"), F.col("rep") == F.col("only"), "left_semi").dropDuplicates(["rep"]), "near-prefixes")
    rows = shared = staged(_shared_rows(lists), "near-rows")
    lists = lists.drop("keys")
    found = staged(_near_by_bits(_fingerprint_pairs(texts, reps), lists, similarity), "near-candidates")
    verified = _similar(found, texts, n, similarity)
    roots = components(verified.select("a", "b"))
    for turn in range(STAR_ROUNDS + 1):
        rows = _open_rows(rows, roots, turn)
        if not turn:
            discard(shared)
        held, pairs = rows.agg(F.count("*"), F.sum(F.col("k_n") - 1) / 2).first()
        if not held:
            break
        last = turn == STAR_ROUNDS or pairs <= PAIRS_PER_ROW * held
        if last:
            one, two = (rows.select(*(F.col(c).alias(f"{x}_{c}") for c in ("key", "rep", "size", "pos", "comp"))) for x in "xy")
            met = one.join(two, (F.col("x_key") == F.col("y_key")) & (F.col("x_rep") < F.col("y_rep")))
        else:
            met = rows.where("rep <> pivot.rep").select(*(F.col(c).alias(f"x_{c}") for c in ("rep", "size", "pos", "comp")), *(F.col(f"pivot.{c}").alias(f"y_{c}") for c in ("rep", "size", "pos", "comp")))
        met = met.where((F.col("x_comp") != F.col("y_comp")) & _may_be_similar("x_", "y_", similarity))
        met = met.select(F.least("x_rep", "y_rep").alias("a"), F.greatest("x_rep", "y_rep").alias("b")).distinct()
        found = staged(_near_by_bits(met, lists, similarity), "near-candidates")
        verified = staged(verified.unionByName(_similar(found, texts, n, similarity)), "near-verified")
        if last:
            break
        roots = components(verified.select("a", "b"))
        rows = rows.where("rep <> pivot.rep").select("key", "rep", "size", "pos")
    return verified


def _similar(found: DataFrame, texts: DataFrame, n: int, similarity: float) -> DataFrame:
    """a, b, similarity: the pairs whose sets of shingles are similar enough."""
    nodes = found.select(F.explode(F.array("a", "b")).alias("node")).distinct()
    sets = staged(shingle_sets(texts.join(checked_broadcast(nodes, BROADCAST_ROWS), F.col("doc_id") == F.col("node"), "left_semi").dropDuplicates(["doc_id"]), n), "near-sets")
    left, right = sets.toDF("a", "set_a"), sets.toDF("b", "set_b")
    common = F.size(F.array_intersect("set_a", "set_b"))
    score = common / (F.size("set_a") + F.size("set_b") - common)
    out = staged(found.join(left, "a").join(right, "b").select("a", "b", score.alias("similarity")).where(F.col("similarity") >= similarity), "near-similar")
    discard(sets)
    return out


def _shingle_set(text: bytes, n: int) -> np.ndarray:
    s = shingles(text.lower().split(), n) or [b""]
    return np.unique(np.fromiter(map(xxhash.xxh64_intdigest, s, repeat(SEED)), np.uint64, len(s)).view(np.int64))


def shingle_sets(docs: DataFrame, n: int) -> DataFrame:
    """doc_id, set: distinct 64-bit hashes of the n-word shingles (a text without words has one, of nothing)."""
    schema = pa.schema([("doc_id", pa.int64()), ("set", pa.list_(pa.int64()))])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in slices(batches):
            sets = [_shingle_set(text, n) for text in bytes_of(b.column(1))]
            yield batch(schema, b.column(0).cast(pa.int64()), pa.array(sets, type=pa.list_(pa.int64())))

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, set array<long>")


def near_duplicate_groups(docs: DataFrame, n: int = 5, similarity: float = 0.8) -> DataFrame:
    """doc_id, keeper: for every doc_id the smallest one of its group of equal and near-duplicate texts."""
    texts = docs.select("doc_id", "text").where("doc_id is not null")
    groups = _text_groups(texts)
    verified = _verified_links(texts, groups.select(F.col("group_rep").alias("rep")).distinct(), n, similarity)
    roots = components(verified.select("a", "b"))
    return groups.join(roots, F.col("group_rep") == F.col("node"), "left").select(F.col("group_doc").alias("doc_id"), F.coalesce("root", "group_rep").alias("keeper"))


def drop_near_duplicates(docs: DataFrame, n: int = 5, similarity: float = 0.8) -> DataFrame:
    """One document of each near-duplicate group stays, the one with the smallest doc_id; rows without doc_id all stay."""
    groups = near_duplicate_groups(docs, n, similarity)
    gone = staged(groups.where("doc_id <> keeper").select(F.col("doc_id").alias("gone_doc")).distinct(), "near-gone")
    return docs.join(checked_broadcast(gone, BROADCAST_ROWS), docs["doc_id"] == gone["gone_doc"], "left_anti")
