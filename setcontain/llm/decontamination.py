"""Benchmark decontamination with native DataFrame operations only.

A document is contaminated by an item if some window of as many words as the item has a weighted similarity of at least
`similarity` with it, over five-word shingles counted with repeats (shared counts over joint counts).  A document of fewer words than the
item has one window, its whole text.

1. Windows.  Only windows that share shingles with some item can be similar, so the shingles of all documents meet the items' shingles first
   (a broadcast of checked size, else a shuffled join).  Of the windows of an item's length those are taken in which enough shingles
   belong to any item of that length for the similarity to be possible: a bound that loses no window.  Equal windows are one from here on.
2. Fingerprints.  Item and window get a SimHash of `BITS` bits of their shingles, cut into blocks of `BLOCK` bits.  Two fingerprints within the
   radius differ in at most ``radius // number of blocks`` bits of some block, so the multi-index holds each block of the items under all values within so
   many flips, and a window looks up its own blocks; a pair meets once a block at most.  Pairs beyond the radius go.
3. Candidates are verified by their exact weighted similarity.

The radius follows from the similarity: the expected share of differing bits is the angle between the shingle vectors, and the radius lies
`SIGMAS` standard deviations above it.

Defined results: null texts are empty; an empty text has no window; an item without words contaminates nothing; an item of fewer than five words is one
shingle and must occur as a whole; rows with null doc_id take part like others; rows that share a doc_id are documents of their own unless their texts are equal; equal items are all
reported; repeated items count once; empty tables, no rows; other columns are ignored by :func:`contaminated` and kept, whatever their names, by :func:`drop_contaminated`.
"""

from __future__ import annotations

import math
from itertools import combinations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import SPACE, ascii_lower, checked_broadcast, discard, staged, table

SHINGLE = 5
SIGMAS = 4
BITS, BLOCK = 256, 16
#: Benchmark shingles that may be broadcast: 24 bytes each.
BROADCAST_ROWS = 500_000
_WORDS = "filter(split({}, '{}'), w -> w != '')"


def radius_for(similarity: float, bits: int = BITS) -> int:
    """Bits within which fingerprints of vectors of this weighted similarity differ, with `SIGMAS` to spare."""
    cosine = 2 * similarity / (1 + similarity)
    p = math.acos(min(1.0, cosine)) / math.pi
    return min(bits - 1, math.ceil(bits * p + SIGMAS * math.sqrt(bits * p * (1 - p))))


def _words(df: DataFrame, keep: list[str]) -> DataFrame:
    lowered = ascii_lower(F.coalesce(F.col("text"), F.lit("")))
    return df.select(*keep, F.filter(F.split(lowered, SPACE), lambda w: w != "").alias("words"))


def _shingles(n: int, hashes: str = "hashes") -> str:
    """SQL of the array of hashes of n-word shingles, from the array of word hashes; null where there are too few words."""
    terms = ", ".join(f"{hashes}[i + {k}]" for k in range(n))
    return f"if(size({hashes}) < {n}, array(), transform(sequence(0, size({hashes}) - {n}), i -> xxhash64({terms})))"


def item_table(benchmark: DataFrame) -> DataFrame:
    """item_id, length (words), width (words of a shingle), shingles (array of long, with repeats); distinct."""
    rows = _words(benchmark, ["item_id"]).where(F.size("words") > 0).withColumn("hashes", F.transform("words", lambda w: F.xxhash64(w)))
    width = F.least(F.lit(SHINGLE), F.size("words"))
    whole = F.when(F.size("words") >= SHINGLE, F.expr(_shingles(SHINGLE)))
    for n in range(1, SHINGLE):
        whole = whole.when(F.size("words") == n, F.expr(_shingles(n)))
    return rows.select("item_id", F.size("words").alias("length"), width.alias("width"), whole.alias("shingles")).distinct()


def _print(array: str) -> str:
    """SQL of the fingerprint of an array of hashes, in lanes of 64 bits: bit set where over half have it."""
    # A one-element array binds the lane's hashes to a name, so that they are computed once and not for each bit.
    ones = "aggregate(hs, 0, (n, h) -> n + cast(shiftright(h, b) & 1 as int))"
    lane = f"aggregate(sequence(0, 63), 0L, (f, b) -> if(2 * {ones} > size(hs), f | shiftleft(1L, b), f))"
    return "array({})".format(", ".join(f"transform(array(transform({array}, x -> xxhash64(x, {k}L))), hs -> {lane})[0]" for k in range(BITS // 64)))


def _bag(array: str) -> str:
    """SQL of a set that stands for an array with repeats: each hash with its occurrence number, as one hash."""
    return f"transform(array(array_sort({array})), s -> transform(s, (h, i) -> if(i >= array_position(s, h), xxhash64(h, i - array_position(s, h)), h)))[0]"


def flips(most: int) -> list[int]:
    """All block masks with at most so many bits."""
    return [sum(1 << b for b in chosen) for k in range(most + 1) for chosen in combinations(range(BLOCK), k)]


def _block_keys(print_: str, length: str, most: int) -> str:
    """SQL of the multi-index keys of a fingerprint: item length, block number and the block's bits with up to so many flipped."""
    blocks = [f"(shiftleft(cast({length} as long), 32) | {k << BLOCK}L | (shiftrightunsigned({print_}[{k * BLOCK // 64}], {k * BLOCK % 64}) & {(1 << BLOCK) - 1}L))" for k in range(BITS // BLOCK)]
    masks = ", ".join(f"{m}L" for m in flips(most))
    return f"flatten(transform(array({', '.join(blocks)}), v -> transform(array({masks}), m -> v ^ m)))"


def _marked(docs: DataFrame) -> DataFrame:
    """doc_id, mark (hash of the text), text: what tells documents apart, also where ids are null or repeat."""
    return docs.select("doc_id", F.xxhash64("text").alias("mark"), "text")


def _hits(docs: DataFrame, items: DataFrame, widths: list[int]) -> DataFrame:
    """doc_id, mark, length, width, total, pos: number of shingles, and positions in whole texts of shingles that some item of that length has."""
    keys = items.select("length", "width", F.explode("shingles").alias("shingle")).distinct()
    keys = checked_broadcast(staged(keys, "decon-keys"), BROADCAST_ROWS)
    rows = _words(docs, ["doc_id", "mark"]).select("doc_id", "mark", F.transform("words", lambda w: F.xxhash64(w)).alias("hashes"))
    found = None
    for n in widths:
        one = rows.select("doc_id", "mark", (F.size("hashes") - n + 1).alias("total"), F.posexplode(F.expr(_shingles(n))).alias("pos", "h")).join(keys.where(F.col("width") == n), F.col("h") == F.col("shingle")).select("doc_id", "mark", "length", "width", "total", "pos")
        found = one if found is None else found.unionByName(one)
    return found


def _starts(hits: DataFrame, similarity: float) -> DataFrame:
    """doc_id, mark, length, width, start: windows in which enough positions are hits.

    A window of S shingles and an item of I have similarity c / (S + I - c) for c shared ones, so c must reach (S + I) t / (1 + t).
    S is I, or all shingles of a document that has fewer.
    The first of the hits that suffice has the last of them that many rows on; lonely hits leave before any are spread out.
    """
    whole = F.col("length") - F.col("width") + 1
    size = F.least(whole, F.col("total"))
    need = F.ceil((size + whole) * similarity / (1 + similarity) - 1e-9).cast("int")
    line = Window.partitionBy("doc_id", "mark", "length", "width", "total").orderBy("pos")
    held = hits.withColumn("size", size).withColumn("need", need).withColumn("row", F.row_number().over(line))
    ahead = held.select(*(F.col(c).alias(f"a_{c}") for c in ("doc_id", "mark", "length", "width", "total", "pos")), (F.col("row") - F.col("need") + 1).alias("a_row"))
    same = F.col("doc_id").eqNullSafe(F.col("a_doc_id")) & (F.col("row") == F.col("a_row"))
    for c in ("mark", "length", "width", "total"):
        same = same & (F.col(c) == F.col(f"a_{c}"))
    good = held.join(ahead, same).where(F.col("a_pos") - F.col("pos") < F.col("size"))
    # A window that holds both begins no later than the first and ends no earlier than the last.
    first = F.greatest(F.lit(0), F.col("a_pos") - F.col("size") + 1)
    last = F.least(F.col("pos"), F.col("total") - F.col("size"))
    return good.where(first <= last).select("doc_id", "mark", "length", "width", F.explode(F.sequence(first, last)).alias("start")).distinct()


def item_windows(docs: DataFrame, items: DataFrame, similarity: float) -> DataFrame:
    """doc_id, mark, start, length, width, window (shingles): item-sized windows that can reach the similarity."""
    widths = sorted(r["width"] for r in items.select("width").distinct().collect())
    marked = _marked(docs)
    starts = staged(_starts(staged(_hits(marked, items, widths).distinct(), "decon-hits"), similarity), "decon-starts")
    wanted = starts.groupBy(F.col("doc_id").alias("w_doc"), F.col("mark").alias("w_mark")).agg(F.collect_list(F.struct("length", "width", "start")).alias("windows"))
    wanted = checked_broadcast(staged(wanted, "decon-wanted"), BROADCAST_ROWS // 10)
    # Rows that repeat a document have its windows once more; they are made distinct below.
    rows = marked.join(wanted, F.col("doc_id").eqNullSafe(F.col("w_doc")) & (F.col("mark") == F.col("w_mark")))
    hashed = _words(rows, ["doc_id", "mark", "windows"]).select("doc_id", "mark", "windows", F.transform("words", lambda w: F.xxhash64(w)).alias("hashes"))
    each = hashed.select("doc_id", "mark", *(F.expr(_shingles(n)).alias(f"s{n}") for n in widths), F.explode("windows").alias("w"))
    part = F.coalesce(*(F.when(F.col("w.width") == n, F.expr(f"slice(s{n}, w.start + 1, w.length - {n} + 1)")) for n in widths))
    return each.select("doc_id", "mark", "w.start", "w.length", "w.width", part.alias("window")).distinct()


def fingerprint_pairs(unique: DataFrame, items: DataFrame, radius: int) -> DataFrame:
    """u_id, i_id, distance: windows and items of one length within the radius, by the multi-index."""
    index = items.select("i_id", F.explode(F.expr(_block_keys("i_print", "length", radius // (BITS // BLOCK)))).alias("i_key"))
    asked = unique.select("u_id", "w_print", F.explode(F.expr(_block_keys("w_print", "length", 0))).alias("key"))
    prints = checked_broadcast(items.select(F.col("i_id").alias("p_id"), "i_print"), BROADCAST_ROWS // 10)
    gap = F.expr(" + ".join(f"bit_count(w_print[{k}] ^ i_print[{k}])" for k in range(BITS // 64)))
    met = asked.join(index.hint("merge"), F.col("key") == F.col("i_key")).select("u_id", "w_print", "i_id").join(prints, F.col("i_id") == F.col("p_id"))
    return met.select("u_id", "i_id", gap.alias("distance")).where(F.col("distance") <= radius).distinct()


def contaminated(docs: DataFrame, benchmark: DataFrame, similarity: float = 0.8, radius: int | None = None) -> DataFrame:
    """doc_id, mark (hash of the text), item_id, start (word of the best window), distance (bits), similarity: one row for each document and item."""
    radius = radius_for(similarity) if radius is None else radius
    items = item_table(benchmark).select("*", F.expr(_print("shingles")).alias("i_print"), F.expr(_bag("shingles")).alias("i_bag"), F.monotonically_increasing_id().alias("i_id"))
    items = staged(items, "decon-items")
    if not items.limit(1).count():
        return docs.sparkSession.createDataFrame([], "doc_id long, mark long, item_id long, start int, distance int, similarity double")
    windows = staged(item_windows(docs, items, similarity), "decon-windows")
    one = windows.select("length", "window").distinct()
    unique = staged(one.select("*", F.expr(_print("window")).alias("w_print"), F.expr(_bag("window")).alias("w_bag"), F.monotonically_increasing_id().alias("u_id")), "decon-unique")
    pairs = staged(fingerprint_pairs(unique, items, radius), "decon-pairs")
    shared = F.size(F.array_intersect("w_bag", "i_bag"))
    held = pairs.join(unique, "u_id").join(items.select("i_id", "item_id", "i_bag"), "i_id")
    scored = held.select("length", "window", "item_id", "distance", (shared / (F.size("w_bag") + F.size("i_bag") - shared)).alias("similarity")).where(F.col("similarity") >= similarity)
    scored = staged(scored.select(F.col("length").alias("x_length"), F.col("window").alias("x_window"), "item_id", "distance", "similarity"), "decon-scored")
    discard(unique, pairs)
    found = windows.join(checked_broadcast(scored, BROADCAST_ROWS // 20), (F.col("length") == F.col("x_length")) & (F.col("window") == F.col("x_window")))
    best = F.max(F.struct("similarity", (-F.col("start")).alias("back"), "distance")).alias("best")
    return found.groupBy("doc_id", "mark", "item_id").agg(best).select("doc_id", "mark", "item_id", (-F.col("best.back")).alias("start"), "best.distance", "best.similarity")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, similarity: float = 0.8) -> DataFrame:
    """The documents, all columns, that no item contaminates."""
    bad = contaminated(docs, benchmark, similarity).select(F.col("doc_id").alias("bad_doc"), F.col("mark").alias("bad_mark")).distinct()
    bad = checked_broadcast(staged(bad, "decon-bad"), BROADCAST_ROWS)
    return docs.join(bad, docs["doc_id"].eqNullSafe(bad["bad_doc"]) & (F.xxhash64(docs["text"]) == bad["bad_mark"]), "left_anti")


def op6_decontamination(spark, sf_dir: str) -> DataFrame:
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")).select("doc_id", "item_id", "start", "similarity")


#: The exact similarity of every window that holds a shingle of the item, without fingerprints.
OP6_SQL = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents),
b AS (
  SELECT item_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM benchmark),
items AS (SELECT item_id, w, least(5, len(w)) AS k FROM b WHERE len(w) > 0),
wanted AS (
  SELECT item_id, k, size, gram, count(*) AS c FROM (
    SELECT item_id, k, len(w) - k + 1 AS size, array_to_string(w[i:i + k - 1], ' ') AS gram FROM (SELECT *, unnest(range(1, len(w) - k + 2)) AS i FROM items))
  GROUP BY ALL),
grams AS (
  SELECT doc_id, k, i - 1 AS pos, len(w) - k + 1 AS total, array_to_string(w[i:i + k - 1], ' ') AS gram
  FROM (SELECT doc_id, w, k, unnest(range(1, len(w) - k + 2)) AS i FROM d, (SELECT DISTINCT k FROM items))),
hits AS (SELECT doc_id, item_id, pos, gram, total, size, least(size, total) AS span, c FROM grams JOIN wanted USING (k, gram)),
starts AS (
  SELECT DISTINCT doc_id, item_id, size, span, start
  FROM (SELECT *, unnest(range(greatest(0, pos - span + 1), least(pos, total - span) + 1)) AS start FROM hits)),
shared AS (
  SELECT doc_id, item_id, size, span, start, sum(n) AS c FROM (
    SELECT s.doc_id, s.item_id, s.size, s.span, s.start, h.gram, least(count(*), any_value(h.c)) AS n
    FROM starts s JOIN hits h ON s.doc_id = h.doc_id AND s.item_id = h.item_id AND h.pos BETWEEN s.start AND s.start + s.span - 1
    GROUP BY ALL)
  GROUP BY ALL),
scored AS (SELECT doc_id, item_id, start, CAST(c AS DOUBLE) / CAST(size + span - c AS DOUBLE) AS similarity FROM shared)
SELECT doc_id, item_id, CAST(arg_min(start, (-similarity, start)) AS INTEGER) AS start, max(similarity) AS similarity
FROM scored WHERE similarity >= 0.8 GROUP BY doc_id, item_id
"""
