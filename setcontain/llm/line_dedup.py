"""Line dedup with native DataFrame operations only.

A line's key is the line stripped of ASCII white space with A-Z lower-cased.  Long keys that
enough documents share lose their lines everywhere but in the largest document id.  Only a
128-bit digest of a key is shuffled.  Digests are range-partitioned with a secondary sort by document, largest first, and
position; a run of equal digests then streams by: its first document is the one that keeps the line, and its rank tells whether the run has enough documents.
Decisions come back per document as a sparse keep bitmap: word number -> 64 bits, set where a line is kept; words without a dropped line are left out.

A digest that very many lines have would fill a range of its own.  Such digests, known from a hash sample of the lines, are added up per
task first instead, and their few rows of (digest, keeper) are broadcast to the lines, which stay where they are.  The sample
only chooses the way; both ways give the same decisions.

Defined results: null or empty text is one empty line; null doc_id ranks below every id and forms one
document; identical repeated rows count as one document and get the same decision; empty table, no rows; other columns
are ignored by :func:`line_decisions` and kept by :func:`dedup_lines`, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import ascii_lower, staged, table

#: Lines in the sample that finds very common digests, about; digests with over 1 / `HOT_SHARE` of the sample are common, so fewer than that many are.
SAMPLE_LINES, HOT_SHARE = 1_000_000, 2_000
#: Lines of the sample that a digest has at least if it is called common.
HOT_LEAST = 1_000
_TEXT = "coalesce({}, '')"
_BLANKS = " \t\n\x0b\x0c\r"


def _key(line):
    return ascii_lower(F.btrim(line, F.lit(_BLANKS)))


def line_keys(docs: DataFrame, min_chars: int) -> DataFrame:
    """ld_doc, ld_text (row key within a document), ld_pos, ld_key: every line whose key is long enough."""
    text = _TEXT.format("text")
    lines = docs.select(F.col("doc_id").alias("ld_doc"), F.xxhash64(F.expr(text)).alias("ld_text"), F.posexplode(F.split(F.expr(text), "\n", -1)).alias("ld_pos", "line"))
    # A key is never longer than its line, so short lines leave before the costly part.
    keyed = lines.where(F.length("line") >= min_chars).withColumn("key", _key("line")).where(F.length("key") >= min_chars)
    return keyed.select("ld_doc", "ld_text", "ld_pos", F.unhex(F.substring(F.sha2("key", 256), 1, 32)).alias("ld_key"))


def _common(keys: DataFrame) -> DataFrame:
    """c_key: fewer than `HOT_SHARE` digests, those that a hash sample often has."""
    share = max(1, keys.count() // SAMPLE_LINES)
    some = keys.where(F.pmod(F.xxhash64("ld_doc", "ld_text", "ld_pos"), F.lit(share)) == 0).groupBy(F.col("ld_key").alias("c_key")).agg(F.count("*").alias("n"))
    some = staged(some, "line-sample")
    total = some.agg(F.sum("n")).first()[0] or 0
    return some.where(F.col("n") > max(HOT_LEAST, total // HOT_SHARE)).select("c_key")


def dropped_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """ld_doc, ld_text, ld_pos of the lines that go."""
    keys = staged(line_keys(docs, min_chars), "line-keys")
    common = F.broadcast(staged(_common(keys), "line-common"))
    cool = keys.join(common, F.col("ld_key") == F.col("c_key"), "left_anti")
    newest = F.col("ld_doc").desc_nulls_last()
    runs = cool.repartitionByRange("ld_key").sortWithinPartitions("ld_key", newest, "ld_pos")
    run = Window.partitionBy("ld_key").orderBy(newest)
    seen = runs.withColumn("rank", F.dense_rank().over(run)).withColumn("docs", F.max("rank").over(Window.partitionBy("ld_key")))
    gone = seen.where((F.col("rank") > 1) & (F.col("docs") >= min_docs)).select("ld_doc", "ld_text", "ld_pos")

    hot = keys.join(common, F.col("ld_key") == F.col("c_key"))
    held = hot.select("c_key", "ld_doc").distinct().groupBy(F.col("c_key").alias("k_key")).agg(F.count("*").alias("docs"), F.max("ld_doc").alias("keeper")).where(F.col("docs") >= min_docs)
    also = hot.join(F.broadcast(held), F.col("c_key") == F.col("k_key")).where(~F.col("ld_doc").eqNullSafe(F.col("keeper"))).select("ld_doc", "ld_text", "ld_pos")
    return gone.unionByName(also)


def keep_bitmaps(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """bm_doc, bm_text, bm_keep (map of word number to 64 bits), bm_dropped (number of lines): rows of documents that lose lines."""
    bit = F.expr("shiftleft(1L, cast(ld_pos % 64 as int))")
    # Rows that repeat a document repeat its lines: a bit is set once, however often it comes.
    words = dropped_lines(docs, min_chars, min_docs).groupBy("ld_doc", "ld_text", F.floor(F.col("ld_pos") / 64).cast("int").alias("word")).agg(F.bit_or(bit).alias("bits"))
    pairs = F.array_sort(F.collect_list(F.struct("word", F.bitwise_not("bits").alias("bits"))))
    return words.groupBy(F.col("ld_doc").alias("bm_doc"), F.col("ld_text").alias("bm_text")).agg(F.map_from_entries(pairs).alias("bm_keep"), F.sum(F.bit_count("bits")).alias("bm_dropped"))


def line_decisions(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """doc (all columns of ``docs`` as a struct), ld_lines, ld_n_dropped, ld_keep_bitmap (null: all stay) and ld_kept_text."""
    maps = keep_bitmaps(docs, min_chars, min_docs)
    text = _TEXT.format("doc.text")
    rows = docs.select(F.struct(*(docs[c] for c in docs.columns)).alias("doc")).withColumn("ld_text", F.xxhash64(F.expr(text)))
    joined = rows.join(maps, F.col("doc.doc_id").eqNullSafe(F.col("bm_doc")) & (F.col("ld_text") == F.col("bm_text")), "left")
    lines = f"split({text}, '\n', -1)"
    kept = f"filter({lines}, (l, i) -> (coalesce(bm_keep[cast(i div 64 as int)], -1L) & shiftleft(1L, cast(i % 64 as int))) <> 0)"
    return joined.select(
        "doc", F.expr(f"cast(size({lines}) as long)").alias("ld_lines"), F.coalesce("bm_dropped", F.lit(0)).cast("long").alias("ld_n_dropped"), F.col("bm_keep").alias("ld_keep_bitmap"),
        F.expr(f"if(bm_keep is null, {text}, array_join({kept}, '\n'))").alias("ld_kept_text"),
    )


def dedup_lines(docs: DataFrame, min_chars: int = 40, min_docs: int = 5) -> DataFrame:
    """The documents with their shared lines removed; ``n_chars``, where present, follows the new text."""
    changed = F.col("ld_n_dropped") > 0
    new = {"text": F.when(changed, F.col("ld_kept_text")).otherwise(F.col("doc.text"))}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(changed, F.length("ld_kept_text")).otherwise(F.col("doc.n_chars")).cast(docs.schema["n_chars"].dataType)
    return line_decisions(docs, min_chars, min_docs).select(*(new.get(c, F.col("doc")[c]).alias(c) for c in docs.columns))


def op5_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    bitmap = F.expr("array_join(transform(map_entries(ld_keep_bitmap), e -> concat(e.key, ':', lower(lpad(hex(e.value), 16, '0')))), ',')")
    return line_decisions(docs).select("doc.doc_id", F.col("ld_lines").alias("n_lines"), F.col("ld_n_dropped").alias("n_dropped"), F.sha2("ld_kept_text", 256).alias("kept_sha256"), F.coalesce(bitmap, F.lit("")).alias("keep_bitmap"))


#: keep_bitmap: of each word of 64 lines that loses one its number and the bits of the lines that stay, hexadecimal, comma-joined.
OP5_SQL = r"""
WITH lines AS (
  SELECT doc_id, unnest(l) AS line, unnest(range(len(l))) AS pos
  FROM (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS l FROM documents)),
keyed AS (
  SELECT doc_id, pos, line, translate(trim(line, chr(32)||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM lines),
shared AS (
  SELECT key, max(doc_id) AS keeper FROM keyed WHERE length(key) >= 40 GROUP BY key HAVING count(DISTINCT doc_id) >= 5),
marked AS (
  SELECT k.doc_id, k.pos, k.line, s.key IS NOT NULL AND k.doc_id <> s.keeper AS gone FROM keyed k LEFT JOIN shared s ON k.key = s.key),
decided AS (
  SELECT doc_id, count(*) AS n_lines, CAST(count(*) FILTER (gone) AS BIGINT) AS n_dropped,
    sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
  FROM marked GROUP BY doc_id),
words AS (
  SELECT doc_id, pos // 64 AS word, 18446744073709551615::HUGEINT - sum(1::HUGEINT << CAST(pos % 64 AS INT)) AS bits
  FROM marked WHERE gone GROUP BY ALL),
maps AS (
  SELECT doc_id, string_agg(word || ':' || lower(lpad(to_hex(CAST(bits AS UBIGINT)), 16, '0')), ',' ORDER BY word) AS keep_bitmap
  FROM words GROUP BY doc_id)
SELECT d.*, coalesce(keep_bitmap, '') AS keep_bitmap FROM decided d LEFT JOIN maps USING (doc_id)
"""
