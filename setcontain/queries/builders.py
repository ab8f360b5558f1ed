"""Set builders: emitted as cardinality and sorted members."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import build, compare, encode
from ..sources.io import load
from ..workloads import ELEMENTS, relation
from . import oracles

QUERIES: dict = {}
SQL: dict = {}


def _shown(rel):
    return rel.select("id", F.size("elems").cast("long").alias("card"), F.array_join(F.array_sort("elems").cast("array<string>"), ",").alias("members"))


def _add(name: str, make, rows: str) -> None:
    QUERIES[name] = lambda s, d: _shown(make(s, d))
    SQL[name] = oracles.sets(rows)


_add("sets_from_rows", lambda s, d: relation(s, d, "order_parts"), ELEMENTS["order_parts"])
_add("sets_from_text", lambda s, d: relation(s, d, "doc_words").where(F.size("elems") > 0), ELEMENTS["doc_words"])
_add("sets_from_html", lambda s, d: relation(s, d, "page_words"), ELEMENTS["page_words"])
_add("sets_from_json", lambda s, d: build.from_json(load(s, d, "events", ["user_id", "props"]), "user_id", "props", "$.k"), ELEMENTS["user_k"])
_add("sets_from_delimited", lambda s, d: relation(s, d, "part_words"), ELEMENTS["part_words"])
_add(
    "sets_from_shingles",
    lambda s, d: build.from_shingles(load(s, d, "benchmark", ["item_id", "text"]), "item_id", "text", 3),
    """SELECT DISTINCT item_id AS id, w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] AS elem FROM (
SELECT item_id, w, unnest(range(1, len(w) - 1)) AS i FROM (SELECT item_id, regexp_extract_all(lower(text), '[a-z0-9]+') AS w FROM benchmark))""",
)
_add(
    "sets_from_vector",
    lambda s, d: relation(s, d, "vector_dims"),
    """SELECT id, elem FROM (SELECT vec_id AS id, i - 1 AS elem, row_number() OVER (PARTITION BY vec_id ORDER BY CAST(embedding[i] AS DOUBLE) DESC, i) AS place
FROM (SELECT vec_id, embedding, unnest(range(1, len(embedding) + 1)) AS i FROM embeddings)) WHERE place <= 8""",
)
_add("sets_from_map", lambda s, d: build.from_map(load(s, d, "part", ["p_partkey", "p_brand", "p_size"]).select("p_partkey", F.create_map("p_brand", "p_size").alias("m")), "p_partkey", "m"), "SELECT p_partkey AS id, p_brand AS elem FROM part")
_add("unnest_roundtrip", lambda s, d: build.renest(build.unnest(relation(s, d, "part_words"))), ELEMENTS["part_words"])
_add("filter_card_range", lambda s, d: relation(s, d, "order_parts").where(F.size("elems").between(5, 7)), f"SELECT * FROM ({ELEMENTS['order_parts']}) WHERE id IN (SELECT id FROM ({ELEMENTS['order_parts']}) GROUP BY id HAVING count(*) BETWEEN 5 AND 7)")
_add("filter_has_element", lambda s, d: relation(s, d, "order_parts").where(F.array_contains("elems", F.lit(77).cast("long"))), f"SELECT * FROM ({ELEMENTS['order_parts']}) WHERE id IN (SELECT id FROM ({ELEMENTS['order_parts']}) WHERE elem = 77)")
# Dictionary codes follow the order of the values.
_add("sets_dictionary_coded", lambda s, d: encode.dictionary([relation(s, d, "order_brands")])[0], f"SELECT id, dense_rank() OVER (ORDER BY elem) - 1 AS elem FROM ({ELEMENTS['order_brands']})")

QUERIES["array_setops_cards"] = lambda s, d: (
    (u := relation(s, d, "user_k")).select(F.col("id").alias("id1"), F.col("elems").alias("a")).join(u.select((F.col("id") - 1).alias("id1"), F.col("elems").alias("b")), "id1")
    .select("id1", F.size(F.array_union("a", "b")).cast("long").alias("n_union"), F.size(F.array_intersect("a", "b")).cast("long").alias("n_common"), F.size(F.array_except("a", "b")).cast("long").alias("n_left"), F.arrays_overlap("a", "b").cast("long").alias("meets"))
)
SQL["array_setops_cards"] = f"""WITH u AS ({ELEMENTS["user_k"]}), n AS (SELECT id, count(*) AS n FROM u GROUP BY id),
c AS (SELECT a.id, count(*) AS c FROM u a JOIN u b ON b.id = a.id + 1 AND a.elem = b.elem GROUP BY a.id)
SELECT x.id AS id1, x.n + y.n - coalesce(c, 0) AS n_union, coalesce(c, 0) AS n_common, x.n - coalesce(c, 0) AS n_left, CAST(coalesce(c, 0) > 0 AS BIGINT) AS meets
FROM n x JOIN n y ON y.id = x.id + 1 LEFT JOIN c ON c.id = x.id"""


def _coverage(s, d):
    a = relation(s, d, "bench_words").select(F.col("id").alias("id1"), F.col("elems").alias("a"))
    b = relation(s, d, "doc_words").select(F.col("id").alias("id2"), F.col("elems").alias("b"))
    share = F.floor(compare.coverage(F.col("a"), F.col("b")) * 1000).cast("long")
    return F.broadcast(a).crossJoin(b).select("id1", "id2", share.alias("per_mille")).where("per_mille >= 800")


QUERIES["coverage_benchmark_docs"] = _coverage
SQL["coverage_benchmark_docs"] = f"""WITH a AS ({ELEMENTS["bench_words"]}), b AS ({ELEMENTS["doc_words"]}), na AS (SELECT id, count(*) AS n FROM a GROUP BY id),
m AS (SELECT a.id AS id1, b.id AS id2, count(*) AS c FROM a JOIN b ON a.elem = b.elem GROUP BY a.id, b.id)
SELECT id1, id2, CAST(floor(c / n * 1000) AS BIGINT) AS per_mille FROM m JOIN na ON na.id = id1 WHERE floor(c / n * 1000) >= 800"""
