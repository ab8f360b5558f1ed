"""Set relations of the experiments on the given tables.  Each has an SQL twin of its (id, elem) rows in ``ELEMENTS``."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import build
from .sources.io import load

DAY_ID = "user_id * 1000 + dayofyear(ts)"


def _rows(spark: SparkSession, d: str, name: str) -> DataFrame:
    """(id, elem) of the relations that come from rows."""
    line = load(spark, d, "lineitem", ["l_orderkey", "l_partkey", "l_suppkey"])
    if name == "order_parts":
        return line.selectExpr("l_orderkey id", "l_partkey elem")
    if name == "supplier_parts":
        return line.selectExpr("l_suppkey id", "l_partkey elem")
    if name == "part_suppliers":
        return line.selectExpr("l_partkey id", "l_suppkey elem")
    if name == "customer_parts":
        return line.join(load(spark, d, "orders", ["o_orderkey", "o_custkey"]), F.col("l_orderkey") == F.col("o_orderkey")).selectExpr("o_custkey id", "l_partkey elem")
    if name in ("order_brands", "customer_brands"):
        owner = _rows(spark, d, name.replace("brands", "parts"))
        return owner.join(load(spark, d, "part", ["p_partkey", "p_brand"]), F.col("elem") == F.col("p_partkey")).selectExpr("id", "p_brand elem")
    events = load(spark, d, "events", ["user_id", "ts", "event_type", "props"])
    if name == "userday_types":
        return events.selectExpr(f"{DAY_ID} id", "event_type elem")
    if name == "userday_k":
        return events.selectExpr(f"{DAY_ID} id", "cast(get_json_object(props, '$.k') as bigint) elem")
    if name == "user_k":
        return events.selectExpr("user_id id", "cast(get_json_object(props, '$.k') as bigint) elem")
    raise KeyError(name)


def relation(spark: SparkSession, d: str, name: str) -> DataFrame:
    """(id, elems) by name."""
    if name == "order_parts_all":
        line = load(spark, d, "lineitem", ["l_orderkey", "l_partkey"])
        rows = load(spark, d, "orders", ["o_orderkey"]).join(line, F.col("o_orderkey") == F.col("l_orderkey"), "left").selectExpr("o_orderkey id", "l_partkey elem")
        return build.from_rows(rows, "id", "elem", keep_empty=True)
    if name == "part_words":
        return build.from_delimited(load(spark, d, "part", ["p_partkey", "p_name"]), "p_partkey", "p_name")
    if name == "doc_words":
        return build.from_text(load(spark, d, "documents", ["doc_id", "text"]), "doc_id", "text")
    if name == "bench_words":
        return build.from_text(load(spark, d, "benchmark", ["item_id", "text"]), "item_id", "text")
    if name == "turn_words":
        return build.from_text(load(spark, d, "conversations").selectExpr("conv_id * 100 + turn id", "text"), "id", "text")
    if name == "page_words":
        return build.from_html(load(spark, d, "pages", ["page_id", "html"]), "page_id", "html")
    if name == "vector_dims":
        return build.from_vector(load(spark, d, "embeddings", ["vec_id", "embedding"]), "vec_id", "embedding", 8)
    return build.from_rows(_rows(spark, d, name), "id", "elem")


def filled(rel: DataFrame) -> DataFrame:
    """Without the empty sets, which have no (id, elem) rows and so aren't in the SQL of a join."""
    return rel.where(F.size("elems") > 0)


#: (id, elem) rows of every relation, distinct, for the oracles.
_TOK = "unnest(list_distinct(regexp_extract_all(lower({}), '[a-z0-9]+')))"
ELEMENTS = {
    "order_parts": "SELECT DISTINCT l_orderkey AS id, l_partkey AS elem FROM lineitem",
    "supplier_parts": "SELECT DISTINCT l_suppkey AS id, l_partkey AS elem FROM lineitem",
    "part_suppliers": "SELECT DISTINCT l_partkey AS id, l_suppkey AS elem FROM lineitem",
    "customer_parts": "SELECT DISTINCT o_custkey AS id, l_partkey AS elem FROM lineitem JOIN orders ON l_orderkey = o_orderkey",
    "order_brands": "SELECT DISTINCT l_orderkey AS id, p_brand AS elem FROM lineitem JOIN part ON l_partkey = p_partkey",
    "customer_brands": "SELECT DISTINCT o_custkey AS id, p_brand AS elem FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "part_words": "SELECT DISTINCT p_partkey AS id, unnest(string_split(p_name, ' ')) AS elem FROM part",
    "userday_types": "SELECT DISTINCT user_id * 1000 + dayofyear(ts) AS id, event_type AS elem FROM events",
    "userday_k": "SELECT DISTINCT user_id * 1000 + dayofyear(ts) AS id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS elem FROM events",
    "user_k": "SELECT DISTINCT user_id AS id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS elem FROM events",
    "doc_words": f"SELECT doc_id AS id, {_TOK.format('text')} AS elem FROM documents",
    "bench_words": f"SELECT item_id AS id, {_TOK.format('text')} AS elem FROM benchmark",
    "turn_words": f"SELECT conv_id * 100 + turn AS id, {_TOK.format('text')} AS elem FROM conversations",
    "page_words": "SELECT page_id AS id, unnest(list_distinct(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[a-z0-9]+'))) AS elem FROM pages",
}

#: Grid relations: owner relation, universe (None: as is), fixed cardinality or (low, number of values).
GRID = {
    "grid_r10": ("customer_parts", 25, (10, 1)),
    "grid_r5_15": ("customer_parts", 60, (5, 11)),
    "grid_r5_15_sparse": ("customer_parts", 97, (5, 11)),
    "grid_r10_zero": ("customer_parts", 97, (10, 1)),
    "grid_r20": ("supplier_parts", None, (20, 1)),
    "grid_r100": ("supplier_parts", None, (100, 1)),
    "grid_r50_150": ("supplier_parts", None, (50, 101)),
}


def grid(spark: SparkSession, d: str, name: str, n: int | None = None, parity: int | None = None) -> DataFrame:
    """The first c elements of each owner in a fixed arithmetic order; owners that don't reach c are left out.

    ``parity`` keeps even or odd owners, ``n`` the n lowest of them.
    """
    source, universe, (low, values) = GRID[name]
    rows = _rows(spark, d, source)
    rows = rows.withColumn("elem", F.pmod("elem", F.lit(universe).cast("bigint"))) if universe else rows
    rows = rows if parity is None else rows.where(F.pmod("id", F.lit(2)) == parity)
    sets = build.from_rows(rows, "id", "elem")
    keyed = F.array_sort(F.transform("elems", lambda x: F.struct(F.pmod(x * 7919 + F.col("id") * 31, F.lit(10007)).alias("key"), x.alias("elem"))))
    c = (F.lit(low) + F.pmod("id", F.lit(values))).cast("int")
    out = sets.where(F.size("elems") >= c).select("id", F.transform(F.slice(keyed, F.lit(1), c), lambda s: s["elem"]).alias("elems"))
    return out if n is None else out.orderBy("id").limit(n)


def grid_sql(name: str, n: int | None = None, parity: int | None = None) -> str:
    """(id, elem) rows of :func:`grid`."""
    source, universe, (low, values) = GRID[name]
    elem = f"elem % {universe}" if universe else "elem"
    keep = "" if parity is None else f" WHERE id % 2 = {parity}"
    base = f"SELECT DISTINCT id, {elem} AS elem FROM ({ELEMENTS[source]}){keep}"
    ranked = f"SELECT id, elem, row_number() OVER (PARTITION BY id ORDER BY (elem * 7919 + id * 31) % 10007, elem) AS place, count(*) OVER (PARTITION BY id) AS card FROM ({base})"
    rows = f"SELECT id, elem FROM ({ranked}) WHERE card >= {low} + id % {values} AND place <= {low} + id % {values}"
    if n is None:
        return rows
    return f"SELECT id, elem FROM ({rows}) WHERE id IN (SELECT id FROM (SELECT DISTINCT id FROM ({rows})) ORDER BY id LIMIT {n})"
