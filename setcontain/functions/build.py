"""Set relations (id, elems) from rows, arrays, text, HTML, JSON, maps and vectors.

A null set joins nothing and is left out where sets are built; null elements and duplicates go; empty sets stay.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def check_set_column(df: DataFrame, elems: str = "elems") -> None:
    """Raise unless the column is an array of elements that have equality."""
    kind = df.schema[elems].dataType
    if not isinstance(kind, T.ArrayType):
        raise TypeError(f"{elems} must be an array")

    def has_map(t) -> bool:
        return isinstance(t, T.MapType) or isinstance(t, T.ArrayType) and has_map(t.elementType) or isinstance(t, T.StructType) and any(has_map(f.dataType) for f in t.fields)

    if has_map(kind.elementType):
        raise TypeError("maps have no equality; use from_map")


def clean(elems: Column) -> Column:
    return F.array_distinct(F.array_compact(elems))


def from_array(df: DataFrame, id_: str, elems: str) -> DataFrame:
    check_set_column(df, elems)
    return df.where(F.col(elems).isNotNull()).select(F.col(id_).alias("id"), clean(F.col(elems)).alias("elems"))


def from_rows(df: DataFrame, id_: str, elem: str, keep_empty: bool = False) -> DataFrame:
    """One aggregation; ``keep_empty`` keeps ids all of whose elements are null."""
    rows = df if keep_empty else df.where(F.col(elem).isNotNull())
    return rows.groupBy(F.col(id_).alias("id")).agg(F.collect_set(elem).alias("elems"))


def tokens(text: Column, pattern: str = "[a-z0-9]+") -> Column:
    """Words of lower-cased text.  One letter stands for one: a dotted capital I is an i, not an i and a combining dot that ends the word."""
    return F.regexp_extract_all(F.lower(F.translate(text, "\u0130", "i")), F.lit(f"({pattern})"), F.lit(1))


def from_text(df: DataFrame, id_: str, text: str, pattern: str = "[a-z0-9]+", min_len: int = 1) -> DataFrame:
    words = tokens(F.col(text), pattern)
    words = words if min_len <= 1 else F.filter(words, lambda w: F.length(w) >= min_len)
    return df.where(F.col(text).isNotNull()).select(F.col(id_).alias("id"), clean(words).alias("elems"))


def from_shingles(df: DataFrame, id_: str, text: str, n: int, pattern: str = "[a-z0-9]+") -> DataFrame:
    words = tokens(F.col(text), pattern)
    rows = df.where(F.col(text).isNotNull()).select(F.col(id_).alias("id"), words.alias("words"))
    grams = F.when(F.size("words") < n, F.array().cast("array<string>")).otherwise(F.transform(F.sequence(F.lit(1), F.size("words") - n + 1), lambda i: F.array_join(F.slice(F.col("words"), i, n), " ")))
    return rows.select("id", F.array_distinct(grams).alias("elems"))


def from_html(df: DataFrame, id_: str, html: str, pattern: str = "[a-z0-9]+") -> DataFrame:
    plain = F.regexp_replace(F.col(html), "<[^>]*>", " ")
    return df.where(F.col(html).isNotNull()).select(F.col(id_).alias("id"), clean(tokens(plain, pattern)).alias("elems"))


def from_json(df: DataFrame, id_: str, js: str, path: str, kind: str = "bigint") -> DataFrame:
    """Values at a JSON path, one a row, gathered by id."""
    rows = df.select(F.col(id_).alias("id"), F.expr(f"try_cast(get_json_object({js}, '{path}') as {kind})").alias("elem"))
    return from_rows(rows, "id", "elem")


def from_delimited(df: DataFrame, id_: str, text: str, delimiter: str = " ") -> DataFrame:
    parts = F.filter(F.split(F.col(text), delimiter), lambda w: w != "")
    return df.where(F.col(text).isNotNull()).select(F.col(id_).alias("id"), clean(parts).alias("elems"))


def from_map(df: DataFrame, id_: str, col: str) -> DataFrame:
    return df.where(F.col(col).isNotNull()).select(F.col(id_).alias("id"), F.map_keys(col).alias("elems"))


def from_vector(df: DataFrame, id_: str, vector: str, m: int) -> DataFrame:
    """Indexes of the m largest components; equal ones by index."""
    ranked = F.array_sort(F.transform(F.col(vector), lambda x, i: F.struct((-x.cast("double")).alias("key"), i.cast("bigint").alias("dim"))))
    return df.where(F.col(vector).isNotNull()).select(F.col(id_).alias("id"), F.transform(F.slice(ranked, 1, m), lambda s: s["dim"]).alias("elems"))


def unnest(rel: DataFrame) -> DataFrame:
    """(id, elem) rows; empty sets leave none."""
    return rel.select("id", F.explode("elems").alias("elem"))


def renest(rows: DataFrame) -> DataFrame:
    return from_rows(rows, "id", "elem")


def canonical(elems: Column) -> Column:
    return F.array_sort(elems)
