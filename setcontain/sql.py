"""The joins' predicates from SQL text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Native bodies: Catalyst inlines them, so nothing leaves the JVM.
FUNCTIONS = {
    "subset_of(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN": "size(array_except(a, b)) = 0",
    "proper_subset_of(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN": "size(array_except(a, b)) = 0 AND size(array_distinct(a)) < size(array_distinct(b))",
    "sets_equal(a ARRAY<BIGINT>, b ARRAY<BIGINT>) RETURNS BOOLEAN": "size(array_except(a, b)) = 0 AND size(array_except(b, a)) = 0",
    "sig_contains(t BIGINT, s BIGINT) RETURNS BOOLEAN": "(s & ~t) = 0",
    "signature_of(a ARRAY<BIGINT>) RETURNS BIGINT": "aggregate(a, 0L, (acc, x) -> acc | shiftleft(1L, cast(pmod(x, 64) AS INT)))",
}


def register(spark: SparkSession, views: dict[str, DataFrame] | None = None) -> None:
    """Temporary SQL functions, the table function ``submasks``, and views."""
    for head, body in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
    from .udfs import SubmaskTable

    spark.udtf.register("submasks", SubmaskTable)
    for name, df in (views or {}).items():
        df.createOrReplaceTempView(name)


def rewrite_contains(r1: str, r2: str, d: int = 6) -> str:
    """SQL of the signature-hash join of two views (id, elems of BIGINT) with 64-bit signatures: an equi-join on enumerated masks."""
    mask = (1 << d) - 1
    bits = ", ".join(f"{1 << i}L" for i in range(d))
    return f"""
WITH s1 AS (SELECT id AS id1, elems AS elems1, signature_of(elems) AS sig1 FROM {r1}),
s2 AS (SELECT id AS id2, elems AS elems2, signature_of(elems) AS sig2 FROM {r2}),
probes AS (SELECT *, explode(aggregate(filter(array({bits}), w -> (sig2 & w) <> 0), array(0L), (acc, w) -> concat(acc, transform(acc, x -> x | w)))) AS mask FROM s2)
SELECT id1, id2 FROM s1 JOIN probes ON (sig1 & {mask}L) = mask WHERE sig_contains(sig2, sig1) AND subset_of(elems1, elems2)"""


def rewrite_subset(r1: str, r2: str) -> str:
    """SQL of ``r1 JOIN r2 ON subset_of(r1.elems, r2.elems)`` as an equi-join of elements: pairs that share as many as set 1 has.

    A function as the join's condition leaves Spark a nested loop.  Empty sets have their own branch.
    """
    return f"""
WITH a AS (SELECT id AS id1, size(array_distinct(elems)) AS n, explode(array_distinct(elems)) AS elem FROM {r1}),
b AS (SELECT id AS id2, explode(array_distinct(elems)) AS elem FROM {r2})
SELECT id1, id2 FROM (SELECT id1, id2, count(*) AS shared, first(n) AS n FROM a JOIN b USING (elem) GROUP BY id1, id2) WHERE shared = n
UNION ALL SELECT x.id AS id1, y.id AS id2 FROM (SELECT id FROM {r1} WHERE size(elems) = 0) x CROSS JOIN (SELECT id FROM {r2} WHERE elems IS NOT NULL) y"""
