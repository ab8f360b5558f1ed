"""Signatures themselves, and what tuning and joins count."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import signature
from ..operators.division import division
from ..plans import metrics
from ..sources.io import kept
from ..workloads import ELEMENTS, grid, grid_sql, relation
from . import oracles

QUERIES: dict = {}
SQL: dict = {}
BITS = (50, 100, 130, 145, 170, 200, 400, 1000)
DEPTHS = (4, 6, 8, 10)
FLAG_B, FLAG_D = 15, (2, 3, 4, 5, 6, 7, 8, 9)

_grid_values = ", ".join(f"({b}, {d})" for b in BITS for d in DEPTHS)


def _parts_sql(rows: str, bit: str = "elem % b") -> str:
    return f"""SELECT CAST(g.b AS BIGINT) AS b, CAST(g.d AS BIGINT) AS d, id, bit_or(CASE WHEN {bit} < g.d THEN 1::BIGINT << CAST(least({bit}, 62) AS INT) ELSE 0::BIGINT END) AS part
FROM ({rows}) CROSS JOIN (VALUES {_grid_values}) g(b, d) GROUP BY ALL"""


def _points():
    return [(b, d) for b in BITS for d in DEPTHS]


_LCG = "((((elem & 2147483647) * 1103515245 + 12345) & 2147483647) >> 8) % b"
_MD5 = "CAST(('0x' || substr(md5(CAST(elem AS VARCHAR)), 1, 15)) AS BIGINT) % b"
for msig, bit in {"mod": "elem % b", "lcg": _LCG, "md5": _MD5}.items():
    name = "" if msig == "mod" else f"_{msig}"
    parts = _parts_sql(grid_sql("grid_r100"), bit)
    QUERIES[f"tune_bits_by_b{name}"] = lambda s, d, m=msig: metrics.bits_in_partial(metrics.partial_signatures(grid(s, d, "grid_r100"), _points(), m))
    SQL[f"tune_bits_by_b{name}"] = f"SELECT b, d, count(*) AS tuples, CAST(sum(bit_count(part)) AS BIGINT) AS bits_total FROM ({parts}) GROUP BY b, d"
    QUERIES[f"tune_chain_by_b{name}"] = lambda s, d, m=msig: metrics.chains(metrics.partial_signatures(grid(s, d, "grid_r100"), _points(), m))
    SQL[f"tune_chain_by_b{name}"] = f"SELECT b, d, count(*) AS slots_used, max(n) AS longest_chain FROM (SELECT b, d, part, count(*) AS n FROM ({parts}) GROUP BY b, d, part) GROUP BY b, d"


def _msig_quality(s, d):
    out = None
    for msig in ("mod", "lcg", "md5"):  # the mixing hash has no twin in SQL; bench.py times all four
        one = metrics.chains(metrics.partial_signatures(relation(s, d, "customer_parts"), [(64, 10)], msig)).select(F.lit(msig).alias("msig"), "slots_used", "longest_chain")
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["msig_chain_quality"] = _msig_quality
SQL["msig_chain_quality"] = " UNION ALL ".join(
    f"""SELECT '{m}' AS msig, count(*) AS slots_used, max(n) AS longest_chain FROM (SELECT part, count(*) AS n FROM (
SELECT id, bit_or(CASE WHEN {bit} < 10 THEN 1::BIGINT << CAST(least({bit}, 62) AS INT) ELSE 0::BIGINT END) AS part FROM (SELECT *, 64 AS b FROM ({ELEMENTS["customer_parts"]})) GROUP BY id) GROUP BY part)"""
    for m, bit in {"mod": "elem % b", "lcg": _LCG, "md5": _MD5}.items()
)


def _sig_sql(rows: str, b: int) -> str:
    return f"SELECT id, bit_or(1::BIGINT << CAST(elem % {b} AS INT)) AS sig FROM ({rows}) GROUP BY id"


QUERIES["sig_order_parts"] = lambda s, d: signature.of_rows(relation(s, d, "order_parts").select("id", F.explode("elems").alias("elem")), "id", "elem", 60, arrays=False).select("id", F.col("card").cast("long").alias("card"), F.col("sig.w0").alias("sig"))
SQL["sig_order_parts"] = f"SELECT id, count(*) AS card, bit_or(1::BIGINT << CAST(elem % 60 AS INT)) AS sig FROM ({ELEMENTS['order_parts']}) GROUP BY id"
QUERIES["sig_two_words_supplier_parts"] = lambda s, d: relation(s, d, "customer_parts").select("id", signature.of_array(F.col("elems"), 120).alias("s")).select("id", F.expr("bit_count(s.w0)").cast("long").alias("low"), F.expr("bit_count(s.w1)").cast("long").alias("high"))
SQL["sig_two_words_supplier_parts"] = f"SELECT id, count(DISTINCT elem % 120) FILTER (elem % 120 < 64) AS low, count(DISTINCT elem % 120) FILTER (elem % 120 >= 64) AS high FROM ({ELEMENTS['customer_parts']}) GROUP BY id"
QUERIES["partsig_histogram"] = lambda s, d: metrics.histogram(relation(s, d, "order_parts"), 15, 8)
SQL["partsig_histogram"] = f"SELECT sig & 255 AS part, count(*) AS tuples FROM ({_sig_sql(ELEMENTS['order_parts'], 15)}) GROUP BY 1"
QUERIES["partsig_histogram_slots"] = lambda s, d: metrics.histogram(relation(s, d, "order_parts"), 15, 8, slots=97)
SQL["partsig_histogram_slots"] = f"SELECT (sig & 255) % 97 AS part, count(*) AS tuples FROM ({_sig_sql(ELEMENTS['order_parts'], 15)}) GROUP BY 1"
QUERIES["topk_longest_chains"] = lambda s, d: metrics.histogram(relation(s, d, "order_parts"), 15, 8).orderBy(F.col("tuples").desc(), "part").limit(10)
SQL["topk_longest_chains"] = f"SELECT * FROM ({SQL['partsig_histogram']}) ORDER BY tuples DESC, part LIMIT 10"
QUERIES["chain_stats"] = lambda s, d: metrics.histogram(relation(s, d, "order_parts"), 15, 8).agg(F.count("*").alias("slots_used"), (F.lit(256) - F.count("*")).cast("long").alias("slots_empty"), F.max("tuples").alias("longest_chain"), F.sum("tuples").alias("tuples"))
SQL["chain_stats"] = f"SELECT count(*) AS slots_used, 256 - count(*) AS slots_empty, max(tuples) AS longest_chain, CAST(sum(tuples) AS BIGINT) AS tuples FROM ({SQL['partsig_histogram']})"

_even, _odd = grid_sql("grid_r5_15", None, 0), grid_sql("grid_r5_15", None, 1)
_depths = ", ".join(f"({d})" for d in FLAG_D)
QUERIES["tune_lookups_by_d"] = lambda s, d: metrics.lookups(grid(s, d, "grid_r5_15", None, 1), FLAG_B, list(FLAG_D))
SQL["tune_lookups_by_d"] = f"SELECT CAST(d AS BIGINT) AS d, count(*) AS probes, CAST(sum(1::BIGINT << CAST(bit_count(sig & ((1::BIGINT << d) - 1)) AS INT)) AS BIGINT) AS lookups_total FROM ({_sig_sql(_odd, FLAG_B)}) CROSS JOIN (VALUES {_depths}) t(d) GROUP BY d"
QUERIES["tune_visited_by_d"] = lambda s, d: metrics.visited(grid(s, d, "grid_r5_15", None, 0), grid(s, d, "grid_r5_15", None, 1), FLAG_B, list(FLAG_D))
SQL["tune_visited_by_d"] = f"""WITH s AS ({_sig_sql(_even, FLAG_B)}), t AS ({_sig_sql(_odd, FLAG_B)}),
n AS (SELECT count(*) AS right_drops FROM ({oracles.contained(_even, _odd)}))
SELECT CAST(d AS BIGINT) AS d, count(*) AS visited, count(*) FILTER ((s.sig & ~ t.sig) = 0) AS drops, any_value(right_drops) AS right_drops
FROM s CROSS JOIN t CROSS JOIN (VALUES {_depths}) g(d) CROSS JOIN n WHERE (s.sig & ~ t.sig & ((1::BIGINT << d) - 1)) = 0 GROUP BY d"""
QUERIES["cost_terms"] = lambda s, d: metrics.cost_terms(grid(s, d, "grid_r5_15", None, 0), grid(s, d, "grid_r5_15", None, 1), FLAG_B, 9)
SQL["cost_terms"] = f"""WITH s AS ({_sig_sql(_even, FLAG_B)}), t AS ({_sig_sql(_odd, FLAG_B)}), n AS (SELECT (SELECT count(*) FROM s) AS n1, (SELECT count(*) FROM t) AS n2),
m AS (SELECT count(*) AS visited, count(*) FILTER ((s.sig & ~ t.sig) = 0) AS drops FROM s CROSS JOIN t WHERE (s.sig & ~ t.sig & 511) = 0)
SELECT 'nested' AS method, n1, n2, n1 + n2 AS created, 0::BIGINT AS inserted, n1 * n2 AS sig_compared, drops AS set_compared FROM n, m
UNION ALL SELECT 'hash', n1, n2, n1 + n2, n1, visited, drops FROM n, m"""


def _false_drop_rate(s, d):
    a, b = relation(s, d, "bench_words"), relation(s, d, "doc_words")
    right = division(a, b).agg(F.count("*").alias("right_drops"))
    pairs = a.agg(F.count("*").alias("n1")).crossJoin(b.agg(F.count("*").alias("n2"))).select((F.col("n1") * F.col("n2")).alias("pairs"))
    out = None
    for bits in (64, 128, 256, 512, 1024):
        signed = [r.select(F.col("id").alias(f"id{n}"), signature.of_array(F.col("elems"), bits, code=lambda x: F.conv(F.substring(F.md5(x), 1, 15), 16, 10).cast("bigint")).alias(f"sig{n}")) for n, r in ((1, a), (2, b))]
        one = signed[0].crossJoin(signed[1]).where(signature.contained(F.col("sig1"), F.col("sig2"), bits)).agg(F.count("*").alias("drops")).select(F.lit(bits).cast("long").alias("b"), "drops")
        out = one if out is None else out.unionByName(one)
    return out.crossJoin(right).crossJoin(pairs).select("b", "drops", "right_drops", F.expr("(drops - right_drops) * 1000000 div (pairs - right_drops)").alias("false_per_million"))


QUERIES["false_drop_rate"] = _false_drop_rate
_bits = "SELECT DISTINCT b, id, CAST(('0x' || substr(md5(elem), 1, 15)) AS BIGINT) % b AS bit FROM ({}) CROSS JOIN (VALUES (64), (128), (256), (512), (1024)) g(b)"
SQL["false_drop_rate"] = f"""WITH s AS ({_bits.format(ELEMENTS["bench_words"])}), t AS ({_bits.format(ELEMENTS["doc_words"])}),
ns AS (SELECT b, id, count(*) AS n FROM s GROUP BY b, id),
m AS (SELECT s.b, s.id AS id1, t.id AS id2, count(*) AS c FROM s JOIN t ON s.b = t.b AND s.bit = t.bit GROUP BY ALL),
q AS (SELECT m.b, count(*) AS drops FROM m JOIN ns ON ns.b = m.b AND ns.id = id1 WHERE c = n GROUP BY m.b),
r AS (SELECT count(*) AS right_drops FROM ({oracles.named("bench_words", "doc_words")})),
p AS (SELECT (SELECT count(*) FROM benchmark) * (SELECT count(*) FROM documents) AS pairs)
SELECT CAST(b AS BIGINT) AS b, drops, right_drops, CAST((drops - right_drops) * 1000000 // (pairs - right_drops) AS BIGINT) AS false_per_million FROM q, r, p"""


def _drops_k(s, d):
    a, b = (kept(grid(s, d, "grid_r5_15", None, parity), "drops") for parity in (0, 1))
    out = None
    for k in (1, 2, 3):
        one = metrics.drops(a, b, 60, k, "md5").select(F.lit(k).cast("long").alias("k"), "*")
        out = one if out is None else out.unionByName(one)
    return out


QUERIES["false_drops_by_k"] = _drops_k
_code = lambda text: f"CAST(('0x' || substr(md5({text}), 1, 15)) AS BIGINT) % 60"
_kbits = lambda rows: " UNION ALL ".join(
    f"SELECT CAST({k} AS BIGINT) AS k, id, bit_or({' | '.join('(1::BIGINT << CAST(' + _code('CAST(elem AS VARCHAR)' if not i else f'{chr(39)}{i}:{chr(39)} || CAST(elem AS VARCHAR)') + ' AS INT))' for i in range(k))}) AS sig FROM ({rows}) GROUP BY id"
    for k in (1, 2, 3)
)
SQL["false_drops_by_k"] = f"""WITH s AS ({_kbits(_even)}), t AS ({_kbits(_odd)}), r AS (SELECT count(*) AS right_drops FROM ({oracles.contained(_even, _odd)}))
SELECT s.k AS k, count(*) AS pairs, count(*) FILTER ((s.sig & ~ t.sig) = 0) AS drops, any_value(right_drops) AS right_drops FROM s JOIN t ON s.k = t.k CROSS JOIN r GROUP BY s.k"""
QUERIES["selectivity_flagship"] = lambda s, d: metrics.selectivity(grid(s, d, "grid_r5_15", None, 0), grid(s, d, "grid_r5_15", None, 1))
SQL["selectivity_flagship"] = f"""WITH n AS (SELECT (SELECT count(DISTINCT id) FROM ({_even})) * (SELECT count(DISTINCT id) FROM ({_odd})) AS pairs), m AS (SELECT count(*) AS matches FROM ({oracles.contained(_even, _odd)}))
SELECT pairs, matches, CAST(matches * 1000000 // pairs AS BIGINT) AS per_million FROM n, m"""
QUERIES["selectivity_contam"] = lambda s, d: metrics.selectivity(relation(s, d, "bench_words"), relation(s, d, "doc_words"))
SQL["selectivity_contam"] = f"""WITH n AS (SELECT (SELECT count(*) FROM benchmark) * (SELECT count(*) FROM documents) AS pairs), m AS (SELECT count(*) AS matches FROM ({oracles.named("bench_words", "doc_words")}))
SELECT pairs, matches, CAST(matches * 1000000 // pairs AS BIGINT) AS per_million FROM n, m"""
