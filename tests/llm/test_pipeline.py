import duckdb
import pytest

import __spark_entry__ as entry
import corpus_pipeline as p
from setcontain.llm import decontamination, line_dedup, mixing, quality, registry, simhash
from setcontain.llm.common import hot_split_join, staged, table

from ..test_queries import TABLES, same
from . import test_decontamination as td
from . import test_line_dedup as tl
from .util import Groups


@pytest.fixture(scope="module")
def con(small):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{small}/{t}.parquet'")
    return c


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_query_equals_sql(spark, con, small, name):
    same(spark, con, registry.QUERIES[name], registry.ORACLE_SQL[name], small)


def test_registered():
    names = entry.queries()
    assert {f"op{n}" for n in range(1, 11)} == {n.split("_")[0] for n in names if n.startswith("op") and n[2].isdigit()} and "pipeline" in names


def test_stages_one_by_one(spark, small):
    """Every stage against what its brute-force version keeps of the stage's own input."""
    docs = table(spark, small, "documents")
    columns = docs.columns
    rows = [(r["doc_id"], r["text"]) for r in docs.collect()]
    for name, stage in p.STAGES:
        docs = staged(stage(spark, docs, small), f"t-{name}")
        now = [(r["doc_id"], r["text"]) for r in docs.collect()]
        before = dict(rows)
        if name == "quality_rules":
            kept = {r["doc_id"] for r in quality.assess(table(spark, small, "documents"), table(spark, small, "labels")).where("kept").collect()}
            assert {i for i, _ in now} == kept and all(before[i] == t for i, t in now)
        elif name == "line_dedup":
            import hashlib

            assert {(i, h) for i, _, _, h in tl.brute(rows)} == {(i, hashlib.sha256(t.encode()).hexdigest()) for i, t in now}
        elif name == "near_dedup":
            sets = {i: set(simhash.shingles((t or "").encode().lower().split(), 5) or [b""]) for i, t in rows}
            groups = Groups(sets)
            for i in sets:
                for j in sets:
                    if i < j and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]):
                        groups.join(i, j)
            assert {i for i, _ in now} == {i for i in sets if groups.find(i) == i}
        elif name == "benchmark_decontamination":
            items = [(r["item_id"], r["text"]) for r in table(spark, small, "benchmark").collect()]
            grams = {g for _, t in items for g in td._grams(td._words(t), 5)}
            near = [(i, t) for i, t in rows if any(g in grams for g in td._grams(td._words(t), 5))]
            bad = {i for i, _ in td.brute(near, items)}
            assert {i for i, _ in now} == {i for i, _ in rows} - bad and bad
        if name != p.STAGES[-1][0]:
            assert docs.columns == columns
        else:
            assert set(columns) < set(docs.columns) and {i for i, _ in now} <= {i for i, _ in rows} and len(now) > 0
        rows = now
    assert {r["doc_id"] for r in p.run(spark, small).collect()} == {i for i, _ in rows}


def test_hot_keys_meet_like_others(spark, monkeypatch):
    left = spark.createDataFrame([(0, i) for i in range(2000)] + [(k, k) for k in range(1, 50)], "k long, v long")
    right = spark.createDataFrame([(k, 2000 if k == 0 else 1, f"r{k}") for k in range(40)], "rk long, n long, name string")
    got = hot_split_join(left, right, [("k", "rk")], "n", left.count())
    assert got.count() == 2039 and got.where("name <> concat('r', k)").count() == 0


def test_operators_do_not_swallow_imports():
    for module in (decontamination, line_dedup, mixing, quality, simhash):
        assert "except ImportError" not in open(module.__file__).read()


def test_stages_batch_texts_by_bytes(spark, small):
    """Whole texts go to Python in batches of a few MB, not in batches of 10,000 rows."""
    before = {k: spark.conf.get(k) for k in p.BATCHES}
    texts = spark.range(0, 400, 1, 1).selectExpr("id AS doc_id", "repeat(concat('w', id, ' '), 12000) AS text")

    def run(batches):
        import pyarrow as pa

        for b in batches:
            yield pa.RecordBatch.from_pydict({"n": pa.array([b.nbytes], pa.int64())})

    try:
        p.small_batches(lambda spark, docs, sf_dir: docs)(spark, texts, small)
        sizes = [r["n"] for r in texts.mapInArrow(run, "n long").collect()]
    finally:
        for k, v in before.items():
            spark.conf.set(k, v)
    assert sum(sizes) > 16 << 20 and max(sizes) < 6 << 20
    assert all(hasattr(stage, "__wrapped__") for _, stage in p.STAGES)
