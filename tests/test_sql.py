import pytest
from pyspark.sql import functions as F

from setcontain import sql, udfs

from .fixtures import PAIRS, R1, R2, rel, rows


def test_sql_functions(spark):
    sql.register(spark, {"r1": rel(spark, R1), "r2": rel(spark, R2)})
    assert rows(spark.sql("SELECT a.id, b.id FROM r1 a JOIN r2 b ON subset_of(a.elems, b.elems)")) == PAIRS
    assert rows(spark.sql(sql.rewrite_contains("r1", "r2", 6))) == PAIRS
    got = spark.sql("SELECT proper_subset_of(array(1L), array(1L)), sets_equal(array(1L, 2L), array(2L, 1L)), sig_contains(6L, 2L), signature_of(array(0L, 65L))").first()
    assert tuple(got) == (False, True, True, 3)


def test_submask_table_function(spark):
    sql.register(spark)
    assert sorted(r[0] for r in spark.sql("SELECT mask FROM submasks(22L)").collect()) == [0, 2, 4, 6, 16, 18, 20, 22]
    assert [r[0] for r in spark.sql("SELECT mask FROM submasks(0L)").collect()] == [0]


def test_arrow_twins(spark):
    pairs = rel(spark, R1).toDF("i", "a").crossJoin(rel(spark, R2).toDF("j", "b"))
    assert rows(pairs.where(udfs.sorted_merge_arrow("a", "b")).select("i", "j")) == PAIRS
    flat = rel(spark, R1).select("id", F.explode("elems").alias("e"))
    got = {r["id"]: r["s"] for r in flat.groupBy("id").agg(udfs.signature_udaf(8)("e").alias("s")).collect()}
    assert got == {1: 2, 2: 12, 4: 14, 5: 2, 6: 16}
    with pytest.raises(ValueError):
        udfs.signature_udaf(64)
