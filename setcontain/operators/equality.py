"""Joins on equal sets."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import signature
from .signed import code_of, ready, side


#: Ids of a class that go together; their pairs are one piece of work.
CHUNK = 8192
#: Ids that are listed at once: what generated code keeps of their rows stays in a core's cache.
RUN = 512


def _cut(ids: str, n: int) -> Column:
    """The slices of ``n`` ids."""
    return F.transform(F.sequence(F.lit(0), F.floor((F.size(ids) - 1) / n).cast("int")), lambda i: F.slice(ids, i * n + 1, n))


def chunks(classes: DataFrame, n: int, most: int | None = None) -> DataFrame:
    """The classes, each with its ``ids`` in sorted chunks of ``most`` (CHUNK), column ``ids{n}``."""
    return classes.withColumn("ids", F.array_sort("ids")).select(*(c for c in classes.columns if c != "ids"), F.explode(_cut("ids", most or CHUNK)).alias(f"ids{n}"))


def listed(met: DataFrame, below: bool = False) -> DataFrame:
    """The pairs of ids of rows (ids1, ids2, ...), with ``below`` those with id1 < id2 only.

    Generated code keeps all rows that it makes of one until they are taken.  The lambdas keep the first two explodes out of it, so that this is
    one id with a run of others, not the product of two chunks.
    """
    runs = met.withColumn("ids2", F.explode(_cut("ids2", RUN)))
    rows = runs.withColumn("id1", F.explode(F.transform("ids1", lambda x: x))).drop("ids1").withColumn("id2", F.explode("ids2")).drop("ids2")
    return rows.where("id1 < id2") if below else rows


def set_equal(r1: DataFrame, r2: DataFrame, method: str = "canonical", b: int = 64, below: bool = False) -> DataFrame:
    """(id1, id2) with equal sets, with ``below`` those with id1 < id2 only: by classes of equal sorted arrays, or by (card, signature) and a check of the sets."""
    r1, r2 = ready(r1), ready(r2)
    if method == "canonical":
        key = lambda r: r.where("id is not null").groupBy(F.array_sort("elems").alias("key")).agg(F.collect_list("id").alias("ids"))
        met = chunks(key(r1), 1).join(chunks(key(r2), 2), "key").drop("key")
        if below:
            met = met.where(F.get("ids1", F.lit(0)) < F.element_at("ids2", -1))
        # Few classes may have most of the pairs, so their chunks are dealt out anew; the number is fixed, as they are small before they are listed.
        n = int(r1.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        return listed(met.repartition(n, F.get("ids1", F.lit(0)), F.get("ids2", F.lit(0))), below)
    signed = lambda r: r.select("id", "elems", F.size("elems").alias("card"), signature.of_array(F.col("elems"), b, "mix", 1, code_of(r)).alias("sig"))
    left, right = side(signed(r1), 1), side(signed(r2), 2)
    met = left.join(right, (F.col("card1") == F.col("card2")) & (F.col("sig1") == F.col("sig2")))
    found = met.where(F.size(F.array_except("elems1", "elems2")) == 0).select("id1", "id2")
    return found.where("id1 < id2") if below else found


def groups(rel: DataFrame) -> DataFrame:
    """key (sorted set), ids: the classes of equal sets, without listing pairs."""
    return ready(rel).groupBy(F.array_sort("elems").alias("key")).agg(F.array_sort(F.collect_list("id")).alias("ids"))
