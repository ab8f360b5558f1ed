"""Tables, file formats, and stored signed relations."""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import signature
from ..operators.signed import ready, sign

FORMATS = ("parquet", "csv", "json", "orc", "text")


def load(spark: SparkSession, folder: str, name: str, cols: list[str] | None = None, pred: Column | None = None) -> DataFrame:
    """A table with its filter and columns declared at the scan, where they are pushed down."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    df = df if pred is None else df.where(pred)
    return df if cols is None else df.select(*cols)


def read_as(spark: SparkSession, path: str, fmt: str, schema=None, **options) -> DataFrame:
    if fmt not in FORMATS:
        raise ValueError(fmt)
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema is not None else reader).load(path)


def write_as(df: DataFrame, path: str, fmt: str, mode: str = "error", partition_by: list[str] | None = None, **options) -> None:
    """Array columns need parquet, orc or json."""
    if fmt not in FORMATS:
        raise ValueError(fmt)
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def save_signed(rel: DataFrame, table: str, b: int, d: int, buckets: int, msig: str = "mod", k: int = 1) -> None:
    """Store id, elems, card, sig, part bucketed by address, so that later joins neither sign nor shuffle this side."""
    signed = sign(ready(rel), b, msig, k).withColumn("part", signature.partial(F.col("sig"), d))
    signed.write.bucketBy(buckets, "part").sortBy("part").mode("overwrite").saveAsTable(table)


def load_signed(spark: SparkSession, table: str) -> DataFrame:
    return spark.table(table)


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder that driver and executors share: below ``spark.checkpoint.dir``, or an own place where it is unset."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir", None) or f"file:///tmp/checkpoints/{sc.applicationId}"
    return f"{base.rstrip('/')}/{sc.applicationId}-{name}-{uuid.uuid4().hex[:12]}"


def kept(df: DataFrame, name: str) -> DataFrame:
    """``df`` written to a shared folder and read back, for relations that are costly to build and read several times."""
    path = shared_folder(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)
