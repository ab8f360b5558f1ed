"""Shared plumbing: table access, staged tables, Arrow helpers, size-checked joins."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pyarrow as pa
import pyarrow.compute  # noqa: F401  (pa.compute)
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: ASCII white space, the separator of words in every operator.
SPACE = r"[\x20\x09-\x0D]+"
#: A word.
WORD = r"[^\x20\x09-\x0D]+"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

_own_dirs: dict[str, str] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir``; where it is unset an own one, if all run on this machine."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir", None)
    if not folder:
        if sc.master != "local" and not sc.master.startswith("local["):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        folder = _own_dirs.setdefault(sc.applicationId, f"file:///tmp/checkpoints/{sc.applicationId}")
    return folder.rstrip("/")


def staged_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}-{name}-{uuid.uuid4().hex[:12]}"


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: cuts lineage, survives lost executors."""
    spark = df.sparkSession
    path = staged_path(spark, name)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def discard(*frames: DataFrame) -> None:
    """Delete staged tables that nothing reads any more: what was made of them is itself staged."""
    for df in frames:
        spark = df.sparkSession
        at = spark._jvm.org.apache.hadoop.fs.Path(df.staged_at)
        at.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(at, True)


def ascii_lower(col):
    """A-Z only; other letters stay as they are."""
    return F.translate(col, UPPER, LOWER)


def bytes_of(column: pa.Array) -> list[bytes]:
    """UTF-8 bytes of a string column without decoding; null becomes empty."""
    return [b"" if x is None else x for x in column.cast(pa.binary()).to_pylist()]


def batch(schema: pa.Schema, *columns) -> pa.RecordBatch:
    arrays = [c if isinstance(c, pa.Array) else pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)]
    return pa.RecordBatch.from_arrays(arrays, schema=schema)


def slices(batches: Iterator[pa.RecordBatch], text_col: int = 1, max_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Cut Arrow batches so that each holds about ``max_bytes`` of text; one long text stays whole."""
    for b in batches:
        n = b.num_rows
        if not n:
            continue
        lengths = pa.compute.fill_null(pa.compute.binary_length(b.column(text_col)), 0).to_pylist()
        start = size = 0
        for i, k in enumerate(lengths):
            if size and size + k > max_bytes:
                yield b.slice(start, i - start)
                start, size = i, 0
            size += k
        yield b.slice(start, n - start)


def small_enough(df: DataFrame, max_rows: int) -> bool:
    """True if ``df`` has at most ``max_rows`` rows; reads no more than that many plus one."""
    return df.limit(max_rows + 1).count() <= max_rows


def checked_broadcast(df: DataFrame, max_rows: int) -> DataFrame:
    """``df`` marked for broadcast if it is proven small, else left to a shuffled join that AQE can split."""
    return F.broadcast(df) if small_enough(df, max_rows) else df


def hot_split_join(left: DataFrame, right: DataFrame, keys: list[tuple[str, str]], weight: str, total: int) -> DataFrame:
    """Inner join where few keys may hold much of ``left``: each row of ``right`` knows by ``weight`` how many rows it meets.

    Keys with more than a ten-thousandth of ``left``'s ``total`` rows are fewer than ten thousand whatever the size, so their
    rows of ``right`` are broadcast and ``left``'s stay where they are; all others meet in a shuffled join without hot keys.
    """
    limit = max(1_000, total // 10_000)
    same = None
    for a, b in keys:
        one = F.col(a) == F.col(b)
        same = one if same is None else same & one
    hot = F.broadcast(right.where(F.col(weight) > limit))
    names = [b for _, b in keys]
    cool = left.join(F.broadcast(right.where(F.col(weight) > limit).select(*names)), same, "left_anti").join(right.where(F.col(weight) <= limit), same)
    return left.join(hot, same).unionByName(cool)
