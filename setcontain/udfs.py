"""Python twins of native expressions, for comparison and for forms that have none."""

from __future__ import annotations

import sys
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

cloudpickle.register_pickle_by_value(sys.modules[__name__])


@F.pandas_udf(T.BooleanType())
def sorted_merge_arrow(a: pd.Series, b: pd.Series) -> pd.Series:
    """Two-pointer merge of sorted sets, Arrow batches."""

    def one(x, y) -> bool:
        x, y = sorted(x), sorted(y)
        if len(x) > len(y):
            return False
        i = 0
        for v in y:
            if i < len(x) and x[i] == v:
                i += 1
        return i == len(x)

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)])


def signature_udaf(b: int, k: int = 1):
    """Grouped-aggregate function: the signature (b <= 63) of a column of integers, k bits an element by double hashing."""
    if b > 63:
        raise ValueError("one word only")

    @F.pandas_udf(T.LongType())
    def run(codes: pd.Series) -> int:
        out = 0
        for c in codes.dropna().astype("int64"):
            c = int(c)
            step = 1 + (c // b) % max(b - 1, 1)
            for j in range(k):
                out |= 1 << ((c % b + j * step) % b)
        return out

    return run


def signatures(rows: DataFrame, b: int) -> DataFrame:
    """id, sig of (id, elem) rows of integers as by :func:`signature_udaf`, for many groups.

    Arrow batches give a partial signature for each id they hold, whole batches at a time, and partial ones are merged natively: no call for each group.
    """
    if b > 63:
        raise ValueError("one word only")
    schema = pa.schema([("id", pa.int64()), ("part", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                ids, codes = (batch.column(i).to_numpy(zero_copy_only=False) for i in range(2))
                order = np.argsort(ids, kind="stable")
                ids, bits = ids[order], np.int64(1) << codes[order] % b
                cut = np.flatnonzero(np.r_[True, ids[1:] != ids[:-1]])
                yield pa.RecordBatch.from_arrays([pa.array(ids[cut]), pa.array(np.bitwise_or.reduceat(bits, cut))], schema=schema)

    whole = rows.select(F.col("id").cast("long"), F.col("elem").cast("long")).where("id is not null and elem is not null")
    return whole.mapInArrow(run, "id long, part long").groupBy("id").agg(F.bit_or("part").alias("sig"))


@udtf(returnType=T.StructType([T.StructField("mask", T.LongType())]))
class SubmaskTable:
    """Rows of all submasks of a mask, largest first."""

    def eval(self, mask: int):
        sub = mask
        while True:
            yield (sub,)
            if sub == 0:
                return
            sub = (sub - 1) & mask
