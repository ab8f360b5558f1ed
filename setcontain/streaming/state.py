"""A stateful operator: the growing set of each key, with expiry."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle


class GrowingSet(StatefulProcessor):
    """Keeps the distinct elements of each key; emits the number known after every batch that brings new ones."""

    def __init__(self, ttl_ms: int | None = None):
        self.ttl_ms = ttl_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.seen = handle.getMapState("seen", "elem string", "first long", self.ttl_ms)

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        new = 0
        for part in rows:
            for elem in part["elem"].dropna().unique():
                if not self.seen.containsKey((elem,)):
                    self.seen.updateValue((elem,), (new,))
                    new += 1
        if new:
            yield pd.DataFrame({"key": [key[0]], "added": [new], "card": [sum(1 for _ in self.seen.keys())]})

    def close(self) -> None:
        pass


def growing_sets(stream: DataFrame, ttl_ms: int | None = None) -> DataFrame:
    """key, added, card for a stream of (key long, elem string)."""
    return stream.groupBy("key").transformWithStateInPandas(GrowingSet(ttl_ms), "key long, added long, card long", "Update", "None" if ttl_ms is None else "ProcessingTime")
