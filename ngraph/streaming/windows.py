"""Windowed views of a stream: counts per window, duplicates dropped, and per-part drift kept as state."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle


def tumbling(stream: DataFrame, by: str, width: str = "1 hour", at: str = "ts") -> DataFrame:
    rows = stream.groupBy(F.window(at, width).alias("w"), by).agg(F.count("*").alias("n"))
    return rows.select(F.col("w.start").alias("start"), by, "n")


def sliding(stream: DataFrame, width: str = "1 hour", step: str = "30 minutes", at: str = "ts") -> DataFrame:
    return stream.groupBy(F.window(at, width, step).alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "n")


def sessions(stream: DataFrame, by: str, gap: str = "2 hours", at: str = "ts") -> DataFrame:
    rows = stream.groupBy(by, F.session_window(at, gap).alias("w")).agg(F.count("*").alias("n"))
    return rows.select(by, F.col("w.start").alias("start"), "n")


def without_repeats(stream: DataFrame, key: str) -> DataFrame:
    """Each key once within the watermark."""
    return stream.dropDuplicatesWithinWatermark([key])


class DriftSignal(StatefulProcessor):
    """Counts a part's arrivals; emits (part, size, refresh) and asks for a refresh every `every` of them."""

    def __init__(self, every: int):
        self.every = every

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.size = handle.getValueState("size", "size long")

    def handleInputRows(self, key, rows, timer_values):
        before = self.size.get()[0] if self.size.exists() else 0
        after = before + sum(len(x) for x in rows)
        self.size.update((after,))
        yield pd.DataFrame({"part": [key[0]], "size": [after], "refresh": [after // self.every != before // self.every]})

    def close(self) -> None:
        pass


def drift(stream: DataFrame, every: int) -> DataFrame:
    """Stream (part, ...) -> (part, size, refresh). Its state needs the RocksDB store, which is set for this session."""
    stream.sparkSession.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    return stream.groupBy("part").transformWithStateInPandas(DriftSignal(every), "part int, size long, refresh boolean", "Update", "None")
