"""Streams of events: semisorted micro-batches, windows with watermarks, late data, and a tracker of heavy keys.

The method itself is a batch one; these are the engine's extension of it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from semisort_engine.operators.semisort import SemisortOptions, semisort


def read_events(spark: SparkSession, folder: str, schema, per_trigger: int = 1) -> DataFrame:
    """Event files as a stream; times without a zone become instants, as watermarks ask for."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def semisort_batches(stream: DataFrame, keys: list[str], sink: Callable[[DataFrame, int], None], opts: SemisortOptions | None = None) -> StreamingQuery:
    """Each micro-batch semisorted and handed to ``sink``; contiguity holds within a batch."""
    return stream.writeStream.foreachBatch(lambda df, i: sink(semisort(df, keys, opts).df, i)).trigger(availableNow=True).start()


def windowed_counts(stream: DataFrame, key: str, length: str = "1 hour", slide: str | None = None, late: str = "1 day") -> DataFrame:
    """Tumbling or sliding counts of each key; events later than the watermark are dropped."""
    span = F.window("ts", length, slide) if slide else F.window("ts", length)
    return stream.withWatermark("ts", late).groupBy(span.alias("span"), key).agg(F.count("*").alias("n"))


def session_counts(stream: DataFrame, key: str, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).groupBy(F.session_window("ts", gap).alias("span"), key).agg(F.count("*").alias("n"))


def without_repeats(stream: DataFrame, ids: list[str], late: str = "1 day") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark(ids)


def interval_join(a: DataFrame, b: DataFrame, key: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Pairs of two streams with one key, the second at most ``within`` after the first."""
    left = a.withWatermark("ts", late).alias("a")
    right = b.withWatermark("ts", late).alias("b")
    return left.join(right, F.expr(f"a.{key} = b.{key} AND b.ts >= a.ts AND b.ts <= a.ts + interval {within}"))


def static_join(stream: DataFrame, table: DataFrame, key: str, how: str = "inner") -> DataFrame:
    """Stream rows with the rows of a table that doesn't change, read anew for each micro-batch."""
    return stream.join(table, key, how)


def start(df: DataFrame, sink: Callable[[DataFrame, int], None], mode: str = "append", every: str | None = None) -> StreamingQuery:
    """Runs a stream into ``sink`` (batch, number) in mode append, update or complete: over all that is there, or ``every``
    interval for good."""
    writer = df.writeStream.outputMode(mode).foreachBatch(sink)
    return (writer.trigger(processingTime=every) if every else writer.trigger(availableNow=True)).start()


class HeavyTracker(StatefulProcessor):
    """State: how often each key was sampled. Emits a key once, when it has been sampled more than ``delta`` times."""

    def __init__(self, delta: int = 16) -> None:
        self.delta = delta

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.count = handle.getValueState("count", "n bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        before = self.count.get()[0] if self.count.exists() else 0
        now = before + sum(len(r) for r in rows)
        self.count.update((now,))
        if before <= self.delta < now:
            yield pd.DataFrame({"key": [key[0]], "s": [now]})

    def close(self) -> None:
        pass


def track_heavy(sampled: DataFrame, key: str, delta: int = 16) -> DataFrame:
    """``key, s`` of keys that become heavy, from a stream of sampled rows (needs a RocksDB state store)."""
    return sampled.groupBy(key).transformWithStateInPandas(HeavyTracker(delta), "key bigint, s bigint", "update", "none")
