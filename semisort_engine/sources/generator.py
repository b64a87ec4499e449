"""A data source that generates keyed records, for runs larger than the given tables.

``spark.read.format("semisort_keys").option("rows", n).option("family", "zipf").option("parameter", m).load()``
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class KeyRange(InputPartition):
    def __init__(self, lo: int, hi: int) -> None:
        self.lo, self.hi = lo, hi


class KeyReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.rows = int(options.get("rows", 1_000_000))
        self.family = options.get("family", "uniform")
        self.parameter = float(options.get("parameter", self.rows))
        self.seed = int(options.get("seed", 0))
        self.parts = int(options.get("parts", max(1, self.rows // 1_000_000)))

    def partitions(self) -> list[KeyRange]:
        edges = np.linspace(0, self.rows, self.parts + 1).astype(int)
        return [KeyRange(int(a), int(b)) for a, b in zip(edges, edges[1:])]

    def read(self, partition: KeyRange) -> Iterator[pa.RecordBatch]:
        step = 1 << 16
        cumulative = None
        if self.family == "zipf":
            weights = 1 / np.arange(1, int(self.parameter) + 1)
            cumulative = np.cumsum(weights) / weights.sum()
        for lo in range(partition.lo, partition.hi, step):
            hi = min(lo + step, partition.hi)
            u = np.random.default_rng([self.seed, lo]).random(hi - lo)
            if self.family == "exponential":
                key = np.floor(-self.parameter * np.log1p(-u))
            elif self.family == "zipf":
                key = np.searchsorted(cumulative, u) + 1
            else:
                key = np.floor(u * self.parameter) + 1
            yield pa.RecordBatch.from_pydict({"rid": pa.array(np.arange(lo, hi)), "key": pa.array(key.astype(np.int64)), "payload": pa.array(np.arange(lo, hi))})


class KeySource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "semisort_keys"

    def schema(self) -> str:
        return "rid bigint, key bigint, payload bigint"

    def reader(self, schema) -> KeyReader:
        return KeyReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(KeySource)
