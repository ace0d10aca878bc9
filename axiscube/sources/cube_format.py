"""spark.read.format("axiscube"): an axis or a grid of encoded cells' bounds as a table, with pushed range filters.

Rows are (j, lo, updates): the stored cell, where its run starts and how many cells a change of source cell j changes. Options: encoding, n, and s, t or fanout.
The reader makes the rows in its partitions and only for the range of j that filters leave.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import (
    DataSource,
    DataSourceReader,
    EqualTo,
    Filter,
    GreaterThan,
    GreaterThanOrEqual,
    InputPartition,
    LessThan,
    LessThanOrEqual,
)


class AxisPartition(InputPartition):
    def __init__(self, low: int, high: int) -> None:
        self.low, self.high = low, high


class AxisReader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.options = options
        self.n = int(options["n"])
        self.low, self.high = 0, self.n

    def pushFilters(self, filters: list[Filter]):
        for f in filters:
            v = getattr(f, "value", None)
            if getattr(f, "attribute", None) != ("j",):
                yield f
            elif isinstance(f, GreaterThanOrEqual):
                self.low = max(self.low, v)
            elif isinstance(f, GreaterThan):
                self.low = max(self.low, v + 1)
            elif isinstance(f, LessThan):
                self.high = min(self.high, v)
            elif isinstance(f, LessThanOrEqual):
                self.high = min(self.high, v + 1)
            elif isinstance(f, EqualTo):
                self.low, self.high = max(self.low, v), min(self.high, v + 1)
            else:
                yield f

    def partitions(self):
        step = max(1, -(-max(0, self.high - self.low) // 8))
        return [AxisPartition(a, min(self.high, a + step)) for a in range(self.low, self.high, step)] or [AxisPartition(0, 0)]

    def read(self, partition) -> Iterator[pa.RecordBatch]:
        from ..techniques.core import make

        extra = {k: int(self.options[k]) for k in ("s", "t", "fanout") if k in self.options}
        enc = make(self.options.get("encoding", "raw"), self.n, **extra)
        los, costs = enc.los(), enc.update_costs()
        at = range(partition.low, partition.high)
        yield pa.RecordBatch.from_arrays(
            [pa.array(list(at), pa.int32()), pa.array([int(los[j]) for j in at], pa.int32()), pa.array([int(costs[j]) for j in at], pa.int64())], names=["j", "lo", "updates"]
        )


class AxisSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "axiscube"

    def schema(self) -> str:
        return "j int, lo int, updates bigint"

    def reader(self, schema) -> AxisReader:
        return AxisReader(dict(self.options))


def register(spark: SparkSession) -> None:
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(AxisSource)
