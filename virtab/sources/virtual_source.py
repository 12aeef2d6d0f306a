"""A virtual table as a data source: ``spark.read.format("virtab")``, with simple filters pushed into the reader.

Partitions are key ranges of the base table. The reader answers from a function of a key range, so that a filter on the
key reads only the ranges it can match; other filters are left to the plan.
"""

from __future__ import annotations

import pickle
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, EqualTo, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual

_FUNCTIONS: dict[str, Callable] = {}


class KeyRange(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__((low, high))
        self.low, self.high = low, high


class RangeReader(DataSourceReader):
    def __init__(self, schema, options: dict):
        self.key, self.low, self.high = options["key"], int(options["low"]), int(options["high"])
        self.parts = int(options.get("partitions", 8))
        self.call = pickle.loads(bytes.fromhex(options["call"]))
        self.names = schema.names

    def take(self, filters):
        """Narrows the range by comparisons of the key; gives the other filters back."""
        for f in filters:
            if getattr(f, "attribute", None) == (self.key,) and isinstance(getattr(f, "value", None), int):
                if isinstance(f, EqualTo):
                    self.low, self.high = max(self.low, f.value), min(self.high, f.value)
                    continue
                if isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                    self.low = max(self.low, f.value + isinstance(f, GreaterThan))
                    continue
                if isinstance(f, (LessThan, LessThanOrEqual)):
                    self.high = min(self.high, f.value - isinstance(f, LessThan))
                    continue
            yield f

    def partitions(self):
        n = self.high - self.low + 1
        if n <= 0:
            return [KeyRange(0, -1)]
        step = -(-n // min(self.parts, n))
        return [KeyRange(a, min(a + step - 1, self.high)) for a in range(self.low, self.high + 1, step)]

    def read(self, partition: KeyRange) -> Iterator[pa.RecordBatch]:
        if partition.high < partition.low:
            return
        for columns in self.call(partition.low, partition.high):
            yield pa.RecordBatch.from_pydict({n: columns[n] for n in self.names})


class PushingReader(RangeReader):
    """For sessions that have filter pushdown into Python sources switched on."""

    def pushFilters(self, filters):
        yield from self.take(filters)


class VirtualSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "virtab"

    def schema(self) -> str:
        return self.options["columns"]

    def reader(self, schema) -> DataSourceReader:
        return (PushingReader if self.options.get("push") == "true" else RangeReader)(schema, self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(VirtualSource)


def read_virtual(spark: SparkSession, call: Callable, columns: str, key: str, low: int, high: int, partitions: int = 8):
    """``call(low, high)`` yields dicts of column lists for the keys of a range."""
    from pyspark import cloudpickle

    register(spark)
    push = spark.conf.get("spark.sql.python.filterPushdown.enabled", "false")
    return spark.read.format("virtab").options(push=push, columns=columns, key=key, low=str(low), high=str(high), partitions=str(partitions), call=cloudpickle.dumps(call).hex()).load()
