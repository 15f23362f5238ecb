"""A Python data source of synthetic series: triangle waves and cyclic walks."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, lo: int, hi: int):
        self.lo, self.hi = lo, hi


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.n = int(options.get("n", 1000))
        self.period = int(options.get("period", 8))
        self.shift = int(options.get("shift", 0))
        self.parts = int(options.get("partitions", 4))

    def partitions(self):
        step = -(-self.n // self.parts) or 1
        return [_Range(a, min(a + step, self.n)) for a in range(0, self.n, step)]

    def read(self, partition):
        for i in range(partition.lo, partition.hi):
            yield "wave", 2 * i, abs((i + self.shift) % self.period - self.period / 2)


class LineSeries(DataSource):
    """``format("line_series")`` with options n, period, shift and partitions."""

    @classmethod
    def name(cls):
        return "line_series"

    def schema(self):
        return "series_id string, t bigint, v double"

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LineSeries)
