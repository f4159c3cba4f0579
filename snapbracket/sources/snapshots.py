"""A Python data source that reads a layout of whole copies a range of snapshots at a time, and one that makes series."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class _Range(InputPartition):
    def __init__(self, first: int, last: int) -> None:
        super().__init__((first, last))
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict) -> None:
        self.n, self.vertices, self.degree = (int(options.get(k, d)) for k, d in (("n", 10), ("vertices", 50), ("degree", 2)))
        self.per = int(options.get("snapshots_per_partition", 4))

    def partitions(self):
        return [_Range(a, min(self.n, a + self.per)) for a in range(0, self.n, self.per)]

    def read(self, partition):
        for i in range(partition.first, partition.last):
            for r in range(self.vertices * self.degree):
                a, b = r % self.vertices, (r * 7 + 3 + (i if r % 10 == 0 else 0)) % self.vertices
                if a != b:
                    yield i, a, b


class SnapshotSeriesSource(DataSource):
    """format("snapshot_series"): (snap, src, dst) of a ring-like series; each partition makes a range of snapshots."""

    @classmethod
    def name(cls) -> str:
        return "snapshot_series"

    def schema(self) -> str:
        return "snap int, src long, dst long"

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(SnapshotSeriesSource)
