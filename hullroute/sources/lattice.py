"""A Spark data source that makes lattice networks: ``spark.read.format("lattice").option("n", 4)``."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def slab(n: int, x: int, mode: str = "both"):
    """Edges (src, dst, axis) that leave the nodes of one slab."""
    steps = ((1, 0, 0), (0, 1, 0), (0, 0, 1), (-1, 0, 0), (0, -1, 0), (0, 0, -1))[: 6 if mode == "both" else 3]
    for y in range(n):
        for z in range(n):
            for axis, (a, b, c) in enumerate(steps):
                p = (x + a, y + b, z + c)
                if all(0 <= q < n for q in p):
                    yield (x * n + y) * n + z, (p[0] * n + p[1]) * n + p[2], axis % 3


class LatticeReader(DataSourceReader):
    def __init__(self, options):
        self.n, self.mode = int(options.get("n", 2)), options.get("mode", "both")

    def partitions(self):
        return [InputPartition(x) for x in range(self.n)]

    def read(self, partition):
        yield from slab(self.n, partition.value, self.mode)


class LatticeSource(DataSource):
    @classmethod
    def name(cls):
        return "lattice"

    def schema(self):
        return "src long, dst long, axis int"

    def reader(self, schema):
        return LatticeReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(LatticeSource)
