"""`domgen`: a Spark data source of generated points, in partitions. Options: family, n, d, partitions."""

from __future__ import annotations

import hashlib

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from .generators import DOMAIN, FAMILIES


class _Range(InputPartition):
    def __init__(self, start: int, end: int):
        self.start, self.end = start, end


class _Reader(DataSourceReader):
    def __init__(self, options):
        self.family, self.n, self.d = options.get("family", "ui"), int(options.get("n", 1000)), int(options.get("d", 3))
        self.parts = int(options.get("partitions", 8))
        if self.family not in FAMILIES:
            raise ValueError(f"unknown family {self.family}")

    def partitions(self):
        step = -(-self.n // self.parts) or 1
        return [_Range(a, min(self.n, a + step)) for a in range(0, self.n, step)]

    def read(self, partition):
        for key in range(partition.start, partition.end):
            u = [int(hashlib.md5(f"{key}-{j}".encode()).hexdigest()[:8], 16) % DOMAIN for j in range(self.d + 1)]
            total = sum(u[1:])
            dims = u[1:] if self.family == "ui" else [9 * u[0] + x for x in u[1:]] if self.family == "co" else [9 * (self.d * x - total) + u[0] for x in u[1:]]
            yield (key, *dims, 1)


class PointSource(DataSource):
    @classmethod
    def name(cls):
        return "domgen"

    def schema(self):
        d = int(self.options.get("d", 3))
        return ", ".join(["pid long", *(f"x{i + 1} long" for i in range(d)), "w long"])

    def reader(self, schema):
        return _Reader(self.options)


def register(spark) -> None:
    spark.dataSource.register(PointSource)
