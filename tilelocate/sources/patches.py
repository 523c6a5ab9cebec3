"""A data source of seeded query patches: spark.read.format("patches")."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


SCHEMA = "query_id long, run long, seed long, image_id long, x0 long, y0 long, x1 long, y1 long"


class _Run(InputPartition):
    def __init__(self, run: int):
        self.run = run


class _Reader(DataSourceReader):
    def __init__(self, options):
        get = lambda k, d: int(options.get(k, d))
        self.images, self.width, self.height, self.size = get("images", 1), get("width", 256), get("height", 256), get("size", 64)
        self.runs, self.per_run, self.first = get("runs", 10), get("per_run", 100), get("first_seed", 0)

    def partitions(self):
        return [_Run(r) for r in range(self.runs)]

    def read(self, partition):
        import hashlib

        for i in range(self.per_run):
            seed = partition.run + self.first
            digest = hashlib.md5(f"draw:{seed}:{i}".encode()).hexdigest()
            u, ux, uy = (int(digest[k : k + 8], 16) for k in (0, 8, 16))
            x, y = ux % (self.width - self.size + 1), uy % (self.height - self.size + 1)
            yield partition.run * self.per_run + i, partition.run, seed, u % self.images, x, y, x + self.size, y + self.size


class PatchSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "patches"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema):
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PatchSource)


