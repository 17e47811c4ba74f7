"""A data source of synthetic points: uniform, clustered, or with planted duplicates.

    spark.dataSource.register(PointSource)
    spark.read.format("points").option("rows", 1000).option("kind", "clustered").load()
"""

from __future__ import annotations

import random
from collections.abc import Iterator

from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class PointSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "points"

    def schema(self) -> str:
        return "id long, xlo long, ylo long, xhi long, yhi long"

    def reader(self, schema) -> DataSourceReader:
        return PointReader(self.options)


class PointReader(DataSourceReader):
    """Options: rows, partitions, extent, kind (uniform, clustered, duplicated), clusters, share, seed."""

    def __init__(self, options):
        self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))
        self.extent, self.kind = int(options.get("extent", 1_000_000)), options.get("kind", "uniform")
        self.clusters, self.share = int(options.get("clusters", 16)), float(options.get("share", 0.1))
        self.seed = int(options.get("seed", 0))
        if self.kind not in ("uniform", "clustered", "duplicated"):
            raise ValueError(f"no such kind: {self.kind}")

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        common = random.Random(self.seed)
        centres = [(common.randrange(self.extent), common.randrange(self.extent)) for _ in range(self.clusters)]
        own = random.Random(self.seed * 1_000_003 + partition.value + 1)
        for i in range(partition.value, self.rows, self.parts):
            if self.kind == "clustered" or self.kind == "duplicated" and own.random() < self.share:
                cx, cy = own.choice(centres)
                spread = 0.0 if self.kind == "duplicated" else self.extent / 100
                x, y = round(own.gauss(cx, spread)), round(own.gauss(cy, spread))
            else:
                x, y = own.randrange(self.extent), own.randrange(self.extent)
            yield i, x, y, x, y
