"""A Python data source of uniform rectangles: spark.read.format("uniform_rects"), a partition for each dataset."""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class OneDataset(InputPartition):
    def __init__(self, dataset: int):
        self.dataset = dataset


class UniformReader(DataSourceReader):
    def __init__(self, options: dict[str, str]):
        self.n, self.objects, self.extent = int(options.get("datasets", 1)), int(options.get("objects", 1000)), float(options.get("extent", 0.01))

    def partitions(self) -> list[OneDataset]:
        return [OneDataset(d) for d in range(self.n)]

    def read(self, partition: OneDataset) -> Iterator[tuple]:
        half = self.extent / 2
        for k in range(self.objects):
            h = hashlib.md5(f"{partition.dataset}:{k}".encode()).hexdigest()
            x, y = int(h[:7], 16) / 2**28, int(h[7:14], 16) / 2**28
            yield partition.dataset, k, k, x - half, y - half, x + half, y + half


class UniformRects(DataSource):
    @classmethod
    def name(cls) -> str:
        return "uniform_rects"

    def schema(self) -> str:
        return "dataset int, obj_id long, pos long, xl double, yl double, xu double, yu double"

    def reader(self, schema) -> UniformReader:
        return UniformReader(self.options)


def register_source(spark: SparkSession) -> None:
    spark.dataSource.register(UniformRects)
