"""A Python data source that yields the edges of a regular tree.

``spark.read.format("obscura_tree").option("fanout", 3).option("depth", 4)``; one
partition for each child of the root.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class TreeReader(DataSourceReader):
    def __init__(self, fanout: int, depth: int) -> None:
        self.fanout, self.depth = fanout, depth

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(k) for k in range(self.fanout)]

    def read(self, partition: InputPartition) -> Iterator[tuple[str, str]]:
        yield str(partition.value), "*"
        layer = [str(partition.value)]
        for _ in range(self.depth - 1):
            below = []
            for node in layer:
                for k in range(self.fanout):
                    below.append(f"{node}.{k}")
                    yield below[-1], node
            layer = below


class TreeSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "obscura_tree"

    def schema(self) -> str:
        return "child string, parent string"

    def reader(self, schema) -> DataSourceReader:
        return TreeReader(int(self.options.get("fanout", 2)), int(self.options.get("depth", 3)))


def register(spark: SparkSession) -> None:
    spark.dataSource.register(TreeSource)
