"""An edge-list reader as a Python data source: one partition a file, comments skipped."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class EdgeListSource(DataSource):
    """spark.read.format('edge_list').option('path', folder or file): (src, dst) from tab-separated text that executors can open."""

    @classmethod
    def name(cls) -> str:
        return "edge_list"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return EdgeListReader(self.options)


class EdgeListReader(DataSourceReader):
    def __init__(self, options):
        self.path = options.get("path", "").removeprefix("file://").removeprefix("file:")
        self.sep = options.get("sep", "\t")

    def partitions(self) -> list[InputPartition]:
        if os.path.isdir(self.path):
            return [InputPartition(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if not f.startswith(("_", "."))]
        return [InputPartition(self.path)]

    def read(self, partition: InputPartition):
        with open(partition.value) as lines:
            for line in lines:
                if line.strip() and not line.startswith("#"):
                    a, b = line.split(self.sep)[:2]
                    yield int(a), int(b)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
