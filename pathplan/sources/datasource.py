"""A data source for edge lists in text files: spark.read.format("graphedges").load(folder)."""

from __future__ import annotations

import os

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class EdgeFile(InputPartition):
    def __init__(self, path: str):
        self.path = path


class EdgeReader(DataSourceReader):
    def __init__(self, path: str):
        self.path = path

    def partitions(self):
        if os.path.isdir(self.path):
            return [EdgeFile(os.path.join(self.path, f)) for f in sorted(os.listdir(self.path)) if not f.startswith((".", "_"))]
        return [EdgeFile(self.path)]

    def read(self, partition):
        with open(partition.path) as lines:
            for line in lines:
                if (text := line.strip()) and not text.startswith("#"):
                    a, b = text.split()[:2]
                    yield int(a), int(b)


class EdgeListSource(DataSource):
    """One partition a file, of lines with two numbers.  Files must lie in a folder that all executors mount."""

    @classmethod
    def name(cls):
        return "graphedges"

    def schema(self):
        return "src bigint, dst bigint"

    def reader(self, schema):
        return EdgeReader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(EdgeListSource)
