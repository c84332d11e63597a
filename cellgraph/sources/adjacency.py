"""A Python data source for adjacency files: ``spark.read.format("adjacency").load(path)``."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class AdjacencySource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "adjacency"

    def schema(self) -> str:
        return "src bigint, dst bigint"

    def reader(self, schema) -> AdjacencyReader:
        return AdjacencyReader(self.options)


class AdjacencyReader(DataSourceReader):
    """Files of a shared folder that is mounted at the same place everywhere; one partition a file."""

    def __init__(self, options):
        self.path = options["path"].removeprefix("file:")

    def partitions(self) -> list[InputPartition]:
        import glob
        import os

        files = sorted(f for f in glob.glob(f"{self.path}/*") if os.path.isfile(f) and not os.path.basename(f).startswith(("_", ".")))
        return [InputPartition(f) for f in files]

    def read(self, partition):
        with open(partition.value, encoding="utf-8") as lines:
            for line in lines:
                src, _, near = line.rstrip("\n").partition("\t")
                for d in near.split():
                    yield int(src), int(d)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(AdjacencySource)
