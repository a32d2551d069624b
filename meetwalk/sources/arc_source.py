"""A Python data source for arc text: spark.read.format('arc_text').load(path)."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from meetwalk.sources.schemas import ARCS


class _File(InputPartition):
    def __init__(self, path: str):
        self.path = path


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.paths = [p for p in options["path"].split(",") if p]
        self.comment = options.get("comment", "#")

    def partitions(self) -> list[InputPartition]:
        return [_File(p) for p in self.paths]

    def read(self, partition: _File) -> Iterator[tuple]:
        with open(partition.path) as f:
            for line in f:
                parts = line.split()
                if len(parts) >= 2 and not line.startswith(self.comment):
                    yield int(parts[0]), int(parts[1]), float(parts[2]) if len(parts) > 2 else 1.0


class ArcTextSource(DataSource):
    """One partition a file, comma-separated paths; files must be where executors can open them.
    read_arc_text is the way for folders in a shared store."""

    @classmethod
    def name(cls) -> str:
        return "arc_text"

    def schema(self) -> str:
        return ARCS

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ArcTextSource)
