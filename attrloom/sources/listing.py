"""A Python data source that lists a folder of sources as registrations: ``spark.read.format("source_listing")``."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

#: File endings and Spark's names of their formats.
FORMATS = {".parquet": "parquet", ".json": "json", ".csv": "csv", ".orc": "orc", ".txt": "text"}


class _Reader(DataSourceReader):
    def __init__(self, folder: str) -> None:
        self.folder = folder

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(x) for x in sorted(os.listdir(self.folder)) if os.path.splitext(x)[1] in FORMATS]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        name, ending = os.path.splitext(partition.value)
        yield name, os.path.join(self.folder, partition.value), FORMATS[ending]


class SourceListing(DataSource):
    """Folders that driver and executors both see; one row a source."""

    @classmethod
    def name(cls) -> str:
        return "source_listing"

    def schema(self) -> str:
        return "source string, path string, format string"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


def listed(spark: SparkSession, folder: str):
    spark.dataSource.register(SourceListing)
    return spark.read.format("source_listing").load(folder)
