"""A data source of html files in a folder, for batches and streams: ``spark.read.format('pagesource').load(folder)``.

Files are listed by Spark's own ``binaryFile`` reader where the folder is not local (see :func:`read_html`)."""

from __future__ import annotations

import os
from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

SCHEMA = "name string, html string"


class Files(InputPartition):
    def __init__(self, names: list[str]):
        super().__init__(names)
        self.names = names


class Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.folder = options.get("path", "").removeprefix("file://").removeprefix("file:")
        self.per = int(options.get("filesPerPartition", "64"))

    def partitions(self) -> list[Files]:
        names = sorted(n for n in os.listdir(self.folder) if n.endswith((".html", ".htm")))
        return [Files(names[i : i + self.per]) for i in range(0, len(names), self.per)] or [Files([])]

    def read(self, partition: Files) -> Iterator[tuple]:
        for n in partition.names:
            with open(os.path.join(self.folder, n), encoding="utf-8", errors="replace") as f:
                yield n, f.read()


class PageSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "pagesource"

    def schema(self) -> str:
        return SCHEMA

    def reader(self, schema) -> Reader:
        return Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(PageSource)


def read_html(spark: SparkSession, folder: str, names: str = "*.htm*") -> DataFrame:
    """The same rows from any file system that Spark reads."""
    f = spark.read.format("binaryFile").option("pathGlobFilter", names).load(folder)
    return f.select(F.element_at(F.split("path", "/"), -1).alias("name"), F.decode("content", "UTF-8").alias("html"))
