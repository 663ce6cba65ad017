"""Readers, writers and the priced-access source that ranked relations come from."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

FORMATS = ("parquet", "csv", "json", "orc")


def read(spark: SparkSession, path: str, kind: str = "parquet", schema: str | None = None) -> DataFrame:
    """A table in one of FORMATS; row formats take a schema so that nothing is inferred."""
    reader = spark.read if schema is None else spark.read.schema(schema)
    if kind == "csv":
        reader = reader.option("header", True)
    return reader.format(kind).load(path)


def write(df: DataFrame, path: str, kind: str = "parquet", partition_by: tuple[str, ...] = (), order: list | None = None) -> None:
    if order:
        df = df.sortWithinPartitions(*order)
    writer = df.write.mode("overwrite")
    if kind == "csv":
        writer = writer.option("header", True)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.format(kind).save(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, order: str) -> None:
    """A table whose later joins on ``key`` need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(order).saveAsTable(name)


class _Block(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__((low, high))
        self.low, self.high = low, high


class _RankedPages(DataSourceReader):
    """Serves a generated list page by page, best values first, like a paged service."""

    def __init__(self, rows: int, page: int, keys: int):
        self.rows, self.page, self.keys = rows, page, keys

    def partitions(self) -> list[InputPartition]:
        return [_Block(low, min(low + self.page, self.rows)) for low in range(0, self.rows, self.page)]

    def read(self, partition) -> Iterator[tuple]:
        for k in range(partition.low, partition.high):
            yield k, k * 7919 % self.keys, self.rows - k, k * 31 % 1000


class PagedService(DataSource):
    """``spark.read.format("paged_service").options(rows=, page=, keys=)``: (tid, j, v, a)."""

    @classmethod
    def name(cls) -> str:
        return "paged_service"

    def schema(self) -> str:
        return "tid long, j long, v long, a long"

    def reader(self, schema) -> DataSourceReader:
        return _RankedPages(int(self.options.get("rows", 1000)), int(self.options.get("page", 100)), int(self.options.get("keys", 10)))
