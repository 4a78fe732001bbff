"""Storage adapters and delivery: one small contract over Spark's data sources."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Protocol

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T


class StorageAdapter(Protocol):
    """What the engine asks of a store: read a named dataset, write one."""

    def read(self, spark: SparkSession, name: str, schema: T.StructType | None = None) -> DataFrame: ...
    def write(self, df: DataFrame, name: str, mode: str = "append") -> None: ...


@dataclass(frozen=True)
class FileAdapter:
    """Datasets as folders of files in a format of Spark: parquet, orc, json, csv, xml or text.

    Row formats should be read with a schema; without one they are inferred, which reads the data twice.
    """

    base: str
    format: str = "parquet"
    options: dict[str, str] = field(default_factory=dict)
    partition_by: tuple[str, ...] = ()

    def read(self, spark: SparkSession, name: str, schema: T.StructType | None = None) -> DataFrame:
        reader = spark.read.format(self.format).options(**self._options())
        return (reader.schema(schema) if schema is not None else reader).load(f"{self.base}/{name}")

    def write(self, df: DataFrame, name: str, mode: str = "append") -> None:
        df.write.format(self.format).options(**self._options()).mode(mode).partitionBy(*self.partition_by).save(f"{self.base}/{name}")

    def _options(self) -> dict[str, str]:
        usual = {"csv": {"header": "true"}, "xml": {"rowTag": "row", "rootTag": "rows"}}
        return usual.get(self.format, {}) | self.options


@dataclass(frozen=True)
class TableAdapter:
    """Datasets as tables of the session's catalogue, bucketed by a key so that joins on it need no shuffle."""

    prefix: str = ""
    bucket_by: str = ""
    buckets: int = 64

    def read(self, spark: SparkSession, name: str, schema: T.StructType | None = None) -> DataFrame:
        return spark.table(f"{self.prefix}{name}")

    def write(self, df: DataFrame, name: str, mode: str = "append") -> None:
        writer = df.write.mode(mode)
        (writer.bucketBy(self.buckets, self.bucket_by).sortBy(self.bucket_by) if self.bucket_by else writer).saveAsTable(f"{self.prefix}{name}")


@dataclass(frozen=True)
class JdbcAdapter:
    """Tables of a relational store, read in parallel ranges of a numeric column; its driver has to be on the session's path."""

    url: str
    options: dict[str, str] = field(default_factory=dict)
    split: tuple[str, int, int, int] | None = None  # column, lower, upper, partitions

    def read(self, spark: SparkSession, name: str, schema: T.StructType | None = None) -> DataFrame:
        reader = spark.read.format("jdbc").option("url", self.url).option("dbtable", name).options(**self.options)
        if self.split:
            column, low, high, n = self.split
            reader = reader.option("partitionColumn", column).option("lowerBound", low).option("upperBound", high).option("numPartitions", n)
        return reader.load()

    def write(self, df: DataFrame, name: str, mode: str = "append") -> None:
        df.write.format("jdbc").option("url", self.url).option("dbtable", name).options(**self.options).mode(mode).save()


def deliver(df: DataFrame, target: StorageAdapter, name: str, columns: list[str] | None = None, mode: str = "append") -> None:
    """Write a view of the hub's data to a consumer's store."""
    target.write(df.select(*columns) if columns else df, name, mode)


def move(spark: SparkSession, source: StorageAdapter, target: StorageAdapter, names: list[str], schemas: dict[str, T.StructType] | None = None) -> None:
    """Copy datasets from one store to another."""
    for name in names:
        target.write(source.read(spark, name, (schemas or {}).get(name)), name, "overwrite")
