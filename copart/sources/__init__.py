"""Reading and writing tables: declared schemas, pruned scans, formats, versioned and partitioned sinks, a queue source."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from copart.model import TABLES


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, where: str | None = None) -> DataFrame:
    """An input table by its declared schema; columns and the filter reach the scan."""
    df = spark.read.schema(TABLES[name]).parquet(f"{sf_dir}/{name}.parquet")
    df = df.filter(where) if where else df
    return df.select(*columns) if columns else df


def load(spark: SparkSession, path: str, fmt: str, schema: T.StructType | str, mode: str = "PERMISSIVE", **options) -> DataFrame:
    """Files of a format under a declared schema; mode FAILFAST raises on a bad record."""
    reader = spark.read.format(fmt).schema(schema).option("mode", mode)
    for key, value in options.items():
        reader = reader.option(key, value)
    return reader.load(path)


def pages_binary(spark: SparkSession, path: str) -> DataFrame:
    """Whole files as pages: (path, content, length)."""
    return spark.read.format("binaryFile").load(path).select("path", "content", "length")


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: list[str] | None = None, **options) -> None:
    """Writes df; `overwrite_partitions` replaces only the partitions that df has rows for."""
    writer = df.write.format(fmt)
    if mode == "overwrite_partitions":
        mode, options = "overwrite", options | {"partitionOverwriteMode": "dynamic"}
    for key, value in options.items():
        writer = writer.option(key, value)
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.mode(mode).save(path) if fmt != "noop" else writer.mode("overwrite").save()
