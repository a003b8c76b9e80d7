"""Scans, small in-memory instances and release sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Parquet scan; select early so that only needed columns are read."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read(spark: SparkSession, fmt: str, path: str, schema=None, **options) -> DataFrame:
    """Any built-in format; a schema if given, else the format's own or an inferred one."""
    reader = spark.read.format(fmt).options(**options)
    if schema is not None:
        reader = reader.schema(schema)
    elif fmt in ("csv", "json"):
        reader = reader.option("inferSchema", True)
    return reader.load(path)


def points(spark: SparkSession, rows, schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def write_release(df: DataFrame, path: str, by: list[str] | None = None, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    """Writes a released table, partitioned by columns if asked."""
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*by) if by else writer).save(path)
