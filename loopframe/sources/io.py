"""Scans and sinks with explicit schemas, and adapters to the method inputs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def scan(spark: SparkSession, path: str, *, format: str = "parquet", schema: str | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV, JSON or JDBC; a schema is required where files carry none, so nothing is inferred."""
    if format in ("csv", "json") and schema is None:
        raise ValueError(f"{format} files carry no schema: give one")
    reader = spark.read.format(format).options(**options)
    if schema:
        reader = reader.schema(schema)
    return reader.load() if format == "jdbc" else reader.load(path)


def sink(df: DataFrame, path: str, *, format: str = "parquet", partition_by: list[str] | None = None, mode: str = "error") -> None:
    """Write files, one folder per value of ``partition_by``."""
    writer = df.write.format(format).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def edges(df: DataFrame, src: str, dst: str, weight: str | None = None) -> DataFrame:
    return df.select(F.col(src).alias("src"), F.col(dst).alias("dst"), *([F.col(weight).cast("double").alias("weight")] if weight else []))


def points(df: DataFrame, id_col: str, *coords: str) -> DataFrame:
    return df.select(F.col(id_col).alias("id"), *[F.col(c).cast("double").alias(n) for c, n in zip(coords, "xyzuvw", strict=False)])


def sales(df: DataFrame, tid: str, item: str) -> DataFrame:
    return df.select(F.col(tid).alias("tid"), F.col(item).alias("item"))
