"""Uniform points, random edges and random carts, a function of row number and seed (so any partitioning gives the same rows)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def _uniform(seed: int, *keys: str) -> Column:
    return (F.pmod(F.xxhash64(*keys, F.lit(seed)), F.lit(1 << 40)) / F.lit(float(1 << 40))).cast("double")


def uniform_points(spark: SparkSession, n: int, *, high: float = 1e6, seed: int = 1) -> DataFrame:
    return spark.range(n).select("id", (_uniform(seed, "id") * high).alias("x"), (_uniform(seed + 1, "id") * high).alias("y"))


def random_edges(spark: SparkSession, nodes: int, n: int, *, seed: int = 1) -> DataFrame:
    return spark.range(n).select(
        F.floor(_uniform(seed, "id") * nodes).cast("long").alias("src"), F.floor(_uniform(seed + 1, "id") * nodes).cast("long").alias("dst")
    )


def random_carts(spark: SparkSession, carts: int, items: int, *, most: int = 10, seed: int = 1) -> DataFrame:
    """(tid, item) with 0 to ``most`` items per cart; an item drawn twice stays twice."""
    sized = spark.range(carts).select(F.col("id").alias("tid"), F.floor(_uniform(seed, "id") * (most + 1)).cast("int").alias("n"))
    each = sized.filter("n > 0").select("tid", F.explode(F.sequence(F.lit(1), F.col("n"))).alias("k"))
    return each.select("tid", F.floor(_uniform(seed + 1, "tid", "k") * items).cast("long").alias("item"))
