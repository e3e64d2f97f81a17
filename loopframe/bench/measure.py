"""Measures: medians of runs, speed-up, linearity, differences and agreement of results."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def run_all(df: DataFrame) -> int:
    """Run a plan to its end without keeping rows; the number of rows."""
    return df.select(F.count(F.lit(1))).first()[0] if not df.columns else df.agg(F.count(F.lit(1)), F.sum(F.xxhash64(*df.columns) % 7)).first()[0]


def measure(fn: Callable[[], object], repeats: int = 3) -> tuple[float, list[float]]:
    """(median seconds, all seconds)."""
    runs = []
    for _ in range(repeats):
        began = time.time()
        fn()
        runs.append(time.time() - began)
    return statistics.median(runs), runs


def speedup(times: dict[int, float]) -> dict[int, float]:
    """Seconds with one core over seconds with more, by number of cores."""
    base = times[min(times)]
    return {k: base / v for k, v in sorted(times.items())}


def linearity(sizes: list[float], seconds: list[float]) -> tuple[float, float, float]:
    """(slope, intercept, R squared) of seconds over sizes by least squares."""
    n, mx, my = len(sizes), statistics.fmean(sizes), statistics.fmean(seconds)
    sxx = sum((x - mx) ** 2 for x in sizes)
    slope = sum((x - mx) * (y - my) for x, y in zip(sizes, seconds, strict=True)) / sxx if sxx else 0.0
    inter = my - slope * mx
    total = sum((y - my) ** 2 for y in seconds)
    rest = sum((y - inter - slope * x) ** 2 for x, y in zip(sizes, seconds, strict=True))
    return slope, inter, 1 - rest / total if total and n > 1 else 1.0


def max_abs_diff(a: DataFrame, b: DataFrame, keys: list[str], value: str) -> float:
    """The largest difference of a value by key; infinite where a key is on one side only."""
    left = a.select(*keys, F.col(value).alias("_a"))
    joined = left.join(b.select(*keys, F.col(value).alias("_b")), keys, "full")
    worst = joined.agg(F.max(F.coalesce(F.abs(F.col("_a") - F.col("_b")), F.lit(float("inf"))))).first()[0]
    return 0.0 if worst is None else worst


def rand_index(labels: DataFrame, one: str = "a", other: str = "b") -> float:
    """Adjusted agreement of two labellings of the same rows, from their contingency counts."""
    cells = labels.groupBy(one, other).count()

    def pairs(df: DataFrame) -> float:
        return float(df.agg(F.sum(F.col("count") * (F.col("count") - 1) / 2)).first()[0] or 0.0)

    both = pairs(cells)
    rows, cols = (pairs(cells.groupBy(c).agg(F.sum("count").alias("count"))) for c in (one, other))
    n = float(cells.agg(F.sum("count")).first()[0] or 0)
    every = n * (n - 1) / 2
    expected = rows * cols / every if every else 0.0
    most = (rows + cols) / 2
    return 1.0 if most == expected else (both - expected) / (most - expected)


def purity(labels: DataFrame, label: str = "label", cluster: str = "cid") -> float:
    """Share of rows whose label is the most frequent one of their cluster."""
    cells = labels.groupBy(cluster, label).count().groupBy(cluster).agg(F.max("count").alias("top"), F.sum("count").alias("all"))
    top, all_ = cells.agg(F.sum("top"), F.sum("all")).first()
    return float(top) / float(all_) if all_ else 1.0


def extraction_cost(df: DataFrame) -> dict:
    """Rows and bytes that an outside tool would have to fetch."""
    from loopframe.baselines.engines import extracted

    return extracted(df)[1]
