"""Full-batch gradient steps as a recursive table whose state is one row of weights."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.core.state import local_frame, materialise
from loopframe.core.table import recursive_table


def gradient_descent(
    rows: DataFrame, *, features: list[str], target: str = "y", rate: float = 0.1, iterations: int = 25, loss: str = "squared", materialise_rows: bool = True
) -> DataFrame:
    """(iter, weights...): the intercept ``w0`` and one weight per feature after each averaged-gradient step from zero.

    One scan with partial averages per step; only the weights come to the driver.
    Rows with nulls take no part.
    """
    if loss not in ("squared", "logistic"):
        raise ValueError("loss is 'squared' or 'logistic'")
    used = rows.select(*[F.col(c).cast("double") for c in features], F.col(target).cast("double").alias("_y")).dropna()
    used = materialise(used, "rows") if materialise_rows else used
    names = [f"w{k}" for k in range(len(features) + 1)]
    anchor = local_frame(rows.sparkSession, [tuple([0.0] * len(names))], ", ".join(f"{n} double" for n in names))

    def step(previous: DataFrame, number: int) -> DataFrame:
        weights = list(previous.first())  # one row, held by the driver
        score = reduce(lambda s, p: s + p, [F.lit(w) * F.col(c) for w, c in zip(weights[1:], features, strict=True)], F.lit(weights[0]))
        guess = score if loss == "squared" else F.lit(1.0) / (F.lit(1.0) + F.exp(-score))
        off = guess - F.col("_y")
        slopes = [F.avg(off), *[F.avg(off * F.col(c)) for c in features]]
        return used.agg(*[(F.lit(w) - F.lit(float(rate)) * F.coalesce(g, F.lit(0.0))).alias(n) for n, w, g in zip(names, weights, slopes, strict=True)])

    return recursive_table(anchor, step, max_iter=iterations, state="driver", iter_col="iter", name="weights").df.select("iter", *names)
