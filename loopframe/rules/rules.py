"""Association rules from frequent item sets."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def association_rules(itemsets: DataFrame, total_carts: int, *, min_confidence: float = 0.0, min_lift: float | None = None) -> DataFrame:
    """(antecedent, consequent, support, confidence, lift, leverage, conviction), every split of every set.

    Subsets of a set are the bits of a counter, so they are made in one row; the
    supports of both sides come from the item sets themselves (a frequent set's
    subsets are all frequent).  Conviction is null where confidence is 1.
    """
    whole = itemsets.filter("size > 1").select("items", "size", F.col("support").alias("both"))
    masks = F.expr("sequence(1, cast(shiftleft(1, size) as int) - 2)")
    split = whole.select("items", "both", F.explode(masks).alias("mask")).select(
        "both",
        F.expr("filter(items, (x, j) -> shiftright(mask, j) & 1 = 1)").alias("antecedent"),
        F.expr("filter(items, (x, j) -> shiftright(mask, j) & 1 = 0)").alias("consequent"),
    )
    left = itemsets.select(F.col("items").alias("antecedent"), F.col("support").alias("n_a"))
    right = itemsets.select(F.col("items").alias("consequent"), F.col("support").alias("n_c"))
    t = F.lit(float(total_carts))
    a, c, both = F.col("n_a") / t, F.col("n_c") / t, F.col("both") / t
    conf = F.col("both") / F.col("n_a")
    out = split.join(left, "antecedent").join(right, "consequent").select(
        "antecedent", "consequent", both.alias("support"), conf.alias("confidence"), (conf / c).alias("lift"), (both - a * c).alias("leverage"),
        F.when(F.col("both") < F.col("n_a"), (F.lit(1.0) - c) / (F.lit(1.0) - conf)).alias("conviction"),
    )
    out = out.filter(F.col("confidence") >= min_confidence)
    return out.filter(F.col("lift") >= min_lift) if min_lift is not None else out
