"""PageRank as a recursive table.

The rank vector is the only thing that moves between steps.  Edges with their
shares (one over the source's out-degree, or weight over the sum of weights) do
not change, so they are written once, bucketed by source, and nodes bucketed by node:
a step moves the vector to the edges and the partial sums to the nodes, never an
edge.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import laid_out, materialise
from loopframe.core.stop import Converged
from loopframe.core.table import recursive_table


def _shares(edges: DataFrame, multi_edges: bool, weights: str | None) -> DataFrame:
    rows = edges.dropna(subset=["src", "dst"])
    if weights:
        total = rows.groupBy("src").agg(F.sum(weights).alias("total"))
        return rows.join(total, "src").groupBy("src", "dst").agg(F.sum(F.col(weights) / F.col("total")).alias("share"))
    if multi_edges:
        rows = rows.select("src", "dst")
        return rows.join(rows.groupBy("src").count(), "src").select("src", "dst", (F.lit(1.0) / F.col("count")).alias("share"))
    rows = rows.select("src", "dst").distinct()
    return rows.join(rows.groupBy("src").count(), "src").select("src", "dst", (F.lit(1.0) / F.col("count")).alias("share"))


def pagerank(
    edges: DataFrame,
    *,
    alpha: float = 0.9,
    iterations: int = 100,
    node_set: str = "endpoints",
    multi_edges: bool = False,
    dangling: str = "leak",
    weights: str | None = None,
    restart: DataFrame | None = None,
    tol: float | None = None,
    history: bool = False,
    state: str = "table",
    unroll: int = 5,
) -> DataFrame:
    """(node, pr), with ``iter`` too for ``history``.

    ``node_set`` "endpoints": every node keeps its restart share; "targets": nodes
    are the targets of edges, and a node that nothing with a rank points to has no
    row after that step.  ``dangling`` "redistribute" gives the mass of nodes
    without edges to all nodes.  ``restart`` is (node, weight), by default equal.
    ``alpha=1`` is undamped.  Null endpoints are ignored; no edges give no rows.
    """
    if node_set not in ("endpoints", "targets") or dangling not in ("leak", "redistribute"):
        raise ValueError("node_set is 'endpoints' or 'targets'; dangling is 'leak' or 'redistribute'")
    shares = laid_out(_shares(edges, multi_edges, weights), "shares", ["src"])
    nodes = shares.select(F.col("dst").alias("node"))
    if node_set == "endpoints":
        nodes = nodes.union(shares.select("src"))
    sources = shares.select(F.col("src").alias("node")).distinct().withColumn("spreads", F.lit(True))
    nodes = nodes.distinct().join(sources, "node", "left").select("node", F.coalesce("spreads", F.lit(False)).alias("spreads"))
    if restart is not None:
        total = restart.agg(F.sum("weight")).first()[0]
        home = F.coalesce(F.col("weight") / F.lit(float(total)), F.lit(0.0))
        nodes = nodes.join(restart.groupBy("node").agg(F.sum("weight").alias("weight")), "node", "left").select("node", "spreads", home.alias("home"))
        nodes = laid_out(nodes, "nodes", ["node"])
    else:
        nodes = laid_out(nodes, "nodes", ["node"])
        count = nodes.count()
        nodes = nodes.withColumn("home", F.lit(1.0 / count if count else 0.0))
    anchor = nodes.select("node", F.col("home").alias("pr"))

    def step(previous: DataFrame, number: int) -> DataFrame:
        sums = (
            previous.join(shares, F.col("node") == F.col("src"))
            .groupBy("dst")
            .agg(F.sum(F.col("pr") * F.col("share")).alias("got"))
        )
        if node_set == "targets" and dangling == "leak":
            kept = sums.join(nodes, F.col("dst") == F.col("node"))
            return kept.select("node", (F.lit(1 - alpha) * F.col("home") + F.lit(alpha) * F.col("got")).alias("pr"))
        got = F.coalesce("got", F.lit(0.0))
        base = nodes.join(sums, F.col("node") == F.col("dst"), "left")
        if dangling == "redistribute":
            lost = previous.join(nodes.filter(~F.col("spreads")).select("node"), "node").agg(F.coalesce(F.sum("pr"), F.lit(0.0)).alias("lost"))
            base = base.crossJoin(F.broadcast(lost))  # one row
            got = got + F.col("lost") * F.col("home")
        return base.select("node", (F.lit(1 - alpha) * F.col("home") + F.lit(alpha) * got).alias("pr"))

    done = recursive_table(
        anchor, step, max_iter=iterations, keep="all" if history else "last", state=state, unroll=1 if history else unroll,
        until=Converged(("node",), ("pr",), tol, "sum") if tol is not None else None, iter_col="iter" if history else None, name="pagerank",
    )
    return done.df


def top_per_step(ranked: DataFrame, k: int = 10) -> DataFrame:
    """The ``k`` best nodes of each step of a history."""
    order = Window.partitionBy("iter").orderBy(F.desc("pr"), "node")
    return ranked.withColumn("place", F.row_number().over(order)).filter(F.col("place") <= k)


def coded(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(edges by dense integers, dictionary (node, code)): numbers follow the order of the nodes, by ranges, without one global sort task."""
    nodes = materialise(edges.select(F.col("src").alias("node")).union(edges.select("dst")).dropna().distinct(), "dictionary")
    parts = nodes.repartitionByRange("node").sortWithinPartitions("node").withColumn("part", F.spark_partition_id())
    kept = materialise(parts.withColumn("at", F.monotonically_increasing_id() % F.lit(1 << 33)), "dictionary")
    starts = kept.groupBy("part").count().withColumn(
        "start", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    )  # one row per partition
    codes = kept.join(F.broadcast(starts.select("part", "start")), "part").select("node", (F.col("at") + F.col("start")).alias("code"))
    one = codes.select(F.col("node").alias("src"), F.col("code").alias("s"))
    two = codes.select(F.col("node").alias("dst"), F.col("code").alias("d"))
    return edges.join(one, "src").join(two, "dst").select(F.col("s").alias("src"), F.col("d").alias("dst")), codes
