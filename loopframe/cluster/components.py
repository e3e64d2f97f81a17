"""Connected components of an edge relation by alternating star contraction.

Each round points every node at the least node it can see, first among larger
neighbours, then among smaller ones.  The number of rounds grows with the
logarithm of the longest path; a plain spreading of least labels would need as
many rounds as the path is long.  Only aggregates and joins on node ids are
used, and the state is a written table, so any executor may be lost.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.core.state import Table, materialise_table


def _digest(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("hi", "lo") % F.lit(1_000_003)).alias("h")).first()
    return row["n"], row["h"] or 0


def _least(rows: DataFrame, at: str, to: str) -> Table:
    """(_at, least) written on its own: joined as a table of known size, the rows of a hot node can be split, which an aggregate over them forbids."""
    return materialise_table(rows.groupBy(F.col(at).alias("_at")).agg(F.min(to).alias("least")), "components")


def _away(edges: DataFrame, least: DataFrame) -> DataFrame:
    """Every neighbour that is larger than a node moves to the least node around that node (the node itself included)."""
    moved = _both(edges).filter(F.col("to") > F.col("at")).join(least, F.col("at") == F.col("_at"))
    return moved.select(F.col("to").alias("hi"), F.least("at", "least").alias("lo")).filter("hi <> lo").distinct()


def _both(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("hi").alias("at"), F.col("lo").alias("to")).unionByName(edges.select(F.col("lo").alias("at"), F.col("hi").alias("to")))


def _inward(edges: DataFrame, least: DataFrame) -> DataFrame:
    """Every node and its smaller neighbours move to the least of those neighbours."""
    moved = edges.join(least, F.col("hi") == F.col("_at")).select(F.col("lo").alias("hi"), F.col("least").alias("lo")).filter("hi <> lo")
    return moved.unionByName(least.select(F.col("_at").alias("hi"), F.col("least").alias("lo"))).distinct()


def _round(now: Table) -> Table:
    """Both contractions; what was written on the way is deleted."""
    near = _least(_both(now.df), "at", "to")
    away = materialise_table(_away(now.df, near.df), "components")
    least = _least(away.df, "hi", "lo")
    after = materialise_table(_inward(away.df, least.df), "components")
    for table in (near, away, least):
        table.drop()
    return after


def connected_components(edges: DataFrame, *, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(id, label) for every node that has an edge to another node; label is the least id it reaches.

    Null endpoints and self loops are ignored, repeated edges count once, no
    edges give no rows.  Nodes without edges are not listed: their label is
    their own id.
    """
    start = (
        edges.select(F.greatest(src, dst).alias("hi"), F.least(src, dst).alias("lo"))
        .filter(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst)))
        .distinct()
    )
    now = materialise_table(start, "components")
    seen = _digest(now.df)
    for _ in range(max_rounds):
        if not seen[0]:
            break
        after = _round(now)
        digest = _digest(after.df)
        now.drop()
        now, same, seen = after, digest == seen, digest
        if same:
            break
    else:
        raise RuntimeError(f"components still moved after {max_rounds} rounds")
    return now.df.select(F.col("hi").alias("id"), F.col("lo").alias("label"))
