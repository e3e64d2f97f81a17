"""DBSCAN as a recursive table of labels over an epsilon graph that is built once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.cluster.components import connected_components
from loopframe.cluster.neighbours import at_points, dense_cells, epsilon_graph, near_pairs, neighbour_counts, places
from loopframe.core.state import laid_out, materialise
from loopframe.core.table import recursive_table


class _Settled:
    """Labels only fall: an equal sum means that none has moved."""

    total = None

    def done(self, before: DataFrame, after: DataFrame, step: int) -> bool:
        held, self.total = self.total, after.agg(F.sum(F.col("label").cast("decimal(38,0)"))).first()[0]
        return held == self.total


def spread_labels(ids: DataFrame, graph: DataFrame, *, iterations: int | None = None, unroll: int = 5) -> DataFrame:
    """(id, label): each step takes the least label among a point's neighbours; a fixed number of steps, or until nothing moves.

    Without a number of steps each also passes what a point finds to the point its label names, and follows the label
    to that point's own: only ever smaller labels of the same component, so the same fixpoint in fewer steps than the
    longest path has edges.
    """
    anchor = ids.select("id", F.col("id").cast("long").alias("label"))
    graph = laid_out(graph.select("src", "dst"), "links", ["dst"])  # a step moves labels, never the graph

    def step(previous: DataFrame, number: int) -> DataFrame:
        return previous.join(graph, F.col("id") == F.col("dst")).groupBy("src").agg(F.min("label").alias("label")).select(F.col("src").alias("id"), "label")

    def leap(previous: DataFrame, number: int) -> DataFrame:
        near = step(previous, number)
        held = near.select(F.col("id").alias("_id"), F.col("label").alias("_near")).join(previous, F.col("_id") == F.col("id"))
        roots = held.groupBy(F.col("label").alias("_root")).agg(F.min("_near").alias("_least"))
        hooked = near.join(roots, F.col("id") == F.col("_root"), "left").select("id", F.least("label", "_least").alias("label"))
        named = previous.select(F.col("id").alias("_at"), F.col("label").alias("_next"))
        return hooked.join(named, F.col("label") == F.col("_at")).select("id", F.least("label", "_next").alias("label"))

    if iterations is None:
        return recursive_table(anchor, leap, max_iter=1 << 20, until=_Settled(), keep="last", name="labels").df
    return recursive_table(anchor, step, max_iter=iterations, keep="last", unroll=unroll, name="labels").df


def dbscan(
    points: DataFrame, eps: float, min_points: int, *, iterations: int | None = None, noise_rule: str = "neighbourhood", link_rule: str = "any",
    neighbours: str = "grid", components: str = "spread", coords: list[str] | None = None, metric: str = "euclidean", graph: DataFrame | None = None, unroll: int = 5,
) -> DataFrame:
    """(id, coordinates..., clusterid, noise).

    ``link_rule`` "any": every pair within epsilon joins clusters; "core": only
    points with ``min_points`` neighbours (themselves included) do, others take
    the least label of a core neighbour or their own.  ``noise_rule``
    "neighbourhood": fewer than ``min_points`` neighbours; "cluster_size": fewer
    members of the cluster; under "core": no core neighbour.  ``components``
    "hook" finds the fixpoint in logarithmically many rounds, and then
    ``iterations`` must be None.  ``neighbours`` "densecell" finds the fixpoint under
    either link rule from cells inside which all points are neighbours; it is for
    Euclid's metric and ``iterations`` None.  With 0 iterations every point is its own cluster, as noise.
    """
    coords = coords or [c for c in points.columns if c != "id"]
    rows = points.select("id", *coords).dropna()
    if components == "hook" and iterations is not None:
        raise ValueError("hooking has no single steps: iterations must be None")
    # Equal points share neighbours, and from the first step on labels too: the work is done on one point of each place.
    single = graph is not None or iterations == 0
    spots = materialise(rows.withColumn("many", F.lit(1).cast("long")) if single else places(rows, coords), "places")
    dense = neighbours == "densecell" and graph is None
    if dense:
        if metric != "euclidean" or iterations is not None:
            raise ValueError("dense cells are for Euclid's metric and the fixpoint: iterations must be None")
        links, counts = dense_cells(spots, eps, coords=coords, many="many")
        counts = materialise(counts, "counts")
        if link_rule == "core":
            core = counts.filter(F.col("neighbours") >= min_points).select("id")
            inner = materialise(spots.join(core, "id", "left_semi"), "core")
            links, _ = dense_cells(inner, eps, coords=coords)
            # Points that are not core have few neighbours, so these pairs are few.
            graph = near_pairs(spots.join(core, "id", "left_anti"), inner, eps, coords=coords)
        labels = connected_components(materialise(links, "links"))
    else:
        graph = materialise(graph if graph is not None else epsilon_graph(spots, eps, coords=coords, metric=metric, method=neighbours), "graph")
        counts = materialise(neighbour_counts(spots, graph), "counts")
        links = graph
        if link_rule == "core":
            core = counts.filter(F.col("neighbours") >= min_points).select("id")
            links = materialise(
                graph.join(core.withColumnRenamed("id", "src"), "src").join(core.withColumnRenamed("id", "dst"), "dst").select("src", "dst"), "links"
            )
        if components == "hook":
            labels = connected_components(links)
        else:
            ids = spots.select("id") if link_rule == "any" else core
            labels = spread_labels(ids, links, iterations=iterations, unroll=unroll)
    labels = labels.select(F.col("id").alias("_id"), F.col("label").alias("_label"))
    joined = spots.select("id", *coords).join(labels, F.col("id") == F.col("_id"), "left").join(counts, "id", "left")
    own = F.coalesce("_label", F.col("id").cast("long"))
    if link_rule == "core":
        border = (
            graph.join(core.withColumnRenamed("id", "dst"), "dst").join(labels, F.col("dst") == F.col("_id"), "left")
            .groupBy("src").agg(F.min(F.coalesce("_label", F.col("dst").cast("long"))).alias("_near"))
        )
        joined = joined.join(border.withColumnRenamed("src", "id"), "id", "left")
        is_core = F.col("neighbours") >= min_points
        alone = ~is_core & F.col("_near").isNull()
        # A place that is noise is of several points where min_points exceeds their number: each is its own cluster.
        named = joined.select("id", *coords, F.when(is_core, own).otherwise(F.col("_near")).alias("_cluster"), alone.alias("noise"))
        return _back(rows, named, coords, single).select("id", *coords, F.coalesce("_cluster", F.col("id").cast("long")).alias("clusterid"), "noise")
    out = _back(rows, joined.select("id", *coords, own.alias("clusterid"), F.col("neighbours")), coords, single)
    if iterations == 0:
        return out.select("id", *coords, "clusterid", F.lit(True).alias("noise"))
    if noise_rule == "cluster_size":
        sizes = out.groupBy("clusterid").agg(F.count(F.lit(1)).alias("members"))
        return out.join(sizes, "clusterid").select("id", *coords, "clusterid", (F.col("members") < min_points).alias("noise"))
    return out.select("id", *coords, "clusterid", (F.coalesce("neighbours", F.lit(1)) < min_points).alias("noise"))


def _back(rows: DataFrame, spots: DataFrame, coords: list[str], single: bool) -> DataFrame:
    """What was found for places, for each of their points."""
    return spots if single else at_points(rows, materialise(spots, "places-found"), coords)
