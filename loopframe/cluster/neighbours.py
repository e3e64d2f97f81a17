"""The epsilon graph: all pairs of points strictly closer than epsilon, by a grid instead of all pairs."""

from __future__ import annotations

from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from loopframe.cluster.metrics import METRICS
from loopframe.core.state import materialise


def _limit(metric: str, eps: float) -> float:
    return eps * eps if metric == "euclidean" else eps


def epsilon_graph(points: DataFrame, eps: float, *, coords: list[str] | None = None, metric: str = "euclidean", method: str = "grid") -> DataFrame:
    """(src, dst) for every ordered pair within epsilon, a point and itself included.

    "grid": points meet only in neighbouring cells of side epsilon (an equi-join on
    cells and an exact test); "bruteforce": the nested loop.  Cells hold for
    metrics whose distance bounds each coordinate's difference, so not for cosine.
    """
    return near_pairs(points, points, eps, coords=coords or [c for c in points.columns if c != "id"], metric=metric, method=method)


def near_pairs(points: DataFrame, others: DataFrame, eps: float, *, coords: list[str], metric: str = "euclidean", method: str = "grid") -> DataFrame:
    """(src, dst) for every point and every one of ``others`` within epsilon."""
    if method not in ("grid", "bruteforce"):
        raise ValueError("method is 'grid' or 'bruteforce'")
    if metric == "cosine" and method != "bruteforce":
        raise ValueError("cells do not hold for the cosine: method='bruteforce' tests all pairs")
    rows, other = (df.select("id", *[F.col(c).cast("double") for c in coords]).dropna() for df in (points, others))
    other = other.select(F.col("id").alias("dst"), *[F.col(c).alias(f"_{c}") for c in coords])
    near = METRICS[metric]([F.col(c) for c in coords], [F.col(f"_{c}") for c in coords]) < F.lit(_limit(metric, eps))
    if method == "bruteforce":
        return rows.join(other, near).select(F.col("id").alias("src"), "dst")
    cells = [F.floor(F.col(c) / F.lit(eps)) for c in coords]
    around = F.array(*[F.struct(*[(cell + F.lit(d)).alias(f"g{k}") for k, (cell, d) in enumerate(zip(cells, shift, strict=True))]) for shift in product((-1, 0, 1), repeat=len(coords))])
    reach = rows.select("*", F.inline(around))
    home = other.select("*", *[F.floor(F.col(f"_{c}") / F.lit(eps)).alias(f"h{k}") for k, c in enumerate(coords)])
    same = [F.col(f"g{k}") == F.col(f"h{k}") for k in range(len(coords))]
    # By sorting: files of points are small enough to be sent to the driver, which has to hold them as a hashed table.
    return reach.join(home.hint("merge"), same).filter(near).select(F.col("id").alias("src"), "dst")


def places(points: DataFrame, coords: list[str]) -> DataFrame:
    """(id, coordinates..., many): points with equal coordinates as one, with the least id and their number.

    They are within any epsilon of each other and have the same neighbours, so a graph over places says all that one
    over points does.
    """
    return points.select("id", *coords).dropna().groupBy(*coords).agg(F.min("id").alias("id"), F.count(F.lit(1)).alias("many")).select("id", *coords, "many")


def neighbour_counts(spots: DataFrame, graph: DataFrame) -> DataFrame:
    """(id, neighbours): for each place the points within epsilon, from the graph over places."""
    weights = spots.select(F.col("id").alias("dst"), "many").hint("merge")
    return graph.join(weights, "dst").groupBy(F.col("src").alias("id")).agg(F.sum("many").alias("neighbours"))


def at_points(points: DataFrame, spots: DataFrame, coords: list[str]) -> DataFrame:
    """The points with the columns of their places."""
    named = spots.withColumnsRenamed({"id": "_place", **{c: f"_{c}" for c in coords}})
    return points.select("id", *coords).dropna().join(named.hint("merge"), [F.col(c) == F.col(f"_{c}") for c in coords]).drop(*[f"_{c}" for c in coords])


def _near_rows(a: np.ndarray, b: np.ndarray, metric: str, limit: float) -> np.ndarray:
    """Which pairs of rows are nearer than ``limit``: by one product, and pair by pair where that product's rounding could decide."""
    dot = a @ b.T
    if metric == "euclidean":
        scale = (a * a).sum(axis=1)[:, None] + (b * b).sum(axis=1)[None]
        measure, slack = scale - 2 * dot, 1e-9 * scale
    else:
        with np.errstate(all="ignore"):
            measure, slack = 1.0 - dot / np.sqrt((a * a).sum(axis=1)[:, None] * (b * b).sum(axis=1)[None]), 1e-9
    near = measure < limit
    for i, j in zip(*np.nonzero(np.abs(measure - limit) <= slack), strict=True):
        p, q = a[i].tolist(), b[j].tolist()
        if metric == "euclidean":
            exact = sum((x - y) * (x - y) for x, y in zip(p, q, strict=True))
        else:
            exact = 1.0 - sum(x * y for x, y in zip(p, q, strict=True)) / (sum(x * x for x in p) * sum(y * y for y in q)) ** 0.5
        near[i, j] = exact < limit
    return near


def epsilon_graph_vectors(points: DataFrame, eps: float, *, metric: str = "cosine", block: int = 1024) -> DataFrame:
    """The same for (id, features): every pair is tested, in blocks of about ``block`` vectors by one product each.

    Vectors that are null, hold null, or (for the cosine) are zero have no neighbours; only those of one length meet.
    """
    if metric not in ("euclidean", "cosine"):
        raise ValueError("metric is 'euclidean' or 'cosine'")
    limit = _limit(metric, eps)
    kind = points.schema["id"].dataType.simpleString()
    rows = points.select("id", F.col("features").cast("array<double>").alias("features")).filter(F.col("id").isNotNull() & F.expr("features IS NOT NULL AND NOT exists(features, x -> x IS NULL)"))
    count = rows.count()
    dealt = rows.select(F.pmod(F.xxhash64("id"), F.lit(max(1, -(-count // block)))).alias("_part"), F.size("features").alias("_size"), "id", "features")
    blocks = materialise(dealt.groupBy("_part", "_size").agg(F.collect_list(F.struct("id", "features")).alias("_rows")).select("_size", F.col("_rows.id").alias("ids"), F.flatten("_rows.features").alias("values")), "vector-blocks")
    other = blocks.select(F.col("_size").alias("_size2"), F.col("ids").alias("ids2"), F.col("values").alias("values2"))
    pairs = blocks.join(other.hint("merge"), F.col("_size") == F.col("_size2")).select("_size", "ids", "values", "ids2", "values2")

    def run(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                size, one, two = batch.column(0)[k].as_py(), batch.column(1)[k].values, batch.column(3)[k].values
                a, b = (batch.column(c)[k].values.to_numpy().reshape(n, size) for c, n in ((2, len(one)), (4, len(two))))
                i, j = np.nonzero(_near_rows(a, b, metric, limit))
                yield pa.RecordBatch.from_arrays([one.take(pa.array(i)), two.take(pa.array(j))], names=["src", "dst"])

    spread = pairs.repartition(max(1, -(-count // block)) ** 2 if count <= 16 * block else 256)
    return spread.mapInArrow(run, f"src {kind}, dst {kind}")


def dense_cells(points: DataFrame, eps: float, *, coords: list[str] | None = None, many: str | None = None) -> tuple[DataFrame, DataFrame]:
    """(links, counts): a connected sparser graph with the same components, and exact neighbourhood sizes.

    Cells have a diagonal below epsilon, so all points of a cell are neighbours:
    they are linked to the cell's least id only (no quadratic cells), and between
    two near cells one link is enough.  A near cell whose box of points lies within
    epsilon of a point is counted whole, one beyond epsilon is left, and only points
    of cells that epsilon divides are tested one by one.  ``many`` names a column that
    says for how many points a row stands.
    """
    coords = coords or [c for c in points.columns if c != "id"]
    side = eps / len(coords) ** 0.5 * (1 - 1e-9)
    span = int(eps / side) + 1
    rows = points.select("id", *[F.col(c).cast("double") for c in coords], (F.col(many) if many else F.lit(1)).alias("_many")).dropna()
    cell = F.struct(*[F.floor(F.col(c) / F.lit(side)).alias(f"g{k}") for k, c in enumerate(coords)])
    celled = rows.withColumn("cell", cell)
    box = [f(c).alias(f"{name}{k}") for k, c in enumerate(coords) for f, name in ((F.min, "_lo"), (F.max, "_hi"))]
    heads = celled.groupBy("cell").agg(F.min("id").alias("head"), F.sum("_many").alias("size"), *box)
    inside = celled.join(heads.select("cell", "head", "size"), "cell")
    stars = inside.filter("id <> head").select(F.col("id").alias("src"), F.col("head").alias("dst"))
    shifts = [s for s in product(range(-span, span + 1), repeat=len(coords)) if any(s)]
    moved = F.array(*[F.struct(*[(F.col(f"cell.g{k}") + F.lit(d)).alias(f"g{k}") for k, d in enumerate(s)]) for s in shifts])
    boxes = heads.withColumnsRenamed({"cell": "near_cell", "head": "dst_head", "size": "dst_size"})
    near_cells = heads.select("cell", F.explode(moved).alias("near_cell")).join(boxes, "near_cell")
    own, distance, limit = [F.col(c) for c in coords], METRICS["euclidean"], F.lit(_limit("euclidean", eps))
    ends = [(F.col(f"_lo{k}"), F.col(f"_hi{k}")) for k in range(len(coords))]
    nearest = distance(own, [F.greatest(lo, F.least(x, hi)) for x, (lo, hi) in zip(own, ends, strict=True)])
    farthest = distance(own, [F.when(x - lo >= hi - x, lo).otherwise(hi) for x, (lo, hi) in zip(own, ends, strict=True)])
    reach = inside.select("id", "head", "cell", *coords).join(near_cells, "cell").filter(nearest < limit).withColumn("_whole", farthest < limit)
    whole = reach.filter("_whole").select("id", "head", "dst_head", F.col("dst_size").alias("n"))
    divided = reach.filter("not _whole").select("id", "head", "dst_head", "near_cell", *coords)
    other = celled.select(F.col("cell").alias("near_cell"), "_many", *[F.col(c).alias(f"_{c}") for c in coords])
    tested = divided.join(other, "near_cell").filter(distance(own, [F.col(f"_{c}") for c in coords]) < limit)
    pairs = whole.unionByName(tested.groupBy("id", "head", "dst_head").agg(F.sum("_many").alias("n")))
    bridges = pairs.select(F.col("head").alias("src"), F.col("dst_head").alias("dst")).distinct()
    outside = pairs.groupBy("id").agg(F.sum("n").alias("far"))
    counts = inside.join(outside, "id", "left").select("id", (F.col("size") + F.coalesce("far", F.lit(0))).alias("neighbours"))
    return stars.unionByName(bridges), counts
