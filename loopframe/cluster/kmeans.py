"""k-Means as a recursive table whose state is ``k`` rows.

Centres are so few that they travel as one broadcast row; points never move.
The default assignment looks for the least (distance, norm) among that row's
columns inside one expression: a step is one scan with partial sums of ``k`` groups.  The
ranking form (a window over points x centres) and the aggregate form are kept
for comparison and give the same centres.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.cluster.metrics import METRICS, squared
from loopframe.core.state import local_frame, materialise
from loopframe.core.stop import Steady
from loopframe.core.table import recursive_table

TIES = ("rank", "all", "first")


def initial_centres(points: DataFrame, k: int, init: str = "first", *, coords: list[str], seed: int = 7) -> list[tuple]:
    """``k`` rows (cid, coordinates...): by id, by a seeded hash of the id, or each farthest from those before."""
    cols = ["id", *coords]
    if init == "first":
        return [tuple(r) for r in points.select(*cols).orderBy("id").limit(k).collect()]
    if init == "sample":
        return [tuple(r) for r in points.select(*cols).orderBy(F.xxhash64("id", F.lit(seed)), "id").limit(k).collect()]
    if init != "farthest":
        raise ValueError("init is 'first', 'sample' or 'farthest'")
    chosen = [tuple(r) for r in points.select(*cols).orderBy("id").limit(1).collect()]
    while chosen and len(chosen) < k:
        here = [F.col(c) for c in coords]
        away = [squared(here, [F.lit(float(v)) for v in c[1:]]) for c in chosen]
        far = F.least(*away) if len(away) > 1 else away[0]
        best = points.select(*cols, far.alias("far")).filter("far > 0").orderBy(F.desc("far"), "id").limit(1).collect()
        if not best:
            break
        chosen.append(tuple(best[0])[:-1])
    return chosen


def _ranked(points: DataFrame, centres: list[tuple], coords: list[str], metric: str, ties: str, assign: str) -> DataFrame:
    """``points`` with ``cid`` and ``distance``; under "rank" and "all" a point in a tie has a row for each tied centre."""
    spark, measure = points.sparkSession, METRICS[metric]
    here = [F.col(c) for c in coords]
    if assign == "argmin":
        # The centres are the columns of one broadcast row, not literals: the generated code is the same in every step and compiled once.
        flat, fields, choices = [], [], []
        for j, (cid, *at) in enumerate(centres):
            flat += [int(cid), *map(float, at), float(sum((v * v for v in at), 0.0))]
            there = [f"_c{j}_{i}" for i in range(len(at))]
            fields += [f"_i{j} long", *[f"{c} double" for c in there], f"_n{j} double"]
            choices.append(F.struct(measure(here, [F.col(c) for c in there]).alias("d"), F.col(f"_n{j}").alias("n"), F.col(f"_i{j}").alias("cid")))
        beside = points.crossJoin(F.broadcast(local_frame(spark, [tuple(flat)], ", ".join(fields))))
        best = beside.withColumn("_best", F.least(*choices) if len(choices) > 1 else choices[0])
        if ties == "first":
            return best.select(*points.columns, F.col("_best.cid").alias("cid"), F.col("_best.d").alias("distance"))
        same = [F.when((c["d"] == F.col("_best.d")) & ((c["n"] == F.col("_best.n")) if ties == "rank" else F.lit(True)), c["cid"]) for c in choices]
        return best.select(*points.columns, F.col("_best.d").alias("distance"), F.explode(F.filter(F.array(*same), lambda x: x.isNotNull())).alias("cid"))
    rows = [(int(c[0]), float(sum(v * v for v in c[1:])), *map(float, c[1:])) for c in centres]
    schema = "cid long, _norm double, " + ", ".join(f"_c{k} double" for k in range(len(coords)))
    crossed = points.crossJoin(F.broadcast(local_frame(spark, rows, schema))).withColumn(
        "distance", measure(here, [F.col(f"_c{k}") for k in range(len(coords))])
    )
    kept = [*points.columns, "cid", "distance"]
    if assign == "minby":
        first = crossed.groupBy(*points.columns).agg(F.min(F.struct("distance", "_norm", "cid")).alias("_b"))
        if ties != "first":
            raise ValueError("the aggregate form gives one centre per point: ties='first'")
        return first.select(*points.columns, F.col("_b.cid").alias("cid"), F.col("_b.distance").alias("distance"))
    order = {"rank": ["distance", "_norm"], "all": ["distance"], "first": ["distance", "_norm", "cid"]}[ties]
    return crossed.withColumn("_r", F.rank().over(Window.partitionBy("id").orderBy(*order))).filter("_r = 1").select(*kept)


def kmeans(
    points: DataFrame, k: int = 5, *, iterations: int = 100, init: str = "first", centres: list[tuple] | None = None, coords: list[str] | None = None,
    ties: str = "rank", metric: str = "euclidean", empty: str = "drop", weights: str | None = None, assign: str = "argmin", materialise_points: bool = True,
    tol: float | None = None, history: bool = False,
) -> DataFrame:
    """(cid, coordinates...), with ``iter`` for ``history``.

    A point at equal distance to several centres goes to those of least norm
    ("rank": all of them count it), to all ("all"), or to the least cid ("first").
    ``empty`` "drop" lets a centre without points vanish, "keep" leaves it where
    it was, "reseed" puts it on the point that is farthest from its own centre.  ``tol`` stops once no coordinate moves by more.  Points with null
    coordinates take no part.  ``materialise_points=False`` scans the source in
    every step instead of keeping the points.
    """
    if empty not in ("drop", "keep", "reseed"):
        raise ValueError("empty is 'drop', 'keep' or 'reseed'")
    coords = coords or [c for c in points.columns if c not in ("id", weights)]
    used = points.select("id", *[F.col(c).cast("double") for c in coords], *([weights] if weights else [])).dropna(subset=["id", *coords])
    if materialise_points:
        used = materialise(used, "points")
    start = centres or initial_centres(used, k, init, coords=coords)
    schema = "cid long, " + ", ".join(f"`{c}` double" for c in coords)
    anchor = local_frame(points.sparkSession, sorted((int(c[0]), *map(float, c[1:])) for c in start), schema)

    def step(previous: DataFrame, number: int) -> DataFrame:
        now = _rows(previous, coords)
        if not now:
            return previous
        assigned = _ranked(used, now, coords, metric, ties, assign)
        w = F.col(weights) if weights else F.lit(1.0)
        means = [(F.sum(F.col(c) * w) / F.sum(w) if weights else F.avg(c)).alias(c) for c in coords]
        after = assigned.groupBy("cid").agg(*means)
        if empty == "drop":
            return after
        after = points.sparkSession.createDataFrame(after.collect(), schema)  # k rows
        gone = previous.join(after, "cid", "left_anti")
        missing = [r["cid"] for r in gone.orderBy("cid").collect()]
        if empty == "reseed" and missing:
            far = assigned.orderBy(F.desc("distance"), "id").limit(len(missing)).select(*coords).collect()
            gone = points.sparkSession.createDataFrame([(c, *map(float, r)) for c, r in zip(missing, far, strict=False)], schema)
        return after.unionByName(gone)

    done = recursive_table(
        anchor, step, max_iter=iterations, keep="all" if history else "last", state="driver", iter_col="iter" if history else None, name="centres",
        until=Steady("cid", tol) if tol is not None else None,
    )
    return done.df.select("iter", "cid", *coords) if history else done.df


def _rows(centres: DataFrame, coords: list[str]) -> list[tuple]:
    return sorted(tuple(r) for r in centres.select("cid", *coords).collect())  # k rows


def kmeans_assign(points: DataFrame, centres: DataFrame, *, coords: list[str] | None = None, metric: str = "euclidean", ties: str = "first", assign: str = "argmin") -> DataFrame:
    """``points`` with ``cid`` and ``distance`` (for Euclid the root of the square)."""
    coords = coords or [c for c in centres.columns if c not in ("cid", "iter")]
    out = _ranked(points, _rows(centres, coords), coords, metric, ties, assign)
    return out.withColumn("distance", F.sqrt("distance")) if metric == "euclidean" else out


def kmeans_sse(points: DataFrame, centres: DataFrame, **how) -> DataFrame:
    """(sse, points): the sum of squared distances to the nearest centres."""
    return kmeans_assign(points, centres, **how).agg(F.sum(F.col("distance") * F.col("distance")).alias("sse"), F.count(F.lit(1)).alias("points"))


def kmeans_vectors(points: DataFrame, k: int, *, iterations: int, metric: str = "euclidean") -> DataFrame:
    """k-Means on (id, features array): centres by id, ties to the least cid; (cid, features)."""
    from loopframe.cluster.metrics import VECTOR_METRICS

    measure = VECTOR_METRICS[metric]
    used = materialise(points.select("id", F.col("features").cast("array<double>").alias("features")).dropna(), "vectors")
    width = used.select(F.max(F.size("features"))).first()[0] or 0
    now = [(r["id"], list(r["features"])) for r in used.orderBy("id").limit(k).collect()]
    for _ in range(iterations):
        lits = [F.struct(measure(F.col("features"), F.array(*[F.lit(float(x)) for x in v])).alias("d"), F.lit(c).cast("long").alias("cid")) for c, v in now]
        assigned = used.withColumn("cid", (F.least(*lits) if len(lits) > 1 else lits[0])["cid"])
        means = assigned.groupBy("cid").agg(*[F.avg(F.get("features", F.lit(j))).alias(f"f{j}") for j in range(width)])
        now = sorted((r[0], list(r[1:])) for r in means.collect())  # k rows
    return points.sparkSession.createDataFrame([(int(c), [float(x) for x in v]) for c, v in now], "cid long, features array<double>")


def assign_vectors(points: DataFrame, centres: DataFrame) -> DataFrame:
    """(id, cid, distance) for (id, features) points; centres are few and broadcast."""
    from loopframe.cluster.metrics import vector_squared

    crossed = points.crossJoin(F.broadcast(centres.select("cid", F.col("features").alias("_at"))))
    best = crossed.groupBy("id").agg(F.min(F.struct(vector_squared(F.col("features"), F.col("_at")).alias("d"), "cid")).alias("b"))
    return best.select("id", F.col("b.cid").alias("cid"), F.sqrt("b.d").alias("distance"))
