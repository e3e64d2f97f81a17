"""The other ways to run the four methods: procedures, dedicated operators, libraries and extraction.

They are here to be compared with.  What runs in one task or on the driver says
so; the recursive forms elsewhere are the ones meant for large data.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from loopframe.core.state import Appended, materialise


# Procedures: a loop of statements, each of which writes its table.


def procedural_pagerank(edges: DataFrame, *, alpha: float = 0.9, iterations: int = 100) -> DataFrame:
    rows = materialise(edges.select("src", "dst").dropna().distinct(), "proc-edges")
    degree = materialise(rows.groupBy("src").count(), "proc-degree")
    nodes = materialise(rows.select(F.col("src").alias("node")).union(rows.select("dst")).distinct(), "proc-nodes")
    n = nodes.count()
    now = materialise(nodes.withColumn("pr", F.lit(1.0 / n)), "proc-rank") if n else nodes.withColumn("pr", F.lit(0.0))
    for _ in range(iterations if n else 0):
        parts = rows.join(degree, "src").join(now, F.col("src") == F.col("node")).groupBy("dst").agg(F.sum(F.col("pr") / F.col("count")).alias("got"))
        now = materialise(
            nodes.join(parts, F.col("node") == F.col("dst"), "left").select("node", (F.lit((1 - alpha) / n) + F.lit(alpha) * F.coalesce("got", F.lit(0.0))).alias("pr")), "proc-rank"
        )
    return now


def procedural_kmeans(points: DataFrame, k: int = 5, *, iterations: int = 100) -> DataFrame:
    """Each pass writes the assignment and then the centres."""
    now = materialise(points.orderBy("id").limit(k).select(F.col("id").cast("long").alias("cid"), F.col("x").alias("cx"), F.col("y").alias("cy")), "proc-centres")
    for _ in range(iterations):
        d2 = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
        norm = F.col("cx") * F.col("cx") + F.col("cy") * F.col("cy")
        best = points.crossJoin(F.broadcast(now)).groupBy("id", "x", "y").agg(F.min(F.struct(d2.alias("d"), norm.alias("n"), "cid")).alias("b"))
        placed = materialise(best.select("x", "y", F.col("b.cid").alias("cid")), "proc-assign")
        now = materialise(placed.groupBy("cid").agg(F.avg("x").alias("cx"), F.avg("y").alias("cy")), "proc-centres")
    return now.select("cid", F.col("cx").alias("x"), F.col("cy").alias("y"))


def procedural_dbscan(points: DataFrame, eps: float, min_points: int, *, graph: DataFrame) -> DataFrame:
    """One new cluster per pass, grown from one seed breadth first; its passes follow each other, which is why it does not scale.

    The driver holds the id and cluster of every point that has a neighbour; each step of a pass is one scan of the graph.
    """
    graph = materialise(graph, "proc-graph")
    counts = graph.groupBy("src").agg(F.count(F.lit(1)).alias("n"))
    paired = materialise(graph.filter("src <> dst").coalesce(4), "proc-paired")
    label = {}
    for seed in sorted(r[0] for r in paired.select("src").distinct().collect()):
        if seed in label:
            continue
        label[seed], front = seed, [seed]
        while front:
            reached = {r[0] for r in paired.filter(F.col("src").isin(front)).select("dst").collect()}
            front = [k for k in reached if k not in label]
            label.update(dict.fromkeys(front, seed))
    labels = materialise(points.sparkSession.createDataFrame(list(label.items()), "_id long, _label long"), "proc-labels")
    joined = points.join(labels, F.col("id") == F.col("_id"), "left").withColumn("clusterid", F.coalesce("_label", F.col("id").cast("long")))
    return joined.join(counts, F.col("id") == F.col("src")).select("id", "x", "y", "clusterid", (F.col("n") < min_points).alias("noise"))


def procedural_apriori(sales: DataFrame, min_support: int) -> DataFrame:
    """A statement per table: carts as arrays, then in each pass candidates, their counts by containment, and an insert into the result."""
    carts = materialise(sales.select("tid", "item").dropna().distinct().groupBy("tid").agg(F.collect_set("item").alias("cart")), "proc-carts")
    single = materialise(carts.select(F.explode("cart").alias("item")).groupBy("item").agg(F.count(F.lit(1)).alias("support")).filter(F.col("support") >= min_support), "proc-single")
    result = Appended(single.select(F.array("item").alias("items"), F.lit(1).alias("size"), "support"), "proc-result")
    found, size = materialise(result.df, "proc-found"), 1
    while not found.isEmpty():
        size += 1
        grown = materialise(found.join(single.select("item"), F.col("item") > F.element_at("items", -1)).select(F.array_append("items", F.col("item")).alias("items")), "proc-candidates")
        counted = materialise(carts.join(grown, F.size(F.array_except("items", "cart")) == 0).groupBy("items").agg(F.count(F.lit(1)).alias("support")), "proc-counts")
        found = materialise(counted.filter(F.col("support") >= min_support).select("items", F.lit(size).alias("size"), "support"), "proc-found")
        result.add(found)
    return result.df


# Dedicated operators.


def csr_pagerank(edges: DataFrame, *, alpha: float = 0.9, iterations: int = 100) -> DataFrame:
    """A dictionary and compressed sparse rows, swept with dense vectors, in one task: for graphs that fit an executor."""
    kind = edges.schema["src"].dataType.simpleString()

    def run(frames):
        rows = pd.concat(list(frames) or [pd.DataFrame({"src": [], "dst": []})]).drop_duplicates()
        if not len(rows):
            return
        names, codes = np.unique(np.concatenate([rows["src"].to_numpy(), rows["dst"].to_numpy()]), return_inverse=True)
        src, dst, n = codes[: len(rows)], codes[len(rows) :], len(names)
        order = np.lexsort((src, dst))
        src, starts = src[order], np.searchsorted(dst[order], np.arange(n + 1))
        degree = np.maximum(np.bincount(codes[: len(rows)], minlength=n), 1)
        rank = np.full(n, 1.0 / n)
        for _ in range(iterations):
            flow = np.concatenate(([0.0], np.cumsum((rank / degree)[src])))
            rank = (1 - alpha) / n + alpha * (flow[starts[1:]] - flow[starts[:-1]])
        yield pd.DataFrame({"node": names, "pr": rank})

    return edges.select("src", "dst").dropna().coalesce(1).mapInPandas(run, f"node {kind}, pr double")


def unionfind_dbscan(points: DataFrame, eps: float, min_points: int) -> DataFrame:
    """A grid and union-find in one task: the single-threaded operator."""

    def run(frames):
        rows = pd.concat(list(frames) or [pd.DataFrame({"id": [], "x": [], "y": []})]).sort_values("id")
        ids, xy = rows["id"].to_numpy(dtype=np.int64), rows[["x", "y"]].to_numpy(dtype=float)
        cells: dict[tuple, list[int]] = {}
        for k, (a, b) in enumerate(np.floor(xy / eps).astype(np.int64)):
            cells.setdefault((a, b), []).append(k)
        parent, count = np.arange(len(ids)), np.zeros(len(ids), dtype=np.int64)

        def find(k: int) -> int:
            while parent[k] != k:
                parent[k] = parent[parent[k]]
                k = parent[k]
            return k

        for (a, b), inside in cells.items():
            around = np.array([j for da in (-1, 0, 1) for db in (-1, 0, 1) for j in cells.get((a + da, b + db), ())])
            for k in inside:
                d = (xy[around, 0] - xy[k, 0]) * (xy[around, 0] - xy[k, 0]) + (xy[around, 1] - xy[k, 1]) * (xy[around, 1] - xy[k, 1])
                near = around[d < eps * eps]
                count[k] = len(near)
                for j in near:
                    p, q = find(k), find(int(j))
                    if p != q:
                        parent[max(p, q)] = min(p, q)
        labels = ids[[find(k) for k in range(len(ids))]] if len(ids) else ids
        yield pd.DataFrame({"id": ids, "x": xy[:, 0], "y": xy[:, 1], "clusterid": labels, "noise": count < min_points})

    return points.select("id", "x", "y").dropna().coalesce(1).mapInPandas(run, "id long, x double, y double, clusterid long, noise boolean")


# Libraries.


def mllib_kmeans(points: DataFrame, k: int = 5, *, iterations: int = 20, seed: int = 1) -> DataFrame:
    """Spark ML's k-Means (its own start, so centres differ): (cid, x, y)."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    vectors = points.select(array_to_vector(F.array("x", "y")).alias("features"))
    model = KMeans(k=k, maxIter=iterations, seed=seed).fit(vectors)
    rows = [(j, *map(float, c)) for j, c in enumerate(model.clusterCenters())]
    return points.sparkSession.createDataFrame(rows, "cid int, x double, y double")


def mllib_fpgrowth(sales: DataFrame, min_support: int) -> DataFrame:
    """Spark ML's FP-growth: the same sets."""
    from pyspark.ml.fpm import FPGrowth

    carts = materialise(sales.dropna().groupBy("tid").agg(F.collect_set("item").alias("items")), "carts")
    total = carts.count()
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_support - 0.5) / max(total, 1))).fit(carts)
    return model.freqItemsets.select(F.array_sort("items").alias("items"), F.size("items").alias("size"), F.col("freq").alias("support")).filter(
        F.col("support") >= min_support
    )


def rdd_pagerank(edges: DataFrame, *, alpha: float = 0.9, iterations: int = 100) -> DataFrame:
    """The key-value form with adjacency lists, a library's usual shape."""
    spark = edges.sparkSession
    rows = edges.select("src", "dst").dropna().distinct().rdd.map(tuple)
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    lists = rows.groupByKey(parts).mapValues(list).persist()
    nodes = rows.flatMap(lambda e: e).distinct(parts).map(lambda v: (v, None)).persist()
    n = nodes.count()
    ranks = nodes.mapValues(lambda _: 1.0 / n)
    for _ in range(iterations):
        sent = lists.join(ranks, parts).flatMap(lambda x: [(d, x[1][1] / len(x[1][0])) for d in x[1][0]])
        sums = sent.reduceByKey(lambda a, b: a + b, parts)
        ranks = nodes.leftOuterJoin(sums, parts).mapValues(lambda v: (1 - alpha) / n + alpha * (v[1] or 0.0))
    kind = edges.schema["src"].dataType.simpleString()
    return spark.createDataFrame(ranks, f"node {kind}, pr double")


# Extraction: rows leave the cluster, then a program computes.


def extracted(df: DataFrame) -> tuple[pd.DataFrame, dict]:
    """The rows on the driver, and what getting them there took."""
    began = time.time()
    rows = df.toPandas()
    return rows, {"rows": len(rows), "bytes": int(rows.memory_usage(deep=True).sum()), "seconds": time.time() - began}


def streamed(df: DataFrame, rows: int = 1 << 20):
    """The rows as Arrow tables of about ``rows`` rows, packed in the tasks; the driver holds what one task sends at a time."""

    def pack(batches):
        held = []

        def one():
            table = pa.Table.from_batches(held)
            out = pa.BufferOutputStream()
            with pa.ipc.new_stream(out, table.schema) as writer:
                writer.write_table(table)
            held.clear()
            return pa.RecordBatch.from_arrays([pa.array([out.getvalue().to_pybytes()], pa.binary())], names=["part"])

        for batch in batches:
            held.append(batch)
            if sum(b.num_rows for b in held) >= rows:
                yield one()
        if held:
            yield one()

    for part in df.mapInArrow(pack, "part binary").toLocalIterator():
        yield pa.ipc.open_stream(part[0]).read_all()


def extract_kmeans(points: DataFrame, k: int = 5, *, iterations: int = 100) -> DataFrame:
    rows, _ = extracted(points.select("id", "x", "y").dropna())
    rows = rows.sort_values("id")
    xy = rows[["x", "y"]].to_numpy(dtype=float)
    cids, centres = rows["id"].to_numpy()[:k].astype(int).tolist(), xy[:k].copy()
    for _ in range(iterations):
        d2 = (xy[:, None, 0] - centres[None, :, 0]) ** 2 + (xy[:, None, 1] - centres[None, :, 1]) ** 2
        norm = centres[:, 0] ** 2 + centres[:, 1] ** 2
        best = np.lexsort((np.broadcast_to(norm, d2.shape), d2), axis=1)[:, 0]
        means = [(c, xy[best == j].mean(axis=0)) for j, c in enumerate(cids) if (best == j).any()]
        cids, centres = [c for c, _ in means], np.array([m for _, m in means])
    return points.sparkSession.createDataFrame([(int(c), float(m[0]), float(m[1])) for c, m in zip(cids, centres, strict=True)], "cid long, x double, y double")


def extract_pagerank(edges: DataFrame, *, alpha: float = 0.9, iterations: int = 100) -> DataFrame:
    """Every edge reaches the driver, as two numbers of 32 bits: names are replaced as the parts arrive."""
    rows = materialise(edges.select("src", "dst").dropna().distinct(), "extract-edges")
    kind = edges.schema["src"].dataType.simpleString()
    listed = rows.select(F.col("src").alias("node")).union(rows.select("dst")).distinct()
    parts = [t["node"].combine_chunks() for t in streamed(listed)]
    if not any(map(len, parts)):
        return listed.withColumn("pr", F.lit(0.0))
    names = pa.concat_arrays(parts)
    parts.clear()
    coded = [tuple(pc.index_in(t[c].combine_chunks(), value_set=names).to_numpy().astype(np.int32) for c in ("src", "dst")) for t in streamed(rows)]
    n = len(names)
    degree = np.zeros(n)
    for src, _ in coded:
        degree += np.bincount(src, minlength=n)
    degree = np.maximum(degree, 1)
    rank = np.full(n, 1.0 / n)
    for _ in range(iterations):
        given, got = rank / degree, np.zeros(n)
        for src, dst in coded:
            got += np.bincount(dst, weights=given[src], minlength=n)
        rank = (1 - alpha) / n + alpha * got
    return edges.sparkSession.createDataFrame(pa.table({"node": names, "pr": rank}), f"node {kind}, pr double")


def extract_dbscan(points: DataFrame, eps: float, min_points: int) -> DataFrame:
    rows, _ = extracted(points.select("id", "x", "y").dropna().orderBy("id"))
    xy, ids = rows[["x", "y"]].to_numpy(float), rows["id"].to_numpy(np.int64)
    label, count = ids.copy(), np.zeros(len(ids), dtype=np.int64)
    near = []
    for k in range(len(ids)):
        d = (xy[:, 0] - xy[k, 0]) * (xy[:, 0] - xy[k, 0]) + (xy[:, 1] - xy[k, 1]) * (xy[:, 1] - xy[k, 1])
        near.append(np.flatnonzero(d < eps * eps))
        count[k] = len(near[k])
    while True:
        after = np.array([label[n].min() for n in near]) if len(near) else label
        if (after == label).all():
            break
        label = after
    out = [(int(i), float(a), float(b), int(c), bool(m < min_points)) for i, (a, b), c, m in zip(ids, xy, label, count, strict=True)]
    return points.sparkSession.createDataFrame(out, "id long, x double, y double, clusterid long, noise boolean")


def extract_apriori(sales: DataFrame, min_support: int) -> DataFrame:
    from itertools import combinations

    # Carts leave the cluster once each, with how often they occur: all their sets need is in that.
    whole = sales.select("tid", "item").dropna().groupBy("tid").agg(F.array_sort(F.collect_set("item")).alias("cart"))
    carts: dict[frozenset, int] = {}
    for part in streamed(whole.groupBy("cart").agg(F.count(F.lit(1)).alias("many"))):
        carts |= {frozenset(c): n for c, n in zip(part["cart"].to_pylist(), part["many"].to_pylist(), strict=True)}
    support: dict[tuple, int] = {}
    level = {(x,) for cart in carts for x in cart}
    while level:
        counts = {c: sum(n for cart, n in carts.items() if cart.issuperset(c)) for c in level}
        good = {c: n for c, n in counts.items() if n >= min_support}
        support |= good
        singles = sorted(c[0] for c in support if len(c) == 1)
        level = {(*c, x) for c in good for x in singles if x > c[-1]}
        level = {c for c in level if all(s in support for s in combinations(c, len(c) - 1))}
    out = [([x.item() if hasattr(x, "item") else x for x in c], len(c), int(n)) for c, n in support.items()]
    kind = sales.schema["item"].dataType.simpleString()
    return sales.sparkSession.createDataFrame(out, f"items array<{kind}>, size int, support long")


def _native(spark, sf_dir: str) -> dict[str, tuple[bool, str, int]]:
    """Whether a step of each method could run in Spark's own recursion, found by the plan walk of ``is_native_eligible``, and the rows that the step gives.

    The steps are the methods' first ones on views of the given tables.
    """
    from loopframe.core.sqltext import is_native_eligible
    from loopframe.sources.views import view

    graph, points = view(spark, sf_dir, "edges_supp"), view(spark, sf_dir, "points_part")
    edges = materialise(graph.join(graph.groupBy(F.col("src").alias("_s")).count(), F.col("src") == F.col("_s")).select("src", "dst", (1 / F.col("count")).alias("share")), "probe-edges")
    # Each recursive reference is a table of its own: the walk knows it by the columns of its leaf.
    ranks, labels = (materialise(edges.select(F.col("src").alias("node"), v.alias(n)).distinct(), "probe") for v, n in ((F.lit(1.0), "pr"), (F.col("src"), "label")))
    centres = materialise(points.orderBy("id").limit(5).select(F.col("id").alias("cid"), F.col("x").alias("cx"), F.col("y").alias("cy")), "probe")
    lists = materialise(view(spark, sf_dir, "sales_supp1000").groupBy("item").agg(F.collect_list("tid").alias("tids")).select(F.array("item").alias("items"), "tids"), "probe-lists")
    more = materialise(lists.select(F.col("items").alias("other"), F.col("tids").alias("others")), "probe-lists")
    d2 = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
    steps = {
        "pagerank": (ranks.join(edges, F.col("node") == F.col("src")).groupBy("dst").agg(F.sum(F.col("pr") * F.col("share"))), ranks),
        "kmeans": (points.crossJoin(centres).withColumn("place", F.rank().over(Window.partitionBy("id").orderBy(d2))).filter("place = 1"), centres),
        "dbscan": (labels.join(edges, F.col("node") == F.col("dst")).groupBy("src").agg(F.min("label")), labels),
        "apriori": (lists.join(more, F.element_at("other", -1) > F.element_at("items", -1)).select(F.concat("items", "other"), F.array_intersect("tids", "others")), lists),
    }
    return {method: (*is_native_eligible(step, previous), step.count()) for method, (step, previous) in steps.items()}


def capabilities(spark, sf_dir: str) -> DataFrame:
    """(method, engine, supported, reason, probed) of this library; the native row is probed on a step of each method over the given tables, which gives ``probed`` rows."""
    native, rows = _native(spark, sf_dir), []
    for method in ("pagerank", "kmeans", "dbscan", "apriori"):
        for engine, yes, why in (
            ("recursive", True, "recursive table, any step"),
            ("procedural", True, "a table per statement"),
            ("operator", True, {"pagerank": "compressed sparse rows", "kmeans": "rescan of the input per pass", "dbscan": "union-find in one task", "apriori": "prefix tree"}[method]),
            ("extract", True, "rows on the driver"),
            ("library", method != "dbscan", {"pagerank": "key-value form", "kmeans": "Spark ML", "dbscan": "none in Spark ML", "apriori": "Spark ML"}[method]),
            ("native", *native[method][:2]),
            ("packed", method == "kmeans", "state fits one row" if method == "kmeans" else "state does not fit one row"),
        ):
            rows.append((method, engine, yes, why, native[method][2] if engine == "native" else None))
    return spark.createDataFrame(rows, "method string, engine string, supported boolean, reason string, probed long")
