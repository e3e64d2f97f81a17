"""The experiment workloads on the given tables: tidy rows of (experiment, engine, x, run, seconds, rows).

Thread sweeps need a session per number of cores, so they start processes of
their own; everything else runs in the session it is given.
"""

from __future__ import annotations

import json
import subprocess
import sys

from pyspark.sql import DataFrame, SparkSession

from loopframe.bench.measure import measure, run_all
from loopframe.sources.synthetic import random_carts, random_edges, uniform_points
from loopframe.sources.views import view

SUPPORTS = (2, 3, 4, 6, 10)
#: The generated inputs of the reported experiments: carts x items, points, nodes and edges.
CARTS, ITEMS, POINTS, NODES = 1000, 100, 10**6, 10**5


def _rows(name: str, engine: str, x: float, job, repeats: int) -> list[tuple]:
    seen = []
    _, runs = measure(lambda: seen.append(run_all(job())), repeats)
    return [(name, engine, float(x), k, s, int(seen[k])) for k, s in enumerate(runs)]


def _frame(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame(rows, "experiment string, engine string, x double, run int, seconds double, rows long")


def exp_apriori_support(spark: SparkSession, sf_dir: str, *, engines=("tidjoin", "containment", "unnest", "trie", "library"), supports=SUPPORTS, repeats: int = 3) -> DataFrame:
    """Runtime and number of sets against the minimum support: 1000 carts over 100 items."""
    from loopframe.baselines.engines import mllib_fpgrowth
    from loopframe.rules.itemsets import apriori

    sales, out = view(spark, sf_dir, "sales_supp1000").persist(), []
    for engine in engines:
        for s in supports:
            job = (lambda s=s: mllib_fpgrowth(sales, s)) if engine == "library" else (lambda s=s, e=engine: apriori(sales, s, counting=e))
            out += _rows("apriori_support", engine, s, job, repeats)
    sales.unpersist()
    return _frame(spark, out)


def exp_kmeans_size(spark: SparkSession, sf_dirs: dict[float, str], *, engines=("argmin", "window", "library"), iterations: int = 100, repeats: int = 3, points: str = "points_orders") -> DataFrame:
    """Runtime against the number of points: 5 centres, a fixed number of steps."""
    from loopframe.baselines.engines import mllib_kmeans
    from loopframe.cluster.kmeans import kmeans

    out = []
    for path in sf_dirs.values():
        rows = view(spark, path, points)
        n = rows.count()
        for engine in engines:
            job = (lambda r=rows: mllib_kmeans(r, iterations=iterations)) if engine == "library" else (lambda r=rows, e=engine: kmeans(r, iterations=iterations, assign=e))
            out += _rows("kmeans_size", engine, n, job, repeats)
    return _frame(spark, out)


def exp_dbscan_size(spark: SparkSession, sf_dirs: dict[float, str], *, eps: float = 20.0, min_points: int = 2, engines=("spread", "hook", "operator"), repeats: int = 3) -> DataFrame:
    """Runtime against the number of points, rescaled to a square of side one million."""
    from pyspark.sql import functions as F

    from loopframe.baselines.engines import unionfind_dbscan
    from loopframe.cluster.dbscan import dbscan

    out = []
    for path in sf_dirs.values():
        rows = view(spark, path, "points_orders").select("id", (F.col("x") * (1e6 / 2405)).alias("x"), (F.col("y") * 2000).alias("y"))
        n = rows.count()
        for engine in engines:
            if engine == "operator":
                job = lambda r=rows: unionfind_dbscan(r, eps, min_points)
            else:
                job = lambda r=rows, e=engine: dbscan(r, eps, min_points, components=e)
            out += _rows("dbscan_size", engine, n, job, repeats)
    return _frame(spark, out)


def exp_pagerank_edges(spark: SparkSession, sf_dir: str, *, sizes=(1_000, 10_000, 100_000), engines=("recursive", "procedural", "operator", "library"), iterations: int = 100, repeats: int = 3) -> DataFrame:
    """Runtime against the number of edges, taken by a hash of the edge."""
    from pyspark.sql import functions as F

    from loopframe.baselines.engines import csr_pagerank, procedural_pagerank, rdd_pagerank
    from loopframe.graph.pagerank import pagerank

    run = {"recursive": pagerank, "procedural": procedural_pagerank, "operator": csr_pagerank, "library": rdd_pagerank}
    edges, out = view(spark, sf_dir, "edges_part"), []
    for n in sizes:
        some = edges.orderBy(F.xxhash64("src", "dst")).limit(n).persist()
        for engine in engines:
            out += _rows("pagerank_edges", engine, n, lambda e=engine, s=some: run[e](s, iterations=iterations), repeats)
        some.unpersist()
    return _frame(spark, out)


def exp_generated(spark: SparkSession, *, carts: int = CARTS, items: int = ITEMS, points: int = POINTS, nodes: int = NODES, iterations: int = 100, supports=SUPPORTS, repeats: int = 3) -> DataFrame:
    """Every workload on generated inputs under every engine that takes it; sizes grow by tens up to the given ones.

    Extraction, the union-find operator and the procedures are run on the smallest
    size only where their work grows with the square or passes follow one another.
    """
    from loopframe.baselines import engines as b
    from loopframe.cluster.dbscan import dbscan
    from loopframe.cluster.kmeans import kmeans
    from loopframe.cluster.neighbours import epsilon_graph
    from loopframe.core.state import materialise
    from loopframe.graph.pagerank import pagerank
    from loopframe.rules.itemsets import apriori

    out, sales = [], materialise(random_carts(spark, carts, items), "experiment-sales")
    for s in supports:
        for engine, job in {
            "recursive": lambda s=s: apriori(sales, s), "containment": lambda s=s: apriori(sales, s, counting="containment"), "unnest": lambda s=s: apriori(sales, s, counting="unnest"),
            "operator": lambda s=s: apriori(sales, s, counting="trie"), "procedural": lambda s=s: b.procedural_apriori(sales, s), "library": lambda s=s: b.mllib_fpgrowth(sales, s),
        }.items():
            out += _rows("apriori_support", engine, s, job, repeats)
    for n in sorted({max(1, points // 100), max(1, points // 10), points}):
        small, rows = n == max(1, points // 100), materialise(uniform_points(spark, n), "experiment-points")
        jobs = {
            "recursive": lambda r=rows: kmeans(r, iterations=iterations), "window": lambda r=rows: kmeans(r, iterations=iterations, assign="window"),
            "operator": lambda r=rows: kmeans(r, iterations=iterations, materialise_points=False), "library": lambda r=rows: b.mllib_kmeans(r, iterations=iterations),
        }
        if small:
            jobs |= {"procedural": lambda r=rows: b.procedural_kmeans(r, iterations=iterations), "extract": lambda r=rows: b.extract_kmeans(r, iterations=iterations)}
        for engine, job in jobs.items():
            out += _rows("kmeans_size", engine, n, job, repeats)
        jobs = {"recursive": lambda r=rows: dbscan(r, 20.0, 2, iterations=iterations, unroll=10), "hook": lambda r=rows: dbscan(r, 20.0, 2, components="hook")}
        if small:
            jobs |= {"operator": lambda r=rows: b.unionfind_dbscan(r, 20.0, 2), "procedural": lambda r=rows: b.procedural_dbscan(r, 20.0, 2, graph=epsilon_graph(r, 20.0))}
        for engine, job in jobs.items():
            out += _rows("dbscan_size", engine, n, job, repeats)
    for n in sorted({max(1, nodes // 100), max(1, nodes // 10), nodes}):
        edges = materialise(random_edges(spark, nodes, n), "experiment-edges")
        for engine, job in {
            "recursive": lambda e=edges: pagerank(e, iterations=iterations), "procedural": lambda e=edges: b.procedural_pagerank(e, iterations=iterations),
            "operator": lambda e=edges: b.csr_pagerank(e, iterations=iterations), "library": lambda e=edges: b.rdd_pagerank(e, iterations=iterations), "extract": lambda e=edges: b.extract_pagerank(e, iterations=iterations),
        }.items():
            out += _rows("pagerank_edges", engine, n, job, repeats)
    return _frame(spark, out)


_CHILD = """
import sys, json
from pyspark.sql import SparkSession
spark = (SparkSession.builder.master(f"local[{sys.argv[1]}]").config("spark.sql.shuffle.partitions", sys.argv[1]).config("spark.ui.enabled", "false").getOrCreate())
spark.sparkContext.setLogLevel("ERROR")
from loopframe.bench import experiments as e
print("RESULT", json.dumps(getattr(e, sys.argv[2])(spark, sys.argv[3], int(sys.argv[4]))))
"""


def _one_kmeans(spark: SparkSession, sf_dir: str, iterations: int) -> float:
    from loopframe.cluster.kmeans import kmeans

    rows = view(spark, sf_dir, "points_orders").filter("id < 100000")
    run_all(kmeans(rows, iterations=1))
    return measure(lambda: run_all(kmeans(rows, iterations=iterations)))[0]


def _one_pagerank(spark: SparkSession, sf_dir: str, iterations: int) -> float:
    from pyspark.sql import functions as F

    from loopframe.graph.pagerank import pagerank

    rows = view(spark, sf_dir, "edges_part").orderBy(F.xxhash64("src", "dst")).limit(100_000).persist()
    run_all(pagerank(rows, iterations=1))
    return measure(lambda: run_all(pagerank(rows, iterations=iterations)))[0]


def _threads(which: str, sf_dir: str, cores, iterations: int) -> dict[int, float]:
    out = {}
    for n in cores:
        said = subprocess.run([sys.executable, "-c", _CHILD, str(n), which, sf_dir, str(iterations)], capture_output=True, text=True, check=True)
        out[n] = json.loads(said.stdout.rpartition("RESULT")[2])
    return out


def exp_kmeans_threads(sf_dir: str, *, cores=(1, 2, 4), iterations: int = 100) -> dict[int, float]:
    """Median seconds by number of cores, 100,000 points."""
    return _threads("_one_kmeans", sf_dir, cores, iterations)


def exp_pagerank_threads(sf_dir: str, *, cores=(1, 2, 4), iterations: int = 100) -> dict[int, float]:
    """Median seconds by number of cores, 100,000 edges."""
    return _threads("_one_pagerank", sf_dir, cores, iterations)
