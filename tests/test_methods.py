import math
from itertools import combinations

import numpy as np
import pytest
from pyspark.sql import functions as F

from loopframe.baselines import engines
from loopframe.bench import measure
from loopframe.cluster.dbscan import dbscan
from loopframe.cluster.kmeans import initial_centres, kmeans, kmeans_assign, kmeans_sse
from loopframe.cluster.neighbours import epsilon_graph
from loopframe.graph.pagerank import pagerank
from loopframe.ml.gradient import gradient_descent
from loopframe.rules.itemsets import apriori, baskets, closed_itemsets, maximal_itemsets
from loopframe.rules.rules import association_rules
from loopframe.sources import io, synthetic


def rows(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def g1(spark):
    return spark.createDataFrame([(1, 2), (1, 3), (2, 3), (3, 1), (4, 3)], "src long, dst long")


def test_pagerank_of_the_worked_graph(spark, g1):
    ends = dict(rows(pagerank(g1, iterations=1)))
    assert ends == pytest.approx({1: 0.25, 2: 0.1375, 3: 0.5875, 4: 0.025})
    targets = dict(rows(pagerank(g1, iterations=1, node_set="targets")))
    assert targets == pytest.approx({1: 1 / 3, 2: 0.18333333, 3: 0.48333333})
    line = spark.createDataFrame([(5, 6), (6, 7)], "src long, dst long")
    assert dict(rows(pagerank(line, iterations=1, node_set="targets"))) == {7: pytest.approx(0.5)}
    assert rows(pagerank(line, iterations=2, node_set="targets")) == []
    assert pagerank(line, iterations=7).count() == 3


def test_pagerank_variants(spark, g1):
    twice = spark.createDataFrame([(1, 2), (1, 2), (1, 3), (2, 1), (3, 1)], "src long, dst long")
    a, b = (dict(rows(pagerank(twice, iterations=1, multi_edges=m))) for m in (True, False))
    assert a[2] == pytest.approx(0.1 / 3 + 0.9 * (2 / 3) / 3) and b[2] == pytest.approx(0.1 / 3 + 0.9 * 0.5 / 3)
    weighted = twice.withColumn("weight", F.lit(1.0))
    assert dict(rows(pagerank(weighted, iterations=1, weights="weight"))) == pytest.approx(a)
    sink = spark.createDataFrame([(1, 2)], "src long, dst long")
    assert sum(r[1] for r in rows(pagerank(sink, iterations=6, dangling="redistribute"))) == pytest.approx(1.0)
    assert sum(r[1] for r in rows(pagerank(sink, iterations=6))) < 1
    home = spark.createDataFrame([(4, 2.0)], "node long, weight double")
    assert dict(rows(pagerank(g1, iterations=0, restart=home)))[4] == 1.0
    assert pagerank(g1, iterations=3, history=True).select("iter").distinct().count() == 4
    early = dict(rows(pagerank(g1, iterations=100, tol=1e-9)))
    assert sum(early.values()) == pytest.approx(1.0, abs=1e-6)


def test_pagerank_engines_and_dense_matrix_agree(spark, g1):
    names, m = [1, 2, 3, 4], np.zeros((4, 4))
    for s, d in ((1, 2), (1, 3), (2, 3), (3, 1), (4, 3)):
        m[d - 1, s - 1] = 1 / sum(1 for x in ((1, 2), (1, 3), (2, 3), (3, 1), (4, 3)) if x[0] == s)
    rank = np.full(4, 0.25)
    for _ in range(12):
        rank = 0.1 / 4 + 0.9 * m @ rank
    want = dict(zip(names, rank, strict=True))
    for f in (pagerank, engines.procedural_pagerank, engines.csr_pagerank, engines.rdd_pagerank, engines.extract_pagerank):
        assert dict(rows(f(g1, iterations=12))) == pytest.approx(want)


@pytest.fixture(scope="module")
def p1(spark):
    return spark.createDataFrame([(1, 0.0, 0.0), (2, 1.0, 0.0), (3, 2.0, 0.0), (4, 10.0, 0.0), (5, 11.0, 0.0), (6, 50.0, 50.0)], "id long, x double, y double")


@pytest.mark.parametrize("assign", ["argmin", "window"])
def test_kmeans_of_the_worked_plane(spark, p1, assign):
    assert rows(kmeans(p1, 2, iterations=1, assign=assign)) == [(1, 0.0, 0.0), (2, pytest.approx(14.8), pytest.approx(10.0))]
    assert rows(kmeans(p1, 2, iterations=3, assign=assign)) == [(1, pytest.approx(4.8), 0.0), (2, 50.0, 50.0)]
    assert rows(kmeans(p1, 2, iterations=50, assign=assign, tol=0.0)) == [(1, pytest.approx(4.8), 0.0), (2, 50.0, 50.0)]


def test_kmeans_engines_agree(spark, p1):
    want = [tuple(pytest.approx(v) for v in r) for r in rows(kmeans(p1, 2, iterations=2))]
    assert rows(kmeans(p1, 2, iterations=2, assign="minby", ties="first")) == want
    assert rows(engines.procedural_kmeans(p1, 2, iterations=2)) == want
    assert rows(engines.extract_kmeans(p1, 2, iterations=2)) == want


def test_kmeans_ties(spark):
    at = spark.createDataFrame([(9, 2.0, 0.0)], "id long, x double, y double")
    near = [(1, 1.0, 0.0), (2, 3.0, 0.0)]
    assert rows(kmeans(at, centres=near, iterations=1)) == [(1, 2.0, 0.0)]
    assert rows(kmeans(at, centres=near, iterations=1, ties="all")) == [(1, 2.0, 0.0), (2, 2.0, 0.0)]
    full = spark.createDataFrame([(9, 0.0, 0.0)], "id long, x double, y double")
    both = [(1, -1.0, 0.0), (2, 1.0, 0.0)]
    assert len(rows(kmeans(full, centres=both, iterations=1))) == 2
    assert rows(kmeans(full, centres=both, iterations=1, ties="first")) == [(1, 0.0, 0.0)]
    assert len(rows(kmeans(at, centres=[(1, 1.0, 0.0), (2, 99.0, 0.0)], iterations=1, empty="keep"))) == 2


def test_kmeans_squares_never_rise_and_starts(spark):
    points = synthetic.uniform_points(spark, 200, high=10.0)
    history = kmeans(points, 3, iterations=6, ties="first", history=True)
    sse = [kmeans_sse(points, history.filter(F.col("iter") == k)).first()[0] for k in range(7)]
    assert all(a >= b - 1e-9 for a, b in zip(sse, sse[1:], strict=False))
    assert len(initial_centres(points, 4, "farthest", coords=["x", "y"])) == 4
    assert len(initial_centres(points, 4, "sample", coords=["x", "y"])) == 4
    assert kmeans_assign(points, history.filter("iter = 6")).count() == 200


def test_dbscan_of_the_worked_plane(spark, p1):
    assert [r[3] for r in rows(dbscan(p1, 1.5, 3, iterations=1))] == [1, 1, 2, 4, 4, 6]
    out = rows(dbscan(p1, 1.5, 3))
    assert [r[3] for r in out] == [1, 1, 1, 4, 4, 6] and [r[4] for r in out] == [True, False, True, True, True, True]
    assert [r[4] for r in rows(dbscan(p1, 1.5, 3, noise_rule="cluster_size"))] == [False] * 3 + [True] * 3
    core = rows(dbscan(p1, 1.5, 3, link_rule="core", components="hook"))
    assert [r[4] for r in core] == [False] * 3 + [True] * 3 and len({r[3] for r in core[:3]}) == 1
    assert all(r[4] for r in rows(dbscan(p1, 1.5, 3, iterations=0)))


def test_dbscan_is_strict_and_counts_hops(spark):
    touch = spark.createDataFrame([(1, 0.0, 0.0), (2, 1.5, 0.0)], "id long, x double, y double")
    assert [r[3] for r in rows(dbscan(touch, 1.5, 2))] == [1, 2]
    chain = spark.createDataFrame([(k, float(k), 0.0) for k in range(1, 16)], "id long, x double, y double")
    assert [r[3] for r in rows(dbscan(chain, 1.5, 2, iterations=10))] == [1] * 11 + [2, 3, 4, 5]
    assert {r[3] for r in rows(dbscan(chain, 1.5, 2))} == {1}


def test_dbscan_forms_agree_with_all_pairs(spark):
    points = synthetic.uniform_points(spark, 300, high=12.0)
    want = rows(dbscan(points, 0.7, 3, neighbours="bruteforce"))
    assert rows(epsilon_graph(points, 0.7)) == rows(epsilon_graph(points, 0.7, method="bruteforce"))
    for how in ({"components": "hook"}, {"neighbours": "densecell"}):
        assert rows(dbscan(points, 0.7, 3, **how)) == want
    assert rows(engines.unionfind_dbscan(points, 0.7, 3)) == want
    assert rows(engines.extract_dbscan(points, 0.7, 3)) == want


CARTS = {"A": {1, 2, 3}, "B": {1, 2}, "C": {1, 3}, "D": {2, 3}, "E": {1, 2, 3}}


@pytest.fixture(scope="module")
def b1(spark):
    return spark.createDataFrame([(t, i) for t, c in CARTS.items() for i in c], "tid string, item int")


@pytest.mark.parametrize("how", [{}, {"counting": "containment"}, {"counting": "tidlist"}, {"counting": "unnest"}, {"counting": "trie"}, {"prune": "subsets"}, {"counting": "containment", "candidates": "prefix", "prune": "subsets"}])
def test_item_sets_of_the_worked_carts(spark, b1, how):
    got = {tuple(r["items"]): r["support"] for r in apriori(b1, 2, **how).collect()}
    assert got == {(1,): 4, (2,): 4, (3,): 4, (1, 2): 3, (1, 3): 3, (2, 3): 3, (1, 2, 3): 2}
    assert apriori(b1, 3, **how).count() == 6 and apriori(b1, 5, **how).count() == 0


def test_support_kinds_duplicates_and_rules(spark, b1):
    assert apriori(b1, 0.4, support_kind="fraction", total_carts=6).count() == 6
    assert apriori(b1, 0.4, support_kind="fraction", total_carts=5).count() == 7
    more = b1.union(spark.createDataFrame([("G", 4)] * 3, "tid string, item int"))
    assert apriori(more, 3, duplicates="rows").filter("items[0] = 4").count() == 1
    assert apriori(more, 3).filter("items[0] = 4").count() == 0
    tids = spark.createDataFrame([(t,) for t in "ABCDEF"], "tid string")
    assert baskets(b1, all_tids=tids).filter("size(items) = 0").count() == 1
    sets = apriori(b1, 2)
    rules = {(tuple(r[0]), tuple(r[1])): r for r in association_rules(sets, 6).collect()}
    assert rules[((1,), (2,))][2:5] == (pytest.approx(0.5), pytest.approx(0.75), pytest.approx(1.125))
    assert rules[((1, 2), (3,))][2:5] == (pytest.approx(1 / 3), pytest.approx(2 / 3), pytest.approx(1.0))
    assert rows(maximal_itemsets(sets).select("items")) == [([1, 2, 3],)]
    assert closed_itemsets(sets).count() == 7


def test_item_sets_against_all_subsets(spark):
    sales = synthetic.random_carts(spark, 60, 8, most=6)
    carts: dict = {}
    for t, i in sales.collect():
        carts.setdefault(t, set()).add(i)
    want = {}
    for n in range(1, 9):
        for s in combinations(range(8), n):
            k = sum(set(s) <= c for c in carts.values())
            if k >= 5:
                want[s] = k
    for f in (apriori, engines.mllib_fpgrowth, engines.extract_apriori):
        assert {tuple(r["items"]): r["support"] for r in f(sales, 5).collect()} == want
    assert apriori(sales, 7).count() <= len(want)


def test_gradient_reaches_the_line(spark):
    data = spark.createDataFrame([(float(x), 3.0 + 2.0 * x) for x in (-1, -0.5, 0, 0.5, 1)], "x1 double, y double")
    last = gradient_descent(data, features=["x1"], rate=0.5, iterations=200).filter("iter = 200").first()
    assert last["w0"] == pytest.approx(3) and last["w1"] == pytest.approx(2)
    assert gradient_descent(data.withColumn("y", (F.col("y") > 3).cast("double")), features=["x1"], loss="logistic", iterations=20).count() == 21


def test_measures(spark):
    assert measure.linearity([1, 2, 3], [2, 4, 6]) == pytest.approx((2.0, 0.0, 1.0))
    assert measure.speedup({1: 8.0, 2: 5.0}) == {1: 1.0, 2: 1.6}
    labels = spark.createDataFrame([(1, 1), (1, 1), (2, 2), (2, 2)], "a int, b int")
    assert measure.rand_index(labels) == pytest.approx(1.0)
    assert measure.purity(labels, "a", "b") == 1.0
    assert measure.extraction_cost(labels)["rows"] == 4
    assert measure.max_abs_diff(labels.selectExpr("b k", "a v").distinct(), labels.selectExpr("b k", "a v").distinct(), ["k"], "v") == 0
    assert math.isclose(measure.measure(lambda: None)[0], 0, abs_tol=0.1)


def test_plans(spark, p1):
    from loopframe.cluster.kmeans import _ranked

    plan = _ranked(p1, [(1, 0.0, 0.0), (2, 9.0, 0.0)], ["x", "y"], "euclidean", "rank", "argmin")._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Window" not in plan
    plan = epsilon_graph(p1, 1.5)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan


def test_files(spark, tmp_path):
    path = str(tmp_path / "out")
    df = spark.createDataFrame([(1, "a"), (2, "b")], "k int, s string")
    io.sink(df, path, partition_by=["s"])
    assert rows(io.scan(spark, path).select("k", "s")) == [(1, "a"), (2, "b")]
    with pytest.raises(ValueError):
        io.scan(spark, path, format="csv")
    assert io.edges(df, "k", "k").columns == ["src", "dst"]
