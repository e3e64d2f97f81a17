"""What the second round of findings changed: places, leaps of labels, blocks of pairs, bits of carts, streamed extraction."""

import random

import pytest
from loopframe.baselines import engines
from loopframe.cluster import dbscan as dbscan_module
from loopframe.cluster.neighbours import at_points, epsilon_graph, epsilon_graph_vectors, neighbour_counts, places
from loopframe.graph.closure import transitive_closure
from loopframe.rules.itemsets import _masks, apriori
from pyspark.sql import functions as F


def crowd(spark, copies: int = 3):
    rng = random.Random(3)
    spots = [(rng.randint(0, 12) * 1.0, rng.randint(0, 12) * 0.9) for _ in range(40)] + [(0.0, 40.0)]
    return spark.createDataFrame([(k * 41 + i, *spot) for k in range(copies) for i, spot in enumerate(spots)], "id long, x double, y double")


def plain(rows, eps: float, least: int, steps: int | None):
    near = {a[0]: [b[0] for b in rows if (a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2 < eps * eps] for a in rows}
    label, done = {r[0]: r[0] for r in rows}, 0
    while steps is None or done < steps:
        after, done = {k: min(label[j] for j in near[k]) for k in near}, done + 1
        if steps is None and after == label:
            break
        label = after
    return sorted((*r, label[r[0]], len(near[r[0]]) < least) for r in rows)


def test_copies_are_clustered_by_their_places(spark):  # F4, F5, F6, F10, F12
    points = crowd(spark)
    rows = [tuple(r) for r in points.collect()]
    for steps in (0, 1, 2, None):
        want = plain(rows, 1.3, 5, steps)
        if steps == 0:
            want = [(*r[:4], True) for r in want]
        assert sorted(map(tuple, dbscan_module.dbscan(points, 1.3, 5, iterations=steps).collect())) == want
    spots = places(points, ["x", "y"])
    counted = spots.join(neighbour_counts(spots, epsilon_graph(spots, 1.3, coords=["x", "y"])), "id")
    got = {r["id"]: r["neighbours"] for r in at_points(points, counted, ["x", "y"]).collect()}
    assert got == {a[0]: sum((a[1] - b[1]) ** 2 + (a[2] - b[2]) ** 2 < 1.69 for b in rows) for a in rows}
    assert spots.count() < points.count()


def test_no_points_are_sent_to_the_driver(spark):  # F3
    plan = epsilon_graph(crowd(spark), 1.3)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastExchange" not in plan


def test_labels_leap_along_a_path(spark, monkeypatch):  # F10, F12
    order, steps = list(range(120)), []
    random.Random(5).shuffle(order)
    points = spark.createDataFrame([(k, float(i), 0.0) for i, k in enumerate(order)], "id long, x double, y double")
    table = dbscan_module.recursive_table

    def counted(*args, **how):
        done = table(*args, **how)
        steps.append(len(done.trace))
        return done

    monkeypatch.setattr(dbscan_module, "recursive_table", counted)
    assert {r["clusterid"] for r in dbscan_module.dbscan(points, 1.5, 2).collect()} == {0}
    assert steps[0] < 20


@pytest.mark.parametrize("doubling", [False, True])
def test_closure_in_blocks_is_the_closure_of_pairs(spark, doubling):  # F8, F9
    rng = random.Random(7)
    ids = [-600, -1, 0, 5, 511, 512, 513, 2000, 10**12]
    edges = spark.createDataFrame([(rng.choice(ids), rng.choice(ids)) for _ in range(14)] + [(1, 2), (2, 3), (3, 4)], "src long, dst long")
    for most in (1, 2, 3, None):
        want = sorted(map(tuple, transitive_closure(edges, max_hops=most).collect()))
        got = transitive_closure(edges, max_hops=most, doubling=doubling, blocks=True)
        assert sorted(map(tuple, got.collect())) == want
    assert transitive_closure(edges.limit(0), doubling=doubling, blocks=True).count() == 0


def test_equal_carts_are_tested_once_by_bits(spark):  # F7
    rng = random.Random(9)
    carts = [rng.sample(range(130), 40) for _ in range(12)]
    sales = spark.createDataFrame([(k, x) for k in range(36) for x in carts[k % 12]], "tid long, item long")
    want = sorted(map(tuple, apriori(sales, 18).collect()))
    for counting in ("containment", "unnest", "trie"):
        assert sorted(map(tuple, apriori(sales, 18, counting=counting).collect())) == want
    singles = sales.select("item").distinct()
    assert _masks(singles).width == -(-singles.count() // 63) and _masks(singles, words=1) is None


def test_extraction_streams_parts(spark):  # F1, F2
    parts = list(engines.streamed(spark.range(0, 1000, 1, 3), rows=100))
    assert len(parts) >= 3 and sorted(x for p in parts for x in p["id"].to_pylist()) == list(range(1000))
    edges = spark.createDataFrame([("a", "b"), ("b", "c"), ("c", "a"), ("a", "c"), ("c", "d")], "src string, dst string")
    got = {r["node"]: round(r["pr"], 9) for r in engines.extract_pagerank(edges, iterations=20).collect()}
    assert got == {r["node"]: round(r["pr"], 9) for r in engines.procedural_pagerank(edges, iterations=20).collect()}
    assert engines.extract_pagerank(edges.limit(0)).count() == 0
    sales = spark.createDataFrame([(k, x) for k in range(30) for x in ("p", "q", "r")[: 1 + k % 3]], "tid long, item string")
    assert sorted(map(tuple, engines.extract_apriori(sales, 10).collect())) == sorted(map(tuple, apriori(sales, 10).collect()))


def test_vectors_are_compared_in_blocks(spark):  # F11
    rng = random.Random(11)
    rows = [(k, [rng.gauss(0, 1) for _ in range(4)]) for k in range(60)] + [(60, [0.0] * 4), (61, None), (62, [1.0, None, 0.0, 0.0]), (63, [1.0, 2.0])]
    frame = spark.createDataFrame(rows, "id long, features array<double>")

    def cosine(a, b):
        return 1 - sum(x * y for x, y in zip(a, b, strict=True)) / (sum(x * x for x in a) * sum(y * y for y in b)) ** 0.5

    want = {(i, j) for i, a in rows[:60] for j, b in rows[:60] if cosine(a, b) < 0.5} | {(63, 63)}
    got = [tuple(r) for r in epsilon_graph_vectors(frame, 0.5, block=16).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    flat = {(i, j) for i, a in rows[:61] for j, b in rows[:61] if sum((x - y) ** 2 for x, y in zip(a, b, strict=True)) < 1.0} | {(63, 63)}
    assert {tuple(r) for r in epsilon_graph_vectors(frame, 1.0, metric="euclidean", block=16).collect()} == flat


@pytest.mark.parametrize("name", ["dbscan_neighbour_counts", "listing_dbscan_sql", "apriori_tidlist_native", "recursive_sql_counter"])  # F4, F13, F14, F31
def test_changed_queries_equal_their_sql(spark, name):
    import __spark_entry__ as entry

    from tests.test_whole_inputs import equal

    assert equal(spark, name, entry.oracle_sql()[name]) > 4


def test_capabilities_are_probed_on_given_tables(spark):  # F30
    import __spark_entry__ as entry

    rows = entry.queries()["capabilities"](spark, "/root/testdata/sf0.001").filter(F.col("engine") == "native").collect()
    assert len(rows) == 4 and all(r["probed"] > 0 for r in rows) and [r["method"] for r in rows if r["supported"]] == ["apriori"]
