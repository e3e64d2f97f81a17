"""Set semantics with the last step only, layouts of what a loop does not change, and arguments that were once ignored."""

import random

import pytest
from loopframe.cluster.dbscan import dbscan
from loopframe.cluster.kmeans import kmeans
from loopframe.cluster.neighbours import dense_cells, epsilon_graph
from loopframe.core.sqltext import native_recursive_sql, recursive_sql
from loopframe.core.state import laid_out, materialise
from loopframe.core.stop import EmptyDelta
from loopframe.core.table import recursive_table
from loopframe.graph.closure import transitive_closure
from pyspark.sql import functions as F


def test_seen_rows_are_known_whatever_is_kept(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1)], "src long, dst long")
    start = spark.createDataFrame([(1,)], "node long")

    def step(p, i):
        return p.join(edges, F.col("node") == F.col("src")).select(F.col("dst").alias("node"))

    for keep, want in (("last", [3]), ("all", [1, 2, 3])):
        done = recursive_table(start, step, max_iter=8, dedup=["node"], keep=keep)
        assert sorted(r[0] for r in done.df.collect()) == want and [t["rows"] for t in done.trace] == [1, 1, 0]
        assert all(t["bytes"] > 0 for t in done.trace)
    assert [t["rows"] for t in recursive_table(start, lambda p, i: p, max_iter=2, state="driver").trace] == [1, 1]


def test_closure_of_no_hops_and_of_one(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1)], "src long, dst long")
    for doubling in (False, True):
        assert transitive_closure(edges, max_hops=0, doubling=doubling).count() == 0
        assert transitive_closure(edges, max_hops=1, doubling=doubling).count() == 3
    with pytest.raises(ValueError):
        transitive_closure(edges, max_hops=-1)


def points(spark):
    rows = [(0, 0.0, 0.0), (1, 0.7, 0.7), (2, 1.5, 1.5), (3, 9.0, 9.0), (4, 9.1, 9.0), (5, 9.0, 9.1), (6, 9.9, 9.0), (7, 30.0, 30.0)]
    return spark.createDataFrame(rows, "id long, x double, y double")


def test_dense_cells_refuse_what_they_cannot_and_hold_the_core_rule(spark):
    for how in ({"metric": "manhattan"}, {"iterations": 1}):
        with pytest.raises(ValueError):
            dbscan(points(spark), 1.0, 3, neighbours="densecell", **how)
    with pytest.raises(ValueError):
        epsilon_graph(points(spark), 0.5, metric="cosine")
    for least in (2, 3, 4):
        for rule in ("any", "core"):
            want = dbscan(points(spark), 1.0, least, link_rule=rule, components="hook").collect()
            assert sorted(map(tuple, dbscan(points(spark), 1.0, least, link_rule=rule, neighbours="densecell").collect())) == sorted(map(tuple, want))


def test_an_emptied_centre_is_put_on_the_farthest_point(spark):
    out = kmeans(points(spark), centres=[(1, 0.0, 0.0), (2, 9.0, 9.0), (3, -500.0, -500.0)], iterations=1, empty="reseed")
    assert {r["cid"]: (r["x"], r["y"]) for r in out.collect()}[3] == (30.0, 30.0)
    with pytest.raises(ValueError):
        kmeans(points(spark), empty="forget")


def test_views_of_a_recursion_do_not_stay(spark):
    tables = {"round2_rows": spark.range(3)}
    one = native_recursive_sql(spark, "r", ["n"], "SELECT min(id) FROM round2_rows", "SELECT n + 1 FROM r WHERE n < 4", tables=tables)
    two = recursive_sql(spark, "r", ["n"], "SELECT max(id) FROM round2_rows", "SELECT n + 1 FROM r WHERE n < 4", tables=tables, max_iter=9, until=EmptyDelta())
    assert sorted(r[0] for r in one.collect()) == [0, 1, 2, 3, 4] and sorted(r[0] for r in two.df.collect()) == [2, 3, 4]
    assert not any(t.name.startswith("round2") for t in spark.catalog.listTables())
    spark.range(1).createOrReplaceTempView("round2_rows")
    with pytest.raises(ValueError):
        recursive_sql(spark, "r", ["n"], "SELECT 1", "SELECT n FROM r", tables=tables, max_iter=1)
    spark.catalog.dropTempView("round2_rows")


def test_a_bucketed_side_is_not_moved(spark):
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        edges = laid_out(spark.range(500).select((F.col("id") % 50).alias("src"), F.col("id").alias("dst")), "edges", ["src"])
        ranks = materialise(spark.range(50).select(F.col("id").alias("node"), F.lit(1.0).alias("pr")), "ranks")
        step = ranks.join(edges, F.col("node") == F.col("src")).groupBy("dst").agg(F.sum("pr"))
        plan = step._jdf.queryExecution().executedPlan().toString()
        above = plan[: plan.index("Bucketed: true")]
        # Between the join and the bucketed scan there is no exchange: the last one printed before it belongs to the vector.
        assert plan.count("Exchange hashpartitioning") == 2 and "Exchange" not in above[above.rindex("FileScan parquet [node") :]
        assert step.count() == 500
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
    assert not any(t.name.startswith("edges") for t in spark.catalog.listTables())


def test_experiments_on_generated_inputs(spark):
    from loopframe.bench.experiments import exp_generated

    rows = exp_generated(spark, carts=30, items=8, points=200, nodes=60, iterations=2, supports=(3, 6), repeats=1).collect()
    assert {r["experiment"] for r in rows} == {"apriori_support", "kmeans_size", "dbscan_size", "pagerank_edges"} and all(r["seconds"] > 0 for r in rows)
    sets = {}
    for r in rows:
        if r["experiment"] == "apriori_support":
            sets.setdefault(r["x"], set()).add(r["rows"])
    assert all(len(v) == 1 for v in sets.values()) and min(sets[3.0]) >= max(sets[6.0])
    assert len({r["rows"] for r in rows if r["experiment"] == "pagerank_edges" and r["x"] == 60.0}) == 1


def test_a_stream_of_edges_is_ranked_as_one_table(spark):
    from loopframe.graph.pagerank import pagerank
    from loopframe.streaming.replay import ranked_edges

    parts = [spark.createDataFrame(p, "src long, dst long") for p in ([(1, 2), (2, 3)], [(3, 1), (1, 2)])]
    put = ranked_edges(iterations=3)
    for k, part in enumerate(parts):
        out = put(part, k)
    want = pagerank(parts[0].union(parts[1]).distinct(), iterations=3)
    assert sorted((r["node"], round(r["pr"], 9)) for r in out.collect()) == sorted((r["node"], round(r["pr"], 9)) for r in want.collect())


def test_closed_windows_are_given_once_and_late_rows_dropped(spark, tmp_path):
    import os
    from datetime import datetime

    from loopframe.streaming import replay

    def at(hour: int, minute: int) -> datetime:
        return datetime(2024, 1, 1, hour, minute)

    # A row counts as late by the watermark of the batch before, so the late row is in the third file.
    files = [[at(0, 10), at(5, 0)], [at(5, 5)], [at(0, 20), at(7, 0)]]
    schema = "at timestamp, event_type string, user_id long"
    for n, times in enumerate(files):
        spark.createDataFrame([(t, "click", 1) for t in times], schema).coalesce(1).write.parquet(f"{tmp_path}/raw{n}")
        (part,) = (tmp_path / f"raw{n}").glob("*.parquet")
        (tmp_path / "in").mkdir(exist_ok=True)
        part.rename(tmp_path / "in" / f"{n}.parquet")
        os.utime(tmp_path / "in" / f"{n}.parquet", (1_700_000_000 + 60 * n,) * 2)

    def stream():
        return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")

    got = sorted((r["window"]["start"].hour, r["n"]) for r in replay.run(replay.tumbling(stream()), "late").collect())
    assert got == [(0, 1), (5, 2)]  # 00:20 came late, 07:00 is still open
    everything = sorted((r["window"]["start"].hour, r["n"]) for r in replay.run(replay.tumbling(stream()), "all", "complete").collect())
    assert everything == [(0, 2), (5, 2), (7, 1)]


def test_dense_cells_count_whole_cells_as_pairs_would(spark):
    """Two crowded near cells, equal points, cells that epsilon divides and lone points, against all pairs."""
    rng = random.Random(5)
    at = [(rng.uniform(0, 0.2), rng.uniform(0, 0.2)) for _ in range(60)] + [(rng.uniform(0.75, 1.4), rng.uniform(-0.3, 0.3)) for _ in range(60)]
    at += [(0.1, 0.1)] * 5 + [(3.0, 3.0), (4.0, 3.0), (-2.5, 0.0)] + [(rng.uniform(-4, 4), rng.uniform(-4, 4)) for _ in range(80)]
    rows = [(k, *p) for k, p in enumerate(at)]
    links, counts = dense_cells(spark.createDataFrame(rows, "id long, x double, y double"), 1.0)
    near = {(a, b) for a, x, y in rows for b, u, v in rows if (x - u) * (x - u) + (y - v) * (y - v) < 1.0}
    assert {r["id"]: r["neighbours"] for r in counts.collect()} == {a: sum(p[0] == a for p in near) for a, _, _ in rows}

    def classes(edges):
        label = {k: k for k, _, _ in rows}
        for _ in rows:
            for a, b in edges:
                label[a] = label[b] = min(label[a], label[b])
        return label

    assert classes([tuple(r) for r in links.collect()]) == classes(near)
