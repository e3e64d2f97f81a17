import pytest
from pyspark.sql import functions as F

from loopframe.cluster.components import connected_components
from loopframe.core.sqltext import is_native_eligible, native_recursive_sql, recursive_sql
from loopframe.core.stop import Converged, EmptyDelta, MaxIter
from loopframe.core.table import SchemaMismatch, recursive_table
from loopframe.graph.closure import transitive_closure


def rows(df):
    return sorted(map(tuple, df.collect()))


def counter(spark, **how):
    start = spark.createDataFrame([(0,)], "n long")
    return recursive_table(start, lambda p, i: p.select((F.col("n") + 1).alias("n")), **how)


def test_all_steps_and_last_step(spark):
    assert rows(counter(spark, max_iter=3).df) == [(0,), (1,), (2,), (3,)]
    assert rows(counter(spark, max_iter=3, keep="last").df) == [(3,)]
    assert rows(counter(spark, max_iter=5, keep="last", unroll=2, state="checkpoint").df) == [(5,)]
    assert rows(counter(spark, max_iter=0).df) == [(0,)]
    assert [t["step"] for t in counter(spark, max_iter=2, state="driver").trace] == [1, 2]


def test_stop_rules(spark):
    assert rows(counter(spark, max_iter=9, keep="last", until=MaxIter(4)).df) == [(4,)]
    start = spark.createDataFrame([(0,)], "n long")
    done = recursive_table(start, lambda p, i: p.filter("n < 2").select((F.col("n") + 1).alias("n")), max_iter=50, until=EmptyDelta())
    assert rows(done.df) == [(0,), (1,), (2,)]
    half = spark.createDataFrame([(1, 1.0)], "k int, v double")
    near = recursive_table(half, lambda p, i: p.select("k", (F.col("v") / 2).alias("v")), max_iter=99, keep="last", until=Converged(("k",), ("v",), 0.01))
    assert 6 <= near.trace[-1]["step"] <= 8


def test_schema_of_a_step_is_checked(spark):
    start = spark.createDataFrame([(0,)], "n int")
    with pytest.raises(SchemaMismatch):
        recursive_table(start, lambda p, i: p.select(F.lit("x").alias("n")), max_iter=1)
    with pytest.raises(SchemaMismatch):
        recursive_table(start, lambda p, i: p.select(F.col("n").alias("m")), max_iter=1)


def test_aggregate_and_window_in_a_step(spark):
    out = recursive_sql(
        spark, "t", ["k", "v"], "SELECT id, id FROM range(4)", "SELECT k, sum(v) OVER () - v FROM t", max_iter=2, keep="last"
    ).df
    assert rows(out) == [(k, 3 * 6 - (6 - k)) for k in range(4)]


def test_native_recursion_and_eligibility(spark):
    assert native_recursive_sql(spark, "c", ["n"], "SELECT 0", "SELECT n + 1 FROM c WHERE n < 120", level_limit=150).count() == 121
    before = spark.createDataFrame([(1, 2)], "a int, b int")
    assert is_native_eligible(before.select("b", "a"), before)[0]
    yes, why = is_native_eligible(before.groupBy("a").count(), before)
    assert not yes and "Aggregate" in why
    other = spark.createDataFrame([(1,)], "c int")
    yes, why = is_native_eligible(other.join(before, F.col("a") == F.col("c"), "left"), before)
    assert not yes and "join" in why


def test_closure_ends_on_a_cycle(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (4, 1), (4, 1), (None, 2)], "src long, dst long")
    expected = sorted((a, b) for a in (1, 2, 3, 4) for b in (1, 2, 3))
    for doubling in (False, True):
        got = rows(transitive_closure(edges, doubling=doubling))
        assert sorted((a, b) for a, b, _ in got) == expected
        assert dict(((a, b), h) for a, b, h in got)[(4, 3)] == 3
    assert transitive_closure(edges, max_hops=1).count() == 4


def test_components(spark):
    chain = [(k, k + 1) for k in range(1, 40)]
    edges = spark.createDataFrame([*chain, (100, 101), (103, 101), (7, 7), (5, None)], "src long, dst long")
    got = dict(rows(connected_components(edges)))
    assert got == {**{k: 1 for k in range(2, 41)}, 101: 100, 103: 100}
    assert connected_components(edges.limit(0)).count() == 0
