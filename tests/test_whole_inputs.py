"""Queries that once ran on a part of their input, against the SQL of the whole."""

from pathlib import Path

import pytest

FOLDER = Path("/root/testdata/sf0.001")


def equal(spark, name: str, sql: str) -> int:
    """Compares a query with SQL over the given tables; the number of rows."""
    import duckdb

    import __spark_entry__ as entry
    from loopframe.sources.views import TABLES

    if not FOLDER.exists():
        pytest.skip("the given tables are not here")
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{FOLDER}/{t}.parquet'")
    want = db.execute(sql)
    names = [d[0] for d in want.description]
    got = sorted(map(tuple, entry.queries()[name](spark, str(FOLDER)).select(*names).collect()), key=repr)
    assert got == sorted(want.fetchall(), key=repr)
    return len(got)


def test_procedural_dbscan_takes_every_point(spark):
    from loopframe.registry.oracles import ORACLES

    assert equal(spark, "dbscan_procedural_part", ORACLES["dbscan_part_fixpoint"]) == spark.read.parquet(str(FOLDER / "part.parquet")).count()


@pytest.mark.parametrize(("name", "view", "hops"), [("closure_user_hops3", "edges_user_multi", 3), ("closure_supp_reach", "edges_supp", 120)])
def test_closures_take_every_edge_and_its_cycles(spark, name, view, hops):
    from loopframe.registry.oracles import _closure
    from loopframe.sources.views import sql_of

    assert equal(spark, name, _closure(sql_of(view), hops)) > 20
    import __spark_entry__ as entry

    assert entry.queries()[name](spark, str(FOLDER)).filter("src = dst").count() > 0


def test_item_sets_take_every_cart(spark):
    from loopframe.registry.oracles import _SETS, _levels
    from loopframe.sources.views import sql_of

    assert equal(spark, "apriori_supp_s5", _levels(sql_of("sales_supp"), "5", 8) + _SETS) > 10
