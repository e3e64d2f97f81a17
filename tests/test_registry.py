import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent


def test_every_query_has_sql_or_is_listed():
    import __spark_entry__ as entry

    without = set(entry.queries()) - set(entry.oracle_sql())
    rest = {n for n in without if not n.startswith(("op", "pipeline"))}
    assert rest == {"kmeans_mllib_orders", "capabilities", "agg_approx_distinct"}
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_the_rest_works_without_the_training_data_folders(tmp_path):
    """A copy of the repository without those folders still imports and lists its queries."""
    import shutil

    copy = tmp_path / "repo"
    shutil.copytree(ROOT, copy, ignore=shutil.ignore_patterns(".git", "llm", "corpus_pipeline.py", "__pycache__", "spark-warehouse", ".pytest_cache"))
    said = subprocess.run(
        [sys.executable, "-c", "import __spark_entry__ as e; q = e.queries(); assert 'pagerank_nation_100' in q and not any(n.startswith('op') for n in q); print(len(q), len(e.oracle_sql()))"],
        cwd=copy, capture_output=True, text=True,
    )
    assert said.returncode == 0, said.stderr


def test_nothing_else_imports_the_training_data_subpackage():
    for path in (ROOT / "loopframe").rglob("*.py"):
        if "llm" not in path.parts:
            assert "loopframe.llm" not in path.read_text(), path


@pytest.mark.parametrize("name", ["pagerank_undamped_nation", "kmeans_ties_all", "apriori_onesets_rowcount", "join_eps_grid", "stream_assign"])
def test_queries_equal_their_sql(spark, name):
    import duckdb

    import __spark_entry__ as entry
    from loopframe.sources.views import TABLES

    folder = Path("/root/testdata/sf0.001")
    if not folder.exists():
        pytest.skip("the given tables are not here")
    db = duckdb.connect()
    for t in TABLES:
        db.execute(f"CREATE VIEW {t} AS SELECT * FROM '{folder}/{t}.parquet'")
    got = entry.queries()[name](spark, str(folder))
    want = db.execute(entry.oracle_sql()[name])
    names = [d[0] for d in want.description]
    assert sorted(names) == sorted(got.columns)
    assert sorted(map(tuple, got.select(*names).collect()), key=repr) == sorted(want.fetchall(), key=repr)
