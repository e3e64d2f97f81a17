"""Graphs, point sets and sales made from the given tables.

Each view is one query; where Spark and the SQL of the tests differ, both texts
stand side by side.  Scans prune to the columns named here.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

_NEXT = "SELECT DISTINCT src, dst FROM (SELECT {key} AS src, lead({key}) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst FROM lineitem) s WHERE dst IS NOT NULL"

#: name -> one text, or (Spark's, DuckDB's).
VIEWS: dict[str, str | tuple[str, str]] = {
    "edges_part": _NEXT.format(key="l_partkey"),
    "edges_supp": _NEXT.format(key="l_suppkey"),
    "edges_user_multi": "SELECT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) s WHERE dst IS NOT NULL",
    "edges_nation": "SELECT DISTINCT CAST(c_nationkey AS BIGINT) AS src, CAST(s_nationkey AS BIGINT) AS dst FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey",
    "edges_nation_weighted": "SELECT CAST(c_nationkey AS BIGINT) AS src, CAST(s_nationkey AS BIGINT) AS dst, CAST(count(*) AS DOUBLE) AS weight FROM orders JOIN customer ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY c_nationkey, s_nationkey",
    "edges_cust_supp": "SELECT DISTINCT o_custkey AS src, l_suppkey + 1000000000 AS dst FROM orders JOIN lineitem ON l_orderkey = o_orderkey",
    "edges_cust_supp_nation": "SELECT DISTINCT o_custkey AS src, l_suppkey + 1000000000 AS dst FROM orders JOIN lineitem ON l_orderkey = o_orderkey UNION SELECT s_suppkey + 1000000000, s_nationkey + 2000000000 FROM supplier",
    "edges_pages": (
        r"SELECT DISTINCT src, dst FROM (SELECT regexp_extract(url, '//([^/:?#]+)', 1) AS src, explode(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages) s",
        "SELECT DISTINCT src, dst FROM (SELECT regexp_extract(url, '//([^/:?#]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages) s",
    ),
    "points_part": "SELECT p_partkey AS id, CAST(p_size AS DOUBLE) AS x, p_retailprice AS y FROM part",
    "points_lattice": "SELECT p_partkey AS id, CAST(p_size AS DOUBLE) AS x, CAST(p_partkey % 10 AS DOUBLE) AS y FROM part",
    "points_orders": (
        "SELECT o_orderkey AS id, CAST(datediff(o_orderdate, DATE'1992-01-01') AS DOUBLE) AS x, o_totalprice / 1000 AS y FROM orders",
        "SELECT o_orderkey AS id, CAST(datediff('day', DATE '1992-01-01', o_orderdate) AS DOUBLE) AS x, o_totalprice / 1000 AS y FROM orders",
    ),
    "points_events": (
        "SELECT event_id AS id, timestampdiff(SECOND, TIMESTAMP_NTZ'2024-01-01 00:00:00', ts) / 3600D AS x, value AS y FROM events",
        "SELECT event_id AS id, datediff('second', TIMESTAMP '2024-01-01 00:00:00', ts) / 3600.0::DOUBLE AS x, value AS y FROM events",
    ),
    "points_lineitem": "SELECT CAST(row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) AS BIGINT) AS id, CAST(l_quantity AS DOUBLE) AS x, l_extendedprice AS y FROM lineitem",
    "points_embed": "SELECT vec_id AS id, embedding AS features, label FROM embeddings",
    "sales_supp": "SELECT DISTINCT l_orderkey AS tid, l_suppkey AS item FROM lineitem",
    "sales_supp1000": "SELECT DISTINCT l_orderkey AS tid, l_suppkey AS item FROM lineitem WHERE l_orderkey < 1000",
    "sales_brand": "SELECT DISTINCT l_orderkey AS tid, CAST(substring(p_brand, 7) AS INT) AS item FROM lineitem JOIN part ON l_partkey = p_partkey",
    "sales_part": "SELECT DISTINCT l_orderkey AS tid, l_partkey AS item FROM lineitem",
    "sales_event": (
        "SELECT DISTINCT concat(CAST(user_id AS STRING), '@', CAST(to_date(ts) AS STRING)) AS tid, event_type AS item FROM events",
        "SELECT DISTINCT concat(CAST(user_id AS VARCHAR), '@', CAST(CAST(ts AS DATE) AS VARCHAR)) AS tid, event_type AS item FROM events",
    ),
    "sales_raw": "SELECT l_orderkey AS tid, l_suppkey AS item FROM lineitem",
    "regression_rows": "SELECT (l_quantity - 25) / 15 AS x1, (l_discount - 0.05) / 0.03 AS x2, (l_extendedprice - 25000) / 15000 AS y FROM lineitem",
    "quality_rows": "SELECT (d.n_chars - 2500) / 3000.0 AS x1, CAST(l.quality AS DOUBLE) AS y FROM documents d JOIN labels l ON d.doc_id = l.doc_id",
}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "labels")


def sql_of(name: str) -> str:
    """The view's text for DuckDB."""
    text = VIEWS[name]
    return text if isinstance(text, str) else text[1]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def run_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """A query over the given tables, each read from ``sf_dir`` by path."""
    return spark.sql(_TABLE.sub(lambda m: f"{m[1]}parquet.`{sf_dir}/{m[2]}.parquet` AS {m[3] or m[2]}", text))


_TABLE = re.compile(
    r"((?:FROM|JOIN)\s+)(" + "|".join(TABLES) + r")\b(?:\s+(?:AS\s+)?(?!(?:ON|JOIN|WHERE|GROUP|ORDER|LEFT|RIGHT|FULL|INNER|CROSS|SEMI|ANTI|UNION|INTERSECT|EXCEPT|LIMIT|HAVING|WINDOW)\b)([a-z]\w*))?"
)


def view(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    text = VIEWS[name]
    return run_sql(spark, sf_dir, text if isinstance(text, str) else text[0])
