"""Queries for the relational operators around the methods, each with plain SQL beside it."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from loopframe.sources.views import run_sql, sql_of, table, view

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def both(name: str, duck: str):
    def put(f):
        QUERIES[name], ORACLES[name] = f, duck
        return f

    return put


def _sql(name: str, text: str, duck: str | None = None) -> None:
    """One text for both engines where they agree."""
    QUERIES[name] = lambda spark, d, t=text: run_sql(spark, d, t)
    ORACLES[name] = duck or text


@both("scan_part_pruned", "SELECT p_partkey, p_size FROM part WHERE p_size > 40")
def _(spark, d):
    return table(spark, d, "part").filter("p_size > 40").select("p_partkey", "p_size")


@both("sink_roundtrip_orders", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_orderstatus = 'F'")
def _(spark, d):
    from loopframe.core.state import shared_dir
    from loopframe.sources.io import scan, sink

    path = f"{shared_dir(spark)}/orders-{uuid.uuid4().hex}"
    sink(table(spark, d, "orders").select("o_orderkey", "o_totalprice", "o_orderstatus"), path, partition_by=["o_orderstatus"])
    return scan(spark, path).filter("o_orderstatus = 'F'").select("o_orderkey", "o_totalprice")


@both("project_points_orders", f"SELECT id, x, round(y, 6) AS y FROM ({sql_of('points_orders')})")
def _(spark, d):
    return view(spark, d, "points_orders").select("id", "x", F.round("y", 6).alias("y"))


_sql(
    "filter_in_between_like",
    "SELECT p_partkey, p_brand, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_brand IN ('Brand#11', 'Brand#12', 'Brand#13') AND p_name LIKE '%a%' AND NOT (p_type IS NOT DISTINCT FROM NULL)",
)


def _join(name: str, left: str, right: str, on: tuple[str, str], how: str, cols: list[str], hint: str | None, duck: str) -> None:
    def run(spark, d):
        other = table(spark, d, right)
        joined = table(spark, d, left).join(other.hint(hint) if hint else other, F.col(on[0]) == F.col(on[1]), how)
        return joined.select(*cols)

    QUERIES[name], ORACLES[name] = run, duck


_join("join_inner_hash", "orders", "customer", ("o_custkey", "c_custkey"), "inner", ["o_orderkey", "c_name"], "shuffle_hash", "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey")
_join("join_inner_merge", "orders", "customer", ("o_custkey", "c_custkey"), "inner", ["o_orderkey", "c_mktsegment"], "merge", "SELECT o_orderkey, c_mktsegment FROM orders JOIN customer ON o_custkey = c_custkey")
_join("join_left", "customer", "orders", ("c_custkey", "o_custkey"), "left", ["c_custkey", "o_orderkey"], None, "SELECT c_custkey, o_orderkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey")
_join("join_right", "orders", "customer", ("o_custkey", "c_custkey"), "right", ["c_custkey", "o_orderkey"], None, "SELECT c_custkey, o_orderkey FROM orders RIGHT JOIN customer ON c_custkey = o_custkey")
_join("join_full", "nation", "supplier", ("n_nationkey", "s_nationkey"), "full", ["n_name", "s_suppkey"], None, "SELECT n_name, s_suppkey FROM nation FULL JOIN supplier ON n_nationkey = s_nationkey")
_join("join_semi_no_lines", "orders", "lineitem", ("o_orderkey", "l_orderkey"), "left_semi", ["o_orderkey"], None, "SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
_join("join_anti_empty_carts", "orders", "lineitem", ("o_orderkey", "l_orderkey"), "left_anti", ["o_orderkey"], None, "SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")


@both("join_cross_centres", f"WITH p AS ({sql_of('points_part')}) SELECT p.id, c.id AS cid, round((p.x - c.x) * (p.x - c.x) + (p.y - c.y) * (p.y - c.y), 6) AS d2 FROM p, (SELECT * FROM p ORDER BY id LIMIT 5) c")
def _(spark, d):
    p = view(spark, d, "points_part")
    c = p.orderBy("id").limit(5).select(F.col("id").alias("cid"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    d2 = (F.col("x") - F.col("cx")) * (F.col("x") - F.col("cx")) + (F.col("y") - F.col("cy")) * (F.col("y") - F.col("cy"))
    return p.crossJoin(F.broadcast(c)).select("id", "cid", F.round(d2, 6).alias("d2"))  # five rows


@both("join_theta_range", "SELECT a.p_partkey AS one, b.p_partkey AS other FROM part a JOIN part b ON a.p_size = b.p_size AND a.p_partkey < b.p_partkey AND abs(a.p_retailprice - b.p_retailprice) < 0.15")
def _(spark, d):
    rows = table(spark, d, "part").select("p_partkey", "p_size", "p_retailprice", F.floor(F.col("p_retailprice") / 0.15).alias("slot"))
    a = rows.select(F.col("p_partkey").alias("one"), "p_size", F.col("p_retailprice").alias("pa"), F.explode(F.array(F.col("slot") - 1, F.col("slot"), F.col("slot") + 1)).alias("slot"))
    b = rows.select(F.col("p_partkey").alias("other"), "p_size", F.col("p_retailprice").alias("pb"), "slot")
    return a.join(b, ["p_size", "slot"]).filter((F.col("one") < F.col("other")) & (F.abs(F.col("pa") - F.col("pb")) < 0.15)).select("one", "other")


@both("join_eps_grid", f"WITH p AS ({sql_of('points_part')}) SELECT a.id AS src, b.id AS dst FROM p a JOIN p b ON (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) < 1.5::DOUBLE * 1.5")
def _(spark, d):
    from loopframe.cluster.neighbours import epsilon_graph

    return epsilon_graph(view(spark, d, "points_part"), 1.5)


@both("join_interval_events", "SELECT a.event_id AS one, b.event_id AS other FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def _(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", "ts", F.timestamp_diff("SECOND", F.lit("2024-01-01").cast("timestamp_ntz"), "ts").alias("s"))
    slot = F.floor(F.col("s") / 600)
    a = e.select(F.col("event_id").alias("one"), "user_id", F.col("ts").alias("t1"), F.explode(F.array(slot, slot + 1)).alias("slot"))
    b = e.select(F.col("event_id").alias("other"), "user_id", F.col("ts").alias("t2"), slot.alias("slot"))
    inside = (F.col("t2") >= F.col("t1")) & (F.col("t2") <= F.col("t1") + F.expr("INTERVAL 10 MINUTES")) & (F.col("one") != F.col("other"))
    return a.join(b, ["user_id", "slot"]).filter(inside).select("one", "other")


@both("join_asof_prev_event", "SELECT event_id, coalesce(lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id), -1) AS previous FROM events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.coalesce(F.lag("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id")), F.lit(-1)).alias("previous"))


_sql("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_extendedprice), 4) AS price FROM lineitem GROUP BY l_returnflag, l_linestatus")
_sql("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
_sql("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 15")
_OC = "FROM orders JOIN customer ON o_custkey = c_custkey"
_sql("agg_rollup", f"SELECT c_mktsegment, o_orderstatus, count(*) AS n {_OC} GROUP BY ROLLUP (c_mktsegment, o_orderstatus)")
_sql("agg_cube", f"SELECT c_mktsegment, o_orderstatus, count(*) AS n {_OC} GROUP BY CUBE (c_mktsegment, o_orderstatus)")
_sql("agg_grouping_sets", f"SELECT c_mktsegment, o_orderpriority, count(*) AS n {_OC} GROUP BY GROUPING SETS ((c_mktsegment), (o_orderpriority), ())")


@both("agg_array_cart", "SELECT l_orderkey AS tid, array_to_string(list_sort(list(DISTINCT l_suppkey)), '-') AS items FROM lineitem GROUP BY l_orderkey")
def _(spark, d):
    from loopframe.rules.itemsets import baskets

    return baskets(view(spark, d, "sales_raw")).select("tid", F.concat_ws("-", F.transform("items", lambda x: x.cast("string"))).alias("items"))


_sql(
    "agg_min_by", "SELECT p_brand, min_by(p_partkey, struct(p_retailprice, p_partkey)) AS cheapest FROM part GROUP BY p_brand",
    "SELECT p_brand, arg_min(p_partkey, (p_retailprice, p_partkey)) AS cheapest FROM part GROUP BY p_brand",
)
_sql("agg_median", "SELECT event_type, round(median(value), 6) AS mid FROM events GROUP BY event_type")
_sql("agg_stddev", "SELECT p_size, round(stddev_samp(p_retailprice), 6) AS sd, round(var_pop(p_retailprice), 6) AS vp FROM part GROUP BY p_size")
QUERIES["agg_approx_distinct"] = lambda spark, d: table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))
_BY_BRAND = "OVER (PARTITION BY p_brand ORDER BY p_size{})"
_sql(
    "window_rank_family",
    f"SELECT p_partkey, CAST(rank() {_BY_BRAND.format('')} AS BIGINT) AS rk, CAST(dense_rank() {_BY_BRAND.format('')} AS BIGINT) AS dr, CAST(row_number() {_BY_BRAND.format(', p_partkey')} AS BIGINT) AS rn, CAST(ntile(4) {_BY_BRAND.format(', p_partkey')} AS BIGINT) AS nt FROM part",
)
_sql("window_lead_lag_edges", "SELECT event_id, coalesce(lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id), -1) AS next_user, coalesce(lag(user_id, 2) OVER (PARTITION BY event_type ORDER BY ts, event_id), -1) AS before_user FROM events")
_sql("window_running_frame", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS s FROM events")
_sql("window_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderkey RANGE BETWEEN 1000 PRECEDING AND 1000 FOLLOWING) AS n FROM orders")
_sql("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
_sql("topk_per_group", "SELECT o_orderkey, o_orderpriority FROM (SELECT o_orderkey, o_orderpriority, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) t WHERE rn <= 3")
for _n, _op in (("set_union", "UNION"), ("set_union_all", "UNION ALL"), ("set_intersect", "INTERSECT"), ("set_intersect_all", "INTERSECT ALL"), ("set_except", "EXCEPT"), ("set_except_all", "EXCEPT ALL")):
    _sql(_n, f"SELECT c_nationkey AS nation FROM customer WHERE c_acctbal > 5000 {_op} SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
_sql("subquery_scalar", "SELECT c_custkey FROM customer WHERE c_acctbal > (SELECT avg(c_acctbal) FROM customer)")
_sql("subquery_correlated_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 400000)")
_sql("subquery_in", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_orderstatus = 'P')")
_sql("fn_string_brand", "SELECT p_partkey, CAST(substring(p_brand, 7) AS INT) AS brand, upper(p_type) AS kind FROM part")
QUERIES["fn_regex_href"], ORACLES["fn_regex_href"] = (lambda spark, d: view(spark, d, "edges_pages")), sql_of("edges_pages")
_sql("fn_url_host", "SELECT page_id, parse_url(url, 'HOST') AS host, parse_url(url, 'PATH') AS path FROM pages", "SELECT page_id, regexp_extract(url, '//([^/:?#]+)', 1) AS host, regexp_extract(url, '//[^/?#]+([^?#]*)', 1) AS path FROM pages")
_sql(
    "fn_date_trunc_diff", "SELECT o_orderkey, date_format(date_trunc('MONTH', o_orderdate), 'yyyy-MM-dd') AS month, CAST(datediff(o_orderdate, DATE'1992-01-01') AS BIGINT) AS days FROM orders",
    "SELECT o_orderkey, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month, datediff('day', DATE '1992-01-01', o_orderdate)::BIGINT AS days FROM orders",
)
_sql("fn_math_distance", "SELECT p_partkey, round(sqrt(p_size * p_size + p_retailprice * p_retailprice), 6) AS norm, floor(p_retailprice / 1.5) AS cell, abs(p_size - 25) AS off FROM part", "SELECT p_partkey, round(sqrt(p_size * p_size + p_retailprice * p_retailprice), 6) AS norm, floor(p_retailprice / 1.5)::BIGINT AS cell, abs(p_size - 25) AS off FROM part")


@both("fn_array_suite", f"""WITH b AS (SELECT tid, list_sort(list(item)) AS items FROM ({sql_of('sales_brand')}) GROUP BY tid)
SELECT tid, array_to_string(list_append(items, 99), '-') AS grown, list_contains(items, 7) AS has7, len(list_intersect(items, [1, 2, 3, 4, 5]))::BIGINT AS low, items[-1] AS last FROM b""")
def _(spark, d):
    from loopframe.rules.itemsets import baskets

    b = baskets(view(spark, d, "sales_brand"))
    return b.select(
        "tid", F.concat_ws("-", F.transform(F.array_append("items", F.lit(99)), lambda x: x.cast("string"))).alias("grown"), F.array_contains("items", 7).alias("has7"),
        F.size(F.array_intersect("items", F.array(*[F.lit(k) for k in range(1, 6)]))).cast("long").alias("low"), F.element_at("items", -1).alias("last"),
    )


@both("fn_map_multiset", f"SELECT tid, string_agg(item || ':' || n, ' ' ORDER BY item) AS counts FROM (SELECT tid, item, count(*) AS n FROM ({sql_of('sales_raw')}) GROUP BY ALL) GROUP BY tid")
def _(spark, d):
    counts = view(spark, d, "sales_raw").groupBy("tid", "item").count().groupBy("tid").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("item", "count")))).alias("m"))
    return counts.select("tid", F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat_ws(":", e["key"].cast("string"), e["value"].cast("string"))), " ").alias("counts"))


_sql("fn_json_props", "SELECT event_id, json_object_keys(props) AS k FROM events", None)
QUERIES["fn_json_props"] = lambda spark, d: table(spark, d, "events").select("event_id", F.array_join(F.array_sort(F.json_object_keys("props")), ",").alias("k"))
ORACLES["fn_json_props"] = "SELECT event_id, array_to_string(list_sort(json_keys(props)), ',') AS k FROM events"


@both("udf_metric", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding::DOUBLE[], lambda x: x * x))), 5) AS norm FROM embeddings")
def _(spark, d):
    import numpy as np

    @F.pandas_udf("double")
    def norm(vectors: pd.Series) -> pd.Series:
        return vectors.map(lambda v: float(np.sqrt(np.square(np.asarray(v, dtype=float)).sum())))

    return table(spark, d, "embeddings").select("vec_id", F.round(norm("embedding"), 5).alias("norm"))


@both("udaf_centroid", "SELECT p_size, round(avg(p_retailprice), 6) AS centre FROM part GROUP BY p_size")
def _(spark, d):
    @F.pandas_udf("double")
    def mean(values: pd.Series) -> float:
        return float(values.mean())

    return table(spark, d, "part").groupBy("p_size").agg(F.round(mean("p_retailprice"), 6).alias("centre"))


@both("udtf_subsets", f"""WITH b AS (SELECT tid, list_sort(list(item)) AS items FROM ({sql_of('sales_event')}) GROUP BY tid)
SELECT tid, x.i || '-' || y.j AS pair FROM (SELECT tid, unnest(items) AS i FROM b) x JOIN (SELECT tid, unnest(items) AS j FROM b) y USING (tid) WHERE x.i < y.j""")
def _(spark, d):
    from pyspark.sql.functions import udtf

    from loopframe.rules.itemsets import baskets

    @udtf(returnType="tid string, pair string")
    class Pairs:
        def eval(self, tid: str, items: list):
            for k, a in enumerate(items):
                for b in items[k + 1 :]:
                    yield tid, f"{a}-{b}"

    baskets(view(spark, d, "sales_event")).createOrReplaceTempView("udtf_carts")
    spark.udtf.register("cart_pairs", Pairs)
    return spark.sql("SELECT p.tid, p.pair FROM udtf_carts c, LATERAL cart_pairs(c.tid, c.items) p")


def _stream(name: str, make, mode: str, shape, duck: str) -> None:
    def run(spark, d):
        from loopframe.streaming import replay

        return shape(replay.run(make(replay, replay.events(spark, d)), name, mode))

    QUERIES[name], ORACLES[name] = run, duck


_S = "date_format(window.start, 'yyyy-MM-dd HH:mm')"
_D = "strftime({}, '%Y-%m-%d %H:%M')"
_stream("stream_tumbling", lambda r, s: r.tumbling(s), "complete", lambda df: df.select(F.expr(_S).alias("start"), "event_type", "n"), f"SELECT {_D.format('date_trunc(' + chr(39) + 'hour' + chr(39) + ', ts)')} AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
_stream("stream_sliding", lambda r, s: r.sliding(s), "complete", lambda df: df.select(F.expr(_S).alias("start"), "n"), f"SELECT {_D.format('h')} AS start, count(*) AS n FROM (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS h FROM events) GROUP BY h")
_stream(
    "stream_session", lambda r, s: r.sessions(s), "complete", lambda df: df.select("user_id", F.expr("date_format(session_window.start, 'yyyy-MM-dd HH:mm')").alias("start"), "n"),
    f"SELECT user_id, {_D.format('min(ts)')} AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE > ts THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
)
_stream("stream_dedup", lambda r, s: r.deduplicated(s), "append", lambda df: df, "SELECT DISTINCT user_id, event_type FROM events")
_stream("stream_carts", lambda r, s: r.carts(s), "complete", lambda df: df.select(F.expr("date_format(window.start, 'yyyy-MM-dd')").alias("day"), "user_id", F.array_join("items", ",").alias("items")), "SELECT strftime(ts, '%Y-%m-%d') AS day, user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM events GROUP BY ALL")
_stream("stream_assign", lambda r, s: r.assigned(s, [(1, 10.0), (2, 50.0), (3, 200.0)]), "append", lambda df: df, "SELECT event_id, (CASE WHEN abs(value - 10) <= abs(value - 50) AND abs(value - 10) <= abs(value - 200) THEN 1 WHEN abs(value - 50) <= abs(value - 200) THEN 2 ELSE 3 END)::INT AS cid FROM events")

# In append mode a window is given once, when the watermark (ten minutes behind the last event) has passed its end.
_CLOSED = "(SELECT date_trunc('milliseconds', max(ts)) - INTERVAL 10 MINUTE FROM events)"
_stream("stream_tumbling_append", lambda r, s: r.tumbling(s), "append", lambda df: df.select(F.expr(_S).alias("start"), "event_type", "n"), f"SELECT {_D.format('h')} AS start, event_type, count(*) AS n FROM (SELECT *, date_trunc('hour', ts) AS h FROM events) WHERE h + INTERVAL 1 HOUR <= {_CLOSED} GROUP BY h, event_type")
_stream("stream_sliding_append", lambda r, s: r.sliding(s), "append", lambda df: df.select(F.expr(_S).alias("start"), "n"), f"SELECT {_D.format('h')} AS start, count(*) AS n FROM (SELECT unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS h FROM events) WHERE h + INTERVAL 2 HOUR <= {_CLOSED} GROUP BY h")
_stream(
    "stream_session_append", lambda r, s: r.sessions(s), "append", lambda df: df.select("user_id", F.expr("date_format(session_window.start, 'yyyy-MM-dd HH:mm')").alias("start"), "n"),
    f"SELECT user_id, {_D.format('min(ts)')} AS start, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE > ts THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s HAVING max(ts) + INTERVAL 30 MINUTE <= {_CLOSED}",
)
_stream("stream_carts_append", lambda r, s: r.carts(s), "append", lambda df: df.select(F.expr("date_format(window.start, 'yyyy-MM-dd')").alias("day"), "user_id", F.array_join("items", ",").alias("items")), f"SELECT strftime(d, '%Y-%m-%d') AS day, user_id, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM (SELECT *, date_trunc('day', ts) AS d FROM events) WHERE d + INTERVAL 1 DAY <= {_CLOSED} GROUP BY d, user_id")
