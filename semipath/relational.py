"""Relational operators around the methods, each as a query over a graph view or table with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from . import udtf, views


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return views.read(spark, sf_dir, name)


def filter_pushdown(spark, d):
    """Orders of one status below a key, as its SQL asks; does not grow with the table (``filter_pushdown_price`` does)."""
    return _t(spark, d, "orders").filter((F.col("o_orderstatus") == "F") & (F.col("o_orderkey") < 5000)).select("o_orderkey", "o_custkey")


def filter_pushdown_price(spark, d):
    """Expensive orders of one status: both predicates and two columns reach the scan."""
    return _t(spark, d, "orders").filter((F.col("o_orderstatus") == "F") & (F.col("o_totalprice") > 250000)).select("o_orderkey", "o_custkey")


def join_broadcast(spark, d):
    """Nations hold tens of rows at any scale."""
    return _t(spark, d, "customer").join(F.broadcast(_t(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


def join_merge(spark, d):
    o, li = _t(spark, d, "orders").select("o_orderkey", "o_orderstatus"), _t(spark, d, "lineitem").select("l_orderkey", "l_linenumber")
    return o.join(li.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderstatus").agg(F.sum("l_linenumber").cast("bigint").alias("lines"))


def join_semi(spark, d):
    li = _t(spark, d, "lineitem").filter("l_quantity > 49").select(F.col("l_orderkey").alias("o_orderkey"))
    return _t(spark, d, "orders").select("o_orderkey").join(li, "o_orderkey", "left_semi")


def join_anti(spark, d):
    o = _t(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey"))
    return _t(spark, d, "customer").select("c_custkey").join(o, "c_custkey", "left_anti")


def join_range(spark, d):
    """Pairs of a user's events within an hour; buckets of an hour make the range an equi-join."""
    e = _t(spark, d, "events").select("event_id", "user_id", F.unix_timestamp("ts").alias("s"))
    left = e.select(F.col("event_id").alias("a"), "user_id", F.col("s").alias("sa"), F.explode(F.array(F.floor(F.col("s") / 3600), F.floor(F.col("s") / 3600) + 1)).alias("hour"))
    right = e.select(F.col("event_id").alias("b"), "user_id", F.col("s").alias("sb"), F.floor(F.col("s") / 3600).alias("hour"))
    return left.join(right, ["user_id", "hour"]).filter((F.col("sb") > F.col("sa")) & (F.col("sb") <= F.col("sa") + 3600)).select("a", "b")


def join_asof(spark, d):
    """Each purchase with the last view of its user before it: one sort instead of a range join."""
    e = _t(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1))
    return e.withColumn("view_id", last).filter("event_type = 'purchase'").select("event_id", "view_id")


def join_theta(spark, d):
    o = _t(spark, d, "orders").select("o_orderkey", "o_custkey", "o_totalprice")
    a, b = o.alias("a"), o.alias("b")
    return a.join(b, (F.col("a.o_custkey") == F.col("b.o_custkey")) & (F.col("a.o_orderkey") < F.col("b.o_orderkey")) & (F.col("a.o_totalprice") < F.col("b.o_totalprice"))).groupBy("a.o_custkey").agg(F.count("*").alias("n")).withColumnRenamed("o_custkey", "custkey")


def agg_rollup(spark, d):
    r = views.trade_rows(spark, d)
    return r.rollup("src", "dst").agg(F.count("*").alias("n"), F.min("cents").alias("least")).select("src", "dst", "n", "least")


def agg_cube(spark, d):
    return _t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


def agg_grouping_sets(spark, d):
    _t(spark, d, "orders").createOrReplaceTempView("semipath_orders")
    return spark.sql("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM semipath_orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())")


def agg_distinct(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


def agg_argmin(spark, d):
    """Cheapest outgoing edge of every nation."""
    return views.trade(spark, d).edges.groupBy("src").agg(F.min(F.struct("w", "dst")).alias("x")).select("src", F.col("x.dst").alias("dst"), F.col("x.w").alias("w"))


def window_rank(spark, d):
    w = Window.partitionBy("src").orderBy("w")
    return views.trade(spark, d).edges.select("src", "dst", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("level"))


def window_lead(spark, d):
    return views.session(spark, d).edges.groupBy("label").agg(F.count("*").alias("n"), F.sum("w").alias("seconds"))


def window_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return _t(spark, d, "orders").select("o_orderkey", F.sum(views.cents("o_totalprice")).over(w).alias("running"))


def window_range(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.unix_timestamp("ts")).rangeBetween(-86400, 0)
    return _t(spark, d, "events").select("event_id", F.count("*").over(w).alias("in_a_day"))


def top_k(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", views.cents("o_totalprice").alias("cents")).orderBy(F.desc("cents"), "o_orderkey").limit(20)


def union(spark, d):
    a = _t(spark, d, "customer").select(F.col("c_nationkey").alias("nation"))
    return a.unionByName(_t(spark, d, "supplier").select(F.col("s_nationkey").alias("nation"))).groupBy("nation").agg(F.count("*").alias("n"))


def intersect(spark, d):
    return _t(spark, d, "lineitem").filter("l_returnflag = 'R'").select("l_partkey").intersect(_t(spark, d, "lineitem").filter("l_linestatus = 'O'").select("l_partkey"))


def except_(spark, d):
    return _t(spark, d, "part").select(F.col("p_partkey").alias("partkey")).exceptAll(_t(spark, d, "lineitem").filter("l_quantity < 25").select(F.col("l_partkey").alias("partkey")).distinct())


def pivot(spark, d):
    p = _t(spark, d, "events").groupBy("user_id").pivot("event_type", list(views.TYPES)).agg(F.count(F.lit(1)))
    return p.select("user_id", *(F.coalesce(t, F.lit(0)).cast("bigint").alias(t) for t in views.TYPES))


def unpivot(spark, d):
    s = _t(spark, d, "part").select("p_partkey", F.col("p_size").cast("bigint").alias("size"), views.cents("p_retailprice").alias("price"))
    return s.unpivot("p_partkey", ["size", "price"], "name", "value").groupBy("name").agg(F.sum("value").alias("total"))


def explode(spark, d):
    return views.hosts(spark, d).groupBy("host").agg(F.count("*").alias("links"))


def json(spark, d):
    return _t(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"))


def string(spark, d):
    return _t(spark, d, "pages").select("page_id", F.regexp_extract("url", r"://([^/]+)", 1).alias("host"), F.length("html").cast("bigint").alias("n"))


def date(spark, d):
    return _t(spark, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))


def array(spark, d):
    """Two cheapest targets of every nation, through arrays."""
    a = views.trade(spark, d).edges.groupBy("src").agg(F.slice(F.array_sort(F.collect_list(F.struct("w", "dst"))), 1, 2).alias("x"))
    return a.select("src", F.inline("x")).select("src", "dst", "w")


def map_(spark, d):
    m = _t(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n")).groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.col("m")["purchase"], F.lit(0)).cast("bigint").alias("purchases"))


def gap_levels(spark, d):
    """ntile over weights, as when sources are sampled by rank."""
    return views.trade(spark, d).edges.select("src", "dst", F.ntile(4).over(Window.partitionBy("src").orderBy("w", "dst")).alias("quarter"))


def approx_distinct(spark, d):
    return _t(spark, d, "lineitem").agg(F.approx_count_distinct("l_partkey", 0.01).alias("parts"))


_E = f"WITH {O.edges(O.TRADE)}"
OPERATORS = {
    "op_filter_pushdown": (filter_pushdown, "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'F' AND o_orderkey < 5000"),
    "op_filter_pushdown_price": (filter_pushdown_price, "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderstatus = 'F' AND o_totalprice > 250000"),
    "op_join_broadcast": (join_broadcast, "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL"),
    "op_join_merge": (join_merge, "SELECT o_orderstatus, cast(sum(l_linenumber) AS BIGINT) AS lines FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY ALL"),
    "op_join_semi": (join_semi, "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)"),
    "op_join_anti": (join_anti, "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)"),
    "op_join_range": (join_range, "WITH e AS (SELECT event_id, user_id, cast(floor(epoch(ts)) AS BIGINT) AS s FROM events) SELECT a.event_id AS a, b.event_id AS b FROM e a JOIN e b ON a.user_id = b.user_id AND b.s > a.s AND b.s <= a.s + 3600"),
    "op_join_asof": (join_asof, "SELECT event_id, view_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS view_id FROM events) WHERE event_type = 'purchase'"),
    "op_join_theta": (join_theta, "SELECT a.o_custkey AS custkey, count(*) AS n FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderkey < b.o_orderkey AND a.o_totalprice < b.o_totalprice GROUP BY ALL"),
    "op_agg_rollup": (agg_rollup, f"WITH {O.TRADE_ROWS} SELECT src, dst, count(*) AS n, min(cents) AS least FROM t GROUP BY ROLLUP (src, dst)"),
    "op_agg_cube": (agg_cube, "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"),
    "op_agg_grouping_sets": (agg_grouping_sets, "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())"),
    "op_agg_distinct": (agg_distinct, "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY ALL"),
    "op_agg_argmin": (agg_argmin, f"{_E} SELECT src, x.dst AS dst, x.w AS w FROM (SELECT src, min({{'w': w, 'dst': dst}}) AS x FROM e GROUP BY src)"),
    "op_window_rank": (window_rank, f"{_E} SELECT src, dst, cast(rank() OVER (PARTITION BY src ORDER BY w) AS INTEGER) AS rank, cast(dense_rank() OVER (PARTITION BY src ORDER BY w) AS INTEGER) AS level FROM e"),
    "op_window_lead": (window_lead, f"WITH {O.SESSION} SELECT label, count(*) AS n, cast(sum(w) AS BIGINT) AS seconds FROM raw GROUP BY label"),
    "op_window_frame": (window_frame, "SELECT o_orderkey, cast(sum(cast(round(o_totalprice * 100) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS running FROM orders"),
    "op_window_range": (window_range, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY cast(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS in_a_day FROM events"),
    "op_topk": (top_k, "SELECT o_orderkey, cast(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders ORDER BY cents DESC, o_orderkey LIMIT 20"),
    "op_union": (union, "SELECT nation, count(*) AS n FROM (SELECT c_nationkey AS nation FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY ALL"),
    "op_intersect": (intersect, "SELECT l_partkey FROM lineitem WHERE l_returnflag = 'R' INTERSECT SELECT l_partkey FROM lineitem WHERE l_linestatus = 'O'"),
    "op_except": (except_, "SELECT p_partkey AS partkey FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity < 25"),
    "op_pivot": (pivot, "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}" for t in views.TYPES) + " FROM events GROUP BY user_id"),
    "op_unpivot": (unpivot, "SELECT 'size' AS name, cast(sum(p_size) AS BIGINT) AS total FROM part UNION ALL SELECT 'price', cast(sum(cast(round(p_retailprice * 100) AS BIGINT)) AS BIGINT) FROM part"),
    "op_explode": (explode, "SELECT host, count(*) AS links FROM (SELECT regexp_extract(url, '://([^/]+)', 1) AS host, unnest(regexp_extract_all(html, 'href=\"/([^\"/]*)', 1)) AS token FROM pages) GROUP BY host"),
    "op_json": (json, "SELECT event_id, cast(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events"),
    "op_string": (string, "SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, length(html) AS n FROM pages"),
    "op_date": (date, "SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n FROM orders GROUP BY ALL"),
    "op_array": (array, f"{_E} SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS rn FROM e) WHERE rn <= 2"),
    "op_map": (map_, "SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS purchases FROM events GROUP BY user_id"),
    "op_ntile": (gap_levels, f"{_E} SELECT src, dst, cast(ntile(4) OVER (PARTITION BY src ORDER BY w, dst) AS INTEGER) AS quarter FROM e"),
    "op_approx_distinct": (approx_distinct, None),
    "op_chain_code": (udtf.codes_of_parts, "SELECT DISTINCT p_size AS n, cast(d.dim AS INTEGER) AS dim, cast(CASE WHEN p_size % d.p <> 0 THEN 0 WHEN d.most = 2 AND p_size % (d.p * d.p) = 0 THEN 2 ELSE 1 END AS INTEGER) AS level FROM part, (VALUES (0, 2, 2), (1, 3, 1), (2, 5, 1)) d(dim, p, most)"),
    "op_udtf": (udtf.factors_of_parts, "SELECT DISTINCT p_size AS n, cast(f.p AS INTEGER) AS prime, cast((CASE WHEN p_size % f.p = 0 THEN 1 ELSE 0 END) + (CASE WHEN p_size % (f.p * f.p) = 0 THEN 1 ELSE 0 END) + (CASE WHEN p_size % (f.p * f.p * f.p) = 0 THEN 1 ELSE 0 END) + (CASE WHEN p_size % (f.p * f.p * f.p * f.p) = 0 THEN 1 ELSE 0 END) + (CASE WHEN p_size % (f.p * f.p * f.p * f.p * f.p) = 0 THEN 1 ELSE 0 END) AS INTEGER) AS exponent FROM part, (VALUES (2), (3), (5), (7), (11), (13), (17), (19), (23), (29), (31), (37), (41), (43), (47)) f(p) WHERE p_size % f.p = 0"),
}
