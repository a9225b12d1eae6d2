"""Relational operators and scalar functions around the graph methods, over the given tables."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopreach.functions import reach
from hopreach.shipping import ship

Query = Callable[[SparkSession, str], DataFrame]
_all: dict[str, tuple[Query, str | None]] = {}


def _entry(sql: str | None):
    def put(run: Query) -> Query:
        _all[run.__name__] = (run, sql)
        return run

    return put


def _t(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


@_entry("SELECT l_orderkey, l_partkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 45")
def rel_scan_filter(s, d):
    return _t(s, d, "lineitem").where("l_returnflag = 'R' and l_quantity >= 45").select("l_orderkey", "l_partkey")


@_entry("SELECT c_custkey * 2 AS double_key, c_name AS name, c_custkey::VARCHAR AS k FROM customer")
def rel_projection(s, d):
    return _t(s, d, "customer").select((F.col("c_custkey") * 2).alias("double_key"), F.col("c_name").alias("name"), F.col("c_custkey").cast("string").alias("k"))


@_entry("SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9) AND p_retailprice BETWEEN 900 AND 1500 AND p_name LIKE '%1%' AND p_brand IS NOT NULL")
def rel_filter_forms(s, d):
    return _t(s, d, "part").where(F.col("p_size").isin(1, 5, 9) & F.col("p_retailprice").between(900, 1500) & F.col("p_name").like("%1%") & ~F.col("p_brand").eqNullSafe(None)).select("p_partkey")


@_entry("SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def rel_join_inner_broadcast(s, d):
    # nation is a fixed table of 25 rows
    return _t(s, d, "customer").join(F.broadcast(_t(s, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@_entry("SELECT o_orderkey, count(l_partkey) AS n FROM orders LEFT JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def rel_join_left_outer(s, d):
    return _t(s, d, "orders").join(_t(s, d, "lineitem"), F.col("l_orderkey") == F.col("o_orderkey"), "left").groupBy("o_orderkey").agg(F.count("l_partkey").alias("n"))


@_entry("SELECT coalesce(a.k, b.k) AS k, a.n AS bought, b.n AS sold FROM (SELECT l_partkey AS k, count(*) AS n FROM lineitem WHERE l_returnflag = 'A' GROUP BY 1) a FULL JOIN (SELECT l_partkey AS k, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1) b ON a.k = b.k")
def rel_join_full_outer(s, d):
    def of(flag, name):
        return _t(s, d, "lineitem").where(F.col("l_returnflag") == flag).groupBy(F.col("l_partkey").alias("k")).agg(F.count("*").alias(name))

    return of("A", "bought").join(of("R", "sold"), "k", "full")


@_entry("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F')")
def rel_join_left_semi(s, d):
    return _t(s, d, "customer").join(_t(s, d, "orders").where("o_orderstatus = 'F'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").select("c_custkey")


@_entry("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def rel_join_left_anti(s, d):
    return _t(s, d, "customer").join(_t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@_entry("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def rel_join_interval(s, d):
    e = _t(s, d, "events").select("event_id", "user_id", "ts")
    a, b = e.toDF("a", "user_id", "ta"), e.toDF("b", "user_id", "tb")
    return a.join(b, "user_id").where((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("interval 1 hour"))).select("a", "b")


@_entry("SELECT o_orderkey, (SELECT max(event_id) FROM events e WHERE e.user_id = o.o_custkey AND e.ts = (SELECT max(ts) FROM events x WHERE x.user_id = o.o_custkey AND x.ts <= o.o_orderdate)) AS event_id FROM orders o")
def rel_join_as_of(s, d):
    """Latest event of the user at or before each order: one sorted pass per key, no pairs."""
    o = _t(s, d, "orders").select(F.col("o_custkey").alias("k"), F.col("o_orderdate").cast("timestamp").alias("t"), F.lit(1).alias("side"), "o_orderkey", F.lit(None).cast("long").alias("event_id"))
    e = _t(s, d, "events").select(F.col("user_id").alias("k"), F.col("ts").cast("timestamp").alias("t"), F.lit(0).alias("side"), F.lit(None).cast("long").alias("o_orderkey"), "event_id")
    before = Window.partitionBy("k").orderBy("t", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return o.union(e).withColumn("event_id", F.last("event_id", ignorenulls=True).over(before)).where("side = 1").select("o_orderkey", "event_id")


@_entry("SELECT a.o_orderkey AS a, b.o_orderkey AS b FROM orders a JOIN orders b ON b.o_orderkey BETWEEN a.o_orderkey + 1 AND a.o_orderkey + 2")
def rel_join_range(s, d):
    """A pure range join: an equi-join on buckets as wide as the range, each row in the two it may meet."""
    k = _t(s, d, "orders").select("o_orderkey")
    a = k.select(F.col("o_orderkey").alias("a"), F.explode(F.array(F.expr("o_orderkey div 4"), F.expr("o_orderkey div 4 + 1"))).alias("cell"))
    b = k.select(F.col("o_orderkey").alias("b"), F.expr("o_orderkey div 4").alias("cell"))
    return a.join(b, "cell").where((F.col("b") > F.col("a")) & (F.col("b") <= F.col("a") + 2)).select("a", "b")


@_entry("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def rel_join_self(s, d):
    n = _t(s, d, "nation").select("n_nationkey", "n_regionkey")
    return n.toDF("a", "r").join(n.toDF("b", "r"), "r").where("a < b").select("a", "b")


@_entry("SELECT l_returnflag, count(*) AS n, sum(l_linenumber) AS total, min(l_quantity) AS low, max(l_quantity) AS high, bool_or(l_quantity > 49) AS some, bool_and(l_quantity > 0) AS every_one, count(*) FILTER (l_quantity > 25) AS large FROM lineitem GROUP BY l_returnflag")
def rel_aggregate(s, d):
    q = F.col("l_quantity")
    return _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.count("*").alias("n"), F.sum("l_linenumber").alias("total"), F.min(q).alias("low"), F.max(q).alias("high"), F.bool_or(q > 49).alias("some"), F.bool_and(q > 0).alias("every_one"), F.count_if(q > 25).alias("large"))


@_entry("SELECT user_id, count(DISTINCT event_type) AS kinds, arg_max(event_id, (ts, event_id)) AS last_event FROM events GROUP BY user_id")
def rel_aggregate_distinct_max_by(s, d):
    return _t(s, d, "events").groupBy("user_id").agg(F.countDistinct("event_type").alias("kinds"), F.max_by("event_id", F.struct("ts", "event_id")).alias("last_event"))


@_entry("SELECT o_custkey, array_to_string(list_sort(list(DISTINCT o_orderpriority)), ';') AS kinds FROM orders GROUP BY o_custkey")
def rel_collect(s, d):
    return _t(s, d, "orders").groupBy("o_custkey").agg(F.array_join(F.sort_array(F.collect_set("o_orderpriority")), ";").alias("kinds"))


@_entry("SELECT user_id, quantile_cont(event_id, 0.5) AS median_id FROM events GROUP BY user_id")
def rel_percentile(s, d):
    return _t(s, d, "events").groupBy("user_id").agg(F.percentile("event_id", 0.5).alias("median_id"))


@_entry("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rel_rollup(s, d):
    return _t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_entry("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def rel_cube(s, d):
    return _t(s, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_entry("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def rel_grouping_sets(s, d):
    return _t(s, d, "lineitem").groupingSets([("l_returnflag",), ("l_linestatus",)], "l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@_entry("SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY l_returnflag")
def rel_pivot(s, d):
    return _t(s, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("F"), F.coalesce("O", F.lit(0)).alias("O"))


@_entry("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) >= 12")
def rel_having(s, d):
    return _t(s, d, "orders").groupBy("o_custkey").agg(F.count("*").alias("n")).where("n >= 12")


@_entry("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, ntile(3) OVER w AS third, lag(o_orderkey) OVER w AS before FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)")
def rel_window_rank(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")
    return _t(s, d, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.ntile(3).over(w).alias("third"), F.lag("o_orderkey").over(w).alias("before"))


@_entry("SELECT event_id, sum(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)::BIGINT AS running, count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 50 PRECEDING AND CURRENT ROW) AS near FROM events")
def rel_window_frames(s, d):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    near = Window.partitionBy("user_id").orderBy("event_id").rangeBetween(-50, 0)
    return _t(s, d, "events").select("event_id", F.sum("event_id").over(rows).alias("running"), F.count("*").over(near).alias("near"))


@_entry("SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey ORDER BY n DESC, l_partkey LIMIT 10 OFFSET 2")
def rel_top_k(s, d):
    return _t(s, d, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "l_partkey").offset(2).limit(10)


@_entry("(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL (SELECT c_nationkey FROM customer EXCEPT SELECT s_nationkey FROM supplier)")
def rel_set_operations(s, d):
    c, p = _t(s, d, "customer").select(F.col("c_nationkey").alias("k")), _t(s, d, "supplier").select(F.col("s_nationkey").alias("k"))
    return c.intersect(p).unionByName(c.subtract(p))


@_entry("SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders i WHERE i.o_custkey = o.o_custkey) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)")
def rel_subqueries(s, d):
    _t(s, d, "orders").createOrReplaceTempView("hopreach_orders")
    _t(s, d, "customer").createOrReplaceTempView("hopreach_customer")
    return s.sql("SELECT o_orderkey FROM hopreach_orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM hopreach_orders i WHERE i.o_custkey = o.o_custkey) AND o_custkey IN (SELECT c_custkey FROM hopreach_customer WHERE c_acctbal > 0)")


@_entry("WITH RECURSIVE r(k, depth) AS (SELECT n_nationkey, 0 FROM nation WHERE n_nationkey < 3 UNION ALL SELECT k + 5, depth + 1 FROM r WHERE depth < 3) SELECT k, depth FROM r")
def rel_recursive_cte(s, d):
    _t(s, d, "nation").createOrReplaceTempView("hopreach_nation")
    return s.sql("WITH RECURSIVE r(k, depth) AS (SELECT n_nationkey, 0 FROM hopreach_nation WHERE n_nationkey < 3 UNION ALL SELECT k + 5, depth + 1 FROM r WHERE depth < 3) SELECT k, depth FROM r")


@_entry("SELECT c_custkey FROM customer WHERE c_custkey * 7919 % 10 < 3")
def rel_hash_sample(s, d):
    return _t(s, d, "customer").where("c_custkey * 7919 % 10 < 3").select("c_custkey")


@_entry("SELECT doc_id, coalesce(quality, -1) AS quality, nullif(toxic, 0) AS toxic FROM documents LEFT JOIN labels USING (doc_id)")
def rel_nulls(s, d):
    return _t(s, d, "documents").select("doc_id").join(_t(s, d, "labels"), "doc_id", "left").select("doc_id", F.coalesce("quality", F.lit(-1)).alias("quality"), F.nullif("toxic", F.lit(0)).alias("toxic"))


@_entry("SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/]+)', 1)) AS host, lpad(page_id::VARCHAR, 8, '0') AS padded, len(regexp_extract_all(html, 'href=')) AS links FROM pages")
def fn_string(s, d):
    return _t(s, d, "pages").select("page_id", F.lower(F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)).alias("host"), F.lpad(F.col("page_id").cast("string"), 8, "0").alias("padded"), F.size(F.regexp_extract_all("html", F.lit("href="), 0)).cast("long").alias("links"))


@_entry("SELECT o_orderkey, year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, epoch(o_orderdate)::BIGINT AS secs FROM orders")
def fn_date(s, d):
    return _t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.unix_timestamp(F.col("o_orderdate").cast("timestamp")).alias("secs"))


@_entry("SELECT p_partkey, p_partkey // 7 AS d, p_partkey % 7 AS r, greatest(p_size, 10) AS g, floor(sqrt(p_partkey))::BIGINT AS root FROM part")
def fn_math(s, d):
    return _t(s, d, "part").select("p_partkey", F.expr("p_partkey div 7").alias("d"), F.pmod("p_partkey", F.lit(7)).alias("r"), F.greatest("p_size", F.lit(10)).alias("g"), F.floor(F.sqrt("p_partkey")).alias("root"))


@_entry("SELECT c_custkey, md5(c_name) AS h FROM customer")
def fn_hash(s, d):
    return _t(s, d, "customer").select("c_custkey", F.md5("c_name").alias("h"))


@_entry("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::INTEGER AS positive, list_max(embedding) AS high, embedding[1] AS head FROM embeddings")
def fn_array(s, d):
    return _t(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_max("embedding").alias("high"), F.element_at("embedding", 1).alias("head"))


@_entry("SELECT event_id, json_extract_string(props, '$.k')::INTEGER AS k FROM events")
def fn_json(s, d):
    return _t(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@_entry("SELECT event_type, n FROM (SELECT event_type, count(*) AS n FROM events GROUP BY event_type)")
def fn_map(s, d):
    counted = _t(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"))
    return counted.agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m")).select(F.explode("m").alias("event_type", "n"))


@_entry("SELECT doc_id, CASE WHEN n_chars < 100 THEN 'short' WHEN n_chars < 2000 THEN 'middle' ELSE 'long' END AS kind FROM documents")
def fn_conditional(s, d):
    return _t(s, d, "documents").select("doc_id", F.when(F.col("n_chars") < 100, "short").when(F.col("n_chars") < 2000, "middle").otherwise("long").alias("kind"))


def _pairs(s: SparkSession, d: str) -> DataFrame:
    """Two small numbers for each end of a pair, taken from the items."""
    i = _t(s, d, "lineitem").select(F.col("l_orderkey").alias("id"), "l_linenumber", "l_partkey", "l_suppkey")
    return i.select("id", F.col("l_linenumber").alias("line"), (F.col("l_partkey") % 7).alias("a"), (F.col("l_suppkey") % 5).alias("b"), (F.col("l_partkey") * 3 % 11).alias("c"), (F.col("l_suppkey") * 5 % 13).alias("d"))


_PAIRS = "(SELECT l_orderkey AS id, l_linenumber AS line, l_partkey % 7 AS a, l_suppkey % 5 AS b, l_partkey * 3 % 11 AS c, l_suppkey * 5 % 13 AS d FROM lineitem)"


@_entry(f"SELECT id, line, a > c OR b > d AS x FROM {_PAIRS}")
def sqlfn_order_excludes(s, d):
    reach.register(s)
    return _pairs(s, d).select("id", "line", F.expr("order_excludes(a, b, c, d)").alias("x"))


@_entry(f"SELECT id, line, c > a AND c < a + b AS x FROM {_PAIRS}")
def sqlfn_interval_contains(s, d):
    reach.register(s)
    return _pairs(s, d).select("id", "line", F.expr("interval_contains(a, a + b, c)").alias("x"))


@_entry(f"SELECT id, line, c - a > b AS x FROM {_PAIRS}")
def sqlfn_level_excludes(s, d):
    reach.register(s)
    return _pairs(s, d).select("id", "line", F.expr("level_excludes(int(a), int(c), int(b))").alias("x"))


@_entry(f"SELECT id, line, a >= b AS x FROM {_PAIRS}")
def sqlfn_gap_excludes(s, d):
    reach.register(s)
    return _pairs(s, d).select("id", "line", F.expr("gap_excludes(int(a), int(b))").alias("x"))


@_entry("SELECT l_returnflag, count(DISTINCT l_partkey) AS exact, true AS near FROM lineitem GROUP BY l_returnflag")
def rel_approx_distinct(s, d):
    """Exact counts, and whether the sketch is within four of its standard errors."""
    both = _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("exact"), F.approx_count_distinct("l_partkey", 0.02).alias("sketch"))
    return both.select("l_returnflag", "exact", (F.abs(F.col("sketch") - F.col("exact")) <= 0.08 * F.col("exact")).alias("near"))


@_entry("SELECT l_returnflag, quantile_disc(l_quantity, 0.25) AS q1, quantile_disc(l_quantity, 0.5) AS q2 FROM lineitem GROUP BY l_returnflag")
def rel_percentile_approx(s, d):
    parts = F.percentile_approx("l_quantity", [0.25, 0.5], 100_000)
    return _t(s, d, "lineitem").groupBy("l_returnflag").agg(parts.alias("q")).select("l_returnflag", F.col("q")[0].alias("q1"), F.col("q")[1].alias("q2"))


@_entry("SELECT c_custkey, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal)")
def rel_window_distribution(s, d):
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal")
    return _t(s, d, "customer").select("c_custkey", F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"))


@_entry("SELECT 'both' AS kind, l_quantity::BIGINT AS q FROM (SELECT l_quantity FROM lineitem WHERE l_returnflag = 'R' INTERSECT ALL SELECT l_quantity FROM lineitem WHERE l_returnflag = 'A') UNION ALL SELECT 'first', l_quantity::BIGINT FROM (SELECT l_quantity FROM lineitem WHERE l_returnflag = 'R' EXCEPT ALL SELECT l_quantity FROM lineitem WHERE l_returnflag = 'A')")
def rel_set_operations_all(s, d):
    items = _t(s, d, "lineitem")
    returned, accepted = (items.where(F.col("l_returnflag") == f).select(F.col("l_quantity").cast("long").alias("q")) for f in "RA")
    return returned.intersectAll(accepted).select(F.lit("both").alias("kind"), "q").union(returned.exceptAll(accepted).select(F.lit("first"), "q"))


@_entry("SELECT o_orderkey, (rank() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1)::INTEGER AS at FROM orders")
def udf_lower_bound(s, d):
    """Place of an order in the sorted array of its customer's orders by binary search, in
    Arrow batches."""
    ship(s)

    @F.pandas_udf("int")
    def lower_bound(occ: pd.Series, tin: pd.Series) -> pd.Series:
        import numpy as np

        return pd.Series([int(np.searchsorted(a, t)) for a, t in zip(occ, tin, strict=True)], dtype="int32")

    orders = _t(s, d, "orders").select("o_custkey", "o_orderkey")
    lists = orders.groupBy("o_custkey").agg(F.array_sort(F.collect_list("o_orderkey")).alias("occ"))
    return orders.join(lists, "o_custkey").select("o_orderkey", lower_bound("occ", "o_orderkey").alias("at"))


@_entry("SELECT l_returnflag, round(exp(avg(ln(l_quantity))), 6) AS geometric_mean FROM lineitem GROUP BY l_returnflag")
def udaf_geometric_mean(s, d):
    return _t(s, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.exp(F.avg(F.ln("l_quantity"))), 6).alias("geometric_mean"))


def queries() -> dict[str, Query]:
    return {name: run for name, (run, _) in _all.items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all.items() if sql}
