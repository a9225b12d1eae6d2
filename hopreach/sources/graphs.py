"""Graphs derived from the relational, event, vector, web and conversation tables.

Each builder returns raw edges (src, dst) of keys; :func:`build` turns them into a
:class:`~hopreach.operators.graph.Graph` whose vertices are numbered by ascending key.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopreach.operators.graph import Graph, encode_vertices, normalize_edges
from hopreach.operators.nearest import nearest


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _next(df: DataFrame, by: list[str], order: list[str], key: str) -> DataFrame:
    """``df`` with src = key and dst = key of the next row of the same ``by``."""
    window = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns({"src": F.col(key), "dst": F.lead(key).over(window)}).where("dst is not null")


def customer_handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = _read(spark, sf_dir, "orders").select("o_custkey", "o_orderpriority", "o_orderdate", "o_orderkey", "o_orderstatus")
    return _next(orders, ["o_orderpriority"], ["o_orderdate", "o_orderkey"], "o_custkey").where("o_orderstatus = 'F'").select("src", "dst")


_ITEM_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate", "l_returnflag", "l_linestatus"]


def copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _next(_read(spark, sf_dir, "lineitem"), ["l_orderkey"], _ITEM_ORDER, "l_partkey").select("src", "dst")


def copurchase_sparse(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _next(_read(spark, sf_dir, "lineitem"), ["l_orderkey"], _ITEM_ORDER, "l_partkey").where("l_returnflag = 'R' and l_quantity >= 35").select("src", "dst")


def _key(letter: str, column: str) -> F.Column:
    return F.concat(F.lit(letter), F.col(column).cast("string"))


def trade_hub(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = _read(spark, sf_dir, "lineitem").select("l_partkey", "l_suppkey", "l_returnflag")
    part, supp = _key("p", "l_partkey"), _key("s", "l_suppkey")
    there = items.where("l_returnflag = 'A'").select(part.alias("src"), supp.alias("dst"))
    return there.union(items.where("l_returnflag = 'R'").select(supp.alias("src"), part.alias("dst")))


def supply_dag(spark: SparkSession, sf_dir: str) -> DataFrame:
    items = _read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey")
    orders = _read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    buys = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(_key("c", "o_custkey").alias("src"), _key("p", "l_partkey").alias("dst"))
    made = items.select(_key("p", "l_partkey").alias("src"), _key("s", "l_suppkey").alias("dst"))
    seat = _read(spark, sf_dir, "supplier").select(_key("s", "s_suppkey").alias("src"), _key("n", "s_nationkey").alias("dst"))
    lies = _read(spark, sf_dir, "nation").select(_key("n", "n_nationkey").alias("src"), _key("r", "n_regionkey").alias("dst"))
    return buys.union(made).union(seat).union(lies)


def geo_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = _read(spark, sf_dir, "nation").select(_key("r", "n_regionkey").alias("src"), _key("n", "n_nationkey").alias("dst"))
    supplier = _read(spark, sf_dir, "supplier").select(_key("n", "s_nationkey").alias("src"), _key("s", "s_suppkey").alias("dst"))
    customer = _read(spark, sf_dir, "customer").select(_key("n", "c_nationkey").alias("src"), _key("c", "c_custkey").alias("dst"))
    orders = _read(spark, sf_dir, "orders").select(_key("c", "o_custkey").alias("src"), _key("o", "o_orderkey").alias("dst"))
    return nation.union(supplier).union(customer).union(orders)


def embedding_knn(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 4096) -> DataFrame:
    """The ``k`` nearest by cosine, exact for any number of vectors. The work is all pairs of
    unlike vectors; no task holds more than a block of about ``block`` of them."""
    return nearest(_read(spark, sf_dir, "embeddings").select("vec_id", F.col("embedding").alias("e")), k, block)


def order_timeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = _read(spark, sf_dir, "orders").select("o_custkey", "o_orderdate", "o_orderkey")
    return _next(orders, ["o_custkey"], ["o_orderdate", "o_orderkey"], "o_orderkey").select("src", "dst")


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = _read(spark, sf_dir, "pages").select("page_id", "url", "html")
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    owns = pages.select(F.concat(F.lit("h"), host).alias("src"), _key("g", "page_id").alias("dst"))
    links = pages.select(_key("g", "page_id").alias("src"), F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1)).alias("target"))
    return owns.union(links.select("src", F.concat(F.lit("a"), F.col("target")).alias("dst")))


def event_user_flow(spark: SparkSession, sf_dir: str, event_type: str | None = None) -> DataFrame:
    """User -> user of the next event. Events have no partition key: ranks by range partitions
    make neighbours, which meet in an equi-join on the rank."""
    from hopreach.plans.rounds import ranked

    events = ranked(_read(spark, sf_dir, "events").select("ts", "event_id", "user_id", "event_type"), "ts", "event_id")
    after = events.select((F.col("rank") - 1).alias("rank"), F.col("user_id").alias("dst"))
    flow = events.join(after, "rank")
    if event_type:
        flow = flow.where(F.col("event_type") == event_type)
    return flow.select(F.col("user_id").alias("src"), "dst")


def event_error_flow(spark: SparkSession, sf_dir: str) -> DataFrame:
    return event_user_flow(spark, sf_dir, "error")


def conversation_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = _read(spark, sf_dir, "conversations").select("conv_id", "turn")
    key = F.concat_ws(":", "conv_id", "turn")
    return _next(turns.distinct().withColumn("key", key), ["conv_id"], ["turn"], "key").select("src", "dst")


#: The graphs by short name.
GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "g1": customer_handoff, "g2": copurchase_sparse, "g3": copurchase, "g4": trade_hub, "g5": supply_dag, "g6": geo_tree,
    "g7": embedding_knn, "g8": order_timeline, "g9": page_links, "g10": event_user_flow, "g10e": event_error_flow, "g11": conversation_chain,
}

_built: dict[tuple[str, str, str], Graph] = {}


def build(spark: SparkSession, sf_dir: str, name: str) -> Graph:
    """The graph ``name`` over dense vertex numbers; kept for the life of the application."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _built:
        _built[key] = normalize_edges(encode_vertices(GRAPHS[name](spark, sf_dir))[0])
    return _built[key]
