"""What the index is compared with: searches without it, vertex covers, DAG-only labels."""

from __future__ import annotations

from dataclasses import dataclass
from functools import wraps

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.functions.reach import order_excludes
from hopreach.operators.graph import Graph
from hopreach.operators.index import HopIndex
from hopreach.operators.query import answer, numbered, within_hops
from hopreach.plans.rounds import is_empty, ranked, settled


def _result(queries: DataFrame, hits: DataFrame) -> DataFrame:
    found = hits.select("qid").distinct().withColumn("__hit", F.lit(True))
    return queries.join(found, "qid", "left").select("qid", "u", "v", "k", F.coalesce("__hit", F.lit(False)).alias("reachable"))


def by_row(run):
    """A baseline that may be asked with a qid on several rows: it sees row numbers instead."""

    @wraps(run)
    def asked(of, queries: DataFrame, *args, **how) -> DataFrame:
        rows = numbered(queries)
        out = run(of, rows.select(F.col("nq").alias("qid"), "u", "v", "k"), *args, **how)
        names = rows.select("nq", F.col("qid").alias("id"))
        return out.withColumnRenamed("qid", "nq").join(names, "nq").select(F.col("id").alias("qid"), *(c for c in out.columns if c != "qid"))

    return asked


def _search(edges: DataFrame, queries: DataFrame, max_rounds: int = 10_000) -> DataFrame:
    """qids whose v is met within k hops; null k goes on until nothing is new."""
    hits = settled(queries.where("u = v and (k is null or k >= 0)").select("qid"))
    front = settled(queries.where("u != v and (k is null or k > 0)").select("qid", F.col("u").alias("t"), "v", "k"))
    seen, hop = front.select("qid", "t"), 0
    while not is_empty(front) and hop < max_rounds:
        hop += 1
        met = front.join(edges.select(F.col("src").alias("t"), F.col("dst").alias("n")), "t").select("qid", F.col("n").alias("t"), "v", "k").distinct()
        met = settled(met.join(seen, ["qid", "t"], "left_anti"))
        hits = settled(hits.union(met.where("t = v").select("qid")).distinct())
        front = met.join(hits, "qid", "left_anti").where(F.coalesce(F.col("k") > hop, F.lit(True)))
        front = settled(front)
        seen = settled(seen.union(met.select("qid", "t")))
    return hits


@by_row
def bfs_answer(g: Graph, queries: DataFrame, bidirectional: bool = False) -> DataFrame:
    """Bounded search for each query, without an index."""
    if not bidirectional:
        return _result(queries, _search(g.edges, queries))
    halves = queries.where("k is not null and k >= 0")
    top = halves.agg(F.max("k")).first()[0] or 0
    starts = halves.select(F.col("u").alias("vid")).distinct()
    ends = halves.select(F.col("v").alias("vid")).distinct()
    ahead = within_hops(g.edges, starts, (top + 1) // 2)
    back = within_hops(g.edges, ends, top // 2, backward=True)
    ahead = settled(ahead.union(starts.select("vid", "vid", F.lit(0))))
    back = settled(back.union(ends.select("vid", "vid", F.lit(0))))
    a = halves.join(ahead.toDF("u", "m", "h1"), "u")
    met = a.join(back.toDF("m", "v", "h2"), ["m", "v"]).where("h1 + h2 <= k")
    return _result(queries, met.select("qid").union(_search(g.edges, queries.where("k is null"))))


@dataclass
class CoverIndex:
    """``cover`` (vid) and hop distances up to ``k_max`` between its vertices, the zero
    diagonal included."""

    graph: Graph
    cover: DataFrame
    distances: DataFrame
    full: bool
    k_max: int


def vertex_cover(g: Graph) -> DataFrame:
    """Both ends of a maximal matching: rounds in which every edge that has the smallest
    hash at both its ends joins."""
    edges = settled(g.edges.select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct().withColumn("p", F.struct(F.xxhash64("a", "b"), "a", "b")))
    cover = None
    while not is_empty(edges):
        best = edges.select(F.col("a").alias("vid"), "p").union(edges.select("b", "p")).groupBy("vid").agg(F.min("p").alias("p"))
        one = edges.join(best.select(F.col("vid").alias("a"), "p"), ["a", "p"], "left_semi").join(best.select(F.col("vid").alias("b"), "p"), ["b", "p"], "left_semi")
        ends = settled(one.select(F.explode(F.array("a", "b")).alias("vid")))
        cover = ends if cover is None else settled(cover.union(ends))
        edges = settled(edges.join(ends.toDF("a"), "a", "left_anti").join(ends.toDF("b"), "b", "left_anti"))
    return cover if cover is not None else g.vertices.select("vid").limit(0)


def build_cover_index(g: Graph, k_max: int, budget: int | None = None) -> CoverIndex:
    """Distances up to ``k_max`` between cover vertices: a full cover, or the ``budget``
    vertices of largest degree (ties by id)."""
    if budget is None:
        cover = vertex_cover(g)
    else:
        cover = settled(g.vertices.orderBy(F.desc(F.col("in_deg") + F.col("out_deg")), "vid").limit(budget).select("vid"))
    reach = within_hops(g.edges, cover, k_max).join(cover.toDF("dst"), "dst", "left_semi").select("src", "dst", "hops")
    return CoverIndex(g, cover, settled(reach.union(cover.select("vid", "vid", F.lit(0)))), budget is None, k_max)


def _through_cover(index: CoverIndex, ends: DataFrame, backward: bool) -> DataFrame:
    """(vid, c, cost, final): a covered vertex is itself at cost 0; another is its covered
    neighbours at cost 1, and final if all its neighbours are covered."""
    a, b = ("dst", "src") if backward else ("src", "dst")
    covered = index.cover.withColumn("in_cover", F.lit(True))
    known = ends.join(covered, "vid", "left")
    own = known.where("in_cover").select("vid", F.col("vid").alias("c"), F.lit(0).alias("cost"), F.lit(True).alias("final"))
    near = known.where("in_cover is null").select("vid").join(index.graph.edges.select(F.col(a).alias("vid"), F.col(b).alias("c")), "vid", "left")
    near = near.join(covered.select(F.col("vid").alias("c"), "in_cover"), "c", "left")
    whole = near.groupBy("vid").agg(F.min(F.coalesce(F.col("in_cover"), F.col("c").isNull())).alias("final"))
    return own.union(near.join(whole, "vid").select("vid", F.when(F.col("in_cover"), F.col("c")).alias("c"), F.lit(1).alias("cost"), "final"))


def cover_answer(index: CoverIndex, queries: DataFrame, explain: bool = False) -> DataFrame:
    """Answers through the cover, a row for each row of ``queries`` (k null: plain
    reachability). What the cover cannot decide is searched: ends whose ways do not all lead
    through it, and misses beyond ``k_max``, where its distances end. With ``explain`` also
    ``fell_back``."""
    rows_of = numbered(queries)
    queries = rows_of.select(F.col("nq").alias("qid"), "u", "v", "k")
    u = settled(_through_cover(index, queries.select(F.col("u").alias("vid")).distinct(), False))
    v = settled(_through_cover(index, queries.select(F.col("v").alias("vid")).distinct(), True))
    rows = queries.join(u.toDF("u", "cu", "du", "fu"), "u").join(v.toDF("v", "cv", "dv", "fv"), "v")
    free = F.col("k").isNull()
    met = rows.join(index.distances.toDF("cu", "cv", "hops"), ["cu", "cv"]).where(free | (F.col("hops") + F.col("du") + F.col("dv") <= F.col("k"))).select("qid")
    edge = queries.where("k is null or k >= 1").join(index.graph.edges.toDF("u", "v"), ["u", "v"], "left_semi").select("qid")
    same = queries.where("u = v and (k is null or k >= 0)").select("qid")
    hits = settled(met.union(edge).union(same).distinct())
    # A miss is final where all ways from u and into v lead through the cover, and k is no
    # larger than the distances kept.
    sure = u.groupBy("vid").agg(F.min("final").alias("fu")), v.groupBy("vid").agg(F.min("final").alias("fv"))
    open_ = queries.join(hits, "qid", "left_anti").join(sure[0].withColumnRenamed("vid", "u"), "u").join(sure[1].withColumnRenamed("vid", "v"), "v")
    undecided = ~(F.col("fu") & F.col("fv")) | free | (F.col("k") > index.k_max)
    open_ = settled(open_.where(undecided & (free | (F.col("k") > 0)) & (F.col("u") != F.col("v"))).select("qid", "u", "v", "k"))
    found = _search(index.graph.edges, open_) if not is_empty(open_) else hits
    told = hits.union(found.select("qid")).distinct().select(F.col("qid").alias("nq"), F.lit(True).alias("hit"))
    out = rows_of.join(told, "nq", "left").join(open_.select(F.col("qid").alias("nq"), F.lit(True).alias("o")), "nq", "left")
    more = [F.coalesce("o", F.lit(False)).alias("fell_back")] if explain else []
    return out.select("qid", "u", "v", "k", F.coalesce("hit", F.lit(False)).alias("reachable"), *more)


@by_row
def order_search_answer(index: HopIndex, queries: DataFrame) -> DataFrame:
    """The two orders refute what they can; the rest is searched without the tree."""
    labels = index.vertices.select("vid", "ord1", "ord2")
    both = queries.join(labels.toDF("u", "a1", "a2"), "u").join(labels.toDF("v", "b1", "b2"), "v")
    rest = settled(both.where(~order_excludes(*(F.col(c) for c in ("a1", "a2", "b1", "b2")))).select("qid", "u", "v", "k"))
    return _result(queries, _search(index.edges, rest))


@by_row
def dag_interval_answer(index: HopIndex, queries: DataFrame) -> DataFrame:
    """For DAGs: post-order intervals of the breadth-first tree with levels, then the
    orders, then search."""
    if index.meta["components"] != index.meta["vertices"]:
        raise ValueError("the graph has a cycle")
    # Primaries in the order they close are numbered by ``post``; those that open before a
    # vertex and close after it are the ``lvl - 1`` above it, so its subtree begins at
    # ``pre - (lvl - 1)`` in the order of closing.
    closed = ranked(index.vertices.select("vid", "tin", "tout", "lvl", "ord1", "ord2"), "tout", name="post")
    opened = ranked(closed, "tin", name="pre")
    labels = settled(opened.select("vid", (F.col("pre") - F.col("lvl") + 1).alias("low"), "post", "lvl", "ord1", "ord2"))
    u, v = labels.toDF("u", "low_u", "post_u", "lvl_u", "a1", "a2"), labels.toDF("v", "low_v", "post_v", "lvl_v", "b1", "b2")
    both = queries.join(u, "u").join(v, "v")
    inside = (F.col("post_v") <= F.col("post_u")) & (F.col("post_v") >= F.col("low_u")) & F.coalesce(F.col("lvl_v") - F.col("lvl_u") <= F.col("k"), F.lit(True))
    state = settled(both.select("qid", "u", "v", "k", inside.alias("hit"), order_excludes(*(F.col(c) for c in ("a1", "a2", "b1", "b2"))).alias("dead")))
    rest = state.where("not hit and not dead").select("qid", "u", "v", "k")
    return _result(queries, state.where("hit").select("qid").union(_search(index.edges, rest)))


@by_row
def hop_label_answer(g: Graph, queries: DataFrame, hubs: int = 16, k_max: int = 8) -> DataFrame:
    """Distances to and from the vertices of largest degree: a sum within k proves; the rest is searched."""
    top = settled(g.vertices.orderBy(F.desc(F.col("in_deg") + F.col("out_deg")), "vid").limit(hubs).select("vid"))
    zero = top.select("vid", "vid", F.lit(0))
    from_hub = settled(within_hops(g.edges, top, k_max).union(zero))
    to_hub = settled(within_hops(g.edges, top, k_max, backward=True).union(zero))
    met = queries.join(to_hub.toDF("u", "h", "d1"), "u").join(from_hub.toDF("h", "v", "d2"), ["h", "v"]).groupBy("qid", "k").agg(F.min(F.col("d1") + F.col("d2")).alias("d")).where("d <= k")
    hits = settled(met.select("qid"))
    return _result(queries, hits.union(_search(g.edges, queries.join(hits, "qid", "left_anti"))))


def interval_reach_answer(index: HopIndex, queries: DataFrame) -> DataFrame:
    """Plain reachability on the unfolded tree without levels."""
    free = queries.withColumn("k", F.lit(None).cast("int"))
    return answer(free, index, cuts={"order"}, bounded_probe=False).select("qid", "u", "v", "k", "reachable")


@by_row
def condensed_reach(index: HopIndex, queries: DataFrame) -> DataFrame:
    """Reachability on the graph of components: distances are lost, so k is not used."""
    comp = index.vertices.select("vid", "comp")
    moved = queries.join(comp.toDF("u", "cu"), "u").join(comp.toDF("v", "cv"), "v").select("qid", F.col("cu").alias("u"), F.col("cv").alias("v"), F.lit(None).cast("int").alias("k"))
    free = queries.withColumn("k", F.lit(None).cast("int"))
    return _result(free, _search(index.dag.edges, settled(moved)))
