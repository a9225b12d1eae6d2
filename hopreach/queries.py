"""The registered graph queries, each with its DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach import oracles as o
from hopreach.operators import baselines, components, metrics, orders, query, unfold, workload
from hopreach.operators.graph import Graph, encode_vertices, graph_stats
from hopreach.operators.index import HopIndex, build_index
from hopreach.plans.rounds import settled
from hopreach.sources.graphs import GRAPHS, build

Query = Callable[[SparkSession, str], DataFrame]

_indexes: dict[tuple[str, str, str, str], HopIndex] = {}


def index_of(spark: SparkSession, sf_dir: str, name: str, roots: str = "components") -> HopIndex:
    """The index of a graph; kept for the life of the application."""
    key = (spark.sparkContext.applicationId, sf_dir, name, roots)
    if key not in _indexes:
        _indexes[key] = build_index(build(spark, sf_dir, name), roots)
    return _indexes[key]


_queries: dict[str, Query] = {}
_sql: dict[str, str] = {}


def _add(name: str, run: Query, sql: str | None = None) -> None:
    _queries[name] = run
    if sql:
        _sql[name] = sql


def _plain(answers: DataFrame) -> DataFrame:
    return answers.select("qid", "u", "v", "k", "reachable")


# Builders and statistics.

for _g in GRAPHS:
    _add(f"edges_{_g}", lambda s, d, g=_g: build(s, d, g).edges, o.sql(_g, select="SELECT src, dst FROM e"))
    _add(
        f"graph_stats_{_g}",
        lambda s, d, g=_g: graph_stats(build(s, d, g)),
        o.sql(
            _g,
            "deg AS (SELECT vid, (SELECT count(*) FROM e WHERE src = vid) AS od, (SELECT count(*) FROM e WHERE dst = vid) AS id FROM v)",
            select="SELECT unnest(['vertices', 'edges', 'max_out', 'max_in', 'sources', 'sinks']) AS metric, unnest([count(*), sum(od), max(od), max(id), count(*) FILTER (id = 0), count(*) FILTER (od = 0)])::BIGINT AS value FROM deg",
        ),
    )

_add("vertex_dict_g5", lambda s, d: encode_vertices(GRAPHS["g5"](s, d))[1], o.sql("g5", select="SELECT vid, vkey FROM names"))
_add("degree_histogram_g4", lambda s, d: build(s, d, "g4").vertices.groupBy(F.col("out_deg").alias("degree")).agg(F.count("*").alias("n")), o.sql("g4", select="SELECT degree, count(*) AS n FROM (SELECT v.vid, count(e.src) AS degree FROM v LEFT JOIN e ON e.src = v.vid GROUP BY v.vid) GROUP BY degree"))
_add("source_vertices", lambda s, d: build(s, d, "g1").vertices.where("in_deg = 0").select("vid"), o.sql("g1", select="SELECT vid FROM v WHERE vid NOT IN (SELECT dst FROM e)"))
for _g in ("g7", "g10e", "g11"):
    _add(f"distance_histogram_{_g}", lambda s, d, g=_g: workload.distance_histogram(build(s, d, g)), o.sql(_g, o.DISTANCES, select="SELECT hops::INTEGER AS hops, count(*) AS pairs FROM dist GROUP BY hops"))

# Components and orders.

for _g in ("g1", "g2", "g7", "g9"):
    _add(f"components_{_g}", lambda s, d, g=_g: index_of(s, d, g).vertices.select("vid", "comp"), o.sql(_g, o.CLOSURE, o.COMP, select="SELECT vid, comp FROM comp"))
    _add(f"condensed_edges_{_g}", lambda s, d, g=_g: index_of(s, d, g).dag.edges, o.sql(_g, o.CLOSURE, o.COMP, select="SELECT DISTINCT a.comp AS src, b.comp AS dst FROM e JOIN comp a ON a.vid = e.src JOIN comp b ON b.vid = e.dst WHERE a.comp <> b.comp"))
_add("components_one_task_g1", lambda s, d: components.strong_components(build(s, d, "g1"), one_task=500_000), o.sql("g1", o.CLOSURE, o.COMP, select="SELECT vid, comp FROM comp"))
_add("components_untrimmed_g7", lambda s, d: components.strong_components(build(s, d, "g7"), trim=False), o.sql("g7", o.CLOSURE, o.COMP, select="SELECT vid, comp FROM comp"))
_add("component_sizes", lambda s, d: index_of(s, d, "g1").vertices.groupBy("comp").agg(F.count("*").alias("n")), o.sql("g1", o.CLOSURE, o.COMP, select="SELECT comp, count(*) AS n FROM comp GROUP BY comp"))


def _orders(ix: HopIndex) -> DataFrame:
    return ix.vertices.select("comp", "ord1", "ord2").distinct()


for _g in ("g5", "g9"):
    _add(
        f"layers_{_g}",
        lambda s, d, g=_g: orders.layered(index_of(s, d, g).dag).select("comp", "layer"),
        o.sql(_g, "deep(vid, layer) AS (SELECT vid, 0 FROM v WHERE vid NOT IN (SELECT dst FROM e) UNION SELECT e.dst, deep.layer + 1 FROM deep JOIN e ON e.src = deep.vid)", select="SELECT vid AS comp, max(layer)::INTEGER AS layer FROM deep GROUP BY vid"),
    )
_DEEP = "deep(vid, layer) AS (SELECT vid, 0 FROM v WHERE vid NOT IN (SELECT dst FROM e) UNION SELECT e.dst, deep.layer + 1 FROM deep JOIN e ON e.src = deep.vid), layers AS MATERIALIZED (SELECT vid, max(layer) AS layer FROM deep GROUP BY vid)"
for _g in ("g5", "g9"):
    _add(f"first_order_{_g}", lambda s, d, g=_g: index_of(s, d, g).vertices.select("comp", "ord1"), o.sql(_g, _DEEP, select="SELECT vid AS comp, row_number() OVER (ORDER BY layer, vid) - 1 AS ord1 FROM layers"))
_add("second_order_g9", lambda s, d: index_of(s, d, "g9").vertices.select("comp", "ord2"), o.sql("g9", _DEEP, "ways(vid, path) AS (SELECT vid, [[0, -vid]] FROM layers WHERE layer = 0 UNION ALL SELECT e.dst, list_append(w.path, [-l.layer, -e.dst]) FROM ways w JOIN e ON e.src = w.vid JOIN layers l ON l.vid = e.dst)", select="SELECT vid AS comp, row_number() OVER (ORDER BY max(path)) - 1 AS ord2 FROM ways GROUP BY vid"))
for _g in ("g1", "g2", "g5", "g9"):
    _add(f"order_violations_{_g}", lambda s, d, g=_g: orders.order_violations(index_of(s, d, g).dag, _orders(index_of(s, d, g))), "SELECT 0::BIGINT AS violations")


def _three_ways(s: SparkSession, d: str, g: str = "g2") -> DataFrame:
    """Heap, stack and layered constructions over one first order, compared pair by pair."""
    dag = index_of(s, d, g).dag
    layered = settled(orders.two_orders(dag, one_task=0))
    ways = {"layered": layered.select("comp", "ord2")} | {m: settled(orders.second_order(dag, layered.select("comp", "ord1"), m)) for m in ("heap", "stack")}
    parts = []
    for a, b in (("heap", "stack"), ("heap", "layered")):
        differ = ways[a].join(ways[b].withColumnRenamed("ord2", "other"), "comp", "full").where("not ord2 <=> other")
        parts.append(differ.agg(F.count("*").alias("differences")).select(F.lit(f"{a}-{b}").alias("method_pair"), "differences"))
    return reduce(DataFrame.union, parts)


_add("orders_three_ways_agree", _three_ways, "SELECT unnest(['heap-stack', 'heap-layered']) AS method_pair, 0::BIGINT AS differences")
for _g in ("g1", "g2", "g5", "g9"):
    _add(f"order_build_{_g}", partial(_three_ways, g=_g), "SELECT unnest(['heap-stack', 'heap-layered']) AS method_pair, 0::BIGINT AS differences")

# Unfolding and labels.

for _g in ("g1", "g2", "g7"):
    _add(f"super_roots_{_g}", lambda s, d, g=_g: index_of(s, d, g).tree.where(F.col("parent") == unfold.ROOT).select("vid"), o.sql(_g, o.CLOSURE, o.COMP, o.SOURCES, select="SELECT vid FROM roots"))
for _g in ("g1", "g2", "g5", "g6", "g7", "g9"):
    _add(f"levels_{_g}", lambda s, d, g=_g: index_of(s, d, g).vertices.select("vid", "lvl"), o.sql(_g, *o.rooted(_g), select="SELECT vid, lvl::INTEGER AS lvl FROM levels"))
for _g in ("g1", "g7"):
    _add(f"tree_nodes_{_g}", lambda s, d, g=_g: index_of(s, d, g).tree.select("parent", "vid", "is_echo", "lvl"), o.sql(_g, *o.rooted(_g), o.TREE, select="SELECT parent, vid, is_echo, lvl::INTEGER AS lvl FROM tree"))
    _add(f"echo_gap_{_g}", lambda s, d, g=_g: index_of(s, d, g).vertices.select("vid", "echo_gap"), o.sql(_g, *o.rooted(_g), o.TREE, select="SELECT vid, echo_gap FROM labels WHERE NOT is_echo"))
_add("echo_count_by_vertex", lambda s, d: index_of(s, d, "g1").tree.where("is_echo").groupBy("vid").agg(F.count("*").alias("n")), o.sql("g1", *o.rooted("g1"), o.TREE, select="SELECT vid, count(*) AS n FROM tree WHERE is_echo GROUP BY vid"))
for _g in ("g6", "g7"):
    _add(f"subtree_sizes_{_g}", lambda s, d, g=_g: index_of(s, d, g).tree.where("not is_echo").select("vid", "size"), o.sql(_g, *o.rooted(_g), o.TREE, select="SELECT vid, size FROM labels WHERE NOT is_echo"))
for _g in ("g1", "g6", "g7", "g8", "g11"):
    _add(f"intervals_{_g}", lambda s, d, g=_g: index_of(s, d, g).vertices.select("vid", "tin", "tout"), o.sql(_g, *o.rooted(_g), o.TREE, select="SELECT vid, tin, tin + 2 * size - 1 AS tout FROM labels WHERE NOT is_echo"))
for _g in ("g1", "g4"):
    _add(f"interval_crossings_{_g}", lambda s, d, g=_g: unfold.interval_crossings(index_of(s, d, g).tree), "SELECT 0::BIGINT AS violations")
_add("occurrence_zones_g7", lambda s, d: index_of(s, d, "g7").occurrences.select("vid", "chunk", "tin_lo", "tin_hi", "min_lvl"), o.sql("g7", *o.rooted("g7"), o.TREE, select="SELECT vid, (tin // 4096)::INTEGER AS chunk, min(tin) AS tin_lo, max(tin) AS tin_hi, min(lvl)::INTEGER AS min_lvl FROM labels GROUP BY vid, tin // 4096"))
_add("tree_identities", lambda s, d: metrics.tree_identities(index_of(s, d, "g1")), "SELECT unnest(['nodes = edges + 1', 'one primary a vertex']) AS identity, true AS holds")

# Answers.


def _n(s: SparkSession, d: str, g: str) -> int:
    return index_of(s, d, g).meta["vertices"]


def _fixed(s: SparkSession, d: str, g: str, k: int | None, **how) -> DataFrame:
    return _plain(query.answer(workload.fixed_k(s, _n(s, d, g), k), index_of(s, d, g), **how))


for _g in ("g1", "g2", "g3", "g4", "g5", "g6", "g7", "g8", "g9", "g10", "g10e", "g11"):
    for _k in (2, 4, 8):
        _add(f"fixed_k{_k}_{_g}", partial(_fixed, g=_g, k=_k), o.answers(_g, _k))
for _g in ("g1", "g2", "g5", "g9"):
    _add(f"reach_{_g}", partial(_fixed, g=_g, k=None), o.answers(_g, None))
for _g in ("g6", "g8", "g11"):
    _add(f"tree_only_{_g}", partial(_fixed, g=_g, k=3), o.answers(_g, 3))
for _name, _how in {
    "basic_query": {"cuts": {"order"}, "probe": "scan"}, "cuts_none": {"cuts": set()}, "cuts_level": {"cuts": {"level"}}, "cuts_gap": {"cuts": {"gap"}},
    "cuts_order": {"cuts": {"order"}}, "cuts_order_level": {"cuts": {"order", "level"}}, "cuts_order_gap": {"cuts": {"order", "gap"}}, "cuts_level_gap": {"cuts": {"level", "gap"}},
    "cuts_all": {}, "side_adaptive": {"side": "adaptive"}, "side_forward": {"side": "forward"}, "side_backward": {"side": "backward"}, "probe_sorted": {"probe": "sorted"}, "probe_scan": {"probe": "scan"}, "dedupe_off": {"dedupe": False},
}.items():
    _add(_name, partial(_fixed, g="g1", k=4, **_how), o.answers("g1", 4))
for _g in ("g2", "g4"):
    for _name, _cuts in {"none": set(), "all": query.CUTS, "order": {"order"}, "level_gap": {"level", "gap"}}.items():
        _add(f"ablate_{_name}_{_g}", partial(_fixed, g=_g, k=4, cuts=_cuts), o.answers(_g, 4))
_add("answers_in_waves", lambda s, d: _plain(query.answer_in_waves(workload.fixed_k(s, _n(s, d, "g1"), 4), index_of(s, d, "g1"), 2)), o.answers("g1", 4))
_add("roots_sweep", lambda s, d: _plain(query.answer(workload.fixed_k(s, _n(s, d, "g7"), 4), index_of(s, d, "g7", "sweep"))), o.answers("g7", 4))


def _hub_stress(s: SparkSession, d: str) -> DataFrame:
    rows = workload.pairs(s, _n(s, d, "g4"), 100).withColumn("k", (F.col("qid") % 5 + 2).cast("int"))
    return _plain(query.answer(rows, index_of(s, d, "g4")))


_add("hub_stress", _hub_stress, o.sql("g4", o.uniform("(g % 5 + 2)"), o.SEARCH, select=o.ANSWER))


def _trivial(s: SparkSession, d: str) -> DataFrame:
    rows = s.createDataFrame([(0, 5, 5, 0), (1, 5, 5, -1), (2, 5, 6, 0), (3, 5, 10**9, 3), (4, 10**9, 5, 3), (5, 5, 5, 7)], "qid long, u long, v long, k int")
    return query.answer(rows, index_of(s, d, "g1")).select("qid", "reachable", "decided_by")


_add("trivial_queries", _trivial, "SELECT unnest([0, 1, 2, 3, 4, 5])::BIGINT AS qid, unnest([true, false, false, false, false, true]) AS reachable, unnest(['trivial', 'trivial', 'trivial', 'unknown_vertex', 'unknown_vertex', 'trivial']) AS decided_by")


def _mixed(s: SparkSession, d: str, g: str) -> DataFrame:
    rows = workload.mixed_k(s, _n(s, d, g), workload.distance_histogram(build(s, d, g)))
    return _plain(query.answer(rows, index_of(s, d, g)))


for _g in ("g5", "g6", "g7", "g9", "g10e", "g11"):
    _mixed_k = "(SELECT min(hops) FROM (SELECT hops, sum(sum(1)) OVER (ORDER BY hops) AS running, (SELECT count(*) FROM dist) AS total FROM dist GROUP BY hops) WHERE running * 1000003 > (g * 65537 % 1000003) * total)"
    _add(f"mixed_k_{_g}", partial(_mixed, g=_g), o.sql(_g, o.DISTANCES, o.uniform(_mixed_k), o.SEARCH, select=o.ANSWER))


def boundary(s: SparkSession, d: str, g: str, planted: int = 100) -> DataFrame:
    """Pairs at known distance h from linear picks of sources, asked with k = h - 1, h, h + 2,
    and the swapped pair with k = h."""
    graph: Graph = build(s, d, g)
    some = graph.vertices.where("out_deg > 0").select("vid")
    deep = graph.edges.join(some.toDF("dst"), "dst", "left_semi").select(F.col("src").alias("vid")).distinct()
    deep = deep if deep.limit(1).count() else some
    from hopreach.plans.rounds import ranked

    picks = None
    for odd, pool in ((0, some), (1, deep)):
        numbered = settled(ranked(pool, "vid", name="at"))
        n = numbered.count()
        own = s.range(planted).select(F.col("id").alias("g")).where(F.col("g") % 2 == odd).withColumn("at", (F.col("g") * workload.U_STEP + workload.U_SHIFT) % n).join(numbered, "at").select("g", F.col("vid").alias("u"))
        picks = own if picks is None else picks.union(own)
    picks = settled(picks)
    sources = [r.u for r in picks.select("u").distinct().collect()]  # ``planted`` rows at most
    reach = query.within_hops_of_few(graph.edges, sources, 8).where("src != dst")
    best = F.min(F.struct((F.col("hops") * 7 + F.col("g")) % 5, (F.col("v") * 31 + F.col("g")) % 1009, "v", "u", "hops")).alias("b")
    chosen = F.broadcast(picks).join(reach.toDF("u", "v", "hops"), "u").groupBy("g").agg(best).select("g", "b.u", "b.v", "b.hops")

    def ask(case: int, u: str, v: str, k: F.Column) -> F.Column:
        return F.struct(F.lit(case).alias("c"), F.col(u).alias("u"), F.col(v).alias("v"), k.alias("k"))

    hops = F.col("hops")
    asked = chosen.select("g", F.explode(F.array(ask(0, "u", "v", hops - 1), ask(1, "u", "v", hops), ask(2, "u", "v", hops + 2), ask(3, "v", "u", hops))).alias("x"))
    return settled(asked.select((F.col("g") * 4 + F.col("x.c")).cast("long").alias("qid"), "x.u", "x.v", F.col("x.k").cast("int").alias("k")))


_BOUNDARY = f"""starts AS (SELECT DISTINCT src AS vid FROM e), deep0 AS (SELECT DISTINCT src AS vid FROM e WHERE dst IN (SELECT vid FROM starts)),
deep AS (SELECT vid FROM deep0 UNION ALL SELECT vid FROM starts WHERE NOT EXISTS (SELECT 1 FROM deep0)),
pick AS MATERIALIZED (SELECT g, p.vid AS u FROM (SELECT range AS g FROM range(100)) JOIN (SELECT 0 AS odd, vid, row_number() OVER (ORDER BY vid) - 1 AS at, (SELECT count(*) FROM starts) AS n FROM starts UNION ALL SELECT 1, vid, row_number() OVER (ORDER BY vid) - 1, (SELECT count(*) FROM deep) FROM deep) p ON p.odd = g % 2 AND p.at = (g * {workload.U_STEP} + {workload.U_SHIFT}) % p.n),
away(u, t, hops) AS (SELECT DISTINCT u, u, 0 FROM pick UNION SELECT away.u, e.dst, away.hops + 1 FROM away JOIN e ON e.src = away.t WHERE away.hops < 8),
nearest AS (SELECT u, t, min(hops) AS hops FROM away GROUP BY u, t),
chosen AS MATERIALIZED (SELECT * FROM (SELECT g, pick.u, t AS v, hops, row_number() OVER (PARTITION BY g ORDER BY (hops * 7 + g) % 5, (t * 31 + g) % 1009, t) AS nth FROM pick JOIN nearest ON nearest.u = pick.u WHERE t <> pick.u) WHERE nth = 1),
q AS MATERIALIZED (SELECT g * 4 AS qid, u, v, hops - 1 AS k FROM chosen UNION ALL SELECT g * 4 + 1, u, v, hops FROM chosen UNION ALL SELECT g * 4 + 2, u, v, hops + 2 FROM chosen UNION ALL SELECT g * 4 + 3, v, u, hops FROM chosen)"""
for _g in ("g1", "g2", "g3", "g4", "g5", "g6", "g7", "g8", "g9", "g10", "g10e", "g11"):
    _add(f"boundary_{_g}", lambda s, d, g=_g: _plain(query.answer(boundary(s, d, g), index_of(s, d, g))), o.sql(_g, _BOUNDARY, o.SEARCH, select=o.ANSWER))

_add("within_hops_k3", lambda s, d: query.within_hops(build(s, d, "g1").edges, build(s, d, "g1").vertices.where("vid % 97 = 0").select("vid"), 3).where("src != dst or hops > 0"), o.within("g1", 3))
# The SQL of within_hops_k3 takes every 97th vertex; this is the same over all of them.
_add("within_hops_k3_all", lambda s, d: query.within_hops(build(s, d, "g1").edges, build(s, d, "g1").vertices.select("vid"), 3).where("src != dst or hops > 0"))
_add("reached_by_k3", lambda s, d: query.within_hops(build(s, d, "g7").edges, build(s, d, "g7").vertices.select("vid"), 3, backward=True).where("src != dst"), o.sql("g7", "far(s, t, hops) AS (SELECT vid, vid, 0 FROM v UNION SELECT far.s, e.dst, far.hops + 1 FROM far JOIN e ON e.src = far.t WHERE far.hops < 3)", select="SELECT s AS src, t AS dst, min(hops)::INTEGER AS hops FROM far GROUP BY s, t HAVING min(hops) > 0"))
for _g in ("g7", "g10e"):
    _add(f"hop_matrix_{_g}", lambda s, d, g=_g: query.within_hops(build(s, d, g).edges, build(s, d, g).vertices.select("vid"), None).where("src != dst"), o.sql(_g, o.DISTANCES, select="SELECT s AS src, t AS dst, hops::INTEGER AS hops FROM dist"))

# Soundness of each test alone: what it decides, it decides rightly.


def _judged(s: SparkSession, d: str, test: str) -> DataFrame:
    ix, rows = index_of(s, d, "g1"), workload.fixed_k(s, _n(s, d, "g1"), 4, 300)
    known = query.attach(rows, ix)
    truth = baselines.bfs_answer(build(s, d, "g1"), rows).select("qid", "reachable")
    if test == "tree":
        return query.tree_probe(known, ix).join(truth, "qid").where("not reachable")
    cut = {"order": query.order_excludes(*(F.col(c) for c in ("ord1_u", "ord2_u", "ord1_v", "ord2_v"))), "level": query.level_excludes(F.col("lvl_u"), F.col("lvl_v"), F.col("k"))}
    if test == "gap":
        missed = known.where(query.gap_excludes(F.col("echo_gap_u"), F.col("k"))).join(query.tree_probe(known, ix), "qid", "left_anti")
        return missed.join(truth, "qid").where("reachable")
    return known.where(cut[test]).join(truth, "qid").where("reachable")


for _t, _name in {"order": "order_excluded_pairs_are_unreachable", "level": "level_cut_is_sound", "gap": "gap_cut_is_sound", "tree": "tree_hit_is_sound"}.items():
    _add(_name, lambda s, d, t=_t: _judged(s, d, t).agg(F.count("*").alias("violations")), "SELECT 0::BIGINT AS violations")

# Baselines.


def _on(g: str, k: int, run: Callable[[SparkSession, str, DataFrame], DataFrame]) -> Query:
    return lambda s, d: _plain(run(s, d, workload.fixed_k(s, _n(s, d, g), k)))


_add("bfs_answer", _on("g1", 4, lambda s, d, q: baselines.bfs_answer(build(s, d, "g1"), q)), o.answers("g1", 4))
_add("bfs_bidirectional", _on("g1", 4, lambda s, d, q: baselines.bfs_answer(build(s, d, "g1"), q, bidirectional=True)), o.answers("g1", 4))
_add("cover_full", _on("g7", 4, lambda s, d, q: baselines.cover_answer(baselines.build_cover_index(build(s, d, "g7"), 4), q)), o.answers("g7", 4))


def _budget(s: SparkSession, d: str, g: str, share: int) -> int:
    n = _n(s, d, g)
    return 1000 if n >= 10_000 and share == 10 else max(10, n // share)


_covers: dict[tuple, baselines.CoverIndex] = {}


def _cover(s: SparkSession, d: str, g: str, share: int, k: int) -> baselines.CoverIndex:
    key = (s.sparkContext.applicationId, d, g, share, k)
    if key not in _covers:
        _covers[key] = baselines.build_cover_index(build(s, d, g), k, _budget(s, d, g, share))
    return _covers[key]


def _beyond(s: SparkSession, d: str) -> DataFrame:
    """A full cover with distances to 2 hops, asked with k = 4 and without a bound."""
    n = _n(s, d, "g7")
    rows = workload.fixed_k(s, n, 4).withColumn("k", F.when(F.col("qid") % 2 == 0, F.col("k")))
    return _plain(baselines.cover_answer(baselines.build_cover_index(build(s, d, "g7"), 2), rows))


_add("cover_beyond_kmax", _beyond, o.sql("g7", o.uniform("(CASE WHEN g % 2 = 0 THEN 4 ELSE 1000000 END)"), o.FREE_SEARCH.replace("met(", "free(").replace("met.", "free.").replace("FROM met", "FROM free"), o.SEARCH.replace("FROM q WHERE k >= 0", "FROM q WHERE k = 4"), select="SELECT q.qid, q.u, q.v, CASE WHEN q.k = 4 THEN 4 END::INTEGER AS k, CASE WHEN q.k = 4 THEN EXISTS (SELECT 1 FROM met WHERE met.qid = q.qid AND met.t = q.v) ELSE EXISTS (SELECT 1 FROM free WHERE free.qid = q.qid AND free.t = q.v) END AS reachable FROM q"))
_add("cover_budget_small", _on("g1", 4, lambda s, d, q: baselines.cover_answer(_cover(s, d, "g1", 20, 4), q)), o.answers("g1", 4))
_add("cover_budget_large", _on("g1", 4, lambda s, d, q: baselines.cover_answer(_cover(s, d, "g1", 2, 4), q)), o.answers("g1", 4))
for _g in ("g1", "g7"):
    for _k in (2, 4, 8):
        _add(f"cover_k{_k}_{_g}", _on(_g, _k, lambda s, d, q, g=_g, k=_k: baselines.cover_answer(_cover(s, d, g, 10, k), q)), o.answers(_g, _k))
_add("order_search", _on("g1", 4, lambda s, d, q: baselines.order_search_answer(index_of(s, d, "g1"), q)), o.answers("g1", 4))
for _g in ("g5", "g9"):
    _add(f"dag_interval_{_g}", _on(_g, 4, lambda s, d, q, g=_g: baselines.dag_interval_answer(index_of(s, d, g), q)), o.answers(_g, 4))
    _add(f"hop_label_{_g}", _on(_g, 4, lambda s, d, q, g=_g: baselines.hop_label_answer(build(s, d, g), q)), o.answers(_g, 4))
_add("interval_reach", _on("g1", 4, lambda s, d, q: baselines.interval_reach_answer(index_of(s, d, "g1"), q)), o.answers("g1", None))
_add("condensed_reach", _on("g1", 4, lambda s, d, q: baselines.condensed_reach(index_of(s, d, "g1"), q)), o.answers("g1", None))

# Measures.

for _g in ("g1", "g7"):
    _add(f"index_bytes_model_{_g}", lambda s, d, g=_g: metrics.index_cells(index_of(s, d, g)), o.sql(_g, *o.rooted(_g), o.TREE, select="SELECT unnest(['vertices', 'echoes', 'cells', 'bytes']) AS metric, unnest([n, x, 6 * n + 2 * x, 24 * n + 8 * x])::BIGINT AS value FROM (SELECT count(*) FILTER (NOT is_echo) AS n, count(*) FILTER (is_echo) AS x FROM tree)"))


def _agreement(s: SparkSession, d: str) -> DataFrame:
    rows = workload.fixed_k(s, _n(s, d, "g1"), 4)
    return metrics.agreement(query.answer(rows, index_of(s, d, "g1")), baselines.bfs_answer(build(s, d, "g1"), rows))


_add("agreement", _agreement, o.sql("g1", o.uniform("4"), o.SEARCH, select=f"SELECT reachable, reachable AS truth, count(*) AS n FROM ({o.ANSWER}) GROUP BY reachable"))
_add("positive_share_by_k", lambda s, d: metrics.positive_share(workload_answers(s, d)), o.sql("g1", o.uniform("(CASE g % 3 WHEN 0 THEN 2 WHEN 1 THEN 4 ELSE 8 END)"), o.SEARCH, select=f"SELECT k, count(*) AS queries, count(*) FILTER (reachable) AS positive FROM ({o.ANSWER}) GROUP BY k"))


def workload_answers(s: SparkSession, d: str, g: str = "g1") -> DataFrame:
    """One batch with k = 2, 4 and 8 by turns."""
    k = F.when(F.col("qid") % 3 == 0, 2).when(F.col("qid") % 3 == 1, 4).otherwise(8)
    return query.answer(workload.pairs(s, _n(s, d, g), 100).withColumn("k", k), index_of(s, d, g))


def _cut_profile(s: SparkSession, d: str) -> DataFrame:
    trace: list[dict] = []
    query.answer(workload.fixed_k(s, _n(s, d, "g1"), 4), index_of(s, d, "g1"), trace=trace)
    names = ("round", "pairs", "hits", "order", "level", "gap", "search")
    return s.createDataFrame([tuple(t[c] for c in names) for t in trace], "round int, pairs long, hits long, `order` long, level long, gap long, search long")


_add("cut_profile", _cut_profile)
_add("decided_by_totals", lambda s, d: query.answer(workload.fixed_k(s, _n(s, d, "g1"), 4), index_of(s, d, "g1")).agg(F.count("*").alias("queries"), F.count_if(F.col("decided_by") == "tree").alias("by_tree"), F.count_if(F.col("decided_by").isin("order", "level", "gap", "search")).alias("refuted")), o.sql("g1", o.uniform("4"), o.SEARCH, select=f"SELECT count(*) AS queries, count(*) FILTER (reachable AND u <> v) AS by_tree, count(*) FILTER (NOT reachable) AS refuted FROM ({o.ANSWER})"))
for _g in ("g1", "g7", "g9"):
    _add(f"index_summary_{_g}", lambda s, d, g=_g: metrics.index_summary(index_of(s, d, g), GRAPHS[g](s, d)), o.sql(_g, o.CLOSURE, o.COMP, o.SOURCES, select="SELECT unnest(['vertices', 'edges', 'roots', 'echoes', 'components']) AS metric, unnest([n, m, r, m + r - n, c])::BIGINT AS value FROM (SELECT (SELECT count(*) FROM v) AS n, (SELECT count(*) FROM e) AS m, (SELECT count(*) FROM roots) AS r, (SELECT count(DISTINCT comp) FROM comp) AS c)"))
_add("fallback_ratio", lambda s, d: baselines.cover_answer(_cover(s, d, "g1", 10, 4), workload.fixed_k(s, _n(s, d, "g1"), 4), explain=True).agg(F.sum(F.col("fell_back").cast("long")).alias("fell_back"), F.count("*").alias("queries")))



def _hop_path(s: SparkSession, d: str) -> DataFrame:
    """A path to the first vertex three hops after vertex 1."""
    edges = index_of(s, d, "g1").edges
    goal = query.within_hops(edges, s.createDataFrame([(1,)], "vid long"), 3).where("hops = 3").agg(F.min("dst").alias("v")).first().v
    return query.hop_path(edges, 1, -1 if goal is None else goal, 3)


_add(
    "udtf_hop_path",
    _hop_path,
    o.sql(
        "g1",
        "walks(vid, path) AS (SELECT 1::BIGINT, [1::BIGINT] UNION ALL SELECT e.dst, list_append(walks.path, e.dst) FROM walks JOIN e ON e.src = walks.vid WHERE len(walks.path) <= 3)",
        "goal AS (SELECT min(vid) AS v FROM (SELECT vid FROM walks GROUP BY vid HAVING min(len(path)) = 4))",
        "best AS (SELECT min(path) AS path FROM walks, goal WHERE vid = v AND len(path) = 4)",
        select="SELECT i::INTEGER AS step, path[i + 1] AS vid FROM best, range(4) t(i) WHERE path IS NOT NULL",
    ),
)

# Measures of time and cost: rows without SQL.

#: Pairs of a timed batch.
TIMED = 10_000


def _timed_orders(s: SparkSession, d: str, g: str) -> DataFrame:
    dag = index_of(s, d, g).dag
    return metrics.timed_orders(dag, settled(orders.two_orders(dag).select("comp", "ord1")))


def _timed_answers(s: SparkSession, d: str, g: str, k: int) -> DataFrame:
    ix, graph = index_of(s, d, g), build(s, d, g)
    batch = settled(workload.pairs(s, _n(s, d, g), TIMED).withColumn("k", F.lit(k)))
    ways = {"index": lambda: query.answer(batch, ix), "index without cuts": lambda: query.answer(batch, ix, cuts=frozenset()), "search": lambda: baselines.bfs_answer(graph, batch)}
    return metrics.compared(s, ways, TIMED, limit=600)


_add("timed_build_g1", lambda s, d: metrics.timed_build(build(s, d, "g1")))
_add("index_bytes_disk_g1", lambda s, d: metrics.index_bytes_disk(index_of(s, d, "g1")))
for _g in ("g1", "g9"):
    _add(f"timed_orders_{_g}", partial(_timed_orders, g=_g))
_add("timed_answers_k4_g1", partial(_timed_answers, g="g1", k=4))


def queries() -> dict[str, Query]:
    from hopreach.operators import relational
    from hopreach.streaming import stream

    return _queries | relational.queries() | stream.queries()


def oracle_sql() -> dict[str, str]:
    from hopreach.operators import relational
    from hopreach.streaming import stream

    return _sql | relational.oracle_sql() | stream.oracle_sql()


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return workload_answers(spark, sf_dir)
