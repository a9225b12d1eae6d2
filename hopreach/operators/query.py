"""Answering batches of bounded-hop queries, one round for all queries at a time.

A round holds pairs (qid, u, v) with the hops that are left. Orders and levels refute
pairs, the tree confirms them (and settles their query), the echo gap stops those that
only the tree could have told, and the rest takes one hop on the side of smaller degree.
A pair met in an earlier round had more hops left, so it is not asked again.
"""

from __future__ import annotations

from functools import reduce
from itertools import count

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from hopreach.functions.reach import gap_excludes, interval_contains, level_excludes, order_excludes
from hopreach.operators import reaching
from hopreach.operators.index import HopIndex
from hopreach.plans.rounds import is_empty, ranked, settled

CUTS = frozenset({"order", "level", "gap"})


def screen_trivial(queries: DataFrame, index: HopIndex) -> DataFrame:
    """Queries with ``answer`` and ``decided_by`` where the pair decides alone, else null."""
    known = index.vertices.select("vid")
    rows = queries.join(known.select(F.col("vid").alias("u"), F.lit(True).alias("has_u")), "u", "left").join(known.select(F.col("vid").alias("v"), F.lit(True).alias("has_v")), "v", "left")
    # Unknown ends come last: equal numbers need no graph.
    answer = F.when(F.col("k") < 0, False).when(F.col("u") == F.col("v"), True).when(F.col("k") == 0, False).when(F.col("has_u").isNull() | F.col("has_v").isNull(), False)
    why = F.when(F.col("has_u").isNull() | F.col("has_v").isNull(), F.when(F.col("u") == F.col("v"), "trivial").otherwise("unknown_vertex")).when(answer.isNotNull(), "trivial")
    return rows.select("qid", "u", "v", "k", answer.alias("answer"), why.alias("decided_by"))


def attach(pairs: DataFrame, index: HopIndex) -> DataFrame:
    def of(side: str) -> DataFrame:
        return index.vertices.select(*(F.col(c).alias(side if c == "vid" else f"{c}_{side}") for c in index.vertices.columns))

    return pairs.join(of("u"), "u").join(of("v"), "v")


def tree_probe(pairs: DataFrame, index: HopIndex, probe: str = "sorted", bounded: bool = True) -> DataFrame:
    """The qids with a node of v below u and at most k levels down."""
    near = (F.lit(True) if not bounded else F.coalesce(F.col("o.lvl") - F.col("lvl_u") <= F.col("k"), F.lit(True)))
    if probe == "scan":
        nodes = index.tree.select(F.col("vid").alias("v"), F.struct("tin", "lvl").alias("o"))
        return pairs.join(nodes, "v").where(interval_contains(F.col("tin_u"), F.col("tout_u"), F.col("o.tin")) & near).select("qid").distinct()
    chunks = index.occurrences.withColumnRenamed("vid", "v")
    zone = (F.col("tin_hi") > F.col("tin_u")) & (F.col("tin_lo") < F.col("tout_u"))
    if bounded:
        zone &= F.coalesce(F.col("min_lvl") - F.col("lvl_u") <= F.col("k"), F.lit(True))

    def below(o: Column) -> Column:
        inside = interval_contains(F.col("tin_u"), F.col("tout_u"), o["tin"])
        return inside & F.coalesce(o["lvl"] - F.col("lvl_u") <= F.col("k"), F.lit(True)) if bounded else inside

    return pairs.join(chunks, (pairs.v == chunks.v) & zone).where(F.exists("occ", below)).select("qid").distinct()


def expand(pairs: DataFrame, index: HopIndex, side: str = "adaptive") -> DataFrame:
    """One hop: from u where its out-degree is not above v's in-degree, else back from v."""
    forward = {"forward": F.lit(True), "backward": F.lit(False), "adaptive": F.col("out_deg_u") <= F.col("in_deg_v")}[side]
    ahead = pairs.where(forward).join(index.edges.select(F.col("src").alias("u"), F.col("dst").alias("next")), "u").select("qid", F.col("next").alias("u"), "v", "k")
    back = pairs.where(~forward).join(index.edges_by_dst.select(F.col("dst").alias("v"), F.col("src").alias("next")), "v").select("qid", "u", F.col("next").alias("v"), "k")
    return ahead.union(back).withColumn("k", F.col("k") - 1)


def numbered(queries: DataFrame) -> DataFrame:
    """``queries`` with a number ``nq`` of each row: a qid may stand on several rows."""
    return settled(queries.select("qid", "u", "v", "k").withColumn("nq", F.monotonically_increasing_id()))


def answer(queries: DataFrame, index: HopIndex, cuts: frozenset | set = CUTS, probe: str = "sorted", side: str = "adaptive", dedupe: bool = True, bounded_probe: bool = True, trace: list | None = None, max_rounds: int = 10_000) -> DataFrame:
    """(qid, u, v, k, reachable, decided_by, round), a row for each row of ``queries``: (qid,
    u, v, k), k null for plain reachability; rows may share a qid.

    ``decided_by`` is the test that settled the query: unknown_vertex, trivial, tree (a hit),
    or, where no pair was left, the test that stopped its last pair: order, level, gap (no
    echo within reach), search (no hop left, or nothing new to ask). ``trace`` receives a
    dict of pairs, hits and pairs stopped by each test for each round."""
    rows = numbered(queries)
    screened = settled(screen_trivial(rows.withColumnsRenamed({"qid": "id", "nq": "qid"}), index))
    won = [screened.where("answer").select("qid", "decided_by", F.lit(0).alias("round"))]
    lost = []  # (qid, why, round) of stopped pairs: the last one names the reason
    pairs = settled(screened.where("answer is null").select("qid", "u", "v", "k"))
    seen, round_ = pairs.select("qid", "u", "v"), 0  # tables of settled rounds, united; cut short now and then
    only_tree = index.meta.get("echoes") == 0 and "gap" in cuts
    while not is_empty(pairs):
        known = attach(pairs, index)
        why = F.lit(None).cast("string")
        if "level" in cuts:
            why = F.when(level_excludes(F.col("lvl_u"), F.col("lvl_v"), F.col("k")), "level").otherwise(why)
        if "order" in cuts:
            why = F.when(order_excludes(*(F.col(c) for c in ("ord1_u", "ord2_u", "ord1_v", "ord2_v"))), "order").otherwise(why)
        # One job attaches and judges; what follows reads its result.
        judged = settled(known.withColumn("why", why))
        live = judged.where("why is null")
        hit = tree_probe(live, index, probe, bounded_probe)
        # Arrived, or in one component with hops without bound: no search can be needed.
        here = live.where((F.col("u") == F.col("v")) | (F.col("k").isNull() & (F.col("comp_u") == F.col("comp_v")))).select("qid").distinct()
        hits = settled(hit.union(here).distinct())
        won.append(hits.select("qid", F.lit("tree").alias("decided_by"), F.lit(round_).alias("round")))
        missed = live.join(hits, "qid", "left_anti")
        stop = F.when(F.coalesce(F.col("k") <= 1, F.lit(False)), "search")
        if "gap" in cuts:
            stop = F.when(gap_excludes(F.col("echo_gap_u"), F.col("k")), "gap").otherwise(stop)
        if only_tree:
            stop = F.lit("gap")
        ended = judged.where("why is not null").select("qid", "why").union(missed.select("qid", stop.alias("why")).where("why is not null"))
        lost.append(ended.groupBy("qid").agg(F.max("why").alias("why")).withColumn("round", F.lit(round_)))
        if trace is not None:
            counts = {r.why: r["count"] for r in ended.groupBy("why").count().collect()}  # at most four rows
            trace.append({"round": round_, "pairs": judged.count(), "hits": hits.count()} | {w: counts.get(w, 0) for w in ("order", "level", "gap", "search")})
        if only_tree:
            break
        grown = expand(missed.where(stop.isNull()), index, side)
        if dedupe:
            grown = grown.dropDuplicates(["qid", "u", "v"]).join(seen, ["qid", "u", "v"], "left_anti")
        pairs = settled(grown)
        round_ += 1
        if round_ >= max_rounds:
            raise ValueError(f"unfinished after {max_rounds} rounds")
        if dedupe:
            seen = seen.union(pairs.select("qid", "u", "v"))
        if round_ % 8 == 0:
            seen, won, lost = settled(seen), [settled(reduce(DataFrame.union, won))], [settled(reduce(DataFrame.union, lost))]
    out = rows.join(reduce(DataFrame.union, won).withColumnRenamed("qid", "nq"), "nq", "left").join(screened.select(F.col("qid").alias("nq"), F.col("decided_by").alias("screen")), "nq", "left")
    if lost:
        last = reduce(DataFrame.union, lost).groupBy(F.col("qid").alias("nq")).agg(F.max(F.struct("round", "why")).alias("end"))
        out = out.join(last, "nq", "left")
    else:
        out = out.withColumn("end", F.lit(None).cast("struct<round:int,why:string>"))
    return out.select("qid", "u", "v", "k", F.col("decided_by").isNotNull().alias("reachable"), F.coalesce("decided_by", "screen", "end.why", F.lit("search")).alias("decided_by"), F.coalesce("round", "end.round", F.lit(0)).alias("round"))


def answer_in_waves(queries: DataFrame, index: HopIndex, waves: int, **how) -> DataFrame:
    """The same answers, ``waves`` parts of the queries (by qid) one after the other: each
    part's pairs are a fraction of the whole, for batches whose frontier would spill."""
    parts = [answer(queries.where(F.pmod(F.xxhash64("qid"), F.lit(waves)) == w), index, **how) for w in range(waves)]
    return reduce(DataFrame.union, parts)


def is_reachable(index: HopIndex, u: int, v: int, k: int | None) -> bool:
    """One query. The labels of u and v are read with a filter on ``vid`` that reaches the
    files; most queries are told by them and by v's occurrences alone, only the rest runs the
    rounds."""
    if u is None or v is None or (k is not None and k < 0):
        return False
    if u == v:
        return True
    ends = {r.vid: r for r in index.vertices.where(F.col("vid").isin(u, v)).collect()}  # two rows at most
    if k == 0 or len(ends) < 2:
        return False
    a, b = ends[u], ends[v]
    if a.ord1 > b.ord1 or a.ord2 > b.ord2 or (k is not None and b.lvl - a.lvl > k):
        return False
    if k is None and a.comp == b.comp:
        return True
    near = F.lit(True) if k is None else F.col("o.lvl") - a.lvl <= k
    nodes = index.occurrences.where((F.col("vid") == v) & (F.col("tin_hi") > a.tin) & (F.col("tin_lo") < a.tout)).select(F.explode("occ").alias("o"))
    if not is_empty(nodes.where((F.col("o.tin") > a.tin) & (F.col("o.tin") < a.tout) & near)):
        return True
    if a.echo_gap >= (2_147_483_647 if k is None else k) or k == 1:
        return False
    one = index.vertices.sparkSession.createDataFrame([(0, u, v, k)], "qid long, u long, v long, k int")
    return answer(one, index).first().reachable


def within_hops(edges: DataFrame, sources: DataFrame, k: int | None, backward: bool = False) -> DataFrame:
    """(src, dst, hops): everything at most k hops after (or before) each source (vid);
    k null: everything, however far. Pairs are told by tasks that hold the edges, and by
    rounds over written pairs where the edges are too many for a task."""
    a, b = ("dst", "src") if backward else ("src", "dst")
    graph = reaching.packed(edges, backward)
    if graph is not None:
        return reaching.pairs(graph, sources, k).toDF(a, b, "hops").select("src", "dst", "hops")
    front = settled(sources.select(F.col("vid").alias("s"), F.col("vid").alias("t"), F.lit(0).alias("hops")))
    seen = front
    for hop in count(1) if k is None else range(1, k + 1):
        met = edges.select(F.col(a).alias("t"), F.col(b).alias("n")).join(front.select("s", "t"), "t").select("s", F.col("n").alias("t")).distinct()
        front = settled(met.join(seen, ["s", "t"], "left_anti").withColumn("hops", F.lit(hop)))
        if is_empty(front):
            break
        seen = settled(seen.union(front))
    names = ("dst", "src") if backward else ("src", "dst")
    return seen.where("hops > 0").select(F.col("s").alias(names[0]), F.col("t").alias(names[1]), "hops").select("src", "dst", "hops")


def within_hops_of_few(edges: DataFrame, sources: list[int], k: int) -> DataFrame:
    """The rows of :func:`within_hops` for few sources over a large graph: a vertex has one bit
    for each source, so a round is one row an edge however many sources meet there."""
    spark = edges.sparkSession
    words = [f"w{i}" for i in range(-(-len(sources) // 63))]
    names = sorted(sources)
    rows = [(u, *(1 << i % 63 if i // 63 == w else 0 for w in range(len(words)))) for i, u in enumerate(names)]
    front = seen = settled(spark.createDataFrame(rows, ", ".join(["vid long", *(f"{w} long" for w in words)])))
    levels = []
    for hop in range(1, k + 1):
        met = edges.join(front.withColumnRenamed("vid", "src"), "src").groupBy(F.col("dst").alias("vid")).agg(*(F.bit_or(w).alias(w) for w in words))
        old = seen.select("vid", *(F.col(w).alias(f"old_{w}") for w in words))
        new = met.join(old, "vid", "left").select("vid", *(F.col(w).bitwiseAND(F.bitwise_not(F.coalesce(f"old_{w}", F.lit(0).cast("long")))).alias(w) for w in words))
        front = settled(new.where(" or ".join(f"{w} != 0" for w in words)))
        if is_empty(front):
            break
        levels.append(front.withColumn("hops", F.lit(hop)))
        seen = settled(seen.union(front).groupBy("vid").agg(*(F.bit_or(w).alias(w) for w in words)))
    if not levels:
        return spark.createDataFrame([], "src long, dst long, hops int")
    told = [F.when(F.col(f"w{i // 63}").bitwiseAND(F.lit(1 << i % 63).cast("long")) != 0, F.lit(u).cast("long")) for i, u in enumerate(names)]
    return reduce(DataFrame.union, levels).select(F.explode(F.array(*told)).alias("src"), F.col("vid").alias("dst"), "hops").where("src is not null")


def counted_by_hops(edges: DataFrame, sources: DataFrame, k: int | None, words: int = 4) -> list[tuple[int, int]]:
    """(hop, pairs) for each hop up to k (null: the last that meets a new pair): how many pairs
    of a source (vid) and another vertex are that far apart. Counted by tasks that hold the
    edges. Where these are too many for a task, a row is a vertex and a block of 64 * ``words``
    sources with one bit for each, so the pairs themselves are never written, and a round is one
    shuffle of edges times blocks at most."""
    sources = settled(sources.select("vid").distinct())
    graph = reaching.packed(edges)
    if graph is not None:
        return reaching.counts(graph, sources, k)
    bits, old = [f"w{i}" for i in range(words)], [f"old_{i}" for i in range(words)]
    zero = F.lit(0).cast("long")
    one = F.call_function("shiftleft", F.lit(1).cast("long"), (F.col("at") % 64).cast("int"))
    block = F.expr(f"cast(at div {64 * words} as int)").alias("block")
    began = ranked(sources, "vid", name="at")
    # A state holds what is met in a round (w) and what was met before it (old).
    state = settled(began.select("vid", block, *(F.when(F.expr(f"cast(at div 64 as int) % {words}") == i, one).otherwise(zero).alias(w) for i, w in enumerate(bits)), *(zero.alias(o) for o in old)))
    state = settled(state.groupBy("vid", "block").agg(*(F.bit_or(c).alias(c) for c in bits + old)))
    steps, told = edges.select(F.col("src").alias("vid"), "dst"), []
    any_bit = " or ".join(f"{w} != 0" for w in bits)
    for hop in count(1) if k is None else range(1, k + 1):
        met = steps.join(state.where(any_bit).select("vid", "block", *bits), "vid").select(F.col("dst").alias("vid"), "block", *bits, *(zero.alias(o) for o in old))
        before = state.select("vid", "block", *(zero.alias(w) for w in bits), *(F.col(w).bitwiseOR(F.col(o)).alias(o) for w, o in zip(bits, old, strict=True)))
        both = met.union(before).groupBy("vid", "block").agg(*(F.bit_or(c).alias(c) for c in bits + old))
        state = settled(both.select("vid", "block", *(F.col(w).bitwiseAND(F.bitwise_not(o)).alias(w) for w, o in zip(bits, old, strict=True)), *old))
        new = state.agg(F.sum(reduce(lambda a, b: a + b, (F.bit_count(w).cast("long") for w in bits))).alias("n")).first().n
        if not new:
            break
        told.append((hop, new))
    return told


@udtf(returnType="step int, vid long")
class HopPath:
    """Table function over edges: the smallest of the shortest paths from u to v."""

    def __init__(self):
        self.out, self.ask = {}, None

    def eval(self, edge, u: int, v: int, k: int):
        self.ask = u, v, k
        self.out.setdefault(edge["src"], []).append(edge["dst"])

    def terminate(self):
        if self.ask is None:
            return
        u, v, k = self.ask
        front = {u: (u,)}
        paths = dict(front)
        while front and v not in paths and k > 0:
            met: dict = {}
            for a in sorted(front, key=front.get):
                for b in sorted(self.out.get(a, ())):
                    if b not in paths and b not in met:
                        met[b] = front[a] + (b,)
            paths, front, k = paths | met, met, k - 1
        for step, vid in enumerate(paths.get(v, ())):
            yield step, vid


def hop_path(edges: DataFrame, u: int, v: int, k: int) -> DataFrame:
    """(step, vid): one path of at most k hops from u to v, no rows if there is none or u = v.
    The table function gets only the edges that lie on such a path; it is a diagnostic."""
    spark = edges.sparkSession

    def near(vid: int, backward: bool, end: str, name: str) -> DataFrame:
        one = spark.createDataFrame([(vid,)], "vid long")
        met = within_hops(edges, one, max(k - 1, 0), backward).select(F.col("src" if backward else "dst").alias(end), F.col("hops").alias(name))
        return met.where(F.col(end) != vid).union(spark.createDataFrame([(vid, 0)], f"{end} long, {name} int"))

    between = edges.join(near(u, False, "src", "before"), "src").join(near(v, True, "dst", "behind"), "dst").where(F.col("before") + 1 + F.col("behind") <= k)
    return HopPath(between.select("src", "dst").asTable().withSinglePartition(), F.lit(u), F.lit(v), F.lit(k))
