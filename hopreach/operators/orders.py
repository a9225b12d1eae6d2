"""Two topological orders of a DAG.

``ord1`` numbers vertices by (layer, id). ``ord2`` is the order in which vertices are
taken if always the freed vertex of largest ``ord1`` comes first. The vertex that frees
another is its in-neighbour taken last, so ``ord2`` is the preorder of a forest and follows
from path keys: a vertex's key is the largest key among its in-neighbours, then itself.
Keys are found layer by layer; no vertex is popped one by one.

The sequential constructions by heap and by stack run in one task, to compare with.
"""

from __future__ import annotations

import heapq

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopreach.operators.graph import Graph
from hopreach.plans.rounds import in_one_task, is_empty, ranked, settled
from hopreach.shipping import ship

def layered(dag: Graph) -> DataFrame:
    """(comp, layer, path): longest-path layers and the path keys of ``ord2``."""
    own = F.struct((-F.col("layer")).alias("l"), (-F.col("comp")).alias("c"))
    front = settled(dag.vertices.where("in_deg = 0").select(F.col("vid").alias("comp"), F.lit(0).alias("layer")).select("comp", "layer", F.array(own).alias("path")))
    waiting = dag.vertices.where("in_deg > 0").select("vid", F.col("in_deg").cast("long").alias("open"), F.lit(None).cast(front.schema["path"].dataType).alias("best"))
    out, layer = front, 0
    while not is_empty(front):
        layer += 1
        told = dag.edges.join(front.select(F.col("comp").alias("src"), "path"), "src").groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("n"), F.max("path").alias("seen"))
        state = settled(waiting.join(told, "vid", "left").select("vid", (F.col("open") - F.coalesce("n", F.lit(0))).alias("open"), F.greatest("best", "seen").alias("best")))
        freed = state.where("open = 0").select(F.col("vid").alias("comp"), F.lit(layer).alias("layer"), "best")
        front = settled(freed.select("comp", "layer", F.concat("best", F.array(own)).alias("path")))
        waiting = state.where("open > 0")
        out = out.union(front)
    if not is_empty(waiting):
        raise ValueError("the graph has a cycle")
    return settled(out)


def two_orders(dag: Graph, one_task: int = 0) -> DataFrame:
    """(comp, layer, ord1, ord2), found layer by layer. With ``one_task`` a DAG of at most so
    many vertices and edges is numbered by the stack construction in one task."""
    if one_task and dag.edges.limit(one_task).count() + dag.vertices.limit(one_task).count() < one_task:
        return settled(_in_one_task(dag))
    keys = layered(dag)
    first = ranked(keys, "layer", "comp", name="ord1")
    return settled(ranked(first, "path", name="ord2").select("comp", "layer", "ord1", "ord2"))


def take_by_heap(n: int, out: list[list[int]], ord1: list[int]) -> list[int]:
    """The taking order, with freed vertices in a heap by ``ord1``."""
    open_ = [0] * n
    for targets in out:
        for t in targets:
            open_[t] += 1
    heap = [(-ord1[v], v) for v in range(n) if not open_[v]]
    heapq.heapify(heap)
    ord2 = [0] * n
    for place in range(n):
        _, v = heapq.heappop(heap)
        ord2[v] = place
        for t in out[v]:
            open_[t] -= 1
            if not open_[t]:
                heapq.heappush(heap, (-ord1[t], t))
    return ord2


def take_by_stack(n: int, out: list[list[int]], ord1: list[int]) -> list[int]:
    """The same order without a heap: what a vertex frees is larger in ``ord1`` than all
    that waits, so sorting each freed set and laying it on top is enough (for an ``ord1``
    sorted by layer)."""
    open_ = [0] * n
    for targets in out:
        for t in targets:
            open_[t] += 1
    stack = sorted((v for v in range(n) if not open_[v]), key=lambda v: ord1[v])
    ord2, place = [0] * n, 0
    while stack:
        v = stack.pop()
        ord2[v] = place
        place += 1
        freed = []
        for t in out[v]:
            open_[t] -= 1
            if not open_[t]:
                freed.append(t)
        stack += sorted(freed, key=lambda t: ord1[t])
    return ord2


def _in_one_task(dag: Graph) -> DataFrame:
    rows = dag.vertices.select(F.col("vid").alias("src"), F.lit(None).cast("long").alias("dst")).union(dag.edges.select("src", "dst"))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        ids = sorted(frame[frame.dst.isna()].src.tolist())
        place = {c: i for i, c in enumerate(ids)}
        out: list[list[int]] = [[] for _ in ids]
        open_ = [0] * len(ids)
        for s, d in frame[frame.dst.notna()][["src", "dst"]].astype("int64").itertuples(index=False):
            out[place[s]].append(place[d])
            open_[place[d]] += 1
        layer, front, depth = [0] * len(ids), [v for v, n in enumerate(open_) if not n], 0
        met = len(front)
        while front:
            depth, above, front = depth + 1, front, []
            for v in above:
                for t in out[v]:
                    open_[t] -= 1
                    if not open_[t]:
                        layer[t] = depth
                        front.append(t)
            met += len(front)
        if met < len(ids):
            raise ValueError("the graph has a cycle")
        ord1 = [0] * len(ids)
        for i, v in enumerate(sorted(range(len(ids)), key=lambda v: (layer[v], v))):
            ord1[v] = i
        return pd.DataFrame({"comp": ids, "layer": layer, "ord1": ord1, "ord2": take_by_stack(len(ids), out, ord1)})

    return in_one_task(rows, run, "comp long, layer int, ord1 long, ord2 long")


def second_order(dag: Graph, ord1: DataFrame, method: str) -> DataFrame:
    """(comp, ord2) by the sequential construction ``method`` (heap or stack) on a DAG of any
    size. It takes one vertex after the other, so it is one task; that streams the edges,
    sorted by Spark, and holds four bytes for each and some dozens for a vertex (eight and more
    above 2**31 vertices)."""
    n, m = dag.vertices.count(), dag.edges.count()
    take = {"heap": take_by_heap, "stack": take_by_stack}[method]
    near, far = ord1.select(F.col("comp").alias("src"), F.col("ord1").alias("s")), ord1.select(F.col("comp").alias("dst"), F.col("ord1").alias("t"))
    edges = dag.edges.join(near, "src").join(far, "dst").select("s", "t")
    kind = np.int32 if n < 2**31 else np.int64
    if not n:
        return ord1.select("comp", F.col("ord1").alias("ord2"))

    def work(batches):
        targets, degrees, at = np.empty(m, kind), np.zeros(n + 1, np.int64), 0
        for batch in batches:
            s, t = (batch.column(i).to_numpy() for i in range(2))
            s, t = s[s >= 0], t[s >= 0]  # the row that starts the task has no edge
            targets[at : at + len(t)] = t
            at += len(t)
            degrees[1:] += np.bincount(s, minlength=n) if len(s) > n else 0
            if len(s) <= n:
                np.add.at(degrees, s + 1, 1)
        ord2 = np.asarray(take(n, Targets(targets, np.cumsum(degrees)), range(n)), np.int64)
        for start in range(0, n, 1 << 16):
            part = ord2[start : start + (1 << 16)]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(start, start + len(part))), pa.array(part)], ["ord1", "ord2"])

    ship(dag.edges.sparkSession)
    started = edges.sparkSession.range(1).select(F.lit(-1).cast("long").alias("s"), F.lit(-1).cast("long").alias("t"))
    placed = edges.union(started).repartition(1).sortWithinPartitions("s").mapInArrow(work, "ord1 long, ord2 long")
    return ord1.join(placed, "ord1").select("comp", "ord2")


class Targets:
    """The targets of each vertex as slices of one array."""

    def __init__(self, flat: np.ndarray, bounds: np.ndarray):
        self.flat, self.bounds = flat, bounds

    def __getitem__(self, v: int) -> list[int]:
        return self.flat[self.bounds[v] : self.bounds[v + 1]].tolist()

    def __iter__(self):
        return (self[v] for v in range(len(self.bounds) - 1))


def order_violations(dag: Graph, orders: DataFrame) -> DataFrame:
    """One row: DAG edges that an order does not respect, and ranks that are no permutation."""
    s, d = orders.select(F.col("comp").alias("src"), F.col("ord1").alias("s1"), F.col("ord2").alias("s2")), orders.select(F.col("comp").alias("dst"), F.col("ord1").alias("d1"), F.col("ord2").alias("d2"))
    bad = dag.edges.join(s, "src").join(d, "dst").where("s1 >= d1 or s2 >= d2").agg(F.count("*").alias("n"))
    shape = orders.agg((F.count("*") - F.countDistinct("ord1") + F.count("*") - F.countDistinct("ord2")).alias("m"))
    return bad.crossJoin(shape).select((F.col("n") + F.col("m")).alias("violations"))


def order_excludes(o1u: Column, o2u: Column, o1v: Column, o2v: Column) -> Column:
    """Surely unreachable: an order puts u's component behind v's."""
    return (o1u > o1v) | (o2u > o2v)
