"""Strongly connected components by trimming, forward colouring and backward sweeps."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.operators.graph import Graph
from hopreach.plans.rounds import in_one_task, is_empty, settled

#: Trimming rounds before each colouring; what is left of long fringes waits for the next pass.
TRIM_ROUNDS = 4


def _trim(vertices: DataFrame, edges: DataFrame) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(singletons, vertices left, edges left): without an in-edge or an out-edge a vertex is its own component."""
    inner = edges.select(F.col("src").alias("vid")).intersect(edges.select(F.col("dst").alias("vid")))
    left = settled(vertices.join(inner, "vid", "left_semi"))
    alone = vertices.join(left, "vid", "left_anti").select("vid", F.col("vid").alias("head"))
    kept = edges.join(left.toDF("src"), "src", "left_semi").join(left.toDF("dst"), "dst", "left_semi")
    return settled(alone), left, settled(kept)


def _colours(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """(vid, colour): the largest vertex that reaches it. Only changed colours are sent on."""
    colour = settled(vertices.select("vid", F.col("vid").alias("colour")))
    changed = colour
    while True:
        sent = edges.join(changed.select(F.col("vid").alias("src"), "colour"), "src").groupBy(F.col("dst").alias("vid")).agg(F.max("colour").alias("new"))
        raised = settled(colour.join(sent, "vid").where("new > colour").select("vid", F.col("new").alias("colour")))
        if is_empty(raised):
            return colour
        colour = settled(colour.join(raised.withColumnRenamed("colour", "new"), "vid", "left").select("vid", F.coalesce("new", "colour").alias("colour")))
        changed = raised


def _swept(colour: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices that reach the head of their colour inside it."""
    same = edges.join(colour.toDF("src", "c"), "src").join(colour.toDF("dst", "d"), "dst").where("c = d").select("src", "dst")
    same = settled(same)
    found = settled(colour.where("vid = colour").select("vid", F.col("colour").alias("head")))
    front = found
    while True:
        met = same.join(front.select(F.col("vid").alias("dst"), "head"), "dst").select(F.col("src").alias("vid"), "head").distinct()
        front = settled(met.join(found, "vid", "left_anti"))
        if is_empty(front):
            return found
        found = settled(found.union(front))


def tarjan(n: int, out: list[list[int]]) -> list[int]:
    """A component number for each vertex, by depth-first search without recursion."""
    index, low, comp = [0] * n, [0] * n, [-1] * n
    clock, stack = 0, []
    for start in range(n):
        if index[start]:
            continue
        walk = [(start, iter(out[start]))]
        clock += 1
        index[start] = low[start] = clock
        stack.append(start)
        while walk:
            v, rest = walk[-1]
            for t in rest:
                if not index[t]:
                    clock += 1
                    index[t] = low[t] = clock
                    stack.append(t)
                    walk.append((t, iter(out[t])))
                    break
                if comp[t] < 0:
                    low[v] = min(low[v], index[t])
            else:
                walk.pop()
                if walk:
                    low[walk[-1][0]] = min(low[walk[-1][0]], low[v])
                if low[v] == index[v]:
                    while True:
                        t = stack.pop()
                        comp[t] = v
                        if t == v:
                            break
    return comp


def _in_one_task(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """(vid, head) of a graph of checked size."""
    rows = edges.select("src", "dst").union(vertices.select("vid", "vid"))

    def run(frame: pd.DataFrame) -> pd.DataFrame:
        codes, ids = pd.factorize(pd.concat([frame.src, frame.dst]))
        out: list[list[int]] = [[] for _ in ids]
        for a, b in zip(codes[: len(frame)].tolist(), codes[len(frame) :].tolist(), strict=True):
            if a != b:
                out[a].append(b)
        comp = tarjan(len(ids), out)
        return pd.DataFrame({"vid": ids, "head": [ids[c] for c in comp]})

    return in_one_task(rows.toDF("src", "dst"), run, "vid long, head long")


def strong_components(g: Graph, trim: bool = True, one_task: int = 0) -> DataFrame:
    """(vid, comp) with comp the smallest member. With ``one_task`` a remainder of at most so
    many edges and vertices (about 100 bytes each in memory) is finished in one task."""
    vertices, edges = g.vertices.select("vid"), g.edges
    done: list[DataFrame] = []
    while not is_empty(vertices):
        if one_task and edges.limit(one_task + 1).count() <= one_task and vertices.limit(one_task + 1).count() <= one_task:
            done.append(_in_one_task(vertices, edges))
            break
        for _ in range(TRIM_ROUNDS if trim else 0):
            alone, vertices, edges = _trim(vertices, edges)
            if is_empty(alone):
                break
            done.append(alone)
        if is_empty(vertices):
            break
        found = _swept(_colours(vertices, edges), edges)
        done.append(found)
        vertices = settled(vertices.join(found, "vid", "left_anti"))
        edges = settled(edges.join(vertices.toDF("src"), "src", "left_semi").join(vertices.toDF("dst"), "dst", "left_semi"))
    if not done:
        return g.vertices.select("vid", F.col("vid").alias("comp"))
    heads = done[0]
    for part in done[1:]:
        heads = heads.union(part)
    names = heads.groupBy("head").agg(F.min("vid").alias("comp"))
    return settled(heads.join(names, "head").select("vid", "comp"))


def condense(g: Graph, comp: DataFrame) -> Graph:
    """The graph of components."""
    moved = g.edges.join(comp.toDF("src", "s"), "src").join(comp.toDF("dst", "d"), "dst").where("s != d").select(F.col("s").alias("src"), F.col("d").alias("dst"))
    from hopreach.operators.graph import normalize_edges

    return normalize_edges(moved, comp.select(F.col("comp").alias("vid")).distinct())
