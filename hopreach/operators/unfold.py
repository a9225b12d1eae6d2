"""Unfolding a graph into a tree with one node per edge, and the labels of its nodes.

A super-root (vid -1) points to one vertex of every source component. Breadth-first rounds
give each vertex its level and its tree parent (smallest in-neighbour one level up). Every
other edge is an echo: a leaf that repeats its end vertex. Sizes and echo gaps are summed
up, and intervals down, by pointer doubling: the logarithm of the depth in rounds, and one
row a node in each. Children of a hub are added up in range partitions, never in one task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.operators.graph import Graph
from hopreach.plans.rounds import is_empty, running_sum, settled

ROOT = -1
#: ``echo_gap`` where no echo lies below.
NO_GAP = 2_147_483_647


def super_root_edges(g: Graph, comp: DataFrame, dag: Graph) -> DataFrame:
    """(vid): the smallest vertex of every component without an in-edge."""
    heads = dag.vertices.where("in_deg = 0").select(F.col("vid").alias("comp"))
    return comp.join(heads, "comp", "left_semi").groupBy("comp").agg(F.min("vid").alias("vid")).select("vid")


def sweep_roots(g: Graph) -> DataFrame:
    """The literal choice of roots: all vertices without an in-edge, then the smallest
    unvisited vertex again and again. What is unvisited is picked if no smaller unvisited
    vertex reaches it, so the picks are the vertices that stay their own smallest source."""
    roots = settled(g.vertices.where("in_deg = 0").select("vid"))
    rest = settled(g.vertices.select("vid").join(bfs(g, roots).select("vid"), "vid", "left_anti"))
    inside = settled(g.edges.join(rest.toDF("src"), "src", "left_semi").join(rest.toDF("dst"), "dst", "left_semi"))
    least = changed = settled(rest.select("vid", F.col("vid").alias("least")))
    while not is_empty(changed):
        sent = inside.join(changed.toDF("src", "least"), "src").groupBy(F.col("dst").alias("vid")).agg(F.min("least").alias("new"))
        changed = settled(least.join(sent, "vid").where("new < least").select("vid", F.col("new").alias("least")))
        least = settled(least.join(changed.toDF("vid", "new"), "vid", "left").select("vid", F.coalesce("new", "least").alias("least")))
    return settled(roots.union(least.where("vid = least").select("vid")))


def bfs(g: Graph, roots: DataFrame) -> DataFrame:
    """(vid, lvl, parent): levels from the super-root, settled strictly round by round."""
    front = settled(roots.select("vid", F.lit(1).alias("lvl"), F.lit(ROOT).cast("long").alias("parent")))
    seen, level = front, 1
    while True:
        level += 1
        met = g.edges.join(front.select(F.col("vid").alias("src")), "src").join(seen.select(F.col("vid").alias("dst")), "dst", "left_anti")
        front = settled(met.groupBy(F.col("dst").alias("vid")).agg(F.min("src").alias("parent")).select("vid", F.lit(level).alias("lvl"), "parent"))
        if is_empty(front):
            return seen
        seen = seen.union(front)
        if level % 8 == 0:
            seen = settled(seen)


def unfold(g: Graph, roots: DataFrame, levels: DataFrame) -> DataFrame:
    """(parent, vid, is_echo, lvl): every node but the root."""
    primary = levels.select("parent", "vid", F.lit(False).alias("is_echo"), "lvl")
    above = levels.select(F.col("vid").alias("src"), (F.col("lvl") + 1).alias("lvl"))
    own = levels.select(F.col("vid").alias("dst"), F.col("parent").alias("own"))
    other = g.edges.join(above, "src").join(own, "dst").where("src != own")
    echoes = other.select(F.col("src").alias("parent"), F.col("dst").alias("vid"), F.lit(True).alias("is_echo"), "lvl")
    return settled(primary.union(echoes))


def _doubled(up: DataFrame) -> DataFrame | None:
    """(vid, anc): pointers twice as long, without those that leave the tree; None at the end."""
    far = settled(up.join(up.toDF("anc", "top"), "anc").select("vid", F.col("top").alias("anc")))
    return None if is_empty(far) else far


def subtree_sums(tree: DataFrame) -> DataFrame:
    """(vid, size, echo_gap) of the primaries: nodes below and hops to the nearest echo.

    What is known of a vertex covers its subtree to a depth of 1, 2, 4, ...: each round adds
    what its descendants at exactly that depth know."""
    echoes = tree.where("is_echo").groupBy(F.col("parent").alias("vid")).agg(F.count("*").alias("e"))
    real = tree.where("not is_echo").select("vid", "parent")
    state = settled(real.join(echoes, "vid", "left").select("vid", (F.coalesce("e", F.lit(0)) + 1).alias("size"), F.when(F.col("e") > 0, 1).otherwise(NO_GAP).alias("echo_gap")))
    up, step = settled(real.where(F.col("parent") != ROOT).select("vid", F.col("parent").alias("anc"))), 1
    if is_empty(up):
        return state
    while up is not None:
        told = up.join(state, "vid").groupBy(F.col("anc").alias("vid")).agg(F.sum("size").alias("more"), F.min("echo_gap").alias("g"))
        nearer = F.when(F.col("g") < NO_GAP, F.least("echo_gap", F.col("g") + step)).otherwise(F.col("echo_gap"))
        state = settled(state.join(told, "vid", "left").select("vid", (F.col("size") + F.coalesce("more", F.lit(0))).alias("size"), nearer.cast("int").alias("echo_gap")))
        up, step = _doubled(up), step * 2
    return state


def path_sums(steps: DataFrame) -> DataFrame:
    """(vid, total) of ``steps`` (vid, parent, step) summed from the root down to each vertex."""
    state = settled(steps.select("vid", F.col("step").alias("total")))
    up = settled(steps.where(F.col("parent") != ROOT).select("vid", F.col("parent").alias("anc")))
    if is_empty(up):
        return state
    while up is not None:
        above = up.join(state.toDF("anc", "more"), "anc").select("vid", "more")
        state = settled(state.join(above, "vid", "left").select("vid", (F.col("total") + F.coalesce("more", F.lit(0))).alias("total")))
        up = _doubled(up)
    return state


def labelled(tree: DataFrame) -> DataFrame:
    """The nodes with tin, tout (null on echoes), size and echo_gap (primaries)."""
    real = ~F.col("is_echo")
    sums = subtree_sums(tree)
    sized = tree.select("parent", "vid", "is_echo", "lvl").join(sums, "vid", "left").select("parent", "vid", "is_echo", "lvl", F.when(real, F.col("size")).otherwise(1).alias("size"), F.when(real, F.col("echo_gap")).alias("echo_gap"))
    # Earlier siblings shift a node by twice the sum of their sizes.
    summed = settled(running_sum(sized, "size", "parent", "vid"))
    first = summed.groupBy("parent").agg(F.min("before").alias("first"))
    shifted = settled(summed.join(first, "parent").withColumn("shift", 1 + 2 * (F.col("before") - F.col("first"))).drop("before", "first"))
    begun = path_sums(shifted.where("not is_echo").select("vid", "parent", F.col("shift").alias("step")))
    base = begun.select(F.col("vid").alias("parent"), F.col("total").alias("base"))
    placed = shifted.join(base, "parent", "left").withColumn("tin", F.coalesce("base", F.lit(0)) + F.col("shift"))
    return settled(placed.select("parent", "vid", "is_echo", "lvl", "tin", F.when(real, F.col("tin") + 2 * F.col("size") - 1).alias("tout"), F.when(real, F.col("size")).alias("size"), "echo_gap"))


def interval_crossings(labels: DataFrame) -> DataFrame:
    """One row: primaries whose interval does not lie strictly inside their parent's."""
    up = labels.where("not is_echo").select(F.col("vid").alias("parent"), F.col("tin").alias("a"), F.col("tout").alias("b"))
    bad = F.coalesce((F.col("tin") <= F.col("a")) | (F.coalesce("tout", F.col("tin") + 1) >= F.col("b")), F.lit(False))
    return labels.join(up, "parent").agg(F.coalesce(F.sum(bad.cast("int")), F.lit(0)).cast("long").alias("violations"))
