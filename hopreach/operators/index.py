"""The whole index of a graph: build, save, load."""

from __future__ import annotations

import json
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach.operators.components import condense, strong_components
from hopreach.operators.graph import Graph
from hopreach.operators.orders import two_orders
from hopreach.operators.unfold import bfs, labelled, super_root_edges, sweep_roots, unfold
from hopreach.plans.rounds import is_empty, laid_out, settled

#: Width in ``tin`` of one chunk of a vertex's occurrences: no chunk has more entries.
CHUNK = 4096


@dataclass
class HopIndex:
    """``vertices`` (vid, comp, ord1, ord2, tin, tout, lvl, echo_gap, out_deg, in_deg),
    ``occurrences`` (vid, chunk, tin_lo, tin_hi, min_lvl, occ), ``edges`` by src and
    ``edges_by_dst``: each dealt and sorted by its key once; ``meta`` counts."""

    edges: DataFrame
    edges_by_dst: DataFrame
    vertices: DataFrame
    occurrences: DataFrame
    tree: DataFrame
    dag: Graph
    meta: dict = field(default_factory=dict)


def occurrence_lists(tree: DataFrame, chunk: int = CHUNK) -> DataFrame:
    """All nodes of each vertex, sorted by ``tin``, cut by ranges of ``tin``: a hub is many rows."""
    parts = tree.groupBy("vid", F.expr(f"cast(tin div {chunk} as int)").alias("chunk"))
    return parts.agg(F.min("tin").alias("tin_lo"), F.max("tin").alias("tin_hi"), F.min("lvl").alias("min_lvl"), F.sort_array(F.collect_list(F.struct("tin", "lvl"))).alias("occ"))


def build_index(g: Graph, roots: str = "components", chunk: int = CHUNK, one_task: int = 0) -> HopIndex:
    """Components, orders, unfolding, labels and occurrence lists, all in rounds of joins.
    With ``one_task`` components and orders of at most so many vertices and edges are found
    in one task instead. A graph without a cycle is not condensed."""
    comp = strong_components(g, one_task=one_task)
    acyclic = is_empty(comp.where("vid != comp"))
    dag = g if acyclic else condense(g, comp)
    orders = two_orders(dag, one_task=one_task)
    start = settled(super_root_edges(g, comp, dag) if roots == "components" else sweep_roots(g))
    tree = labelled(unfold(g, start, bfs(g, start)))
    names = comp.join(orders, "comp").select("vid", "comp", "ord1", "ord2")
    own = tree.where("not is_echo").select("vid", "tin", "tout", "lvl", "echo_gap")
    vertices = settled(g.vertices.join(names, "vid").join(own, "vid").select("vid", "comp", "ord1", "ord2", "tin", "tout", "lvl", "echo_gap", "out_deg", "in_deg"))
    occurrences = settled(occurrence_lists(tree, chunk))
    n, m = g.vertices.count(), g.edges.count()
    meta = {"vertices": n, "edges": m, "roots": start.count(), "echoes": tree.where("is_echo").count(), "components": dag.vertices.count(), "chunk": chunk}
    return HopIndex(laid_out(g.edges, "src"), laid_out(g.edges, "dst"), laid_out(vertices, "vid"), laid_out(occurrences, "vid"), tree, dag, meta)


def save(index: HopIndex, path: str) -> None:
    """Write a new version, then point to it: readers see the old index or the new one."""
    version = f"v-{uuid.uuid4().hex[:12]}"
    for name, df in (("vertices", index.vertices), ("occurrences", index.occurrences), ("tree", index.tree), ("edges_by_src", index.edges), ("edges_by_dst", index.edges_by_dst), ("dag_edges", index.dag.edges), ("dag_vertices", index.dag.vertices)):
        key = {"edges_by_src": "src", "dag_edges": "src", "edges_by_dst": "dst"}.get(name, "vid")
        df.repartitionByRange(key).sortWithinPartitions(key).write.parquet(f"{path}/{version}/{name}")
    spark = index.vertices.sparkSession
    spark.createDataFrame([(version, json.dumps(index.meta))], "version string, meta string").coalesce(1).write.mode("overwrite").json(f"{path}/current")


def load(spark: SparkSession, path: str) -> HopIndex:
    current = spark.read.schema("version string, meta string").json(f"{path}/current").first()
    at = {n: spark.read.parquet(f"{path}/{current.version}/{n}") for n in ("vertices", "occurrences", "tree", "edges_by_src", "edges_by_dst", "dag_edges", "dag_vertices")}
    return HopIndex(laid_out(at["edges_by_src"], "src"), laid_out(at["edges_by_dst"], "dst"), laid_out(at["vertices"], "vid"), laid_out(at["occurrences"], "vid"), at["tree"], Graph(at["dag_edges"], at["dag_vertices"]), json.loads(current.meta))
