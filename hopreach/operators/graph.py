"""Simple directed graphs: normal form, vertex numbers, statistics."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.plans.rounds import ranked, settled


@dataclass
class Graph:
    """``edges`` (src, dst) without loops and repeats; ``vertices`` (vid, out_deg, in_deg)."""

    edges: DataFrame
    vertices: DataFrame


def normalize_edges(raw: DataFrame, vertices: DataFrame | None = None) -> Graph:
    """Drop nulls, loops and repeats; count degrees. Vertices without an edge come in
    through ``vertices`` (vid) only."""
    edges = settled(raw.select(F.col("src").cast("long"), F.col("dst").cast("long")).where("src is not null and dst is not null and src != dst").dropDuplicates())
    ends = edges.select(F.col("src").alias("vid"), F.lit(1).alias("o"), F.lit(0).alias("i")).union(edges.select("dst", F.lit(0), F.lit(1)))
    loops = raw.where("src = dst").select(F.col("src").cast("long").alias("vid"), F.lit(0).alias("o"), F.lit(0).alias("i"))
    ends = ends.union(loops)
    if vertices is not None:
        ends = ends.union(vertices.select(F.col("vid").cast("long"), F.lit(0), F.lit(0)))
    degrees = ends.groupBy("vid").agg(F.sum("o").alias("out_deg"), F.sum("i").alias("in_deg"))
    return Graph(edges, settled(degrees))


def encode_vertices(raw: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Edges over dense numbers, and the dictionary (vid, vkey): numbers follow the order of
    the keys. Loops and nulls are dropped before numbering."""
    raw = settled(raw.where("src is not null and dst is not null and src != dst").dropDuplicates())
    keys = raw.select(F.col("src").alias("vkey")).union(raw.select("dst")).distinct()
    names = settled(ranked(keys, "vkey", name="vid").select("vid", "vkey"))
    out = raw.join(names.toDF("s", "src"), "src").join(names.toDF("d", "dst"), "dst").select(F.col("s").alias("src"), F.col("d").alias("dst"))
    return out, names


def graph_stats(g: Graph) -> DataFrame:
    """(metric, value): sizes, largest degrees, vertices without in- or out-edges."""
    v = g.vertices.agg(F.count("*").alias("vertices"), F.coalesce(F.sum("out_deg"), F.lit(0)).alias("edges"), F.max("out_deg").alias("max_out"), F.max("in_deg").alias("max_in"), F.coalesce(F.sum((F.col("in_deg") == 0).cast("int")), F.lit(0)).alias("sources"), F.coalesce(F.sum((F.col("out_deg") == 0).cast("int")), F.lit(0)).alias("sinks"))
    return v.select(F.explode(F.map_from_arrays(F.array(*(F.lit(c) for c in v.columns)), F.array(*(F.col(c).cast("long") for c in v.columns)))).alias("metric", "value"))
