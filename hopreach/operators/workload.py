"""Deterministic query workloads over vertex numbers 0..n-1."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach.operators.graph import Graph
from hopreach.operators.query import counted_by_hops

#: Fixed values of the pair rule.
U_STEP, U_SHIFT, V_STEP, V_SHIFT = 7919, 104729, 15485863, 32452843


def pairs(spark: SparkSession, n: int, queries: int) -> DataFrame:
    """(qid, u, v): vertices picked by two linear rules."""
    g = F.col("id")
    return spark.range(queries).select(g.alias("qid"), ((g * U_STEP + U_SHIFT) % n).alias("u"), ((g * V_STEP + V_SHIFT) % n).alias("v"))


def fixed_k(spark: SparkSession, n: int, k: int | None, queries: int = 100) -> DataFrame:
    return pairs(spark, n, queries).withColumn("k", F.lit(k).cast("int"))


def distance_histogram(g: Graph, k_max: int | None = None, sources: DataFrame | None = None) -> DataFrame:
    """(hops, pairs): reachable pairs by distance (however far, or up to ``k_max``), over all or the
    given sources (vid)."""
    rows = [(hop, pairs) for hop, pairs in counted_by_hops(g.edges, g.vertices.select("vid") if sources is None else sources, k_max) if pairs]
    return g.edges.sparkSession.createDataFrame(rows, "hops int, pairs long")  # a row for each distance


def mixed_k(spark: SparkSession, n: int, histogram: DataFrame, queries: int = 100) -> DataFrame:
    """k drawn from the distance histogram by inverting its running sum at a linear rule."""
    rows = sorted((r.hops, r.pairs) for r in histogram.collect())  # one row for each distance
    total, running, steps = sum(p for _, p in rows), 0, []
    for hops, p in rows:
        running += p
        steps.append((running, hops))
    at = (F.col("qid") * 65537 % 1000003) * F.lit(total).cast("long")
    k = F.lit(steps[-1][1])
    for running, hops in reversed(steps[:-1]):
        k = F.when(F.lit(running * 1000003).cast("long") > at, hops).otherwise(k)
    return pairs(spark, n, queries).withColumn("k", k.cast("int"))
