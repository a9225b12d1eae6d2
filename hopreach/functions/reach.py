"""The constant-time tests of a pair (u, v, k), as column expressions and SQL functions."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from hopreach.operators.orders import order_excludes

__all__ = ["gap_excludes", "interval_contains", "level_excludes", "order_excludes", "register"]


def interval_contains(tin_u: Column, tout_u: Column, tin: Column) -> Column:
    """Is the node that begins at ``tin`` below u? Intervals nest, so its begin decides."""
    return (tin > tin_u) & (tin < tout_u)


def level_excludes(lvl_u: Column, lvl_v: Column, k: Column) -> Column:
    """An edge goes down one level at most; null k excludes nothing."""
    return F.coalesce(lvl_v - lvl_u > k, F.lit(False))


def gap_excludes(gap_u: Column, k: Column) -> Column:
    """No echo within reach below u: the tree has already told all (null k: no echo at all)."""
    return gap_u >= F.coalesce(k, F.lit(2_147_483_647))


def register(spark: SparkSession) -> None:
    """The same tests as temporary SQL functions."""
    for sql in (
        "order_excludes(o1u BIGINT, o2u BIGINT, o1v BIGINT, o2v BIGINT) RETURNS BOOLEAN RETURN o1u > o1v OR o2u > o2v",
        "interval_contains(tin_u BIGINT, tout_u BIGINT, tin BIGINT) RETURNS BOOLEAN RETURN tin > tin_u AND tin < tout_u",
        "level_excludes(lvl_u INT, lvl_v INT, k INT) RETURNS BOOLEAN RETURN coalesce(lvl_v - lvl_u > k, false)",
        "gap_excludes(gap_u INT, k INT) RETURNS BOOLEAN RETURN gap_u >= coalesce(k, 2147483647)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {sql}")
