"""Exact bounded-hop reachability on large directed graphs, as Spark DataFrame jobs."""
