"""Reports over waves and edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def rollup(waves: DataFrame) -> DataFrame:
    """(view, depth, n): rows by view and depth with subtotals; ``waves`` has view and depth."""
    return waves.rollup("view", "depth").agg(F.count("*").alias("n"))


def cube(waves: DataFrame) -> DataFrame:
    """(view, depth, n): rows by every subset of view and depth."""
    return waves.cube("view", "depth").agg(F.count("*").alias("n"))


def top_fanout(edges: DataFrame, k: int) -> DataFrame:
    """(src, n): the k nodes with most outgoing edges, ties by key."""
    return edges.groupBy("src").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "src").limit(k)


def approximate_nodes(waves: DataFrame) -> DataFrame:
    """(depth, nodes): distinct nodes per depth by a sketch."""
    return waves.groupBy("depth").agg(F.approx_count_distinct("node").alias("nodes"))
