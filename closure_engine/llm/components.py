"""Connected components of a link table, by hooking and pointer jumping.

Every round each node points to its smallest neighbour (or itself), which gives a
forest; pointer jumping flattens it, and the links are rewritten between the roots
until none is left.  A round at least halves the nodes that still have links.  All
state is in tables; the driver sees counts only.  Grouping is by partial minimum and
joins, so a hub with very many links is split by partial aggregation and the skew join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .store import Scratch


def _flatten(parent: DataFrame, scratch: Scratch) -> DataFrame:
    while True:
        up = parent.select(F.col("node").alias("root"), F.col("root").alias("higher"))
        jumped = scratch.keep(
            parent.join(up, "root", "left").select("node", F.coalesce("higher", "root").alias("root"), (F.coalesce("higher", "root") != F.col("root")).alias("moved")),
            "jump",
        )
        scratch.drop(parent)
        moved = jumped.where("moved").limit(1).count()
        parent = jumped
        if not moved:
            return parent.select("node", "root")


def components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """(node, component) for every node in ``links(a, b)``; component is the smallest node."""
    edges = scratch.keep(links.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    labels = None
    while edges.limit(1).count():
        both = edges.select(F.col("a").alias("node"), F.col("b").alias("other")).unionByName(edges.select(F.col("b").alias("node"), F.col("a").alias("other")))
        hooked = both.groupBy("node").agg(F.min("other").alias("low")).select("node", F.least("node", "low").alias("root"))
        forest = _flatten(scratch.keep(hooked, "hook"), scratch)
        forest = scratch.keep(forest, "forest")
        to_a = forest.select(F.col("node").alias("a"), F.col("root").alias("ra"))
        to_b = forest.select(F.col("node").alias("b"), F.col("root").alias("rb"))
        rewritten = edges.join(to_a, "a").join(to_b, "b").where("ra <> rb").select(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).distinct()
        shrunk = scratch.keep(rewritten, "edges")
        if labels is None:
            labels = forest.select("node", F.col("root").alias("component"))
        else:
            higher = forest.select(F.col("node").alias("component"), F.col("root").alias("higher"))
            labels = scratch.keep(labels.join(higher, "component", "left").select("node", F.coalesce("higher", "component").alias("component")), "labels")
        scratch.drop(edges)
        edges = shrunk
    if labels is None:
        labels = edges.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return labels
