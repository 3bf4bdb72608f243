"""Relational steps on binary relations (src, dst) and waves (qid, node)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def bind(rel: DataFrame, position: int, value) -> DataFrame:
    """Selection on one argument; reaches the Parquet scan as a pushed filter."""
    return rel.where(F.col(rel.columns[position]) == F.lit(value))


def bind_set(rel: DataFrame, position: int, keys: DataFrame) -> DataFrame:
    """Selection by a set of constants (first column of ``keys``)."""
    c = rel.columns[position]
    return rel.join(keys.select(F.col(keys.columns[0]).alias(c)).distinct(), c, "left_semi").select(*rel.columns)


HINTS = {"broadcast": "broadcast", "hash": "shuffle_hash", "merge": "merge", None: None}
#: largest side, in bytes by the optimiser's estimate, that ``strategy="broadcast"`` will broadcast
BROADCAST_BYTES = 64 << 20


def hinted(df: DataFrame, strategy: str | None) -> DataFrame:
    """``df`` with a join hint; a broadcast is asked for only below a checked size, else a hash join."""
    hint = HINTS[strategy]
    if hint == "broadcast":
        size = df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()
        hint = "broadcast" if int(size.toString()) <= BROADCAST_BYTES else "shuffle_hash"
    return df.hint(hint) if hint else df


def compose(r: DataFrame, s: DataFrame, strategy: str | None = None, distinct: bool = True) -> DataFrame:
    """Primitive operation: equi-join on the shared argument, projected on the outer ones."""
    left = r.select(F.col("src"), F.col("dst").alias("__mid"))
    right = s.select(F.col("src").alias("__mid"), F.col("dst"))
    out = left.join(hinted(right, strategy), "__mid").select("src", "dst")
    return out.distinct() if distinct else out


def step(wave: DataFrame, edges: DataFrame, backward: bool = False) -> DataFrame:
    """Successors (or predecessors) of a wave: (qid, node), distinct per call."""
    near, far = ("dst", "src") if backward else ("src", "dst")
    links = edges.select(F.col(near).alias("node"), F.col(far).alias("__to"))
    return wave.select("qid", "node").join(links, "node").select("qid", F.col("__to").alias("node")).distinct()


def restrict(rel: DataFrame, keys: DataFrame, on: list[str]) -> DataFrame:
    return rel.join(keys.select(*on).distinct(), on, "left_semi").select(*rel.columns)


def unseen(rel: DataFrame, seen: DataFrame, on: list[str]) -> DataFrame:
    return rel.join(seen.select(*on), on, "left_anti").select(*rel.columns)


def union(*rels: DataFrame) -> DataFrame:
    """Set union by column name."""
    out = rels[0]
    for r in rels[1:]:
        out = out.unionByName(r)
    return out.distinct()


def minus(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.subtract(b.select(*a.columns))


def intersect(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.intersect(b.select(*a.columns))


def contained(a: DataFrame, b: DataFrame) -> bool:
    """Whether every row of ``a`` is in ``b``."""
    return not a.join(b.select(*a.columns), a.columns, "left_anti").limit(1).count()


def reverse(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
