"""Join methods: operator at a time, and block-symmetric with the step each row appears."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import running
from .rel import hinted


def build_probe(r1: DataFrame, r2: DataFrame, on: str, strategy: str = "hash") -> DataFrame:
    """Hash join that builds on ``r2``, the smaller side, completely before probing."""
    return r1.join(hinted(r2, strategy), on)


def block_symmetric(r1: DataFrame, r2: DataFrame, on1: str, on2: str) -> DataFrame:
    """Rows of the join of two blocked inputs with the step in which they appear.

    Both sides are stored block by block; a pair meets when the later of its blocks is read, so
    its step is the larger block number.
    """
    left = r1.select(*(F.col(c).alias(f"l_{c}") for c in r1.columns))
    right = r2.select(*(F.col(c).alias(f"r_{c}") for c in r2.columns))
    return left.join(right, F.col(f"l_{on1}") == F.col(f"r_{on2}")).withColumn("step", F.greatest("l_block_no", "r_block_no"))


def step_counts(pairs: DataFrame) -> DataFrame:
    """(step, rows, cum_rows)."""
    return running(pairs.groupBy("step").agg(F.count("*").alias("rows")), "step", {"cum_rows": F.col("rows")})


def output_blocks(steps: DataFrame, rows: int) -> DataFrame:
    """(block_no, emit_step): the step in which each output block of ``rows`` rows is full; a last partial block is flushed."""
    before = F.col("cum_rows") - F.col("rows")
    full = steps.withColumn("b", F.explode(F.sequence(F.floor(before / rows) + 1, F.greatest(F.floor(F.col("cum_rows") / rows), F.floor(before / rows)))))
    full = full.where((F.col("b") * rows > before) & (F.col("b") * rows <= F.col("cum_rows"))).select(F.col("b").cast("bigint").alias("block_no"), F.col("step").alias("emit_step"))
    last = steps.agg(F.max("cum_rows").alias("total"), F.max("step").alias("emit_step")).where(F.col("total") % rows != 0)
    return full.unionByName(last.select((F.floor(F.col("total") / rows) + 1).cast("bigint").alias("block_no"), "emit_step"))


def stored_rows(r1: DataFrame, r2: DataFrame, store_tail: bool = False) -> DataFrame:
    """(step, stored_r1, stored_r2): rows held after each step; the larger side's tail is only probed unless asked."""
    sizes = r1.groupBy(F.col("block_no").alias("step")).agg(F.count("*").alias("n1")).join(r2.groupBy(F.col("block_no").alias("step")).agg(F.count("*").alias("n2")), "step", "full")
    ends = r1.agg(F.max("block_no").alias("k1")).crossJoin(r2.agg(F.max("block_no").alias("k2")))  # one row each
    kept = sizes.crossJoin(F.broadcast(ends)).withColumn("keep", F.lit(True) if store_tail else F.col("step") <= F.least("k1", "k2"))
    held = lambda c: F.when(F.col("keep"), F.coalesce(c, F.lit(0))).otherwise(0)
    return running(kept, "step", {"stored_r1": held("n1"), "stored_r2": held("n2")}).select("step", "stored_r1", "stored_r2")
