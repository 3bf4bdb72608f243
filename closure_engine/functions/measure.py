"""Measured counterparts of the model's parameters and curves."""

from __future__ import annotations

import time
from contextlib import contextmanager

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from ..operators.joins import block_symmetric, step_counts
from ..sources.io import to_blocks
from ..sources.scratch import Scratch


def join_selectivity(edges: DataFrame) -> DataFrame:
    """(edges, pairs, j_times_n) of edges joined with themselves, from key counts alone."""
    ends = edges.select(F.col("dst").alias("k")).groupBy("k").agg(F.count("*").alias("c1")).join(edges.select(F.col("src").alias("k")).groupBy("k").agg(F.count("*").alias("c2")), "k")
    pairs = ends.agg(F.coalesce(F.sum(F.col("c1") * F.col("c2")), F.lit(0)).alias("pairs"))
    return edges.agg(F.count("*").alias("edges")).crossJoin(pairs).select("edges", F.col("pairs").cast("bigint").alias("pairs"), F.round(F.col("pairs") / F.col("edges"), 6).alias("j_times_n"))


def selection_factor(rel: DataFrame, condition) -> DataFrame:
    """(total, selected, factor) of a selection."""
    return rel.agg(F.count("*").alias("total"), F.count_if(condition).alias("selected")).withColumn("factor", F.round(F.col("selected") / F.col("total"), 6))


def block_curve(edges: DataFrame, rows: int = 20) -> DataFrame:
    """(step, rows, cum_rows, predicted): seeds ``src % 10 = 0`` extended by one edge, blocks of ``rows``.

    The prediction is the model's output curve with the measured mean fan-out 1 / n.
    """
    seeds = to_blocks(edges.where("src % 10 = 0"), rows, "dst")
    base = to_blocks(edges, rows, "src")
    steps = step_counts(block_symmetric(base, seeds, "src", "dst"))
    n = edges.agg(F.count("*").alias("n"))
    fan = join_selectivity(edges).select("j_times_n")
    k2 = seeds.agg(F.max("block_no").alias("k2"))
    facts = n.crossJoin(fan).crossJoin(k2)  # one row
    predicted = F.col("j_times_n") / F.col("n") * rows * rows * F.least("step", "k2") * F.col("step")
    return steps.crossJoin(F.broadcast(facts)).select("step", "rows", "cum_rows", F.round(predicted, 6).alias("predicted"))


def answer_steps(edges: DataFrame, depths: list[int], rows: int, first: Column, last: Column, scratch: Scratch, every: int = 8) -> DataFrame:
    """(depth, answers, first_step, last_step, barrier_step, ratio) measured on blocked edges.

    A walk is there in the step in which the last of its blocks is read; the pipelined plan has the
    first answer of a depth at ``first_step`` and the last at ``last_step``.  The barrier plan reads
    all blocks once a level and gives the answers of a depth after its level.  ``first`` and
    ``last`` select the bound ends.  ``ratio`` is the response of the barrier plan over that of the other.
    """
    blocks = scratch.keep(to_blocks(edges, rows), "blocks")
    k1 = blocks.agg(F.max("block_no").alias("k1"))
    links = blocks.select(F.col("src").alias("node"), F.col("dst").alias("to"), "block_no")
    wave, out = None, None
    for depth in range(1, max(depths) + 1):
        if wave is None:
            wave = blocks.where(first).select(F.col("src").alias("a"), F.col("dst").alias("node"), F.col("block_no").alias("step"))
        else:
            wave = wave.join(links, "node").groupBy("a", F.col("to").alias("node")).agg(F.min(F.greatest("step", "block_no")).alias("step"))
        if depth % every == 0:
            wave = scratch.keep(wave, "wave")
        if depth in depths:
            met = wave.withColumnRenamed("node", "dst").where(last).agg(F.count("*").alias("answers"), F.min("step").alias("first_step"), F.max("step").alias("last_step"))
            met = met.withColumn("depth", F.lit(depth))
            out = met if out is None else out.unionByName(met)
    out = out.crossJoin(F.broadcast(k1)).withColumn("barrier_step", F.expr("(depth + 1) div 2") * F.col("k1"))  # one row
    return out.select("depth", "answers", "first_step", "last_step", "barrier_step", ratio("barrier_step", "first_step").alias("ratio"))


def ratio(barrier: str, pipelined: str) -> Column:
    """Response ratio; above 1 the pipelined plan answers earlier."""
    return F.round(F.col(barrier) / F.col(pipelined), 6)


@F.pandas_udf(DoubleType())
def largest_gap(cumulative: pd.Series, predicted: pd.Series) -> float:
    """Aggregate: largest distance of a measured curve from the predicted one, as a share of its end."""
    return float((cumulative - predicted).abs().max() / cumulative.max()) if len(cumulative) else 0.0


@contextmanager
def timed(into: dict, name: str):
    """Wall-clock seconds of the enclosed action."""
    began = time.perf_counter()
    yield
    into[name] = time.perf_counter() - began
