"""Analytical cost model of block-wise hash joins, as column expressions over a parameter table.

A parameter row has n (base rows), b (rows per block), j (join selectivity) and s (selected
share of the smaller input).  Unit times are the published ones; seconds throughout.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: fixed values: unit times in seconds and the probe overhead
HASH, STORE, COMPARE, OVERHEAD, INPUT_PER_ROW, SELECTED = 9e-6, 20e-6, 3e-6, 1.2, 0.25e-3, 0.1


def parameters(spark: SparkSession, n: Sequence[int], b: Sequence[int], jn: Sequence[float] = (1.0,), s: float = SELECTED) -> DataFrame:
    """Grid (n, b, jn, j, s, k1, k2, t_blk); jn is the selectivity times n."""
    grid = spark.createDataFrame([(int(x), int(y), float(z)) for x in n for y in b for z in jn], "n bigint, b int, jn double")
    return with_derived(grid.withColumn("s", F.lit(s)))


def measured(lines: DataFrame, b: Sequence[int], jn: Sequence[float] = (1.0,), fifths: Sequence[int] = (1, 2, 3, 4, 5)) -> DataFrame:
    """The grid of ``parameters`` with n and s counted on ``lines(l_orderkey, l_partkey)``.

    The base of size ``q`` are the lines of parts in the first ``q`` fifths of the keys, its selection those of every tenth
    order.  A set without one full block of selected rows has no model and is left out.
    """
    spark = lines.sparkSession
    counted = lines.dropna(subset=["l_orderkey", "l_partkey"]).groupBy(F.pmod("l_partkey", F.lit(5)).alias("fifth")).agg(F.count("*").alias("rows"), F.count_if(F.col("l_orderkey") % 10 == 0).alias("chosen"))
    axes = spark.createDataFrame([(int(q), int(y), float(z)) for q in fifths for y in b for z in jn], "q int, b int, jn double")
    sizes = axes.join(counted, F.col("fifth") < F.col("q")).groupBy("q", "b", "jn").agg(F.sum("rows").alias("n"), F.sum("chosen").alias("chosen"))
    return with_derived(sizes.where("chosen >= b").select("n", "b", "jn", (F.col("chosen") / F.col("n")).alias("s")))


def with_derived(grid: DataFrame) -> DataFrame:
    return grid.withColumns({"j": F.col("jn") / F.col("n"), "k1": F.expr("n div b"), "k2": F.expr("cast(round(s * n) AS bigint) div b"), "t_blk": F.lit(INPUT_PER_ROW) * F.col("b")})


def _c(name: str) -> Column:
    return F.col(name).cast("double")


def barrier_join(scan_full: bool = False) -> dict[str, Column]:
    """Operator at a time: build, probe, emit, total; response and execution coincide.

    ``scan_full`` charges the selection of the smaller input with reading all blocks of the base.
    """
    b, k1, k2 = _c("b"), _c("k1"), _c("k2")
    build = (k1 if scan_full else k2) * _c("t_blk") + k2 * b * (HASH + STORE)
    probe = k1 * (_c("t_blk") + b * (HASH + OVERHEAD * COMPARE))
    emit = 2 * STORE * _c("j") * k1 * k2 * b * b
    return {"build": build, "probe": probe, "emit": emit, "total": build + probe + emit}


def step(x: Column) -> dict[str, Column]:
    """Input, compare and output time of step ``x`` of the block-symmetric join."""
    b, k2 = _c("b"), _c("k2")
    tail = x > k2
    t_in = F.when(tail, _c("t_blk") + b * HASH).otherwise(2 * (_c("t_blk") + b * (HASH + STORE)))
    t_cmp = F.when((x == 1) | tail, OVERHEAD * b * COMPARE).otherwise(2 * OVERHEAD * b * COMPARE)
    t_out = 2 * STORE * _c("j") * b * b * F.when(tail, k2).otherwise(2 * x - 1)
    return {"t_in": t_in, "t_cmp": t_cmp, "t_out": t_out}


def proc_time(x: Column) -> Column:
    """Processing time of the first ``x`` steps."""
    b, k2 = _c("b"), _c("k2")
    head = F.least(x.cast("double"), k2)
    tail = F.greatest(x.cast("double") - k2, F.lit(0.0))
    both = head * 2 * (_c("t_blk") + b * (HASH + STORE)) + (2 * head - 1) * OVERHEAD * b * COMPARE + 2 * STORE * _c("j") * b * b * head * head
    return F.when(x >= 1, both + tail * (_c("t_blk") + b * HASH + OVERHEAD * b * COMPARE + 2 * STORE * _c("j") * b * b * k2)).otherwise(0.0)


def blocks_out(x: Column) -> Column:
    """Output blocks after ``x`` steps: quadratic up to k2, then linear."""
    return _c("j") * _c("b") * F.least(x.cast("double"), _c("k2")) * x


def steps_for_blocks(y: Column) -> Column:
    """Least step after which ``y`` output blocks are full."""
    root = F.sqrt(y / (_c("j") * _c("b")))
    x = F.when(root <= _c("k2") + 1e-9, root).otherwise(y / (_c("j") * _c("b") * _c("k2")))
    return F.ceil(x - 1e-6)


def critical_step() -> Column:
    """Least step that gives more than one output block; null beyond the quadratic part."""
    x = F.floor((1 / (_c("j") * _c("b")) + 1) / 2 + 1e-9) + 1
    return F.when(x <= F.col("k2"), x)


def average_rate_gap(points: DataFrame, x: str = "x") -> DataFrame:
    """(n, b, jn, max_gap): largest distance of the output curve from the chord of the averaged-rate model."""
    chord = F.col(x) * blocks_out(F.col("k1")) / F.col("k1")
    return points.groupBy("n", "b", "jn").agg(F.max(F.abs(blocks_out(F.col(x)) - chord)).alias("max_gap"))


# Times of the operations of a goal, as closed forms.  Operation ``m`` on the critical path joins
# the m-th wave (w_m blocks) with the base (k1 blocks); its output is wave m + 1.


def wave_blocks(m: Column) -> Column:
    """Blocks of the m-th wave."""
    return _c("k2") * F.pow(_c("jn"), (m - 1).cast("double"))


def _needed(y: Column, small: Column, large: Column) -> Column:
    """Input blocks of each side that are consumed when ``y`` output blocks are full, at most ``large``."""
    unit = _c("j") * _c("b")
    root = F.sqrt(y / unit)
    return F.least(F.ceil(F.when(root <= small + 1e-9, root).otherwise(y / (unit * small)) - 1e-6).cast("double"), large)


def _consume(x: Column, small: Column) -> Column:
    """Processing time of the first ``x`` blocks of an operation whose smaller input has ``small`` blocks."""
    b = _c("b")
    head, tail = F.least(x, small), F.greatest(x - small, F.lit(0.0))
    out = 2 * STORE * _c("j") * b * b
    both = head * 2 * (_c("t_blk") + b * (HASH + STORE)) + (2 * head - 1) * OVERHEAD * b * COMPARE + out * head * head
    return F.when(x >= 1, both + tail * (_c("t_blk") + b * HASH + OVERHEAD * b * COMPARE + out * small)).otherwise(0.0)


def _fold(first: Column, last: Column, start: Column, step) -> Column:
    """``step(state, k)`` for k = first, ..., last; ``start`` where the range is empty.  A fold keeps the expression small."""
    return F.aggregate(F.when(first <= last, F.sequence(first, last)).otherwise(F.array().cast("array<int>")), start.cast("double"), step)


def production_time(m: Column, y: Column) -> Column:
    """Time until operation ``m`` has produced ``y`` blocks: what its producers, level by level, must deliver for them."""
    k1 = _c("k1")

    def down(need: Column, back: Column) -> Column:
        k = (m + 2 - back).cast("int")  # m, m - 1, ..., 2
        return F.least(_needed(need, F.least(wave_blocks(k), k1), k1), wave_blocks(k))

    at_first = _fold(F.lit(2), m, y, down)
    return _consume(_needed(at_first, _c("k2"), k1), _c("k2"))


def _first_output(m: Column) -> Column:
    """Blocks that operation ``m`` needs of each side for its first output block."""
    return _needed(F.lit(1.0), F.least(wave_blocks(m), _c("k1")), _c("k1"))


def grower_response(m: Column) -> Column:
    """Response time of operation ``m`` on the critical path: that of its producer, and the time in which
    the producer delivers what the first output block needs, less its first block, which is there already."""

    def add(time: Column, k: Column) -> Column:
        return time + production_time(k - 1, F.least(_first_output(k), wave_blocks(k))) - production_time(k - 1, F.lit(1.0))

    return F.when(m < 1, 0.0).otherwise(_fold(F.lit(2), m, _consume(_first_output(F.lit(1)), _c("k2")), add))


def _answer_inputs(depth: Column) -> tuple[Column, Column, Column]:
    """(index of the later wave, blocks of the larger and of the smaller of the two waves)."""
    m, o = F.floor((depth + 1) / 2).cast("int"), F.floor(depth / 2).cast("int")
    return m, F.greatest(wave_blocks(m), wave_blocks(o)), F.least(wave_blocks(m), wave_blocks(o))


def answer_response(depth: Column) -> Column:
    """Response time of the answers at a depth of 2 or more; both waves of depth 2 are selections."""
    m, large, small = _answer_inputs(depth)
    first = _needed(F.lit(1.0), small, large)
    later = grower_response(m - 1) + production_time(m - 1, F.least(first, wave_blocks(m))) - production_time(m - 1, F.lit(1.0))
    return F.when(m <= 1, _consume(first, small)).otherwise(later)


def answer_execution(depth: Column) -> Column:
    """Execution time of the answers at a depth, worst case: the producers' response, their time up to the block of
    their critical point, and what is left of the operation's own processing from there on.

    A producer without a critical point sets the pace to its last block.
    """
    m, large, small = _answer_inputs(depth)
    c = critical_step()
    at_critical = F.coalesce(_c("j") * _c("b") * c * c, wave_blocks(m))
    at_critical = F.least(F.greatest(F.floor(at_critical + 1e-9), F.lit(1.0)), wave_blocks(m))
    later = grower_response(m - 1) + production_time(m - 1, at_critical) + _consume(large, small) - _consume(F.least(at_critical, large), small)
    return F.when(m <= 1, _consume(large, small)).otherwise(later)
