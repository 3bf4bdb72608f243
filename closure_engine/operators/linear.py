"""General linear recursion S = F, or M then S then P: S_i = M^i . F . P^(i-1) for i >= 1.

M is advanced from the bound constant as shared waves, every wave crosses F, and the result
descends i - 1 steps of P.  The variants differ in how the P side is shared:

``levelwise``: each S_i walks its own P chain;
``counter``: one frontier tagged with the steps left meets P once per step;
``nested``: from the deepest level inwards, acc = acc.P + up[i].F;
``fixpoint``: pairs (first node, last node) grown on both sides at once until none is new.

Stopping on an empty M wave is right; stopping when a wave is contained in its past is not, since
both sides must take equally many steps.  With cyclic M only ``fixpoint`` is complete without a
cap.  M or P may be None (identity).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import stop
from ..sources.scratch import Scratch
from .closure import Seen, least_depths, seeds
from .rel import compose, reverse, step


def _advance(m: DataFrame, start: DataFrame, depth: int, scratch: Scratch) -> DataFrame:
    """(qid, i, node): the i-th wave over M for i = 1..depth, until empty."""
    wave, out = start, None
    for i in range(1, depth + 1):
        wave = scratch.keep(step(wave, m), "up")
        if stop.on_empty(wave):
            break
        tagged = wave.select("qid", F.lit(i).alias("i"), "node")
        out = tagged if out is None else out.unionByName(tagged)
    return out if out is not None else start.limit(0).select("qid", F.lit(0).alias("i"), "node")


def _cross(up: DataFrame, f: DataFrame) -> DataFrame:
    links = f.select(F.col("src").alias("node"), F.col("dst").alias("__to"))
    return up.join(links, "node").select(*(c for c in up.columns if c != "node"), F.col("__to").alias("node")).distinct()


def first_bound(m, f: DataFrame, p, constants, depth: int = 1 << 16, variant: str = "counter") -> DataFrame:
    """(src, dst[, depth]) of S(c, ?) for each constant c; depth is lost where pairs are merged."""
    spark = f.sparkSession
    scratch = Scratch(spark, "linear")
    start = seeds(spark, constants)
    if variant == "fixpoint":
        return _fixpoint(m, f, p, start, scratch).select(F.col("qid").alias("src"), F.col("node").alias("dst"))
    if m is None:
        ends = scratch.keep(_cross(start, f), "crossed")
        if p is not None:
            ends = ends.unionByName(least_depths(p, ends, depth).select("qid", "node")).distinct()
        return ends.select(F.col("qid").alias("src"), F.col("node").alias("dst"))
    up = scratch.keep(_cross(_advance(m, start, depth, scratch), f), "crossed")
    if p is None:
        return up.select(F.col("qid").alias("src"), F.col("node").alias("dst")).distinct()
    deepest = up.agg(F.max("i")).first()[0] or 0
    if variant == "levelwise":
        out = None
        for i in range(1, deepest + 1):
            rows = up.where(F.col("i") == i).select("qid", "node")
            for _ in range(i - 1):
                rows = _cross(rows, p)
            rows = scratch.keep(rows, "level")
            out = rows if out is None else out.unionByName(rows)
        out = out if out is not None else up.select("qid", "node")
    elif variant == "counter":
        frontier, out = up.select("qid", (F.col("i") - 1).alias("left"), "node"), None
        for k in range(deepest):
            arrived = frontier.where("left = 0").select("qid", "node")
            out = arrived if out is None else out.unionByName(arrived)
            if k + 1 == deepest:
                break
            moved = _cross(frontier.where("left > 0").select("qid", (F.col("left") - 1).alias("left"), "node"), p)
            frontier = scratch.keep(moved, "frontier")
            if stop.on_empty(frontier):
                break
        out = out if out is not None else up.select("qid", "node")
    elif variant == "nested":
        acc = None
        for i in range(deepest, 0, -1):
            here = up.where(F.col("i") == i).select("qid", "node")
            acc = here if acc is None else _cross(acc, p).unionByName(here).distinct()
            acc = scratch.keep(acc, "acc")
        out = acc if acc is not None else up.select("qid", "node")
    else:
        raise ValueError(f"no such variant: {variant}")
    return out.select(F.col("qid").alias("src"), F.col("node").alias("dst")).distinct()


def per_depth(m, f: DataFrame, p, constants, depth: int) -> DataFrame:
    """(i, src, dst): content of each S_i, by the tagged frontier."""
    spark = f.sparkSession
    scratch = Scratch(spark, "linear")
    rows = _cross(_advance(m, seeds(spark, constants), depth, scratch), f).select("qid", "i", (F.col("i") - 1).alias("left"), "node")
    rows, out = scratch.keep(rows, "crossed"), None
    for _ in range(depth):
        arrived = rows.where("left = 0").select("i", F.col("qid").alias("src"), F.col("node").alias("dst"))
        out = arrived if out is None else out.unionByName(arrived)
        left = rows.where("left > 0").select("qid", "i", (F.col("left") - 1).alias("left"), "node")
        rows = scratch.keep(_cross(left, p) if p is not None else left.withColumn("left", F.lit(0)), "frontier")
        if stop.on_empty(rows):
            break
    return out


def _fixpoint(m, f: DataFrame, p, start: DataFrame, scratch: Scratch) -> DataFrame:
    """(qid, node) by semi-naive growth of pairs over the nodes that M reaches from the constants."""
    if m is None:
        raise ValueError("the fixpoint needs a relation M")
    seen, wave = Seen(scratch), start
    seen.add(start)
    while True:
        fresh = step(wave, m).join(seen.all(), ["qid", "node"], "left_anti")
        wave = scratch.keep(fresh, "reached")
        if stop.on_empty(wave):
            break
        seen.add(wave)
    inside = scratch.keep(seen.all().select("node").distinct(), "inside")
    back = m.join(inside.select(F.col("node").alias("src")), "src", "left_semi").select(F.col("dst").alias("x"), F.col("src").alias("x0"))
    # one round: (x0, z) from M(x0, x), S(x, y), P(y, z)
    first = m.join(inside.select(F.col("node").alias("src")), "src", "left_semi").join(f.select(F.col("src").alias("dst"), F.col("dst").alias("z")), "dst").select(F.col("src").alias("x"), "z").distinct()
    delta, pairs = scratch.keep(first, "pairs"), Seen(scratch)
    pairs.add(delta)
    links = p.select(F.col("src").alias("z"), F.col("dst").alias("z1")) if p is not None else None
    while not stop.on_empty(delta):
        grown = delta.join(back, "x").select(F.col("x0").alias("x"), "z")
        if links is not None:
            grown = grown.join(links, "z").select("x", F.col("z1").alias("z"))
        delta = scratch.keep(grown.distinct().join(pairs.all(), ["x", "z"], "left_anti"), "pairs")
        pairs.add(delta)
    return pairs.all().join(start.select("qid", F.col("node").alias("x")), "x").select("qid", F.col("z").alias("node")).distinct()


def last_bound(m: DataFrame | None, f: DataFrame, p: DataFrame | None, constants, depth: int = 1 << 16) -> DataFrame:
    """(src, dst) of S(?, c) for each constant c: waves back over P, back through F, then one more step of M than of P."""
    spark = f.sparkSession
    scratch = Scratch(spark, "linear")
    start = seeds(spark, constants)
    answer = lambda rows: rows.select(F.col("node").alias("src"), F.col("qid").alias("dst"))
    if p is None:
        ends = scratch.keep(_cross(start, reverse(f)), "crossed")
        return answer(ends if m is None else least_depths(m, ends, depth, backward=True)).distinct()
    if m is None:
        ends = start.unionByName(least_depths(p, start, depth, backward=True).select("qid", "node")).distinct()
        return answer(_cross(ends, reverse(f))).distinct()
    down = start.select("qid", F.lit(0).alias("i"), "node").unionByName(_advance(reverse(p), start, depth - 1, scratch))
    frontier = scratch.keep(_cross(down, reverse(f)).select("qid", (F.col("i") + 1).alias("left"), "node"), "crossed")
    links, out = reverse(m), answer(start.limit(0))
    while not stop.on_empty(frontier):
        moved = scratch.keep(_cross(frontier.select("qid", (F.col("left") - 1).alias("left"), "node"), links), "frontier")
        out = out.unionByName(answer(moved.where("left = 0")))
        frontier = moved.where("left > 0")
    return out.distinct()


def both_bound(m: DataFrame, f: DataFrame, p: DataFrame, bindings: DataFrame, depth: int) -> DataFrame:
    """(qid, depth): all i up to the cap with S_i(a, c), from two shared waves of equal step counts."""
    spark = f.sparkSession
    scratch = Scratch(spark, "linear")
    up = _advance(m, bindings.select("qid", F.col("a").alias("node")), depth, scratch)
    start = bindings.select("qid", F.col("c").alias("node"))
    down = _advance(reverse(p), start, depth - 1, scratch).unionByName(start.select("qid", F.lit(0).alias("i"), "node"))
    met = _cross(up, f).join(down.select("qid", (F.col("i") + 1).alias("i"), "node"), ["qid", "i", "node"], "left_semi")
    return met.select("qid", F.col("i").alias("depth")).distinct()


def from_exit(m: DataFrame, exits: DataFrame, p: DataFrame, constants, depth: int = 1 << 16, variant: str = "counter") -> DataFrame:
    """(src, dst) of S = E, or M then S then P, first end bound: E itself, and the form above with exit E.P."""
    start = seeds(exits.sparkSession, constants).select(F.col("node").alias("src"))
    own = exits.join(start, "src", "left_semi").select("src", "dst")
    return own.unionByName(first_bound(m, compose(exits, p), p, constants, depth, variant)).distinct()


def unbound(m, f: DataFrame, p, depth: int = 1 << 16, variant: str = "counter") -> DataFrame:
    """(src, dst) of the whole of S."""
    sources = (m if m is not None else f).select("src").distinct()
    return first_bound(m, f, p, sources, depth, variant)


def from_closure(edges: DataFrame):
    """The closure as a linear triple: identity, edges, edges."""
    return None, edges, edges
