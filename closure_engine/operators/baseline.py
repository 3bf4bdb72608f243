"""The evaluation methods that the shared waves are compared with; all give the rows of ``verify_many`` or the closure."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans import stop
from ..plans.plan import decompose, evaluate
from ..sources.scratch import Scratch
from .closure import Seen
from .rel import compose, step


def serial_queue(edges: DataFrame, bindings: DataFrame, max_depth: int) -> DataFrame:
    """One depth after another: a pass that extracts answers, then a pass that fills the next queue."""
    scratch = Scratch(edges.sparkSession, "queue")
    queue = bindings.select("qid", F.col("c").alias("node"))
    out = None
    for depth in range(1, max_depth + 1):
        extracted = scratch.keep(step(queue, edges, backward=True).join(bindings.select("qid", F.col("a").alias("node")), ["qid", "node"], "left_semi").select("qid", F.lit(depth).alias("depth")), "answers")
        out = extracted if out is None else out.unionByName(extracted)
        queue = scratch.keep(step(queue, edges, backward=True), "queue")
        if stop.on_empty(queue):
            break
    return out.groupBy("qid").agg(F.min("depth").alias("depth"))


def serial_reach(edges: DataFrame, constant, max_depth: int = 1 << 20) -> DataFrame:
    """(node, depth) of Reach(?, c): one depth after another, a pass that extracts the new answers, then a pass that queues them."""
    scratch = Scratch(edges.sparkSession, "queue")
    queue = edges.sparkSession.createDataFrame([(0, int(constant))], "qid bigint, node bigint")
    seen = Seen(scratch)
    seen.add(queue.select("node", F.lit(0).alias("depth")).limit(0))
    for depth in range(1, max_depth + 1):
        extracted = scratch.keep(step(queue, edges, backward=True).select("node", F.lit(depth).alias("depth")).join(seen.all().select("node"), "node", "left_anti"), "answers")
        seen.add(extracted)
        queue = scratch.keep(extracted.select(F.lit(0).cast("bigint").alias("qid"), "node"), "queue")
        if stop.on_empty(queue):
            break
    return seen.all()


def independent(edges: DataFrame, bindings: DataFrame, max_depth: int) -> DataFrame:
    """Every depth as a plan of its own, nothing shared: depth (depth - 1) / 2 joins in all."""
    scratch = Scratch(edges.sparkSession, "independent")
    out = None
    for depth in range(1, max_depth + 1):
        wave = bindings.select("qid", F.col("a").alias("node"))
        for _ in range(depth):
            wave = step(wave, edges)
        hit = scratch.keep(wave.join(bindings.select("qid", F.col("c").alias("node")), ["qid", "node"], "left_semi").select("qid", F.lit(depth).alias("depth")), "answers")
        out = hit if out is None else out.unionByName(hit)
    return out.groupBy("qid").agg(F.min("depth").alias("depth"))


def naive_bottom_up(edges: DataFrame, max_rounds: int = 1 << 16) -> DataFrame:
    """(src, dst): the whole closure recomputed from all pairs every round until the count stays."""
    scratch = Scratch(edges.sparkSession, "naive")
    pairs, size = scratch.keep(edges.select("src", "dst").distinct(), "pairs"), -1
    for _ in range(max_rounds):
        count = pairs.count()
        if count == size:
            break
        size = count
        pairs = scratch.keep(compose(pairs, edges).unionByName(edges.select("src", "dst")).distinct(), "pairs")
    return pairs


def double_wavefront(edges: DataFrame, bindings: DataFrame, max_depth: int) -> DataFrame:
    """Both waves shared, but one operation at a time, each materialised before the next."""
    scratch = Scratch(edges.sparkSession, "double")
    before = bindings.select("qid", F.col("c").alias("node"))
    fwd = scratch.keep(step(bindings.select("qid", F.col("a").alias("node")), edges), "op")
    bwd = scratch.keep(step(before, edges, backward=True), "op")
    out = None
    for m in range(1, (max_depth + 1) // 2 + 1):
        for depth, other in ((2 * m - 1, before), (2 * m, bwd)):
            if depth <= max_depth:
                hit = scratch.keep(fwd.join(other, ["qid", "node"], "left_semi").select("qid", F.lit(depth).alias("depth")), "op")
                out = hit if out is None else out.unionByName(hit)
        before = bwd
        fwd = scratch.keep(step(fwd, edges), "op")
        if stop.on_empty(fwd):
            break
        bwd = scratch.keep(step(bwd, edges, backward=True), "op")
        if stop.on_empty(bwd):
            break
    return out.groupBy("qid").agg(F.min("depth").alias("depth"))


def single_wavefront(edges: DataFrame, bindings: DataFrame, max_depth: int) -> DataFrame:
    """One wave from the first constant; unseen nodes only."""
    scratch = Scratch(edges.sparkSession, "single")
    targets = bindings.select("qid", F.col("c").alias("node"))
    wave, seen = bindings.select("qid", F.col("a").alias("node")), Seen(scratch)
    seen.add(wave.select("qid", "node", F.lit(-1).alias("depth")).limit(0))
    for depth in range(1, max_depth + 1):
        fresh = step(wave, edges).join(seen.all().select("qid", "node"), ["qid", "node"], "left_anti")
        reached = scratch.keep(fresh.select("qid", "node", F.lit(depth).alias("depth")), "wave")
        seen.add(reached)
        wave = reached.select("qid", "node")
        if stop.on_empty(wave):
            break
    return seen.all().join(targets, ["qid", "node"], "left_semi").groupBy("qid").agg(F.min("depth").alias("depth"))


def tree(edges: DataFrame, first: DataFrame, last: DataFrame, depth: int, policy: str) -> DataFrame:
    """(src, dst) of one depth by the operation tree of a policy."""
    return evaluate(decompose([depth], policy), edges, first, last).select("src", "dst")


def squaring(edges: DataFrame, max_rounds: int = 64) -> DataFrame:
    """(src, dst): closure by joining the known pairs with themselves; few rounds of unrestricted joins."""
    scratch = Scratch(edges.sparkSession, "squaring")
    pairs, size = scratch.keep(edges.select("src", "dst").distinct(), "pairs"), -1
    for _ in range(max_rounds):
        count = pairs.count()
        if count == size:
            break
        size = count
        pairs = scratch.keep(pairs.unionByName(compose(pairs, pairs)).distinct(), "pairs")
    return pairs


def recursive_cte(edges: DataFrame, max_depth: int) -> DataFrame:
    """(src, dst): closure by a SQL recursive query.  Spark offers UNION ALL only, so a depth cap ends it, and
    stops a recursion at a million rows unless all are asked for."""
    view = "closure_engine_cte_edges"
    edges.createOrReplaceTempView(view)
    return edges.sparkSession.sql(
        f"""WITH RECURSIVE r(src, dst, depth) AS (
              SELECT src, dst, 1 FROM {view} UNION ALL SELECT r.src, e.dst, depth + 1 FROM r JOIN {view} e ON r.dst = e.src WHERE depth < {int(max_depth)})
            SELECT DISTINCT src, dst FROM (SELECT src, dst FROM r LIMIT ALL)"""
    )
