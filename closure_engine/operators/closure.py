"""Closure goals as level loops over waves.

A goal with one bound end keeps a wave of nodes (qid, node); each round joins it with the
edges.  With both ends bound, a forward and a backward wave meet in the middle.  Waves are
distinct, keyed by goal, and never collected; the driver sees counts.

``delta`` carries only unseen nodes forward and reports least depths; ``walks`` keeps the exact
content of every depth and ends by emptiness, by containment in the past, or at the cap.
A round is one job; it may take several levels.  Row counts come with the write of a round.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions import walks
from ..plans import stop
from ..shipping import ship_package
from ..sources.io import RUN_ROWS, numbered
from ..sources.scratch import Scratch
from .rel import step

COMPACT = 8


class Seen:
    """Union of earlier waves, compacted now and then so that plans stay small.

    ``owner`` tells that nothing else reads the waves, so compacted ones are deleted.
    """

    def __init__(self, scratch: Scratch, owner: bool = True):
        self.scratch, self.owner, self.parts = scratch, owner, []

    def add(self, wave: DataFrame) -> None:
        self.parts.append(wave)
        if len(self.parts) > COMPACT:
            old, last = self.parts[:-1], self.parts[-1]  # the last is still being expanded
            self.parts = old
            whole = self.scratch.keep(self.all(), "seen")
            if self.owner:
                self.scratch.drop(*old)
            self.parts = [whole, last]

    def all(self) -> DataFrame:
        out = self.parts[0]
        for p in self.parts[1:]:
            out = out.unionByName(p)
        return out


def seeds(spark: SparkSession, constants) -> DataFrame:
    """(qid, node) from one constant, a list of constants, or a one-column table of constants."""
    if isinstance(constants, DataFrame):
        c = F.col(constants.columns[0]).cast("bigint")
        return constants.select(c.alias("qid"), c.alias("node")).distinct()
    rows = constants if isinstance(constants, (list, tuple, range)) else [constants]
    return spark.createDataFrame([(int(x), int(x)) for x in rows], "qid bigint, node bigint").distinct()


#: levels of one round double while a wave leads to at most this many walk ends a node
STEADY = 1.25


def hops(wave: DataFrame, edges: DataFrame, levels: int, backward: bool = False, carry: tuple[str, ...] = ("qid",)) -> DataFrame:
    """(*carry, node, step): ends of the walks of 1 to ``levels`` edges from a wave, one row a walk.

    One level is a plain join.  More are a chain of left joins in which a row keeps the nodes of its
    walk, so a plan has one join a level; meant for relations with a fan-out near one, where
    walks do not multiply.
    """
    near, far = ("dst", "src") if backward else ("src", "dst")
    walk = wave.select(*carry, F.col("node").alias("n0"))
    for k in range(1, levels + 1):
        links = edges.select(F.col(near).alias(f"n{k - 1}"), F.col(far).alias(f"n{k}"))
        walk = walk.join(links, f"n{k - 1}", "inner" if k == 1 else "left")
    if levels == 1:
        return walk.select(*carry, F.col("n1").alias("node"), F.lit(1).alias("step"))
    ends = F.array(*(F.struct(F.col(f"n{k}").alias("node"), F.lit(k).alias("step")) for k in range(1, levels + 1)))
    return walk.select(*carry, F.inline(F.filter(ends, lambda x: x["node"].isNotNull())))


class Rounds:
    """How many levels the next round takes, from what the last one showed."""

    def __init__(self, unroll: int):
        self.unroll, self.levels = unroll, 1

    def observe(self, ends: DataFrame) -> tuple[DataFrame, Observation]:
        """``ends`` with the number of walks that run to the last level counted on the way."""
        seen = Observation()
        return ends.observe(seen, F.count_if(F.col("step") == self.levels).alias("walks")), seen

    def next(self, walks: int, wave: int) -> None:
        self.levels = min(self.unroll, 2 * self.levels) if walks <= STEADY * wave else 1


def least_depths(edges: DataFrame, start: DataFrame, max_depth: int, unroll: int = 4, backward: bool = False, scratch: Scratch | None = None) -> DataFrame:
    """(qid, node, depth): nodes reached from each start in at least one edge, with the least depth.

    A shortest walk runs through nodes of every smaller least depth, so the walks of the next
    levels from the last wave find all new nodes with their least depths.  A round is one job: it takes
    one level, pruned by what is known, while waves grow, and up to ``unroll`` levels while they do not.
    """
    scratch = scratch or Scratch(edges.sparkSession, "reach")
    seen, wave, depth, rounds, size = Seen(scratch), start.select("qid", "node"), 0, Rounds(unroll), None
    seen.add(start.select("qid", "node", F.lit(-1).alias("depth")).limit(0))
    while depth < max_depth:
        rounds.levels = min(rounds.levels, max_depth - depth)
        found, walked = rounds.observe(hops(wave, edges, rounds.levels, backward))
        new = found.groupBy("qid", "node").agg((F.min("step") + depth).cast("int").alias("depth")).join(seen.all().select("qid", "node"), ["qid", "node"], "left_anti")
        depth += rounds.levels
        new, count = scratch.keep_counted(new, "wave", total=F.count("*"), last=F.count_if(F.col("depth") == depth))
        seen.add(new)
        wave = new.where(F.col("depth") == depth).select("qid", "node")
        if not count["last"]:
            break
        rounds.next(walked.get.get("walks", 0), size if size is not None else count["last"])
        size = count["last"]
    return seen.all()


def exact_waves(edges: DataFrame, start: DataFrame, max_depth: int, unroll: int = 4, backward: bool = False, until_subset: bool = False) -> DataFrame:
    """(qid, node, depth): all nodes at the end of a walk of each exact length up to the cap."""
    scratch = Scratch(edges.sparkSession, "walks")
    parts, wave, depth = [], start.select("qid", "node"), 0
    while depth < max_depth:
        levels = min(unroll, max_depth - depth)
        found = None
        for k in range(1, levels + 1):
            wave = step(wave, edges, backward)
            tagged = wave.withColumn("depth", F.lit(depth + k))
            found = tagged if found is None else found.unionByName(tagged)
        found = scratch.keep(found, "walks")
        depth += levels
        wave = found.where(F.col("depth") == depth).select("qid", "node")
        past = parts
        parts = [*parts, found]
        if stop.on_empty(wave):
            break
        if until_subset and past:
            before = past[0]
            for p in past[1:]:
                before = before.unionByName(p)
            if stop.on_subset(wave, before, ["qid", "node"]):
                break
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def reach_from(edges: DataFrame, constants, max_depth: int = 1 << 20, unroll: int = 4) -> DataFrame:
    """First argument bound: (qid, node, depth) reached from each constant."""
    return least_depths(edges, seeds(edges.sparkSession, constants), max_depth, unroll)


def reach_to(edges: DataFrame, constants, max_depth: int = 1 << 20, unroll: int = 4) -> DataFrame:
    """Last argument bound: (qid, node, depth) that reach each constant."""
    return least_depths(edges, seeds(edges.sparkSession, constants), max_depth, unroll, backward=True)


def full(edges: DataFrame, max_depth: int = 1 << 20, unroll: int = 4) -> DataFrame:
    """No argument bound: (src, dst, depth) of the whole closure.  Its size may be quadratic; prefer bound goals."""
    start = edges.select(F.col("src").alias("qid"), F.col("src").alias("node")).distinct()
    return least_depths(edges, start, max_depth, unroll).select(F.col("qid").alias("src"), F.col("node").alias("dst"), "depth")


def resolvent_rows(edges: DataFrame, max_depth: int, first: DataFrame | None = None, last: DataFrame | None = None, unroll: int = 4) -> DataFrame:
    """(depth, src, dst): content of every resolvent up to the cap, with one or no end bound to a set of constants."""
    backward = last is not None and first is None
    if backward:
        start = seeds(edges.sparkSession, last)
    elif first is not None:
        start = seeds(edges.sparkSession, first)
    else:
        start = edges.select(F.col("src").alias("qid"), F.col("src").alias("node")).distinct()
    rows = exact_waves(edges, start, max_depth, unroll, backward)
    near, far = ("node", "qid") if backward else ("qid", "node")
    out = rows.select("depth", F.col(near).alias("src"), F.col(far).alias("dst"))
    return out.join(seeds(edges.sparkSession, last).select(F.col("node").alias("dst")), "dst", "left_semi").select("depth", "src", "dst") if last is not None and first is not None else out


class Verification:
    """Goals (qid, a, c) with both ends bound, by two shared waves.

    Level m has four operations that depend on level m - 1 only: the odd answer (forward wave m
    with backward wave m - 1), the even answer (both waves m) and the growth of either wave.

    ``delta``: a round of one or more levels grows both waves by unseen nodes in one job; its answers
    are the meetings of a forward node at depth i with a backward one at depth i or i - 1.  A goal
    leaves when it is answered or when either wave brings nothing new.  ``unroll=1`` is the
    barrier form, one level a job.

    ``walks``: exact waves, a level at a time; the four operations are siblings of one plan, written
    together.  A goal leaves when either wave is contained in its past; with ``until_cap`` only
    when a wave is empty, so that every satisfied depth up to the cap is reported even on
    cyclic data.
    """

    def __init__(self, edges: DataFrame, bindings: DataFrame, max_depth: int = 1 << 20, mode: str = "delta", until_cap: bool = False, unroll: int = 8):
        if mode not in ("delta", "walks"):
            raise ValueError(f"no such mode: {mode}")
        self.edges, self.max_depth, self.mode, self.until_cap, self.unroll = edges, max_depth, mode, until_cap, unroll
        self.scratch = Scratch(edges.sparkSession, "verify")
        self.bindings = self.scratch.keep(bindings.select("qid", "a", "c").dropna(), "goals")
        self.levels: list[dict] = []

    def run(self) -> DataFrame:
        """(qid, depth): satisfied depths (least depth only in delta mode), as a table; the waves are deleted."""
        return self.scratch.settle(self._rounds() if self.mode == "delta" else self._walks())

    @staticmethod
    def _met(rows: DataFrame, before: DataFrame, max_depth: int) -> DataFrame:
        """(qid, depth): meetings of the new forward nodes with backward ones of the same or one level less."""
        f = rows.where("side = 'f'").select("qid", "node", F.col("depth").alias("i"))
        b = rows.where("side = 'b'").select("qid", "node", "depth").unionByName(before).select("qid", "node", F.col("depth").alias("j"))
        return f.join(b, ["qid", "node"]).where("j = i or j = i - 1").select("qid", (F.col("i") + F.col("j")).alias("depth")).where(F.col("depth") <= max_depth)

    def _rounds(self) -> DataFrame:
        on = ["side", "qid", "node"]
        side = lambda c, s: self.bindings.select(F.lit(s).alias("side"), "qid", F.col(c).alias("node"))
        wave = side("a", "f").unionByName(side("c", "b"))
        before = self.bindings.select("qid", F.col("c").alias("node"), F.lit(0).alias("depth"))
        seen, answers, depth, rounds, size = Seen(self.scratch, owner=False), [], 0, Rounds(self.unroll), None
        seen.add(wave.withColumn("depth", F.lit(-1)).limit(0))
        while 2 * depth < self.max_depth:
            rounds.levels = min(rounds.levels, (self.max_depth + 1) // 2 - depth)
            grown = [hops(wave.where(F.col("side") == s), self.edges, rounds.levels, back, ("side", "qid")) for s, back in (("f", False), ("b", True))]
            found, walked = rounds.observe(grown[0].unionByName(grown[1]))
            new = found.groupBy(*on).agg((F.min("step") + depth).cast("int").alias("depth")).join(seen.all().select(*on), on, "left_anti")
            depth += rounds.levels
            last = F.col("depth") == depth
            new, count = self.scratch.keep_counted(new, "round", f=F.count_if(last & (F.col("side") == "f")), b=F.count_if(last & (F.col("side") == "b")))
            self.levels.append({"level": depth, "next_forward": count["f"], "next_backward": count["b"]})
            met = self._met(new, before, self.max_depth)
            answers.append(met)
            if not count["f"] or not count["b"]:
                break
            seen.add(new)
            at_last = new.where(last)
            alive = at_last.groupBy("qid").agg(F.count_if(F.col("side") == "f").alias("f"), F.count_if(F.col("side") == "b").alias("b")).where("f > 0 and b > 0").select("qid").join(met.select("qid").distinct(), "qid", "left_anti")
            wave = at_last.join(alive, "qid", "left_semi").select(*on)
            before = at_last.where("side = 'b'").select("qid", "node", "depth")
            rounds.next(walked.get.get("walks", 0), size if size is not None else count["f"] + count["b"])
            size = count["f"] + count["b"]
        out = answers[0]
        for a in answers[1:]:
            out = out.unionByName(a)
        return out.groupBy("qid").agg(F.min("depth").alias("depth"))

    def _alive(self, side: str) -> list[str]:
        """Kinds of rows of a side that keep a goal going."""
        return [side, f"{side}-old"] if self.until_cap else [side]

    def _level(self, fwd: DataFrame, bwd: DataFrame, bwd_before: DataFrame, seen_f: DataFrame, seen_b: DataFrame, m: int) -> DataFrame:
        on = ["qid", "node"]
        odd = fwd.join(bwd_before, on, "left_semi").select("qid", F.lit(None).cast("bigint").alias("node"), F.lit("odd").alias("slot"))
        even = fwd.join(bwd, on, "left_semi").select("qid", F.lit(None).cast("bigint").alias("node"), F.lit("even").alias("slot"))
        out = odd if 2 * m - 1 <= self.max_depth else odd.limit(0)
        if 2 * m <= self.max_depth:
            out = out.unionByName(even)
        out = out.distinct()
        for wave, seen, back, slot in ((fwd, seen_f, False, "forward"), (bwd, seen_b, True, "backward")):
            fresh = step(wave, self.edges, back).join(seen.select(*on).withColumn("__old", F.lit(True)), on, "left")
            out = out.unionByName(fresh.select("qid", "node", F.when(F.col("__old"), f"{slot}-old").otherwise(slot).alias("slot")))
        return out

    def _walks(self) -> DataFrame:
        keep, on = self.scratch.keep, ["qid", "node"]
        start_f = self.bindings.select("qid", F.col("a").alias("node"))
        start_b = self.bindings.select("qid", F.col("c").alias("node"))
        first = keep(step(start_f, self.edges).withColumn("slot", F.lit("f")).unionByName(step(start_b, self.edges, True).withColumn("slot", F.lit("b"))), "level1")
        fwd, bwd, before = first.where("slot = 'f'").select(*on), first.where("slot = 'b'").select(*on), start_b
        seen_f, seen_b = Seen(self.scratch), Seen(self.scratch)
        seen_f.add(fwd)
        seen_b.add(bwd)
        answers, m = [], 1
        sides = {side: F.count_if(F.col("slot").startswith(side)) for side in ("forward", "backward")}
        while 2 * m - 1 <= self.max_depth:
            level, sizes = self.scratch.keep_counted(self._level(fwd, bwd, before, seen_f.all(), seen_b.all(), m), f"level{m + 1}", **sides)
            answers.append(level.where("slot in ('odd', 'even')").select("qid", F.when(F.col("slot") == "odd", 2 * m - 1).otherwise(2 * m).alias("depth")))
            alive = level.groupBy("qid").agg(F.max(F.col("slot").isin(*self._alive("forward"))).alias("f"), F.max(F.col("slot").isin(*self._alive("backward"))).alias("b")).where("f and b").select("qid")
            self.levels.append({"level": m, "next_forward": sizes["forward"], "next_backward": sizes["backward"]})
            if stop.on_empty(alive):
                break
            live = level.join(alive, "qid", "left_semi")
            before = bwd.join(alive, "qid", "left_semi")
            fwd, bwd = live.where("slot in ('forward', 'forward-old')").select(*on), live.where("slot in ('backward', 'backward-old')").select(*on)
            seen_f.add(live.where("slot = 'forward'").select(*on))
            seen_b.add(live.where("slot = 'backward'").select(*on))
            m += 1
        out = answers[0]
        for a in answers[1:]:
            out = out.unionByName(a)
        return out.distinct()


def verify_many(edges: DataFrame, bindings: DataFrame, max_depth: int = 1 << 20, mode: str = "delta", until_cap: bool = False, unroll: int = 8) -> DataFrame:
    """(qid, depth) of goals ``bindings(qid, a, c)``."""
    return Verification(edges, bindings, max_depth, mode, until_cap, unroll).run()


def verify(edges: DataFrame, a, c, max_depth: int = 1 << 20, mode: str = "delta") -> DataFrame:
    """(qid, depth) of one goal, qid 0."""
    return verify_many(edges, edges.sparkSession.createDataFrame([(0, int(a), int(c))], "qid bigint, a bigint, c bigint"), max_depth, mode)


def level_sizes(edges: DataFrame, a, c, max_depth: int = 1 << 20) -> DataFrame:
    """(level, fwd_rows, bwd_rows) of the exact waves, up to the level in which one of them is contained in its past or empty."""
    spark = edges.sparkSession
    levels = (max_depth + 1) // 2
    f = exact_waves(edges, seeds(spark, a), levels, 1, until_subset=True).groupBy("depth").agg(F.count("*").alias("fwd_rows"))
    b = exact_waves(edges, seeds(spark, c), levels, 1, True, until_subset=True).groupBy("depth").agg(F.count("*").alias("bwd_rows"))
    return f.join(b, "depth").select(F.col("depth").alias("level"), "fwd_rows", "bwd_rows")


def _numbered_nodes(edges: DataFrame, scratch: Scratch) -> tuple[DataFrame, int]:
    """(node, no): the nodes of ``edges`` numbered from 0 in their order, and how many there are."""
    nodes = scratch.keep(edges.select(F.col("src").alias("node")).unionByName(edges.select(F.col("dst").alias("node"))).distinct(), "nodes")
    n, low, high = nodes.agg(F.count("*"), F.min("node"), F.max("node")).first()
    if not n:
        return nodes.withColumn("no", F.lit(0).cast("bigint")), 0
    spread = max(64, -(-n // RUN_ROWS))
    share = (F.col("node").cast("double") - F.lit(float(low))) / F.lit(float(high) - float(low) + 1)
    return scratch.keep(numbered(nodes, ["node"], spread, F.floor(share * spread), "no").select("node", (F.col("no") - 1).cast("bigint").alias("no")), "numbers"), n


def walk_counts(edges: DataFrame, max_depth: int, start: DataFrame | None = None) -> DataFrame:
    """(src, dst, depth, walks): number of walks of each length (result ``count``); an error beyond a bigint.

    Nodes are dealt into sets of neighbouring numbers.  A wave is kept as packed blocks of a set of sources by a set of
    ends, and a task extends the blocks of one set of sources by the links of the ends they have; so walks
    are added up where they are made, and only blocks are exchanged.
    """
    spark = edges.sparkSession
    ship_package(spark)
    scratch = Scratch(spark, "counts")
    edges = edges.select(F.col("src").cast("bigint").alias("src"), F.col("dst").cast("bigint").alias("dst")).dropna()
    nodes, n = _numbered_nodes(edges, scratch)
    first = edges if start is None else edges.join(start.select(F.col(start.columns[0]).alias("src")), "src", "left_semi")
    out = first.select("src", "dst", F.lit(1).alias("depth"), F.lit(1).cast("bigint").alias("walks"))
    if not n:
        return out
    width = walks.width_for(n)
    of = lambda c: F.floor(F.col(c) / width).cast("bigint").alias("p")

    def by_number(pairs: DataFrame) -> DataFrame:
        for end in ("src", "dst"):
            pairs = pairs.join(nodes.select(F.col("node").alias(end), F.col("no").alias(f"{end}_no")), end)
        return pairs.select(of("src_no"), F.col("src_no").alias("src"), F.col("dst_no").alias("dst"))

    sets = scratch.keep(nodes.select(of("no"), "no", "node").groupBy("p").applyInArrow(walks.pack_nodes, "p bigint, nodes binary"), "sets")
    sources, ends = sets.withColumnRenamed("nodes", "from_nodes"), sets.toDF("q", "to_nodes")
    links = scratch.keep(by_number(edges).groupBy("p").applyInArrow(walks.links(width), walks.LINKS), "links")
    wave = scratch.keep(by_number(first).groupBy("p").applyInArrow(walks.first_blocks(width), walks.BLOCK), "counts")
    tasks = min(-(-n // width), 2048)
    for depth in range(2, max_depth + 1):
        grown = wave.join(links, "q").repartition(tasks, "p").sortWithinPartitions("p")
        wave = scratch.keep(grown.mapInArrow(walks.extend(width, n), walks.BLOCK), "counts")
        if stop.on_empty(wave):
            break
        rows = wave.join(sources, "p").join(ends, "q").select("src", "dst", "walks", "from_nodes", "to_nodes")
        out = out.unionByName(rows.mapInArrow(walks.unpack, "src bigint, dst bigint, walks bigint").select("src", "dst", F.lit(depth).alias("depth"), "walks"))
    return out


def walk_paths(edges: DataFrame, last, max_depth: int) -> DataFrame:
    """(src, path): every walk into a constant, as an array of nodes (result ``paths``)."""
    scratch = Scratch(edges.sparkSession, "paths")
    wave = edges.where(F.col("dst") == last).select("src", F.array("src", "dst").alias("path"))
    out = None
    for depth in range(1, max_depth + 1):
        if depth > 1:
            wave = edges.select(F.col("src").alias("__from"), F.col("dst").alias("src")).join(wave, "src").select(F.col("__from").alias("src"), F.concat(F.array("__from"), "path").alias("path"))
        wave = scratch.keep(wave, "paths")
        out = wave if out is None else out.unionByName(wave)
        if stop.on_empty(wave):
            break
    return out


