"""Registered queries: every method, baseline, measure and workload on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import cost, horn, measure, schedule
from .operators import baseline, closure, fixpoint, joins, linear, rel, report
from .plans import plan, unfold
from .shipping import ship_package
from .sources import edges as E
from .sources import io
from .sources.scratch import Scratch
from .streaming import flow

Query = Callable[[SparkSession, str], DataFrame]

_CLOSURE = "linked(A, B) :- hop(A, B). linked(A, C) :- hop(A, B), linked(B, C)."


def ids(df: DataFrame, *columns: str) -> DataFrame:
    """``df`` with the named columns as bigint and depth as int."""
    return df.select(*(F.col(c).cast("int" if c in ("depth", "level", "i") else "bigint").alias(c) for c in columns))


#: table and column whose distinct values are the nodes of a view
NODES = {"order_chain": ("orders", "o_orderkey"), "event_chain": ("events", "event_id"), "part_tree": ("part", "p_partkey"), "part_next": ("part", "p_partkey"), "nation_ring": ("nation", "n_nationkey"), "nation_trade": ("nation", "n_nationkey"), "user_next": ("events", "user_id")}


def bindings(spark: SparkSession, d: str, view: str, edges: DataFrame) -> DataFrame:
    """Goals over the n nodes of a view, for k < 20: a = k and c = (7 k + 3) mod n as qid k; for k < 5 the
    constant n + k, which is no node, as qid 200 + k; on chains and trees also a walk of three edges from
    node k, if there is one, as qid 100 + k."""
    table, column = NODES[view]
    n = io.load(spark, d, table).agg(F.count_distinct(column).alias("n"))
    k = spark.range(20).select(F.col("id").alias("qid"))
    plain = k.crossJoin(F.broadcast(n)).select("qid", F.col("qid").alias("a"), ((F.col("qid") * 7 + 3) % F.col("n")).alias("c"))
    none = k.where("qid < 5").crossJoin(F.broadcast(n)).select((F.col("qid") + 200).alias("qid"), F.col("qid").alias("a"), (F.col("n") + F.col("qid")).alias("c"))
    out = plain.unionByName(none)
    if view in ("order_chain", "event_chain", "part_tree"):
        walk = k.select("qid", F.col("qid").alias("n0"))
        for i in range(3):
            walk = walk.join(edges.select(F.col("src").alias(f"n{i}"), F.col("dst").alias(f"n{i + 1}")), f"n{i}")
        out = out.unionByName(walk.select((F.col("qid") + 100).alias("qid"), F.col("n0").alias("a"), F.col("n3").alias("c")))
    return out


def _view(name: str) -> Query:
    return lambda spark, d: ids(E.VIEWS[name](spark, d), "src", "dst")


def _reach(name: str, constant: int, *columns: str, backward: bool = False, cap: int = 1 << 20, unroll: int = 4) -> Query:
    def run(spark, d):
        edges = Scratch(spark, "edges").keep(E.VIEWS[name](spark, d), name)
        find = closure.reach_to if backward else closure.reach_from
        return ids(find(edges, constant, cap, unroll), *columns)

    return run


def _closure(name: str, unroll: int = 4) -> Query:
    def run(spark, d):
        edges = Scratch(spark, "edges").keep(E.VIEWS[name](spark, d), name)
        return ids(closure.full(edges, unroll=unroll), "src", "dst")

    return run


def reach_to_order(spark: SparkSession, d: str) -> DataFrame:
    edges = Scratch(spark, "edges").keep(E.order_chain(spark, d), "order_chain")
    last = edges.agg(F.max("dst").alias("dst"))
    return ids(closure.reach_to(edges, last), "node")


def goals(spark: SparkSession, d: str, name: str) -> tuple[DataFrame, DataFrame]:
    scratch = Scratch(spark, "goals")
    edges = scratch.keep(E.VIEWS[name](spark, d), name)
    return edges, scratch.keep(bindings(spark, d, name, edges), "goals")


def _verify(name: str, unroll: int = 8) -> Query:
    """Both waves; with ``unroll=1`` a barrier after every level."""

    def run(spark, d):
        return ids(closure.verify_many(*goals(spark, d, name), unroll=unroll), "qid", "depth")

    return run


def _baseline(method, name: str, cap: int = 1 << 20) -> Query:
    def run(spark, d):
        return ids(method(*goals(spark, d, name), cap), "qid", "depth")

    return run


def _pairs(method, name: str) -> Query:
    """Closure of a view by a baseline."""

    def run(spark, d):
        return ids(method(Scratch(spark, "edges").keep(E.VIEWS[name](spark, d), name)), "src", "dst")

    return run


def _serial_reach(name: str, constant: int) -> Query:
    def run(spark, d):
        return ids(baseline.serial_reach(Scratch(spark, "edges").keep(E.VIEWS[name](spark, d), name), constant), "node")

    return run


def verify_levels(spark: SparkSession, d: str) -> DataFrame:
    edges = Scratch(spark, "edges").keep(E.part_next(spark, d), "part_next")
    return ids(closure.level_sizes(edges, 0, 7, 7), "level", "fwd_rows", "bwd_rows")


def resolvent_bf(spark: SparkSession, d: str) -> DataFrame:
    return ids(closure.resolvent_rows(E.order_chain(spark, d), 8, first=spark.range(50)), "depth", "src", "dst")


def resolvent_fb(spark: SparkSession, d: str) -> DataFrame:
    return ids(closure.resolvent_rows(E.part_tree(spark, d), 6, last=spark.range(10)), "depth", "src", "dst")


def resolvent_ff(spark: SparkSession, d: str) -> DataFrame:
    return ids(closure.resolvent_rows(E.nation_ring(spark, d), 6), "depth", "src", "dst")


def resolvent_bb(spark: SparkSession, d: str) -> DataFrame:
    return ids(closure.verify_many(*goals(spark, d, "user_next"), 6, "walks", until_cap=True), "qid", "depth")


def resolvent_sizes(spark: SparkSession, d: str) -> DataFrame:
    rows = closure.resolvent_rows(E.event_chain(spark, d), 32, unroll=8)
    return ids(rows.groupBy("depth").agg(F.count("*").alias("n")), "depth", "n")


def _catalog(edges: DataFrame) -> unfold.Catalog:
    catalog = unfold.Catalog()
    catalog.register("hop", edges, ("src", "dst"))
    return catalog


def resolvent_by_text(spark: SparkSession, d: str) -> DataFrame:
    """Nodes with a path of up to four edges to nation 3, each depth unfolded from program text."""
    program, goal = horn.parse_program(_CLOSURE), horn.parse_goal("linked(?, 3)")
    catalog = _catalog(E.nation_ring(spark, d))
    return ids(rel.union(*(unfold.to_dataframe(r, catalog, goal).select(F.col("a0").alias("src")) for r in unfold.resolvents(program, goal, 4))), "src")


def resolvent_by_sql(spark: SparkSession, d: str) -> DataFrame:
    """The same from the SQL text of the resolvents."""
    program, goal = horn.parse_program(_CLOSURE), horn.parse_goal("linked(?, 3)")
    E.nation_ring(spark, d).createOrReplaceTempView("hop")
    texts = [unfold.to_sql(r, {"hop": ("src", "dst")}, goal) for r in unfold.resolvents(program, goal, 4)]
    return ids(rel.union(*(spark.sql(t).select(F.col("a0").alias("src")) for t in texts)), "src")


def walk_counts(spark: SparkSession, d: str) -> DataFrame:
    edges = Scratch(spark, "edges").keep(E.user_next(spark, d), "user_next")
    return ids(closure.walk_counts(edges, 4), "src", "dst", "depth", "walks")


def walk_paths(spark: SparkSession, d: str) -> DataFrame:
    rows = closure.walk_paths(E.part_tree(spark, d), 0, 1 << 16)
    return rows.select(F.col("src").cast("bigint").alias("src"), F.array_join(F.transform("path", lambda x: x.cast("string")), ">").alias("path"))


def _tree(policy: str) -> Query:
    def run(spark, d):
        edges = Scratch(spark, "edges").keep(E.order_chain(spark, d), "order_chain")
        first, last = edges.select("src").where("src % 10 = 0").distinct(), edges.select("dst").where("dst % 10 = 0").distinct()
        return ids(baseline.tree(edges, first, last, 6, policy), "src", "dst")

    return run


def tree_t6_sizes(spark: SparkSession, d: str) -> DataFrame:
    """(policy, op, rows): what every operation of the three trees for depth 6 gives."""
    edges = Scratch(spark, "edges").keep(E.order_chain(spark, d), "order_chain")
    first, last = edges.select("src").where("src % 10 = 0").distinct(), edges.select("dst").where("dst % 10 = 0").distinct()
    rows = []
    for policy in ("shared", "balanced", "left_deep"):
        sizes: dict[str, int] = {}
        dag = plan.decompose([6], policy)
        plan.evaluate(dag, edges, first, last, sizes=sizes)
        rows += [(policy, plan.name(c), sizes[plan.name(c)]) for c, op in dag.ops.items() if op.left is not None]
    return spark.createDataFrame(rows, "policy string, op string, rows bigint")


def _linear(triple, constants, variant: str = "counter", depth: int = 1 << 16) -> Query:
    def run(spark, d):
        scratch = Scratch(spark, "triple")
        m, f, p = (x if x is None else scratch.keep(x, "rel") for x in triple(spark, d))
        start = constants(spark, d) if callable(constants) else list(constants)
        return ids(linear.first_bound(m, f, p, start, depth, variant), "src", "dst")

    return run


def _largest_parts(spark: SparkSession, d: str) -> DataFrame:
    return io.load(spark, d, "part").select("p_partkey").orderBy(F.desc("p_partkey")).limit(10)


def linear_last_bound(spark: SparkSession, d: str) -> DataFrame:
    m, f, p = E.triple_orders_parts(spark, d)
    return ids(linear.last_bound(m, f, p, range(5)), "src", "dst")


def linear_both_bound(spark: SparkSession, d: str) -> DataFrame:
    """Depths at which part n - 1 - k and a part near its parent are linked."""
    m, f, p = E.triple_same_generation(spark, d)
    n = io.load(spark, d, "part").agg(F.count("*").alias("n"))
    bindings = spark.range(20).crossJoin(F.broadcast(n)).select(F.col("id").alias("qid"), (F.col("n") - 1 - F.col("id")).alias("a"), F.expr("(n - 1 - id) div 2 - id % 3").alias("c"))
    return ids(linear.both_bound(m, f, p, bindings, 1 << 16), "qid", "depth")


def linear_as_closure(spark: SparkSession, d: str) -> DataFrame:
    edges = Scratch(spark, "edges").keep(E.order_chain(spark, d), "order_chain")
    return ids(linear.unbound(*linear.from_closure(edges)), "src", "dst")


_INDIRECT = """
same(X, Z) :- start(X, Y), item(Y, Z).
same(X, Z) :- chain(X, Y), other(Y, Z).
other(Y, Z) :- same(Y, W), up(W, Z).
start(X, Y) :- chain(X, Y).
"""


def indirect_rewritten(spark: SparkSession, d: str) -> DataFrame:
    """An indirectly recursive program rewritten to a linear triple, goal orders 0..19."""
    form = horn.to_linear_form(horn.parse_program(_INDIRECT), "same")
    m, f, p = E.triple_orders_parts(spark, d)
    catalog = unfold.Catalog({"chain": m, "item": f, "up": p})
    pair = lambda body, ends: unfold.body_rows(body, ends, catalog).toDF("src", "dst")
    exits = rel.union(*(pair(b, e) for b, e in zip(form.f, form.f_ends, strict=True)))
    return ids(linear.from_exit(pair(form.m, form.m_ends), exits, pair(form.p, form.p_ends), range(20)), "src", "dst")


def fixpoint_mutual(spark: SparkSession, d: str) -> DataFrame:
    """Parts at odd distance from the root of the tree: two mutually recursive predicates."""
    program = horn.parse_program("odd(X, Y) :- hop(X, Y). odd(X, Z) :- even(X, Y), hop(Y, Z). even(X, Z) :- odd(X, Y), hop(Y, Z).")
    rows = fixpoint.solve(program, _catalog(E.part_tree(spark, d)), horn.parse_goal("odd(?, 0)"))
    return ids(rows.select(F.col("a0").alias("node")), "node")


def join_selectivity(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for name in ("order_chain", "event_chain", "part_tree", "nation_ring", "user_next", "part_next", "nation_trade", "turn_chain", "doc_twin"):
        row = measure.join_selectivity(E.VIEWS[name](spark, d)).withColumn("view", F.lit(name))
        out = row if out is None else out.unionByName(row)
    return out


def selection_factor(spark: SparkSession, d: str) -> DataFrame:
    return measure.selection_factor(E.event_chain(spark, d), F.col("src") % 10 == 0)


BLOCKS = (20, 40, 60, 80, 100)


def _rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*(F.round(c, digits).alias(c) if t == "double" else c for c, t in df.dtypes))


def _sized(spark: SparkSession, d: str, *axes, **more) -> DataFrame:
    """Parameter sets with the sizes of the given order lines."""
    return cost.measured(io.load(spark, d, "lineitem").select("l_orderkey", "l_partkey"), *axes, **more)


def cost_barrier(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_sized(spark, d, BLOCKS).select("n", "b", *(c.alias(k) for k, c in cost.barrier_join().items())))


def cost_full_scan(spark: SparkSession, d: str) -> DataFrame:
    """The barrier join when the selection reads all blocks of the base."""
    return _rounded(_sized(spark, d, BLOCKS).select("n", "b", *(c.alias(k) for k, c in cost.barrier_join(scan_full=True).items())))


def cost_steps(spark: SparkSession, d: str) -> DataFrame:
    x = cost.parameters(spark, (10_000,), (20,)).withColumn("step", F.explode(F.sequence(F.lit(1), F.col("k1").cast("int"))))
    return _rounded(x.select("step", *(c.alias(k) for k, c in cost.step(F.col("step")).items())))


def _points(spark: SparkSession, d: str) -> DataFrame:
    """Grid with a hundred step numbers x per parameter set."""
    grid = _sized(spark, d, BLOCKS)
    return grid.withColumn("x", F.explode(F.transform(F.sequence(F.lit(1), F.lit(100)), lambda q: F.expr("k1") * q / 100))).withColumn("x", F.col("x").cast("bigint"))


def cost_curve(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_points(spark, d).select("n", "b", F.col("x").alias("step"), cost.blocks_out(F.col("x")).alias("blocks")))


def cost_critical(spark: SparkSession, d: str) -> DataFrame:
    return _sized(spark, d, BLOCKS, (0.5, 1.0, 20.0, 200.0)).select("n", "b", "jn", cost.critical_step().cast("bigint").alias("bc"))


def cost_proc(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(_points(spark, d).select("n", "b", "x", cost.proc_time(F.col("x")).alias("t")))


def cost_first_block(spark: SparkSession, d: str) -> DataFrame:
    """Step and time of the first output block; null where the whole base does not fill one."""
    steps = cost.steps_for_blocks(F.lit(1)).cast("bigint")
    grid = _sized(spark, d, BLOCKS).withColumn("x", F.when(steps <= F.col("k1"), steps))
    return _rounded(grid.select("n", "b", "x", F.when(F.col("x").isNotNull(), cost.proc_time(F.col("x"))).alias("t")))


def cost_average_rate(spark: SparkSession, d: str) -> DataFrame:
    return _rounded(cost.average_rate_gap(_points(spark, d)).select("n", "b", "max_gap"))


def cost_depth_sweep(spark: SparkSession, d: str) -> DataFrame:
    return schedule.sweep(_sized(spark, d, (20,), fifths=(2,)), list(range(2, 33)))


def cost_depth_sweep_lockstep(spark: SparkSession, d: str) -> DataFrame:
    return schedule.sweep(_sized(spark, d, (20,), fifths=(2,)), list(range(2, 33)), "lockstep")


def cost_block_sweep(spark: SparkSession, d: str) -> DataFrame:
    return schedule.sweep(_sized(spark, d, BLOCKS, fifths=(2,)), [4, 6, 8, 24, 32])


def cost_selectivity_sweep(spark: SparkSession, d: str) -> DataFrame:
    return schedule.sweep(cost.parameters(spark, (200_000,), (20,), (0.5, 1.0, 1.5, 2.0)), [4, 6, 8])


def cost_size_sweep(spark: SparkSession, d: str) -> DataFrame:
    return schedule.sweep(cost.parameters(spark, (200_000, 400_000, 600_000, 800_000), (20,)), [24, 32])


def cost_literal(spark: SparkSession, d: str) -> DataFrame:
    """Response and execution time of every depth by the closed forms."""
    grid = _sized(spark, d, (20, 100), (0.5, 1.0, 2.0), fifths=(2,)).withColumn("depth", F.explode(F.sequence(F.lit(2), F.lit(32))))
    return _rounded(grid.select("n", "b", "jn", "depth", cost.answer_response(F.col("depth")).alias("response"), cost.answer_execution(F.col("depth")).alias("execution")), 4)


def cost_production(spark: SparkSession, d: str) -> DataFrame:
    """Time until the operation of each level has produced 1, 10 and 100 blocks, and its response time."""
    grid = cost.parameters(spark, (200_000,), (20, 100), (0.5, 1.0, 2.0)).withColumn("level", F.explode(F.sequence(F.lit(1), F.lit(16))))
    grid = grid.withColumn("y", F.explode(F.array(F.lit(1), F.lit(10), F.lit(100))))
    made = cost.production_time(F.col("level"), F.col("y").cast("double"))
    return _rounded(grid.select("n", "b", "jn", "level", "y", made.alias("t"), cost.grower_response(F.col("level")).alias("response")), 4)


def sharing_counts(spark: SparkSession, d: str) -> DataFrame:
    """Joins planned for depths 1..d, shared between neighbours and not shared at all."""
    joins_of = lambda k, span: plan.decompose(list(range(1, k + 1)), share_span=span).joins
    return spark.createDataFrame([(k, joins_of(k, 1), joins_of(k, 0)) for k in range(1, 33)], "d int, shared int, unshared int")


def result_fanout(spark: SparkSession, d: str) -> DataFrame:
    """(result, readers) of the shared plan for depths 1..32."""
    return spark.createDataFrame(plan.fanout(32), "result string, readers int")


def level_profile(spark: SparkSession, d: str) -> DataFrame:
    return spark.createDataFrame(plan.profile(32), "level int, ops int")


def _measured(runs, depths: list[int]) -> Query:
    """Answers of ``depths`` between tenths of the nodes, in steps, for every (tag, edges, rows a block) of ``runs``."""

    def run(spark, d):
        out = None
        for tag, edges, rows in runs(spark, d):
            scratch = Scratch(spark, "measured")
            found = measure.answer_steps(scratch.keep(edges, "edges"), depths, rows, F.col("src") % 10 == 0, F.col("dst") % 10 == 0, scratch)
            found = found.select(F.lit(tag).alias("run"), "depth", "answers", *(F.col(c).cast("bigint").alias(c) for c in ("first_step", "last_step", "barrier_step")), "ratio")
            out = found if out is None else out.unionByName(found)
        return out

    return run


def _share_of_users(spark: SparkSession, d: str, q: int) -> DataFrame:
    events = io.load(spark, d, "events").where(F.col("user_id") % 4 < q)
    return E.next_in(events, "user_id", ["ts", "event_id"], "event_id")


measured_depth = _measured(lambda spark, d: [(20, E.event_chain(spark, d), 20)], list(range(1, 33)))
measured_blocks = _measured(lambda spark, d: [(b, E.event_chain(spark, d), b) for b in BLOCKS], [4, 6, 8, 24, 32])
measured_fan = _measured(lambda spark, d: [(k, E.event_fan(spark, d, k), 20) for k in (1, 2, 3)], [2, 3, 4, 6, 8])
measured_size = _measured(lambda spark, d: [(q, _share_of_users(spark, d, q), 20) for q in (1, 2, 3, 4)], [8, 24, 32])


def measured_modes(spark: SparkSession, d: str) -> DataFrame:
    """(mode, depth, response, execution): wall-clock seconds of the pipeline and of the barrier plan on the same goals."""
    edges, asked = goals(spark, d, "order_chain")
    pipeline = flow.Pipeline(edges, asked, 3, rows=4000, per_batch=4)
    pipeline.run()
    rows = [("pipelined", i, r, x) for i, r, x in pipeline.timings()]
    level: dict[str, float] = {}
    for i in (1, 2, 3):
        with measure.timed(level, f"depth {i}"):
            closure.verify_many(edges, asked, i, unroll=1).count()
        rows.append(("barrier", i, level[f"depth {i}"], level[f"depth {i}"]))
    return spark.createDataFrame(rows, "mode string, depth int, response double, execution double")


def _curve(name: str, rows: int) -> Query:
    def run(spark, d):
        return measure.block_curve(E.VIEWS[name](spark, d), rows).select("step", F.col("rows").cast("bigint").alias("rows"), F.col("cum_rows").cast("bigint").alias("cum_rows"), "predicted")

    return run


def curve_gap(spark: SparkSession, d: str) -> DataFrame:
    """(view, b, gap): largest distance of the measured from the predicted output curve, as a share of its end."""
    ship_package(spark)
    out = None
    for name, rows in (("event_chain", 20), ("event_chain", 40), ("order_chain", 20)):
        curve = measure.block_curve(E.VIEWS[name](spark, d), rows)
        row = curve.groupBy().agg(measure.largest_gap(F.col("cum_rows").cast("double"), "predicted").alias("gap")).select(F.lit(name).alias("view"), F.lit(rows).alias("b"), F.round("gap", 6).alias("gap"))
        out = row if out is None else out.unionByName(row)
    return out


def _blocked(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    e = E.event_chain(spark, d)
    return io.to_blocks(e, 20, "src"), io.to_blocks(e.where("src % 10 = 0"), 20, "dst")


def output_blocks(spark: SparkSession, d: str) -> DataFrame:
    base, seeds = _blocked(spark, d)
    return joins.output_blocks(joins.step_counts(joins.block_symmetric(base, seeds, "src", "dst")), 20).select("block_no", F.col("emit_step").cast("bigint").alias("emit_step"))


def stored_rows(spark: SparkSession, d: str) -> DataFrame:
    base, seeds = _blocked(spark, d)
    return joins.stored_rows(base, seeds).select(*(F.col(c).cast("bigint").alias(c) for c in ("step", "stored_r1", "stored_r2")))


def _report(form) -> Query:
    return lambda spark, d: form(_report_waves(spark, d))


def _report_waves(spark: SparkSession, d: str) -> DataFrame:
    out = None
    for name in ("order_chain", "part_tree", "nation_ring"):
        rows = closure.resolvent_rows(E.VIEWS[name](spark, d), 4).select(F.lit(name).alias("view"), F.col("depth").cast("int").alias("depth"))
        out = rows if out is None else out.unionByName(rows)
    return out


def top_fanout(spark: SparkSession, d: str) -> DataFrame:
    return ids(report.top_fanout(E.part_next(spark, d), 10), "src", "n")


def edges_within(spark: SparkSession, d: str) -> DataFrame:
    return ids(E.within(io.load(spark, d, "events"), 3600), "src", "dst")


def edges_props_label(spark: SparkSession, d: str) -> DataFrame:
    return E.label_from_props(io.load(spark, d, "events"))


def edges_page_tokens(spark: SparkSession, d: str) -> DataFrame:
    return E.page_tokens(io.load(spark, d, "pages"))


def compose_once(spark: SparkSession, d: str) -> DataFrame:
    e = E.user_next(spark, d)
    return ids(rel.compose(e, e), "src", "dst")


def build_probe(spark: SparkSession, d: str) -> DataFrame:
    """The growth step as an operator-at-a-time hash join that builds on the selected side."""
    e = E.event_chain(spark, d)
    seeds = e.where("dst % 10 = 0").select(F.col("src").alias("mid"), F.col("dst").alias("end"))
    return ids(joins.build_probe(e.select(F.col("src").alias("start"), F.col("dst").alias("mid")), seeds, "mid"), "start", "mid", "end")


def schedule_table(spark: SparkSession, d: str) -> DataFrame:
    """The schedule of one parameter set by the table function."""
    ship_package(spark)
    spark.udtf.register("closure_engine_schedule", schedule.ScheduleTable)
    return _rounded(spark.sql("SELECT * FROM closure_engine_schedule(10000L, 20, 1.0D, 8)"))


def _bind(**at) -> Query:
    def run(spark, d):
        e = E.part_next(spark, d)
        for column, value in at.items():
            e = rel.bind(e, e.columns.index(column), value)
        return ids(e, "src", "dst")

    return run


def bind_tenth(spark: SparkSession, d: str) -> DataFrame:
    return ids(E.event_chain(spark, d).where("src % 10 = 0"), "src", "dst")


def recursive_cte_tree(spark: SparkSession, d: str) -> DataFrame:
    edges = E.part_tree(spark, d)
    deepest = edges.agg(F.max("src")).first()[0] or 0  # each step halves the key
    return ids(baseline.recursive_cte(edges, int(deepest).bit_length() + 1), "src", "dst")


def flow_verify(spark: SparkSession, d: str) -> DataFrame:
    return ids(flow.Pipeline(*goals(spark, d, "order_chain"), 3, rows=4000, per_batch=8).run(), "qid", "depth")


def flow_fused(spark: SparkSession, d: str) -> DataFrame:
    return ids(flow.fused(*goals(spark, d, "order_chain"), 3, rows=4000, per_batch=8), "qid")


def flow_compose(spark: SparkSession, d: str) -> DataFrame:
    e = E.event_chain(spark, d)
    return ids(flow.compose_stream(e, e, Scratch(spark, "flow"), rows=4000, per_batch=8), "src", "dst")


def flow_event_edges(spark: SparkSession, d: str) -> DataFrame:
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    stream = spark.readStream.schema(schema).parquet(f"{d}/events.parquet*")
    return ids(flow.run_to_table(flow.next_event_edges(stream), Scratch(spark, "flow"), "edges", "src bigint, dst bigint"), "src", "dst")


def event_windows(spark: SparkSession, d: str) -> DataFrame:
    return flow.windowed_counts(io.load(spark, d, "events")).select(F.unix_micros(F.col("start").cast("timestamp")).alias("start"), "event_type", "n")


def event_sessions(spark: SparkSession, d: str) -> DataFrame:
    return flow.session_counts(io.load(spark, d, "events")).select("user_id", F.unix_micros(F.col("start").cast("timestamp")).alias("start"), "n")


def queries() -> dict[str, Query]:
    orders = range(20)
    return {
        **{f"edges_{n}": _view(n) for n in E.VIEWS},
        "edges_within": edges_within,
        "edges_props_label": edges_props_label,
        "edges_page_tokens": edges_page_tokens,
        "bind_bf": _bind(src=0),
        "bind_fb": _bind(dst=7),
        "bind_bb": _bind(src=0, dst=7),
        "bind_tenth": bind_tenth,
        "compose_once": compose_once,
        "build_probe": build_probe,
        "resolvent_bf": resolvent_bf,
        "resolvent_fb": resolvent_fb,
        "resolvent_ff": resolvent_ff,
        "resolvent_bb": resolvent_bb,
        "resolvent_sizes": resolvent_sizes,
        "resolvent_by_text": resolvent_by_text,
        "resolvent_by_sql": resolvent_by_sql,
        "reach_from_event": _reach("event_chain", 0, "node", "depth", unroll=12),
        "reach_from_order": _reach("order_chain", 0, "node", "depth", unroll=8),
        "reach_from_user": _reach("user_next", 0, "node"),
        "reach_from_part": _reach("part_next", 0, "node"),
        "reach_to_root": _reach("part_tree", 0, "node", backward=True),
        "reach_to_order": reach_to_order,
        "least_depth_user": _reach("user_next", 0, "node", "depth", cap=10),
        "closure_order": _closure("order_chain", 8),
        "closure_tree": _closure("part_tree"),
        "closure_ring": _closure("nation_ring"),
        "closure_trade": _closure("nation_trade"),
        "closure_event": _closure("event_chain", 12),
        "verify_order": _verify("order_chain"),
        "verify_ring": _verify("nation_ring"),
        "verify_user": _verify("user_next"),
        "verify_part": _verify("part_next"),
        "verify_event": _verify("event_chain"),
        "verify_tree": _verify("part_tree"),
        "verify_trade": _verify("nation_trade"),
        "verify_levels": verify_levels,
        "walk_counts": walk_counts,
        "walk_paths": walk_paths,
        "serial_queue": _baseline(baseline.serial_queue, "nation_ring", 6),
        "serial_queue_order": _baseline(baseline.serial_queue, "order_chain"),
        "serial_queue_part": _baseline(baseline.serial_queue, "part_next", 8),
        "serial_reach_tree": _serial_reach("part_tree", 0),
        "serial_reach_ring": _serial_reach("nation_ring", 3),
        "serial_reach_part": _serial_reach("part_next", 7),
        "reach_to_ring": _reach("nation_ring", 3, "node", backward=True),
        "reach_to_part": _reach("part_next", 7, "node", backward=True),
        "independent": _baseline(baseline.independent, "nation_ring", 6),
        "independent_order": _baseline(baseline.independent, "order_chain", 6),
        "independent_part": _baseline(baseline.independent, "part_next", 6),
        "double_wavefront": _baseline(baseline.double_wavefront, "nation_ring", 6),
        "double_wavefront_order": _baseline(baseline.double_wavefront, "order_chain"),
        "double_wavefront_part": _baseline(baseline.double_wavefront, "part_next", 8),
        "single_wavefront": _baseline(baseline.single_wavefront, "order_chain"),
        "single_wavefront_part": _baseline(baseline.single_wavefront, "part_next"),
        "naive_rounds": _pairs(baseline.naive_bottom_up, "nation_ring"),
        "naive_rounds_order": _pairs(baseline.naive_bottom_up, "order_chain"),
        "tree_t6_shared": _tree("shared"),
        "tree_t6_balanced": _tree("balanced"),
        "tree_t6_left_deep": _tree("left_deep"),
        "tree_t6_sizes": tree_t6_sizes,
        "squaring_ring": _pairs(baseline.squaring, "nation_ring"),
        "squaring_order": _pairs(baseline.squaring, "order_chain"),
        "recursive_cte_tree": recursive_cte_tree,
        "mode_barrier": _verify("order_chain", 1),
        "mode_unrolled": _verify("order_chain", 8),
        "linear_orders_parts": _linear(E.triple_orders_parts, orders),
        "linear_counter": _linear(E.triple_same_generation, _largest_parts, "counter"),
        "linear_levelwise": _linear(E.triple_orders_parts, orders, "levelwise"),
        "linear_nested": _linear(E.triple_orders_parts, orders, "nested"),
        "linear_same_gen": _linear(E.triple_same_generation, _largest_parts),
        "linear_cyclic": _linear(E.triple_cyclic, range(5), "fixpoint"),
        "linear_event_user": _linear(E.triple_event_user, range(5), "counter", 5),
        "linear_both_bound": linear_both_bound,
        "linear_last_bound": linear_last_bound,
        "linear_as_closure": linear_as_closure,
        "indirect_rewritten": indirect_rewritten,
        "fixpoint_mutual": fixpoint_mutual,
        "join_selectivity": join_selectivity,
        "selection_factor": selection_factor,
        "cost_barrier": cost_barrier,
        "cost_full_scan": cost_full_scan,
        "cost_production": cost_production,
        "cost_steps": cost_steps,
        "cost_curve": cost_curve,
        "cost_critical": cost_critical,
        "cost_proc": cost_proc,
        "cost_first_block": cost_first_block,
        "cost_average_rate": cost_average_rate,
        "cost_literal": cost_literal,
        "cost_depth_sweep": cost_depth_sweep,
        "cost_depth_sweep_lockstep": cost_depth_sweep_lockstep,
        "cost_block_sweep": cost_block_sweep,
        "cost_selectivity_sweep": cost_selectivity_sweep,
        "cost_size_sweep": cost_size_sweep,
        "schedule_table": schedule_table,
        "sharing_counts": sharing_counts,
        "level_profile": level_profile,
        "result_fanout": result_fanout,
        "measured_depth": measured_depth,
        "measured_blocks": measured_blocks,
        "measured_fan": measured_fan,
        "measured_size": measured_size,
        "measured_modes": measured_modes,
        "block_join_steps": _curve("event_chain", 20),
        "block_join_steps_40": _curve("event_chain", 40),
        "block_join_order": _curve("order_chain", 20),
        "curve_gap": curve_gap,
        "output_blocks": output_blocks,
        "stored_rows": stored_rows,
        "report_rollup": _report(report.rollup),
        "report_cube": _report(report.cube),
        "top_fanout": top_fanout,
        "flow_verify": flow_verify,
        "flow_fused": flow_fused,
        "flow_compose": flow_compose,
        "flow_event_edges": flow_event_edges,
        "event_windows": event_windows,
        "event_sessions": event_sessions,
    }
