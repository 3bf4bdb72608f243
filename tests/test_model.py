"""Cost algebra, schedule, block-wise joins, plans and streams."""

import pytest

from closure_engine.functions import cost, measure, schedule
from closure_engine.operators import joins
from closure_engine.plans import plan
from closure_engine.sources import edges as E
from closure_engine.sources import io
from closure_engine.sources.scratch import Scratch
from closure_engine.streaming import flow


@pytest.mark.parametrize(
    "n, b, total, at_k2, at_k1, first, first_time, critical",
    [(200_000, 20, 58.90, 11.38393, 59.37193, 100, 1.13113, None), (200_000, 40, 58.90, 11.38386, 59.37186, 71, 1.60664, None), (800_000, 20, 235.60, 45.53593, 237.48793, 200, 2.26153, None), (10_000, 20, 2.945, 0.56913, 2.96853, 23, 0.26077, None)],
)
def test_cost_goldens(spark, n, b, total, at_k2, at_k1, first, first_time, critical):
    from pyspark.sql import functions as F

    steps = cost.steps_for_blocks(F.lit(1))
    p = cost.parameters(spark, (n,), (b,)).withColumn("first", steps)
    r = p.select(cost.barrier_join()["total"].alias("total"), cost.proc_time(F.col("k2")).alias("k2"), cost.proc_time(F.col("k1")).alias("k1"), "first", cost.proc_time(F.col("first")).alias("t"), cost.critical_step().alias("c")).first()
    assert (round(r.total, 3), round(r.k2, 5), round(r.k1, 5), r["first"], round(r.t, 5), r.c) == (round(total, 3), at_k2, at_k1, first, first_time, critical)


def test_schedule_goldens():
    m = schedule.Model(200_000, 20, 1.0)
    lock = schedule.simulate(m, 32, "lockstep").set_index("depth").round(2)
    want = {2: (1.13, 11.38, 10.91), 4: (11.40, 59.38, 69.81), 8: (107.39, 155.38, 187.61), 16: (299.39, 347.38, 423.21), 24: (491.39, 539.38, 658.81), 32: (683.39, 731.38, 894.41)}
    assert {d: tuple(lock.loc[d]) for d in want} == want
    ahead = schedule.simulate(m, 32).set_index("depth")
    for d, (response, execution) in {4: (11.40, 59.38), 6: (21.41, 62.73), 8: (29.17, 62.97), 16: (43.18, 63.01), 32: (50.85, 64.11)}.items():
        assert ahead.loc[d, "response"] == pytest.approx(response, rel=0.01) and ahead.loc[d, "execution"] == pytest.approx(execution, rel=0.01)


def test_trends():
    at = lambda n, b, jn, d: schedule.simulate(schedule.Model(n, b, jn), d).set_index("depth")
    ratio = lambda b, jn, d: (lambda r: r.loc[d, "barrier"] / r.loc[d, "response"])(at(200_000, b, jn, d))
    for d in (4, 6, 8):  # the response ratio falls with the block size and rises with the selectivity
        by_block = [ratio(b, 1.0, d) for b in (20, 40, 60, 80, 100)]
        assert by_block == sorted(by_block, reverse=True)
        by_j = [ratio(20, j, d) for j in (0.5, 1.0, 1.5, 2.0)]
        assert by_j[1:] == sorted(by_j[1:]) and by_j[0] < by_j[1]
    r = at(200_000, 20, 1.0, 32)
    gap = r["execution"] - r["response"]
    assert gap[32] < gap[8] < gap[4]  # response nears execution with depth
    apart = r["barrier"] - r["execution"]
    assert apart[4] < apart[8] < apart[32]  # execution of both modes diverges
    for d in (24, 32):  # execution is linear in the size, the barrier steeper
        small, large = at(200_000, 20, 1.0, d).loc[d], at(800_000, 20, 1.0, d).loc[d]
        assert large["execution"] == pytest.approx(4 * small["execution"], rel=0.02)
        assert large["barrier"] - small["barrier"] > large["execution"] - small["execution"]


@pytest.mark.xfail(reason="neither arrival discipline gives the slight fall of execution time with the block size", strict=True)
def test_execution_falls_with_block_size():
    at = lambda b: schedule.simulate(schedule.Model(200_000, b, 1.0), 24).set_index("depth").loc[24, "execution"]
    assert at(100) < at(20)


def test_closed_forms(spark):
    from pyspark.sql import functions as F

    grid = cost.parameters(spark, (200_000,), (20,)).withColumn("depth", F.explode(F.sequence(F.lit(2), F.lit(32))))
    rows = {r.depth: (r.r, r.x) for r in grid.select("depth", cost.answer_response(F.col("depth")).alias("r"), cost.answer_execution(F.col("depth")).alias("x")).collect()}
    # depth 2 is one operation on two selections; growers answer after 1.131, 11.384 and 59.372 s
    assert rows[2] == pytest.approx((1.13113, 11.38393), abs=1e-4)
    assert rows[4][0] == pytest.approx(11.38393, abs=1e-3) and rows[6][0] == pytest.approx(59.37193, abs=1e-3)
    assert rows[32][0] == rows[8][0] and rows[32][1] == rows[8][1]  # it saturates, unlike the schedule
    by_hand = schedule.simulate(schedule.Model(200_000, 20, 1.0), 4, "lockstep").set_index("depth")
    assert rows[4][0] == pytest.approx(by_hand.loc[4, "response"], rel=0.003)


def test_counts():
    assert [(plan.shared_joins(d), plan.unshared_joins(d)) for d in (8, 32)] == [(13, 28), (61, 496)]
    dag = plan.decompose(list(range(1, 33)))
    assert max(n for _, n in plan.profile(32)) == 4 and max(dag.levels().values()) == 16
    waves = {c: n for c, n in dag.consumers().items() if c[1] > 1}
    assert max(waves.values()) <= 4
    assert "level 1" in plan.explain(4)


def test_shared_span_and_fanout():
    full = list(range(1, 13))
    by_span = [plan.decompose(full, share_span=k).joins for k in (0, 1, 2, 9)]
    assert by_span == [plan.unshared_joins(12), *[plan.shared_joins(12)] * 3]
    apart = list(range(2, 13, 3))  # neighbours in the batch are three depths apart
    assert plan.decompose(apart, share_span=1).joins > plan.decompose(apart, share_span=3).joins
    readers = dict(plan.fanout(32))
    assert max(n for r, n in readers.items() if r != "f1f") == 3 and readers["f1f"] == 30
    with pytest.raises(ValueError):
        plan.decompose([4], "other")


def test_sizes_and_adornment(spark):
    import brute

    from closure_engine.functions.horn import Goal

    assert plan.adorn(Goal("p", (1, 2)), 3) == ["bf", "ff", "fb"] and plan.adorn(Goal("p", (None, 2)), 1) == ["fb"]
    e = {(k, k + 1) for k in range(12)} | {(k, k + 2) for k in range(10)}
    ends, sizes = spark.range(3).toDF("k"), {}
    found = plan.evaluate(plan.decompose([4, 6], "shared"), io.facts(spark, e), ends, spark.range(13).toDF("k"), sizes=sizes)
    exact = brute.walks(e, 6)
    assert {tuple(r) for r in found.collect()} == {(i, a, b) for i in (4, 6) for a, b in exact[i - 1] if a < 3}
    assert sizes["b2f"] == len({p for p in exact[1] if p[0] < 3}) and sizes["f2b"] == len(exact[1])


def test_running_totals(spark):
    from pyspark.sql import functions as F

    df = spark.range(1, 500).where("id % 3 <> 0").select(F.col("id").alias("step"))
    rows = io.running(df, "step", {"s": F.col("step"), "n": F.lit(1)}, width=16).orderBy("step").collect()
    total = 0
    for k, r in enumerate(rows, 1):
        total += r.step
        assert (r.s, r.n) == (total, k)
    e = io.facts(spark, {(k, k + 1) for k in range(100)})
    blocks = [[tuple(r) for r in io.to_blocks(e, 7, spread=k).orderBy("src").collect()] for k in (1, 5, None)]
    assert blocks[0] == blocks[1] == blocks[2]


def test_measured_steps(spark):
    from pyspark.sql import functions as F

    e = {(k, k + 1) for k in range(60)} | {(k, k + 3) for k in range(50)}
    block = {(r.src, r.dst): r.block_no for r in io.to_blocks(io.facts(spark, e), 10).collect()}
    wave, want = {p: block[p] for p in e if p[0] % 10 == 0}, {}
    for depth in range(1, 6):
        met = [s for (_, b), s in wave.items() if b % 10 == 0]
        want[depth] = (len(met), min(met, default=None), max(met, default=None))
        grown = {}
        for (a, b), s in wave.items():
            for c, d in e:
                if c == b:
                    grown[a, d] = min(grown.get((a, d), 1 << 30), max(s, block[c, d]))
        wave = grown
    got = measure.answer_steps(io.facts(spark, e), [1, 2, 3, 4, 5], 10, F.col("src") % 10 == 0, F.col("dst") % 10 == 0, Scratch(spark, "m"), every=2).collect()
    assert {r.depth: (r.answers, r.first_step, r.last_step) for r in got} == want
    assert {r.depth: r.barrier_step for r in got} == {i: (i + 1) // 2 * max(block.values()) for i in want}


def test_block_join(spark, sf):
    e = E.event_chain(spark, sf)
    base, seeds = io.to_blocks(e, 20, "src"), io.to_blocks(e.where("src % 10 = 0"), 20, "dst")
    assert (base.agg({"block_no": "max"}).first()[0], seeds.agg({"block_no": "max"}).first()[0]) == (50, 5)
    assert max(r["count"] for r in base.groupBy("block_no").count().collect()) == 20
    steps = {r.step: r.cum_rows for r in joins.step_counts(joins.block_symmetric(base, seeds, "src", "dst")).collect()}
    plain = e.join(e.where("src % 10 = 0").toDF("s", "d"), e["src"] == __import__("pyspark").sql.functions.col("d")).count()
    assert max(steps.values()) == plain == 97
    curve = {r.step: r.cum_rows for r in measure.block_curve(e).collect()}
    assert curve == steps and max(v for k, v in curve.items() if k <= 5) == 9
    blocks = joins.output_blocks(joins.step_counts(joins.block_symmetric(base, seeds, "src", "dst")), 20).collect()
    assert sorted(r.block_no for r in blocks) == [1, 2, 3, 4, 5]


def test_streams(spark):
    e = io.facts(spark, {(k, k + 1) for k in range(30)} | {(5, 9)})
    bindings = spark.createDataFrame([(0, 1, 2), (1, 1, 3), (2, 4, 10), (3, 1, 20)], "qid bigint, a bigint, c bigint")
    p = flow.Pipeline(e, bindings, 3, rows=4, per_batch=1)
    assert {tuple(r) for r in p.run(200).collect()} == {(0, 1), (1, 2), (2, 3)}
    when = lambda name, key: [x[key] for x in p.progress if x["name"] == name]
    # a level starts before the one that it reads has ended
    assert min(when("f2", "end")) < max(when("f1", "end")) and min(when("hit3", "begin")) < max(when("f2", "end"))
    times = p.timings()
    assert [i for i, _, _ in times] == [1, 2, 3] and all(r <= x for _, r, x in times) and times[0][1] < times[2][1]
    assert [r.qid for r in flow.fused(e, bindings, 2, rows=10, per_batch=8).collect()] == [1]


def test_waves_of_streams_hold_a_node_once(spark):
    e = io.facts(spark, {(0, k) for k in range(1, 9)} | {(k, 20) for k in range(1, 9)} | {(20, 21)})
    p = flow.Pipeline(e, spark.createDataFrame([(0, 0, 21), (0, 0, 21)], "qid bigint, a bigint, c bigint"), 3, rows=50, per_batch=8)
    assert {tuple(r) for r in p.run(200).collect()} == {(0, 3)}
    assert sum(x["out"] for x in p.progress if x["name"] == "f2") == 1


def test_a_deadline_is_an_error(spark):
    e = io.facts(spark, {(k, k + 1) for k in range(30)})
    p = flow.Pipeline(e, spark.createDataFrame([(0, 1, 3)], "qid bigint, a bigint, c bigint"), 2, rows=2, per_batch=1)
    with pytest.raises(TimeoutError):
        p.run(0.5)
    assert not spark.streams.active


def test_event_stream_drops_late_rows(spark, tmp_path):
    from pyspark.sql import functions as F

    rows = [(1, 7, 10), (2, 7, 20), (3, 8, 15), (4, 7, 30), (5, 7, 25)]
    for part, group in enumerate((rows[:2], rows[2:4], rows[4:])):
        spark.createDataFrame(group, "event_id bigint, user_id bigint, s bigint").withColumn("ts", F.timestamp_seconds("s")).coalesce(1).write.parquet(f"{tmp_path}/in/p{part}")
    out = set()
    stream = spark.readStream.schema("event_id bigint, user_id bigint, s bigint, ts timestamp").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in/*")
    table = flow.run_to_table(flow.next_events(stream), Scratch(spark, "late"), "edges", "src bigint, dst bigint")
    out = [tuple(r) for r in table.collect()]
    late = {s for s, d in out if d is None}
    assert (1, 2) in out and late <= {1, 2, 4, 5} and len(late) + sum(d is not None for _, d in out) == len(rows) - 2


def test_late_rows_are_told(spark, tmp_path):
    from pyspark.sql import functions as F

    write = lambda part, group: spark.createDataFrame(group, "event_id bigint, user_id bigint, s bigint").withColumn("ts", F.timestamp_seconds("s")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in/p{part}")
    scratch = Scratch(spark, "late")
    write(0, [(1, 7, 10), (2, 7, 30), (3, 8, 15)])
    stream = lambda: flow.next_events(spark.readStream.schema("event_id bigint, user_id bigint, s bigint, ts timestamp").parquet(f"{tmp_path}/in/*"))
    flow.run_to_table(stream(), scratch, "edges", "src bigint, dst bigint")
    write(1, [(4, 7, 20), (5, 7, 40), (6, 8, 15), (6, 8, 15)])
    table = flow.run_to_table(stream(), scratch, "edges", "src bigint, dst bigint")
    key = lambda p: (p[0], p[1] or 0)
    assert sorted((tuple(r) for r in table.collect()), key=key) == [(1, 2), (2, 5), (3, 6), (4, None), (6, None)]


def test_bucketed_and_saved(spark, tmp_path):
    from closure_engine.operators import closure

    waves = closure.reach_from(io.facts(spark, {(1, 2), (2, 3)}), 1)
    io.save_waves(waves, f"{tmp_path}/waves")
    assert spark.read.parquet(f"{tmp_path}/waves").where("depth = 2").select("node").collect()[0].node == 3


def test_tables_beside_the_methods(spark, tmp_path):
    from pyspark.sql import functions as F

    from closure_engine.operators import closure, rel, report

    a, b = io.facts(spark, {(1, 2), (2, 3), (3, 4)}), io.facts(spark, {(2, 3), (9, 9)})
    rows = lambda df: {tuple(r) for r in df.collect()}
    assert rows(rel.minus(a, b)) == {(1, 2), (3, 4)} and rows(rel.intersect(a, b)) == {(2, 3)}
    assert rel.contained(rel.intersect(a, b), a) and not rel.contained(b, a)
    assert rows(rel.bind_set(a, 0, spark.createDataFrame([(1,), (3,)], "k bigint"))) == {(1, 2), (3, 4)}
    a.write.csv(f"{tmp_path}/csv")
    spark.createDataFrame([(1, 2), (1, 2), (4, None)], io.EDGE).write.json(f"{tmp_path}/json")
    assert rows(io.read_facts(spark, f"{tmp_path}/csv")) == rows(a)
    assert rows(io.read_facts(spark, f"{tmp_path}/json", "json")) == {(1, 2)}
    waves = closure.reach_from(a, 1)
    assert {r.depth: r.nodes for r in report.approximate_nodes(waves).collect()} == {1: 1, 2: 1, 3: 1}
    seconds = {}
    with measure.timed(seconds, "count"):
        a.count()
    assert seconds["count"] > 0
    events = spark.createDataFrame([(1, 0, "x"), (1, 3000, "x"), (1, 9000, "y")], "user_id bigint, s bigint, event_type string").withColumn("ts", F.timestamp_seconds("s"))
    assert sorted(r.n for r in flow.session_counts(events).collect()) == [1, 2] and flow.windowed_counts(events).count() == 2


def test_only_the_wave_moves_over_bucketed_edges(spark):
    from closure_engine.operators import rel

    try:
        io.bucket_edges(io.facts(spark, {(k, k + 1) for k in range(200)}), "bucketed_edges", "src", 4)
        edges = spark.table("bucketed_edges")
        wave = spark.range(50).selectExpr("id AS qid", "id AS node")
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
        joined = wave.join(edges.select(edges["src"].alias("node"), edges["dst"].alias("to")), "node")
        text = joined._jdf.queryExecution().executedPlan().toString()
        scan = text[text.index("bucketed_edges") - 400 :]
        assert text.count("Exchange hashpartitioning") == 1 and "Bucketed: true" in scan
        assert rel.step(wave, edges).count() == 50
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql("DROP TABLE IF EXISTS bucketed_edges")
