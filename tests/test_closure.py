"""Closure goals, verification, baselines against brute force and worked values."""

import random

import brute
import pytest

from closure_engine.operators import baseline, closure, rel
from closure_engine.sources import edges as E
from closure_engine.sources import io

GRAPHS = {
    "empty": set(),
    "one": {(1, 2)},
    "self_loop": {(1, 1)},
    "two_cycle": {(1, 2), (2, 1)},
    "triangle_tail": {(1, 2), (2, 3), (3, 1), (3, 4), (4, 5)},
    "diamond": {(1, 2), (1, 3), (2, 4), (3, 4)},
    "two_lengths": {(1, 4), (1, 2), (2, 3), (3, 4)},
    "apart": {(1, 2), (8, 9)},
    "random": {(r.randrange(7), r.randrange(7)) for r in [random.Random(5)] for _ in range(9)},
}


def pairs(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("name", GRAPHS)
def test_full_closure(spark, name):
    e = GRAPHS[name]
    rows = closure.full(io.facts(spark, e), unroll=3).collect()
    assert {(r.src, r.dst): r.depth for r in rows} == brute.least(e)
    assert len(rows) == len({(r.src, r.dst) for r in rows})


@pytest.mark.parametrize("name", ["triangle_tail", "two_lengths", "random"])
@pytest.mark.parametrize("mode", ["delta", "walks"])
def test_verification(spark, name, mode):
    e = GRAPHS[name]
    nodes = sorted({x for p in e for x in p} | {99})
    goals = [(k, a, c) for k, (a, c) in enumerate((a, c) for a in nodes for c in nodes)]
    bindings = spark.createDataFrame(goals, "qid bigint, a bigint, c bigint")
    got = pairs(closure.verify_many(io.facts(spark, e), bindings, 12, mode, until_cap=mode == "walks"))
    if mode == "delta":
        least = brute.least(e)
        assert got == {(k, least[a, c]) for k, a, c in goals if least.get((a, c), 99) <= 12}
    else:
        exact = brute.walks(e, 12)
        assert got == {(k, i) for k, a, c in goals for i, w in enumerate(exact, 1) if (a, c) in w}


@pytest.mark.parametrize("unroll", [1, 2, 8])
@pytest.mark.parametrize("name", ["two_cycle", "self_loop", "two_lengths", "random", "long"])
def test_rounds_of_any_length(spark, name, unroll):
    e = {(k, k + 1) for k in range(23)} | {(40, 41), (41, 40)} if name == "long" else GRAPHS[name]
    nodes = sorted({x for p in e for x in p})[:24:2] + [99]
    goals = [(k, a, c) for k, (a, c) in enumerate((a, c) for a in nodes for c in nodes)]
    bindings, least = spark.createDataFrame(goals, "qid bigint, a bigint, c bigint"), brute.least(e)
    run = closure.Verification(io.facts(spark, e), bindings, unroll=unroll)
    assert pairs(run.run()) == {(k, least[a, c]) for k, a, c in goals if (a, c) in least}
    assert unroll > 1 or [x["level"] for x in run.levels] == list(range(1, len(run.levels) + 1))
    assert name != "long" or unroll == 1 or len(run.levels) < 12
    for cap in (1, 4, 5):
        capped = closure.verify_many(io.facts(spark, e), bindings, cap, unroll=unroll)
        assert pairs(capped) == {(k, least[a, c]) for k, a, c in goals if least.get((a, c), 99) <= cap}


def test_rounds_leave_only_the_result(spark):
    from pathlib import Path

    run = closure.Verification(io.facts(spark, GRAPHS["triangle_tail"]), spark.createDataFrame([(0, 1, 5)], "qid bigint, a bigint, c bigint"))
    assert pairs(run.run()) == {(0, 4)}
    assert [p.name.split("-")[0] for p in Path(run.scratch.root.removeprefix("file://")).iterdir()] == ["result"]


def test_early_stop_never_loses_a_goal(spark):
    for seed in range(3):
        r = random.Random(seed)
        e = {(r.randrange(6), r.randrange(6)) for _ in range(8)}
        bindings = spark.createDataFrame([(a * 6 + c, a, c) for a in range(6) for c in range(6)], "qid bigint, a bigint, c bigint")
        got = {q for q, _ in pairs(closure.verify_many(io.facts(spark, e), bindings, mode="walks"))}
        assert got == {a * 6 + c for a, c in brute.closure(e)}


def test_worked_stops(spark, sf):
    ring = E.nation_ring(spark, sf)
    v = closure.Verification(ring, spark.createDataFrame([(0, 0, 10)], "qid bigint, a bigint, c bigint"), mode="walks")
    assert pairs(v.run()) == {(0, 2), (0, 7)} and len(v.levels) == 5
    trade = E.nation_trade(spark, sf)
    v = closure.Verification(trade, spark.createDataFrame([(0, 3, 4)], "qid bigint, a bigint, c bigint"), mode="walks")
    assert pairs(v.run()) == {(0, 1), (0, 2)} and len(v.levels) == 1


def test_duplicates_strings_and_missing_constants(spark):
    e = spark.createDataFrame([(1, 2), (1, 2), (2, 3)], "src bigint, dst bigint")
    assert {(r.node, r.depth) for r in closure.reach_from(e, 1).collect()} == {(2, 1), (3, 2)}
    assert closure.reach_from(e, 77).count() == 0
    assert {(r.node, r.depth) for r in closure.reach_to(e, [3]).collect()} == {(2, 1), (1, 2)}
    words = spark.createDataFrame([("a", "b"), ("b", "c")], "src string, dst string")
    assert pairs(rel.compose(words, words)) == {("a", "c")}


@pytest.mark.parametrize("name", ["two_cycle", "diamond", "random"])
def test_baselines_agree(spark, name):
    e = GRAPHS[name]
    edges = io.facts(spark, e)
    bindings = spark.createDataFrame([(a * 10 + c, a, c) for a in range(5) for c in range(5)], "qid bigint, a bigint, c bigint")
    want = pairs(closure.verify_many(edges, bindings, 6))
    for method in (baseline.serial_queue, baseline.independent, baseline.double_wavefront, baseline.single_wavefront):
        assert pairs(method(edges, bindings, 6)) == want, method.__name__
    assert pairs(baseline.naive_bottom_up(edges)) == pairs(baseline.squaring(edges)) == brute.closure(e)


@pytest.mark.parametrize("policy", ["shared", "balanced", "left_deep"])
def test_policies_agree(spark, policy):
    e = GRAPHS["random"]
    ends = spark.range(7).toDF("k")
    for depth in (2, 5, 6):
        assert pairs(baseline.tree(io.facts(spark, e), ends, ends, depth, policy)) == brute.walks(e, depth)[-1]


def test_counts_and_paths(spark):
    e = GRAPHS["diamond"]
    got = {tuple(r) for r in closure.walk_counts(io.facts(spark, e), 3).collect()}
    assert (1, 4, 2, 2) in {(a, b, d, int(n)) for a, b, d, n in got}
    paths = {tuple(r.path) for r in closure.walk_paths(io.facts(spark, e), 4, 5).collect()}
    assert paths == {(2, 4), (3, 4), (1, 2, 4), (1, 3, 4)}


def test_walk_counts_beyond_a_bigint(spark):
    e = io.facts(spark, {(a, b) for a in range(40) for b in range(40)})
    with pytest.raises(Exception, match="more walks"):
        closure.walk_counts(e, 14, spark.range(1)).agg({"walks": "max"}).collect()


def test_serial_reach(spark):
    for name in ("two_cycle", "triangle_tail", "random"):
        e = GRAPHS[name]
        got = pairs(baseline.serial_reach(io.facts(spark, e), 2))
        assert got == {(a, d) for (a, c), d in brute.least(e).items() if c == 2}


def test_hub(spark):
    e = {(0, k) for k in range(1, 301)} | {(k, 1000) for k in range(1, 301)}
    assert {(r.node, r.depth) for r in closure.reach_from(io.facts(spark, e), 0).collect()} == {(k, 1) for k in range(1, 301)} | {(1000, 2)}


def test_goldens(spark, sf):
    sizes = {"order_chain": 1350, "event_chain": 985, "part_tree": 199, "nation_ring": 25, "user_next": 221, "part_next": 4276, "nation_trade": 250, "turn_chain": 67, "doc_twin": 11}
    assert {n: E.VIEWS[n](spark, sf).count() for n in sizes} == sizes
    assert E.event_fan(spark, sf, 2).count() == 1955
    assert closure.full(E.order_chain(spark, sf), unroll=8).count() == 7500


def test_plans_push_and_do_not_cross(spark, sf):
    text = rel.bind(E.part_next(spark, sf), 0, 3)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in text and "BroadcastNestedLoop" not in text
    scan = io.load(spark, sf, "part").where("p_partkey = 3")._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(p_partkey), EqualTo(p_partkey,3)]" in scan
