"""Queries on tables larger than the given ones, or cut into more parts."""

import random

import numpy as np
import pyarrow as pa
import pytest

from closure_engine import queries
from closure_engine.functions import schedule
from closure_engine.functions import walks as counted
from closure_engine.operators import closure
from closure_engine.sources import io
from closure_engine.sources.scratch import Scratch
from closure_engine.streaming import flow
from closure_engine.sources import edges as E


def pairs(df):
    return {tuple(r) for r in df.collect()}


def test_nearest_vectors_across_packed_sets(spark, tmp_path, monkeypatch):
    """Copies, zero and null vectors, few rows a label: the same rows however the sets are cut."""
    rng = random.Random(3)
    rows = [(k, rng.choice(["a", "b", None]), [rng.uniform(-1, 1) for _ in range(4)]) for k in range(120)]
    rows += [(200 + k, label, list(e)) for k, (_, label, e) in enumerate(rows[:40])]
    rows += [(300, "a", [0.0] * 4), (301, "a", None), (302, "c", [1.0, 0.0, 0.0, 0.0]), (303, "c", [1.0, 1e-3, 0.0, 0.0])]
    spark.createDataFrame(rows, "vec_id bigint, label string, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    read = [r for r in spark.read.parquet(f"{tmp_path}/embeddings.parquet").collect() if r.label and r.embedding and any(r.embedding)]
    want = set()
    for a in read:
        unit = lambda r: (lambda n: [x / n for x in r.embedding])(sum(x * x for x in r.embedding) ** 0.5)
        near = sorted((-round(sum(p * q for p, q in zip(unit(a), unit(b), strict=True)), 6), b.vec_id) for b in read if b.label == a.label and b.vec_id != a.vec_id)
        want |= {(a.vec_id, b) for _, b in near[:3]}
    for size in (16, 2048):
        monkeypatch.setattr(E, "VECTORS", size)
        assert pairs(queries.queries()["edges_near_vec"](spark, str(tmp_path))) == want


def test_recursive_query_beyond_a_million_rows(spark, tmp_path):
    n = 75_000
    spark.range(n).selectExpr("id AS p_partkey").write.parquet(f"{tmp_path}/part.parquet")
    rows = queries.recursive_cte_tree(spark, str(tmp_path))
    want = sum(k.bit_length() for k in range(1, n))
    assert want > 1_000_000 and rows.count() == want
    assert pairs(rows.where("src = 74999")) == {(74_999, 74_999 >> i) for i in range(1, 18)}


def counts(edges, depth, starts=None):
    """(src, dst, depth, walks) by plain sums; parallel edges are walks of their own."""
    rows = [(a, b, 1, 1) for a, b in edges if starts is None or a in starts]
    wave = {}
    for a, b, _, w in rows:
        wave[a, b] = wave.get((a, b), 0) + w
    for k in range(2, depth + 1):
        longer = {}
        for (a, b), w in wave.items():
            for m, c in edges:
                if m == b:
                    longer[a, c] = longer.get((a, c), 0) + w
        wave = longer
        rows += [(a, b, k, w) for (a, b), w in wave.items()]
    return sorted(rows)


def exchanged(spark):
    """Records written to exchanges so far."""
    array = spark.sparkContext._gateway.new_array(spark.sparkContext._gateway.jvm.double, 0)
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, array, None)
    return sum(stages.apply(i).shuffleWriteRecords() for i in range(stages.size()))


def test_walks_are_added_up_before_they_are_exchanged(spark):
    rng = random.Random(5)
    n = 300
    edges = io.facts(spark, {(rng.randrange(n), rng.randrange(n)) for _ in range(6000)})
    before = exchanged(spark)
    totals = {r.depth: r.walks for r in closure.walk_counts(edges, 4).groupBy("depth").agg({"walks": "sum"}).toDF("depth", "walks").collect()}
    rows = [tuple(r) for r in edges.collect()]
    ends = {k: 1 for k in range(n)}
    for depth in range(1, 5):
        ends = {a: sum(ends.get(b, 0) for x, b in rows if x == a) for a in range(n)}
        assert totals[depth] == sum(ends.values())
    assert exchanged(spark) - before < 60_000  # 90,000 pairs of ends at depths 3 and 4 each


def test_walk_counts_across_sets(spark, monkeypatch):
    """Several nodes a set, ids at both ends of a bigint, parallel edges, null endpoints, dead ends, some starts only."""
    monkeypatch.setattr(counted, "SETS", 4)
    rng = random.Random(9)
    ids = [-(2**63), -5, 0, 1, 2, 3, 77, 2**40, 2**63 - 2, 2**63 - 1]
    edges = [(rng.choice(ids), rng.choice(ids)) for _ in range(25)] + [(0, 1), (0, 1), (1, 2**50)]
    e = io.facts(spark, [*edges, (None, 1), (1, None)])
    assert sorted(map(tuple, closure.walk_counts(e, 4).collect())) == counts(edges, 4)
    starts = spark.createDataFrame([(0,), (-5,), (4,)], "k bigint")
    assert sorted(map(tuple, closure.walk_counts(e, 3, starts).collect())) == counts(edges, 3, {0, -5, 4})


def test_walk_counts_of_few_edges(spark):
    for edges in ([], [(1, 2)], [(7, 7)]):
        assert sorted(map(tuple, closure.walk_counts(io.facts(spark, edges), 3).collect())) == counts(edges, 3)


def test_walk_counts_up_to_a_bigint(spark):
    """Powers of two up to 2**62, and an odd sum just below the limit, by halves."""
    doubling = [(k, k + 1) for k in range(4) for _ in range(2**15)] + [(4, 5)] * 4
    last = closure.walk_counts(io.facts(spark, doubling), 5, spark.range(1)).where("depth = 5").collect()
    assert [tuple(r) for r in last] == [(0, 5, 5, 2**62)]
    one, big = np.ones(2, "int64"), np.array([2**62, 2**62 - 1])
    assert counted.sums(1, one * 0, big, one * 0, one, np.zeros(1, "int64")).tolist() == [2**63 - 1]
    with pytest.raises(OverflowError, match="more walks"):
        counted.sums(1, one * 0, big + one, one * 0, one, np.zeros(1, "int64"))


def test_walks_are_extended_in_steps(monkeypatch):
    """The same blocks however rows and links are cut."""
    rng = np.random.default_rng(4)
    p, src, dst = np.zeros(60, "int64"), rng.integers(0, 8, 60), rng.integers(0, 8, 60)
    edges = pa.table({"p": p, "src": src, "dst": dst})
    joined = counted.first_blocks(8)(edges).append_column("starts", counted.links(8)(edges)["starts"]).append_column("tails", counted.links(8)(edges)["tails"])
    whole = [b.to_pylist() for b in counted.extend(8, 8)(joined.to_batches())]
    for cells, step in ((8, 4), (20, 1)):
        monkeypatch.setattr(counted, "CELLS", cells)
        monkeypatch.setattr(counted, "STEP", step)
        assert [b.to_pylist() for b in counted.extend(8, 8)(joined.to_batches())] == whole
    m = np.zeros((8, 8), "int64")
    np.add.at(m, (src, dst), 1)
    assert np.frombuffer(whole[0][0]["walks"], "int64").tolist() == (m @ m)[(m @ m) > 0].tolist()


def lines(spark, folder, n):
    spark.range(n).selectExpr("if(id % 97 = 5, null, id) AS l_orderkey", "(id * 7) % 1013 - 3 AS l_partkey").write.parquet(f"{folder}/lineitem.parquet")
    sizes = {}
    for q in range(1, 6):
        own = [k for k in range(n) if k % 97 != 5 and ((k * 7) % 1013 - 3) % 5 < q]
        sizes[q] = len(own), sum(k % 10 == 0 for k in own)
    return sizes


@pytest.mark.parametrize("name", ["average_rate", "barrier", "critical", "curve", "first_block", "full_scan", "proc"])
def test_closed_forms_take_their_sizes_from_the_lines(spark, tmp_path, name):
    sizes = lines(spark, tmp_path, 3000)
    want = {(n, b) for n, chosen in sizes.values() for b in queries.BLOCKS if chosen >= b}
    assert 0 < len(want) < 25  # the smallest base has no full block of 100 selected rows
    assert {(r.n, r.b) for r in queries.queries()[f"cost_{name}"](spark, str(tmp_path)).collect()} == want


def test_schedules_take_their_sizes_from_the_lines(spark, tmp_path):
    n, chosen = lines(spark, tmp_path, 3000)[2]
    for name, discipline in (("cost_depth_sweep", "read_ahead"), ("cost_depth_sweep_lockstep", "lockstep")):
        want = schedule.simulate(schedule.Model(n, 20, 1.0, chosen / n), 32, discipline).round(6)
        got = queries.queries()[name](spark, str(tmp_path)).orderBy("depth").toPandas()
        assert set(got.n) == {n} and got.depth.tolist() == want.depth.tolist() and got.execution.tolist() == want.execution.tolist()
    assert {(r.n, r.b) for r in queries.cost_block_sweep(spark, str(tmp_path)).collect()} == {(n, b) for b in queries.BLOCKS if chosen >= b}
    assert {(r.n, r.b) for r in queries.cost_literal(spark, str(tmp_path)).collect()} == {(n, b) for b in (20, 100) if chosen >= b}


def test_a_stream_that_goes_on_is_not_cut_off(spark):
    """A run of many micro-batches may take longer than the limit, which holds for a pause."""
    import time

    e = io.facts(spark, {(k, k + 1) for k in range(60)})
    scratch, began = Scratch(spark, "long"), time.monotonic()
    limit = 12
    found = flow.compose_stream(e, e, scratch, rows=1, per_batch=2, timeout=limit)
    assert pairs(found) == {(k, k + 2) for k in range(59)}
    assert time.monotonic() - began > limit  # 30 batches
    assert not spark.streams.active


def tasks(spark):
    """Tasks of each stage that ran so far."""
    array = spark.sparkContext._gateway.new_array(spark.sparkContext._gateway.jvm.double, 0)
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, array, None)
    return {stages.apply(i).stageId(): stages.apply(i).numTasks() for i in range(stages.size())}


@pytest.mark.parametrize("kind", ["compose", "fused", "linked"])
def test_streams_do_not_list_blocks_by_a_task_each(spark, kind):
    """Nor do idle queries of a pipeline go on listing them; the session's settings stay."""
    e = io.facts(spark, {(k, k + 1) for k in range(45)})
    goals = spark.createDataFrame([(0, 1, 3), (1, 1, 9)], "qid bigint, a bigint, c bigint")
    before, known = {k: spark.conf.get(k, None) for k in ("spark.sql.streaming.stateStore.providerClass", "spark.sql.shuffle.partitions")}, set(tasks(spark))
    if kind == "compose":
        assert pairs(flow.compose_stream(e, e, Scratch(spark, "list"), rows=1, per_batch=15)) == {(k, k + 2) for k in range(44)}
    elif kind == "fused":
        assert pairs(flow.fused(e, goals, 2, rows=1, per_batch=15)) == {(0,)}
    else:
        assert pairs(flow.Pipeline(e, goals, 2, rows=1, per_batch=15).run()) == {(0, 2)}
    listing = [k for k, n in tasks(spark).items() if k not in known and n == 45]
    assert len(listing) <= (8 if kind == "linked" else 2)  # 21 and 4 with a task for each block
    assert before == {k: spark.conf.get(k, None) for k in before} and not spark.streams.active
