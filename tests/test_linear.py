"""General linear recursion, rewriting from text, general fixpoint."""

import random

import brute
import pytest

from closure_engine.functions import horn
from closure_engine.operators import fixpoint, linear
from closure_engine.plans import unfold
from closure_engine.sources import edges as E
from closure_engine.sources import io


def pairs(df):
    return {tuple(r) for r in df.collect()}


def triple(seed, acyclic):
    r = random.Random(seed)
    m = {(a, b) for a, b in ((r.randrange(6), r.randrange(6)) for _ in range(7)) if not acyclic or a < b}
    return m, {(r.randrange(6), r.randrange(6)) for _ in range(5)}, {(r.randrange(6), r.randrange(6)) for _ in range(6)}


@pytest.mark.parametrize("variant", ["levelwise", "counter", "nested", "fixpoint"])
def test_variants_on_acyclic(spark, variant):
    m, f, p = triple(3, True)
    got = pairs(linear.first_bound(*(io.facts(spark, x) for x in (m, f, p)), range(6), 8, variant))
    assert got == brute.general(m, f, p)


def test_fixpoint_on_cycles(spark, sf):
    m, f, p = triple(1, False)
    assert pairs(linear.first_bound(*(io.facts(spark, x) for x in (m, f, p)), range(6), variant="fixpoint")) == brute.general(m, f, p, 400)
    assert len(pairs(linear.first_bound(*E.triple_cyclic(spark, sf), [0], variant="fixpoint"))) == 25


def test_other_bindings(spark):
    m, f, p = triple(7, True)
    want = brute.general(m, f, p)
    dfs = [io.facts(spark, x) for x in (m, f, p)]
    assert pairs(linear.last_bound(*dfs, range(6), 12)) == want
    assert pairs(linear.unbound(*dfs, 12)) == want
    bindings = spark.createDataFrame([(a * 6 + c, a, c) for a in range(6) for c in range(6)], "qid bigint, a bigint, c bigint")
    assert {q for q, _ in pairs(linear.both_bound(*dfs, bindings, 8))} == {a * 6 + c for a, c in want}


def test_goldens(spark, sf):
    rows = linear.per_depth(*E.triple_orders_parts(spark, sf), [0], 20).groupBy("i").count().collect()
    assert [n for _, n in sorted((r.i, r["count"]) for r in rows)] == [5, 5, 2, 2, 4, 1, 4, 1]


def test_identity_sides(spark):
    e = {(1, 2), (2, 3), (3, 4)}
    edges = io.facts(spark, e)
    assert pairs(linear.unbound(*linear.from_closure(edges))) == brute.closure(e)
    assert pairs(linear.last_bound(None, edges, edges, [4])) == {(1, 4), (2, 4), (3, 4)}


def test_parser():
    p = horn.parse_program("linked(A,B) :- hop(A,B). linked(A,C) :- hop(A,B), linked(B,C), A < C. % note\n")
    assert len(p.rules) == 2 and p.rules[1].body[2] == horn.Comparison(horn.Var("A"), "<", horn.Var("C"))
    assert horn.parse_goal("linked(?, 5)").adornment == "fb"
    for bad in ("r(X,Y) :- e(X,Z).", "r(X) :- e(X). s(X) :- r(X,X).", "r(X,Y) e(X,Y)."):
        with pytest.raises((ValueError, SyntaxError)):
            horn.parse_program(bad)


def test_loops():
    kinds = lambda t: sorted(x["kind"] for x in horn.recursive_loops(horn.parse_program(t)))
    assert kinds("a(X,Y) :- e(X,Y).") == ["none"]
    assert kinds("a(X,Y) :- e(X,Y). a(X,Z) :- a(X,Y), e(Y,Z).") == ["direct"]
    assert kinds("a(X,Y) :- e(X,Y). a(X,Z) :- b(X,Y), e(Y,Z). b(X,Y) :- a(X,Y).") == ["indirect"]
    assert kinds("a(X,Y) :- b(X,Y). a(X,Y) :- a(X,Y). b(X,Y) :- a(X,Y). b(X,Y) :- b(X,Y).") == ["mutual"]


def test_rewriting_rejects_mutual_and_nonlinear():
    with pytest.raises(ValueError):
        horn.to_linear_form(horn.parse_program("a(X,Z) :- e(X,Z). a(X,Z) :- a(X,Y), a(Y,Z)."))
    with pytest.raises(ValueError):
        horn.to_linear_form(horn.parse_program("a(X,Y) :- b(X,Y). a(X,Y) :- a(X,Y). b(X,Y) :- a(X,Y). b(X,Y) :- b(X,Y)."))


def test_resolvents_from_text(spark):
    e = {(1, 2), (2, 3), (3, 1), (3, 4)}
    program = horn.parse_program("r(A,B) :- e(A,B). r(A,C) :- e(A,B), r(B,C).")
    catalog = unfold.Catalog({"e": io.facts(spark, e)})
    io.facts(spark, e).createOrReplaceTempView("e")
    for i, r in enumerate(unfold.resolvents(program, horn.parse_goal("r(?,?)"), 4)):
        assert pairs(unfold.to_dataframe(r, catalog)) == brute.walks(e, 4)[i]
        assert pairs(spark.sql(unfold.to_sql(r, {"e": ("src", "dst")}))) == brute.walks(e, 4)[i]
    goal = horn.parse_goal("r(1, ?)")
    second = list(unfold.resolvents(program, goal, 2))[1]
    assert pairs(unfold.to_dataframe(second, catalog, goal)) == {(1, 3)}


def test_general_fixpoint(spark):
    e = {(0, 1), (1, 2), (2, 0), (2, 3)}
    program = horn.parse_program("odd(X,Y) :- e(X,Y). odd(X,Z) :- even(X,Y), e(Y,Z). even(X,Z) :- odd(X,Y), e(Y,Z).")
    got = pairs(fixpoint.solve(program, unfold.Catalog({"e": io.facts(spark, e)}), horn.parse_goal("odd(0, ?)")))
    exact = brute.walks(e, 40)
    assert got == {p for i, w in enumerate(exact, 1) if i % 2 for p in w if p[0] == 0}


def test_facts_in_the_program(spark):
    text = "r(A, B) :- hop(A, B). r(A, C) :- hop(A, B), r(B, C). r(7, 8). hop(1, 2). hop(2, 3)."
    got = pairs(fixpoint.solve(horn.parse_program(text), unfold.Catalog({"far": io.facts(spark, {(3, 7)})}), horn.parse_goal("r(?, ?)")))
    assert got == {(1, 2), (2, 3), (1, 3), (7, 8)}
    program = horn.parse_program("r(A, B) :- e(A, B). r(A, C) :- e(A, B), r(B, C). r(3, 8).")
    e = io.facts(spark, {(1, 2), (2, 3)})
    catalog = unfold.Catalog({"e": e})
    e.createOrReplaceTempView("e")
    for goal, want in (("r(?, ?)", {(1, 2), (2, 3), (1, 3), (3, 8), (2, 8), (1, 8)}), ("r(3, ?)", {(3, 8)}), ("r(2, 8)", {(2, 8)}), ("r(1, 9)", set())):
        g, found, by_sql = horn.parse_goal(goal), set(), set()
        for r in unfold.resolvents(program, g, 3):
            found |= pairs(unfold.to_dataframe(r, catalog, g))
            by_sql |= pairs(spark.sql(unfold.to_sql(r, {"e": ("src", "dst")}, g)))
        assert found == by_sql == want, goal


def test_no_exit_rule(spark):
    program = horn.parse_program("a(X, Z) :- e(X, Y), b(Y, Z). b(X, Z) :- e(X, Y), a(Y, Z).")
    assert fixpoint.solve(program, unfold.Catalog({"e": io.facts(spark, {(1, 2)})}), horn.parse_goal("a(1, ?)")).count() == 0


def test_mutual_recursion_differs_from_the_closure(spark):
    program = horn.parse_program("odd(X,Y) :- e(X,Y). odd(X,Z) :- even(X,Y), e(Y,Z). even(X,Z) :- odd(X,Y), e(Y,Z).")
    e = {(k, k // 2) for k in range(1, 40)}
    got = pairs(fixpoint.solve(program, unfold.Catalog({"e": io.facts(spark, e)}), horn.parse_goal("odd(?, 0)")))
    assert got == {(k, 0) for k in range(1, 40) if k.bit_length() % 2} and len(got) < 39
