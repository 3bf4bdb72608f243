"""Semi-naive evaluation of any function-free program, mutual recursion included."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.horn import Goal, Program
from ..plans import stop
from ..plans.unfold import Catalog, body_rows
from ..sources.scratch import Scratch


def solve(program: Program, catalog: Catalog, goal: Goal, max_rounds: int = 1 << 16) -> DataFrame:
    """Rows (a0, a1, ...) of the goal, its constants selected.

    Rounds join every rule once per derived body atom, with that atom's newest rows; domains are
    finite, so the rounds end.  A predicate that is both stored and derived holds the union; ground
facts in the program are rows like any other.
    """
    scratch = Scratch(SparkSession.active(), "fixpoint")
    names = sorted(program.derived)
    total: dict[str, DataFrame] = {}
    for p in names:
        parts = [body_rows(r.body, r.head.args, catalog) for r in program.of(p) if not any(a.predicate in names for a in r.atoms)]
        if p in catalog.tables:
            stored = catalog.tables[p]
            parts.append(stored.toDF(*(f"a{k}" for k in range(len(stored.columns)))))
        if parts:
            out = parts[0]
            for q in parts[1:]:
                out = out.unionByName(q)
            total[p] = scratch.keep(out.distinct(), p)
    delta = dict(total)
    for _ in range(max_rounds):
        fresh: dict[str, list[DataFrame]] = {}
        for rule in program.rules:
            for at, atom in enumerate(rule.body):
                if getattr(atom, "predicate", None) not in names or atom.predicate not in delta:
                    continue
                if any(getattr(b, "predicate", None) in names and b.predicate not in total for b in rule.body):
                    continue
                local = Catalog(dict(catalog.tables) | total | {"__delta": delta[atom.predicate]})
                body = (type(atom)("__delta", atom.args), *rule.body[:at], *rule.body[at + 1 :])
                fresh.setdefault(rule.head.predicate, []).append(body_rows(body, rule.head.args, local))
        delta = {}
        for p, parts in fresh.items():
            out = parts[0]
            for q in parts[1:]:
                out = out.unionByName(q)
            out = out.distinct()
            if p in total:
                out = out.join(total[p], total[p].columns, "left_anti")
            out = scratch.keep(out, p)
            if not stop.on_empty(out):
                delta[p] = out
        for p, rows in delta.items():
            total[p] = total[p].unionByName(rows) if p in total else rows
        if not delta:
            break
    if goal.predicate not in total:  # no rule without recursion: nothing can be derived
        return scratch.spark.createDataFrame([], ", ".join(f"a{k} bigint" for k in range(len(goal.args))))
    rows = total[goal.predicate]
    for k, a in enumerate(goal.args):
        if a is not None:
            rows = rows.where(F.col(f"a{k}") == F.lit(a))
    return rows
