"""Resolvents: the non-recursive queries that a recursive goal unfolds into."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.horn import Atom, Comparison, Goal, Program, Rule, Var, eliminate, substitute


@dataclass
class Catalog:
    """Stored predicates: name -> DataFrame whose columns are the arguments in order."""

    tables: dict[str, DataFrame] = field(default_factory=dict)

    def register(self, name: str, df: DataFrame, columns: tuple[str, ...] | None = None) -> None:
        self.tables[name] = df.select(*columns) if columns else df

    def arguments(self, atom: Atom) -> DataFrame:
        """The atom's rows, one column per variable; constants and repeated variables are selections."""
        df = self.tables[atom.predicate]
        if len(df.columns) != len(atom.args):
            raise ValueError(f"{atom.predicate} has {len(df.columns)} columns, {len(atom.args)} arguments are given")
        names: dict[Var, str] = {}
        for column, arg in zip(df.columns, atom.args, strict=True):
            if not isinstance(arg, Var):
                df = df.where(F.col(column) == F.lit(arg))
            elif arg in names:
                df = df.where(F.col(column) == F.col(names[arg]))
            else:
                names[arg] = column
        return df.select(*(F.col(c).alias(v.name) for v, c in names.items()))


@dataclass(frozen=True)
class Resolvent:
    """One expansion: ``depth`` recursive steps, as a conjunctive query."""

    depth: int
    rule: Rule

    def bound(self, goal: Goal) -> Resolvent:
        """The query with the goal's constants put in, so that selections come before joins."""
        mapping = {v: a for v, a in zip(self.rule.head.args, goal.args, strict=True) if a is not None and isinstance(v, Var)}
        return Resolvent(self.depth, Rule(self.rule.head.renamed(mapping), tuple(b.renamed(mapping) for b in self.rule.body)))


def resolvents(program: Program, goal: Goal, depth: int) -> Iterator[Resolvent]:
    """T_1, T_2, ... lazily: each replaces the recursive call of the rule by the one before."""
    rules = eliminate(program, goal.predicate)
    recursive = [r for r in rules if any(a.predicate == goal.predicate for a in r.atoms)]
    current = [r for r in rules if r not in recursive]
    for i in range(1, depth + 1):
        for r in current:
            yield Resolvent(i, r)
        following = []
        for rule in recursive:
            at = next(k for k, b in enumerate(rule.body) if isinstance(b, Atom) and b.predicate == goal.predicate)
            following += [x for r in current if (x := substitute(rule, at, r)) is not None]
        current = following


def body_rows(body: tuple, head: tuple, catalog: Catalog, allow_cross: bool = False) -> DataFrame:
    """Distinct rows of a conjunctive body projected on ``head``; atoms are joined where they share variables."""
    atoms, tests = [b for b in body if isinstance(b, Atom)], [b for b in body if isinstance(b, Comparison)]
    if not atoms:  # a ground fact
        pending, df = [], SparkSession.active().range(1)
    else:
        pending, df = atoms[1:], catalog.arguments(atoms[0])
    while pending:
        found = next((a for a in pending if {v.name for v in a.variables} & set(df.columns)), None)
        if found is None:
            if not allow_cross:
                raise ValueError("atoms without a shared variable need allow_cross")
            found = pending[0]
            df = df.crossJoin(catalog.arguments(found))
        else:
            right = catalog.arguments(found)
            df = df.join(right, [c for c in right.columns if c in df.columns])
        pending.remove(found)
    side = lambda a: F.col(a.name) if isinstance(a, Var) else F.lit(a)
    for t in tests:
        left, right = side(t.left), side(t.right)
        df = df.where({"<": left < right, ">": left > right, "<=": left <= right, ">=": left >= right, "=": left == right, "<>": left != right, "!=": left != right}[t.sign])
    return df.select(*(side(a).alias(f"a{k}") for k, a in enumerate(head))).distinct()


def to_dataframe(resolvent: Resolvent, catalog: Catalog, goal: Goal | None = None) -> DataFrame:
    """Answer rows (a0, a1, ...) of one resolvent."""
    r = resolvent.bound(goal) if goal else resolvent
    rows = body_rows(r.rule.body, r.rule.head.args, catalog)
    for k, (given, own) in enumerate(zip(goal.args if goal else (), r.rule.head.args, strict=False)):
        if given is not None and given != own:  # a constant of the rule's own
            rows = rows.where(F.col(f"a{k}") == F.lit(given))
    return rows


def to_sql(resolvent: Resolvent, columns: dict[str, tuple[str, ...]], goal: Goal | None = None) -> str:
    """The resolvent as one SELECT over the stored tables."""
    r = resolvent.bound(goal) if goal else resolvent
    seen: dict[Var, str] = {}
    tables, where = [], []
    text = lambda a: seen[a] if isinstance(a, Var) else repr(a)
    for k, atom in enumerate(r.rule.atoms):
        tables.append(f"{atom.predicate} t{k}")
        for c, a in zip(columns[atom.predicate], atom.args, strict=True):
            here = f"t{k}.{c}"
            if isinstance(a, Var) and a not in seen:
                seen[a] = here
            else:
                where.append(f"{here} = {text(a)}")
    where += [f"{text(t.left)} {t.sign} {text(t.right)}" for t in r.rule.body if isinstance(t, Comparison)]
    where += [f"{text(own)} = {given!r}" for given, own in zip(goal.args if goal else (), r.rule.head.args, strict=False) if given is not None and given != own]
    out = ", ".join(f"{text(a)} AS a{k}" for k, a in enumerate(r.rule.head.args))
    return f"SELECT DISTINCT {out}" + (f" FROM {', '.join(tables)}" if tables else "") + (f" WHERE {' AND '.join(where)}" if where else "")
