"""Primitive operations, sharing and levels for closure goals.

A sub-chain of the expansions is named by whether its ends are bound and by its length:
``("b", 3, "f")`` is three edges from the bound first constant.  An operation joins two of them.
A fourth part numbers copies of a chain that may not be shared.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.horn import Goal
from ..operators.rel import compose, restrict
from ..sources.scratch import Scratch

Chain = tuple  # (first end, length, last end[, copy])


@dataclass(frozen=True)
class PrimitiveOp:
    """``gives`` = left joined with right; a selection has no inputs."""

    gives: Chain
    left: Chain | None = None
    right: Chain | None = None


@dataclass
class OpDag:
    ops: dict[Chain, PrimitiveOp] = field(default_factory=dict)
    answers: list[Chain] = field(default_factory=list)

    def add(self, op: PrimitiveOp) -> None:
        self.ops.setdefault(op.gives, op)

    @property
    def joins(self) -> int:
        return sum(op.left is not None for op in self.ops.values())

    def levels(self) -> dict[Chain, int]:
        """Level of each operation: one past its inputs; selections are at 0."""
        out: dict[Chain, int] = {}

        def of(chain: Chain) -> int:
            if chain not in out:
                op = self.ops[chain]
                out[chain] = 0 if op.left is None else 1 + max(of(op.left), of(op.right))
            return out[chain]

        for chain in self.ops:
            of(chain)
        return out

    def consumers(self) -> Counter:
        """Number of operations that read each result."""
        return Counter(x for op in self.ops.values() for x in (op.left, op.right) if x is not None)


def adorn(goal: Goal, depth: int) -> list[str]:
    """Adornment of each edge atom of T_depth: constants go to the outer atoms."""
    first, last = (goal.adornment[0], goal.adornment[-1])
    return [(first if k == 0 else "f") + (last if k == depth - 1 else "f") for k in range(depth)]


def _parts(chain: Chain, policy: str) -> tuple[Chain, Chain]:
    """The two chains that an operation of the policy joins."""
    left, length, right = chain
    if policy == "balanced":
        return (left, (length + 1) // 2, "f"), ("f", length // 2, right)
    if right == "f":
        return (left, length - 1, "f"), ("f", 1, "f")
    if left == "f":
        return ("f", 1, "f"), ("f", length - 1, right)
    if policy == "shared":
        return ("b", (length + 1) // 2, "f"), ("f", length // 2, "b")
    return ("b", length - 1, "f"), ("f", 1, "b")


def decompose(depths: list[int], policy: str = "shared", share_span: int = 1) -> OpDag:
    """Operations for a fully bound goal at the given depths.

    ``shared`` grows a wave from either end and joins them in the middle, so neighbours share
    the longest sub-chain and no operation joins two unrestricted inputs; ``balanced`` halves
    each chain, unrestricted middles included; ``left_deep`` extends from the first argument.

    A depth may use a result that one of the ``share_span`` depths before it has used (1: only the
    neighbour, which is enough for full sharing; 0: nothing is shared between depths).
    """
    if policy not in ("shared", "balanced", "left_deep"):
        raise ValueError(f"no such policy: {policy}")
    dag, used = OpDag(), {}

    def need(chain: Chain, depth: int) -> Chain:
        if chain[1] == 1:
            dag.add(PrimitiveOp(chain))
            return chain
        last, name, copies = used.get(chain, (None, None, 0))
        if last is None or depth - last > share_span:
            name = chain if not copies else (*chain, copies)
            left, right = _parts(chain, policy)
            dag.add(PrimitiveOp(name, need(left, depth), need(right, depth)))
            copies += 1
        used[chain] = (depth, name, copies)
        return name

    for chain in (("b", 1, "f"), ("f", 1, "b"), ("f", 1, "f"), ("b", 1, "b")):
        dag.add(PrimitiveOp(chain))
    for i in sorted(depths):
        dag.answers.append(need(("b", i, "b"), i))
    return dag


def shared_joins(depth: int) -> int:
    return decompose(list(range(1, depth + 1))).joins


def unshared_joins(depth: int) -> int:
    return depth * (depth - 1) // 2


def profile(depth: int) -> list[tuple[int, int]]:
    """(level, joins that can run side by side)."""
    dag = decompose(list(range(1, depth + 1)))
    return sorted(Counter(level for chain, level in dag.levels().items() if dag.ops[chain].left is not None).items())


def name(chain: Chain) -> str:
    """Text form, as in ``b3f``."""
    return "".join(map(str, chain[:3])) + "'" * (chain[3] if len(chain) > 3 else 0)


def fanout(depth: int, share_span: int = 1) -> list[tuple[str, int]]:
    """(result, operations that read it) for the goal at depths 1..depth."""
    return sorted((name(c), n) for c, n in decompose(list(range(1, depth + 1)), share_span=share_span).consumers().items())


def evaluate(dag: OpDag, edges: DataFrame, first: DataFrame, last: DataFrame, scratch: Scratch | None = None, sizes: dict[str, int] | None = None) -> DataFrame:
    """(depth, src, dst) of the answers; results with several readers are computed once and written.

    ``first`` and ``last`` are one-column tables of constants; they restrict the atoms that the
    goal's adornment (``adorn``) marks as bound.  With ``sizes`` every result is written and its
    row count put there; a written result is deleted when its last reader has been written.
    """
    scratch = scratch or Scratch(edges.sparkSession, "dag")
    a, c = first.select(F.col(first.columns[0]).alias("src")), last.select(F.col(last.columns[0]).alias("dst"))
    goal = Goal("path", (0, 0))

    def base(chain: Chain) -> DataFrame:
        marks = adorn(goal, chain[1])
        out = edges.select("src", "dst")
        out = restrict(out, a, ["src"]) if chain[0] == marks[0][0] else out
        return restrict(out, c, ["dst"]) if chain[2] == marks[-1][-1] else out

    levels, readers = dag.levels(), dag.consumers()
    left = Counter(readers)
    done: dict[Chain, DataFrame] = {}
    for chain in sorted(dag.ops, key=lambda x: levels[x]):
        op = dag.ops[chain]
        out = base(chain) if op.left is None else compose(done[op.left], done[op.right])
        if sizes is not None:
            done[chain], count = scratch.keep_counted(out, "op", n=F.count("*"))
            sizes[name(chain)] = count["n"]
        elif op.left is not None and readers[chain] > 1:
            done[chain] = scratch.keep(out, "op")
        else:
            done[chain] = out
            continue
        for x in {op.left, op.right} - {None}:
            left[x] -= (op.left == x) + (op.right == x)
            if not left[x] and x not in dag.answers:
                scratch.drop(done[x])
    out = None
    for chain in dag.answers:
        rows = done[chain].select(F.lit(chain[1]).alias("depth"), "src", "dst")
        out = rows if out is None else out.unionByName(rows)
    return out


def explain(depth: int, policy: str = "shared") -> str:
    """Operations by level, with inputs and readers, as text."""
    dag = decompose(list(range(1, depth + 1)), policy)
    levels, readers = dag.levels(), dag.consumers()
    lines = [f"level {levels[c]}: {name(c)}" + (f" = {name(op.left)} * {name(op.right)}" if op.left else " = selection") + f", read {readers[c]} times" for c, op in sorted(dag.ops.items(), key=lambda x: (levels[x[0]], x[0]))]
    return "\n".join(lines)
