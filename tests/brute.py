"""Brute-force versions on small graphs."""

from __future__ import annotations


def walks(edges: set[tuple[int, int]], depth: int) -> list[set[tuple[int, int]]]:
    """Ends of walks of each exact length 1..depth."""
    now, out = set(edges), []
    for _ in range(depth):
        out.append(now)
        now = {(a, d) for a, b in now for c, d in edges if b == c}
    return out


def closure(edges: set[tuple[int, int]]) -> set[tuple[int, int]]:
    known = set(edges)
    while True:
        more = {(a, d) for a, b in known for c, d in edges if b == c} - known
        if not more:
            return known
        known |= more


def least(edges: set[tuple[int, int]]) -> dict[tuple[int, int], int]:
    out: dict[tuple[int, int], int] = {}
    for i, pairs in enumerate(walks(edges, 40), 1):
        for p in pairs:
            out.setdefault(p, i)
    return out


def general(m, f, p, depth: int = 60) -> set[tuple[int, int]]:
    """Pairs of S_1 .. S_depth, S_i = M^i F P^(i-1)."""
    join = lambda r, s: {(a, d) for a, b in r for c, d in s if b == c}
    out, left, right = set(), set(m), None
    for _ in range(depth):
        rows = join(left, f)
        out |= rows if right is None else join(rows, right)
        left, right = join(left, m), set(p) if right is None else join(right, p)
        if not left:
            break
    return out
