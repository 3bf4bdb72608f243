"""Numbers of walks, added up in whole numbers over packed sets of nodes.

Nodes are numbered from 0, and a set holds ``width`` consecutive numbers.  A block holds the walks from the
nodes of one set to those of another: places of both ends in their sets, and the number of walks.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: nodes of a set, sources of a set times all nodes, and the number of sets that is asked for on few nodes
WIDTH, CELLS, SETS = 256, 1 << 22, 64
#: walks that are extended at a time, and rows of a result batch
STEP = ROWS = 1 << 20
BLOCK = "p bigint, q bigint, src binary, dst binary, walks binary"
LINKS = "q bigint, starts binary, tails binary"

_LOW = np.int64((1 << 32) - 1)


def width_for(nodes: int) -> int:
    """Nodes of a set: at least 32 where there are so many, so that blocks outnumber neither nodes nor walks by much."""
    return max(1, min(WIDTH, max(32, CELLS // nodes), -(-nodes // SETS)))


def _ints(value, kind: str = "int64") -> np.ndarray:
    return np.frombuffer(value.as_buffer(), kind)


def blocks(p: int, src: np.ndarray, dst: np.ndarray, walks: np.ndarray, width: int) -> pa.Table:
    """Blocks of the walks from places ``src`` in set ``p`` to nodes ``dst``."""
    sets = dst // width
    order = np.argsort(sets, kind="stable")
    sets, src, dst, walks = sets[order], src[order].astype("int16"), (dst - sets * width)[order].astype("int16"), walks[order]
    cuts = [0, *(np.flatnonzero(np.diff(sets)) + 1).tolist(), len(sets)] if len(sets) else [0]
    spans = list(zip(cuts, cuts[1:]))
    parts = [pa.array([x[a:b].tobytes() for a, b in spans], pa.binary()) for x in (src, dst, walks)]
    return pa.table([pa.array([p] * len(spans), pa.int64()), pa.array([int(sets[a]) for a, _ in spans], pa.int64()), *parts], names=["p", "q", "src", "dst", "walks"])


def first_blocks(width: int):
    """Arrow function on a group: blocks of the edges ``(p, src, dst)`` that leave set ``p``, a walk each."""

    def run(edges: pa.Table) -> pa.Table:
        p, src, dst = edges.column("p")[0].as_py(), edges.column("src").to_numpy(), edges.column("dst").to_numpy()
        return blocks(p, src - p * width, dst, np.ones(len(src), "int64"), width)

    return run


def links(width: int):
    """Arrow function on a group: the edges ``(p, src, dst)`` that leave set ``p`` by their source, and where each source starts."""

    def run(edges: pa.Table) -> pa.Table:
        p, src, dst = edges.column("p")[0].as_py(), edges.column("src").to_numpy(), edges.column("dst").to_numpy()
        order = np.argsort(src, kind="stable")
        starts = np.searchsorted(src[order], np.arange(p * width, (p + 1) * width + 1))
        return pa.table([pa.array([p], pa.int64()), *(pa.array([x.astype("int64").tobytes()], pa.binary()) for x in (starts, dst[order]))], names=["q", "starts", "tails"])

    return run


def _add(cells: np.ndarray, row: np.ndarray, walks: np.ndarray, first: np.ndarray, degree: np.ndarray, tails: np.ndarray) -> None:
    """Add ``walks`` to the cells of all ends that a walk is extended to, modulo 2**64."""
    ends, at = np.cumsum(degree), 0
    while at < len(degree):
        until = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + STEP, "right")))
        d = degree[at:until]
        link = np.arange(d.sum()) + np.repeat(first[at:until] - (np.cumsum(d) - d), d)
        np.add.at(cells, np.repeat(row[at:until], d) + tails[link], np.repeat(walks[at:until], d))
        at = until


def sums(size: int, row: np.ndarray, walks: np.ndarray, first: np.ndarray, degree: np.ndarray, tails: np.ndarray) -> np.ndarray:
    """Walks that end in each of ``size`` cells; an error beyond a bigint.

    Where all of them together stay below 2**62 no cell can overflow; elsewhere halves are added up.
    """
    cells = np.zeros(size, "int64")
    if float(np.dot(walks.astype("float64"), degree.astype("float64"))) < 2.0**62:
        _add(cells, row, walks, first, degree, tails)
        return cells
    high = np.zeros(size, "int64")
    _add(cells, row, walks & _LOW, first, degree, tails)
    _add(high, row, walks >> 32, first, degree, tails)
    high += cells >> 32
    if (high >> 31).any():
        raise OverflowError("more walks than a bigint holds")
    return (high << 32) | (cells & _LOW)


def extend(width: int, nodes: int):
    """Arrow function: blocks with the links of their second set, rows of a first set in succession, to the blocks of
    walks one edge longer."""

    def product(p: int, held: list[tuple]) -> pa.Table:
        first, degree, tails, base = [], [], [], 0
        for _, dst, _, starts, ends in held:
            at = _ints(starts)
            place = _ints(dst, "int16")
            first.append(base + at[place])
            degree.append(at[place + 1] - at[place])
            tails.append(_ints(ends))
            base += len(tails[-1])
        src = np.concatenate([_ints(h[0], "int16") for h in held]).astype("int64")
        order = np.argsort(src, kind="stable")
        src, walks = src[order], np.concatenate([_ints(h[2]) for h in held])[order]
        first, degree, tails = np.concatenate(first)[order], np.concatenate(degree)[order], np.concatenate(tails)
        met = np.zeros(nodes, bool)  # only nodes that some link leads to get cells
        met[tails] = True
        node, tails = np.flatnonzero(met), (np.cumsum(met) - 1)[tails]
        found, rows = [], max(1, CELLS // len(node))
        for low in range(0, width, rows):
            a, b = np.searchsorted(src, [low, low + rows])
            cells = sums(rows * len(node), (src[a:b] - low) * len(node), walks[a:b], first[a:b], degree[a:b], tails)
            full = np.flatnonzero(cells)
            found.append((full // len(node) + low, node[full % len(node)], cells[full]))
        return blocks(p, *(np.concatenate(x) for x in zip(*found, strict=True)), width)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, held = None, []
        for batch in batches:
            for p, *row in zip(batch.column("p").to_pylist(), *(batch.column(c) for c in ("src", "dst", "walks", "starts", "tails")), strict=True):
                if p != own and held:
                    yield from product(own, held).to_batches()
                    held = []
                own = p
                held.append(tuple(row))
        if held:
            yield from product(own, held).to_batches()

    return run


def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Blocks with the nodes of both sets to a row for each pair of ends."""

    def joined(parts: list) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*parts, strict=True)], ["src", "dst", "walks"])

    parts, size = [], 0
    for batch in batches:
        for a, b, walks, from_nodes, to_nodes in zip(*(batch.column(c) for c in ("src", "dst", "walks", "from_nodes", "to_nodes")), strict=True):
            parts.append((_ints(from_nodes)[_ints(a, "int16")], _ints(to_nodes)[_ints(b, "int16")], _ints(walks)))
            size += len(parts[-1][0])
            if size >= ROWS:
                yield joined(parts)
                parts, size = [], 0
    if parts:
        yield joined(parts)


def pack_nodes(nodes: pa.Table) -> pa.Table:
    """Arrow function on a group: the nodes ``(p, no, node)`` of a set in the order of their numbers."""
    nodes = nodes.sort_by("no")
    return pa.table([nodes.column("p").slice(0, 1), pa.array([nodes.column("node").to_numpy().astype("int64").tobytes()], pa.binary())], names=["p", "nodes"])
