"""Nearest vectors between two packed sets of unit vectors, with exact ties."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import ROUND_HALF_UP, Decimal

import numpy as np
import pyarrow as pa

#: rows compared at a time
STEP = 64
PACKED = "__ids binary, __units binary"


def pack(rows: pa.Table) -> tuple[bytes, bytes]:
    """Ids and unit vectors of ``rows(vec_id, u)`` as raw bytes, ordered by id."""
    rows = rows.sort_by("vec_id").combine_chunks()
    units = rows.column("u").combine_chunks()
    return rows.column("vec_id").to_numpy().astype("int64").tobytes(), units.flatten().to_numpy(zero_copy_only=False).astype("float64").tobytes()


def millionths(c: np.ndarray) -> np.ndarray:
    """``c`` in whole millionths, halves away from zero by their shortest decimal form; not a number comes first."""
    scaled = np.abs(c) * 1e6
    out = np.sign(c) * np.floor(scaled + 0.5)
    close = np.flatnonzero(np.abs(scaled - np.floor(scaled) - 0.5) < 1e-3)
    if len(close):
        values, back = np.unique(c[close], return_inverse=True)
        out[close] = np.array([float(Decimal(repr(float(v))).quantize(Decimal("0.000001"), ROUND_HALF_UP) * 1_000_000) for v in values])[back]
    return np.where(np.isnan(c), np.inf, out)


def best(ids: np.ndarray, x: np.ndarray, others: np.ndarray, y: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(src, dst, cosine): for each row of ``x`` its ``k`` nearest of ``y`` with other ids, by cosine to six digits, then by id.

    A matrix product gives the candidates; their cosines are added up again in the order of the components,
    as the plain expression does, so that rounding and ties are the same.
    """
    found = []
    for lo in range(0, len(ids), STEP):
        own, part = ids[lo : lo + STEP], x[lo : lo + STEP]
        with np.errstate(invalid="ignore", over="ignore"):
            about = part @ y.T
        about[np.isnan(about)] = np.inf
        about[own[:, None] == others[None, :]] = -np.inf
        least = np.partition(about, -k, axis=1)[:, -k] if len(others) > k else np.full(len(own), -np.inf)
        i, j = np.nonzero((about >= (least - 1.001e-6)[:, None]) & (about > -np.inf))
        c = np.zeros(len(i))
        with np.errstate(invalid="ignore", over="ignore"):
            for d in range(x.shape[1]):
                c += part[i, d] * y[j, d]
        order = np.lexsort((others[j], -millionths(c), i))
        i, j, c = i[order], j[order], c[order]
        first = np.searchsorted(i, i)
        top = np.arange(len(i)) - first < k
        found.append((own[i[top]], others[j[top]], c[top]))
    return tuple(np.concatenate(p) for p in zip(*found, strict=True))


def nearest(k: int):
    """Arrow function: pairs of packed sets to the ``k`` nearest of every row of the first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for a, u, b, v in zip(*(batch.column(n) for n in ("a_ids", "a_units", "b_ids", "b_units")), strict=True):
                ids, others = (np.frombuffer(z.as_buffer(), "int64") for z in (a, b))
                x, y = (np.frombuffer(z.as_buffer(), "float64").reshape(len(i), -1) for z, i in ((u, ids), (v, others)))
                yield pa.RecordBatch.from_arrays([pa.array(z) for z in best(ids, x, others, y, k)], ["src", "dst", "c"])

    return run
