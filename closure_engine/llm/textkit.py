"""Vectorised word splitting and hashing over Arrow string columns.

Texts are handled as one byte buffer per chunk, never as Python word objects: a
256-entry table lower-cases A-Z, another marks word bytes.  UTF-8 bytes from 0x80 up are word
bytes under both word rules used here, so splitting bytes equals splitting code points.

Every word gets a 64-bit hash: its bytes are taken eight at a time, each block is mixed into the
state by a multiplication and a shift, and the length is part of the start.  Words of at
most eight bytes and one length never collide.  The chain is not linear, so no
family of long words cancels out as it does in a polynomial modulo a power of two; words beyond
``LONG`` bytes are hashed by BLAKE2b.

Chunks are cut by bytes, so memory does not depend on how many rows an Arrow batch
holds; a text longer than a chunk gets a chunk of its own.
"""

from __future__ import annotations

import ctypes
import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

CHUNK_BYTES = 1 << 20

_MUL = np.uint64(0x9E3779B97F4A7C15)
_BLOCK = np.uint64(0xD1342543DE82EF95)
_LENGTH = np.uint64(0xAF251AF3B0F025B5)
#: words of more bytes are hashed one by one
LONG = 256
#: masks for the first 0 to 8 bytes of a block
_MASK = np.array([(1 << 8 * k) - 1 for k in range(9)], dtype=np.uint64)

LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def _table(is_word) -> np.ndarray:
    return np.array([is_word(b) for b in range(256)], dtype=bool)


#: letters, digits and everything beyond ASCII
ALNUM = _table(lambda b: 48 <= b <= 57 or 97 <= b <= 122 or b >= 128)
#: everything but the six ASCII white-space bytes
NONSPACE = _table(lambda b: b != 32 and not 9 <= b <= 13)

def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class Blocks:
    """Eight bytes at any place of a text, as one integer."""

    def __init__(self, low: np.ndarray):
        padded = np.zeros((len(low) >> 3) + 2 << 3, dtype=np.uint8)
        padded[: len(low)] = low
        self.words = padded.view(np.dtype("<u8"))

    def at(self, place: np.ndarray, size: np.ndarray | int) -> np.ndarray:
        """The ``size`` bytes (8 at most) from each place on."""
        slot, shift = place >> 3, (place & 7).astype(np.uint64) << np.uint64(3)
        block = (self.words[slot] >> shift) | (self.words[slot + 1] << np.uint64(1) << (np.uint64(63) - shift))
        return block & _MASK[size]


def hash_runs(low: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each run of bytes."""
    blocks, size = Blocks(low), ends - starts
    state = size.astype(np.uint64) * _LENGTH
    live, done = None, 0
    while done < LONG:
        at, left = (starts, size) if live is None else (starts[live] + done, size[live] - done)
        x = blocks.at(at, np.minimum(left, 8))
        x ^= state if live is None else state[live]
        x *= _BLOCK
        x ^= x >> np.uint64(32)
        if live is None:
            state = x
        else:
            state[live] = x
        done += 8
        live = np.flatnonzero(size > done) if live is None else live[left > 8]
        if not len(live):
            break
    else:
        for i in live.tolist():
            state[i] = int.from_bytes(hashlib.blake2b(low[starts[i] : ends[i]].tobytes(), digest_size=8).digest(), "little")
    return mix(state)


@dataclass
class Words:
    """Words of consecutive texts: hash, byte span, text number, and per text its first word."""

    hashes: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    text_of: np.ndarray
    first: np.ndarray

    @property
    def counts(self) -> np.ndarray:
        return np.diff(self.first)


def buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = pc.fill_null(column.cast(pa.large_string()), "")
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + len(column) + 1] if len(column) else np.zeros(1, dtype=np.int64)
    raw = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def chunks(offsets: np.ndarray, limit: int = CHUNK_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of at most ``limit`` bytes each (a longer row stands alone)."""
    n, lo = len(offsets) - 1, 0
    while lo < n:
        hi = int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1
        hi = min(n, max(hi, lo + 1))
        yield lo, hi
        lo = hi


def split_words(raw: np.ndarray, offsets: np.ndarray, word_bytes: np.ndarray) -> Words:
    """Words of the texts ``raw[offsets[i]:offsets[i + 1]]``; offsets start at 0."""
    n = len(raw)
    if n == 0:
        none = np.zeros(0, dtype=np.int64)
        return Words(np.zeros(0, dtype=np.uint64), none, none, none, np.zeros(len(offsets), dtype=np.int64))
    low = LOWER[raw]
    inside = word_bytes[low]
    edge = np.zeros(n + 1, dtype=bool)
    edge[offsets] = True
    before = np.empty(n, dtype=bool)
    before[0], before[1:] = False, inside[:-1]
    before &= ~edge[:-1]
    after = np.empty(n, dtype=bool)
    after[-1], after[:-1] = False, inside[1:]
    after &= ~edge[1:]
    starts = np.flatnonzero(inside & ~before)
    ends = np.flatnonzero(inside & ~after) + 1
    hashes = hash_runs(low, starts, ends)
    text_of = np.searchsorted(offsets, starts, side="right") - 1
    first = np.searchsorted(starts, offsets)
    return Words(hashes, starts, ends, text_of, first)


def shingles(words: Words, width: int, factor: np.uint64 = _MUL) -> tuple[np.ndarray, np.ndarray]:
    """(hash, first word) of every run of ``width`` words that stays inside its text."""
    h = words.hashes
    n = len(h) - width + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64), np.zeros(0, dtype=np.int64)
    acc = h[:n].copy()
    for k in range(1, width):
        acc *= factor
        acc += h[k : k + n]
    at = np.flatnonzero(words.text_of[:n] == words.text_of[width - 1 : width - 1 + n])
    return mix(acc[at]), at


def settled(run: Callable) -> Callable:
    """An Arrow function that gives freed memory back when its task ends.

    Python workers are kept for later tasks; what their allocators hold on to would add up
    beside the executor's heap.
    """

    def task(batches):
        try:
            yield from run(batches)
        finally:
            pa.default_memory_pool().release_unused()
            try:
                ctypes.CDLL("libc.so.6").malloc_trim(0)
            except (OSError, AttributeError):  # another C library: nothing to give back
                pass

    return task


def word_hashes(text: str, word_bytes: np.ndarray = ALNUM) -> np.ndarray:
    """Hashes of the words of one text."""
    raw = np.frombuffer(text.encode(), dtype=np.uint8)
    return split_words(raw, np.array([0, len(raw)]), word_bytes).hashes


def as_long(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, dtype=np.uint64).view(np.int64)


def spans(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated ranges start..start+length-1."""
    total = int(lengths.sum())
    out = np.arange(total, dtype=np.int64)
    return out + np.repeat(starts - (np.cumsum(lengths) - lengths), lengths)



def own(columns: list[str], *names: str) -> list[str]:
    """The names, with underscores put before those that ``columns`` has (letter case aside)."""
    taken, out = {c.lower() for c in columns}, []
    for name in names:
        while name.lower() in taken:
            name = f"_{name}"
        taken.add(name.lower())
        out.append(name)
    return out
