"""Byte-level BPE encoding and decoding with segment trees.

A piece (a match of the pre-tokenisation pattern) starts as one token per byte.  A
segment tree over the byte positions holds, at the leaf of each live token, the rank of
merging it with its right neighbour; every inner node keeps the leftmost minimum.  The
root names the next merge; a merge changes three leaves (itself, the swallowed token and
the left neighbour), each updated along one path to the root.

Texts are split by the pattern, a few megabytes at a time; everything after that works on
Arrow buffers and NumPy arrays.  The distinct pieces of a chunk of similar length have their
trees side by side in one array, and every step advances all of them.  A piece longer than
``WIDE`` gets a tree of its own, walked by scalar code.  Encoded pieces are kept in a bounded
cache.  Written ids and decoded bytes of a chunk are taken from the vocabulary into one buffer,
of which every text owns a slice.

Defined results: null text counts as empty and an empty text has no ids; rows are independent, so
repeated rows and ids repeat their results; empty tables give empty results; ``encode`` and
``decode`` keep all other columns and replace one of the name they write.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import cached_property, lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closure_engine.shipping import ship_package

from .textkit import buffers, chunks, settled, spans

WIDE = 128
CACHE = 3 << 16
PASS_BYTES = 1 << 19
LEAVES = 1 << 18  # of trees that lie side by side
NONE = np.iinfo(np.int64).max


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes with their ranks from a file of base64 tokens."""
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


class Merges:
    """Pair table of a vocabulary: which two tokens join, and to which rank."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks = ranks
        self.size = max(ranks.values()) + 1
        self.token: dict[int, bytes] = {r: t for t, r in ranks.items()}
        self.byte = np.array([ranks[bytes([b])] for b in range(256)], dtype=np.int64)
        pairs = np.array([(ranks[t[:k]] * self.size + ranks[t[k:]], r) for t, r in ranks.items() for k in range(1, len(t)) if t[:k] in ranks and t[k:] in ranks], dtype=np.int64)
        pairs = pairs[np.argsort(pairs[:, 0])]
        self.keys, self.rank_of = np.ascontiguousarray(pairs[:, 0]), np.ascontiguousarray(pairs[:, 1])
        self.of_bytes = self.look(np.repeat(self.byte, 256), np.tile(self.byte, 256))

    @cached_property
    def pairs(self) -> dict[int, int]:
        """The pair table for scalar code; made when a long piece comes."""
        return dict(zip(self.keys.tolist(), self.rank_of.tolist(), strict=True))

    def look(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Rank of each pair, NONE where the tokens do not join."""
        key = left * self.size + right
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.rank_of[at], NONE)


def encode_side_by_side(raw: np.ndarray, starts: np.ndarray, length: np.ndarray, m: Merges) -> tuple[np.ndarray, np.ndarray]:
    """(token ids one piece after another, ids per piece) of pieces of 2 to WIDE bytes of ``raw``, all trees in one array."""
    n, longest = len(starts), int(length.max())
    leaves = 1 << max(1, (longest - 1).bit_length())
    bits = leaves.bit_length()
    place = np.arange(longest)
    inside = place < length[:, None]
    text = raw[np.minimum(starts[:, None] + place, len(raw) - 1)].astype(np.int64)
    token = m.byte[text]
    token[~inside] = -1
    after = np.tile(place + 1, (n, 1))
    before = np.tile(place - 1, (n, 1))
    tree = np.full((n, 2 * leaves), NONE, dtype=np.int64)
    rank = m.of_bytes[(text[:, :-1] << 8) + text[:, 1:]]
    rank[~inside[:, 1:]] = NONE
    tree[:, leaves : leaves + longest - 1] = np.where(rank == NONE, NONE, (rank << bits) + place[:-1])
    for top in (leaves >> k for k in range(1, bits)):
        np.minimum(tree[:, 2 * top : 4 * top : 2], tree[:, 2 * top + 1 : 4 * top : 2], out=tree[:, top : 2 * top])

    def put(row, at, value):
        node = at + leaves
        tree[row, node] = value
        for _ in range(bits - 1):
            node = node >> 1
            tree[row, node] = np.minimum(tree[row, 2 * node], tree[row, 2 * node + 1])

    row = np.flatnonzero(tree[:, 1] != NONE)
    while len(row):
        best = tree[row, 1]
        at = best & ((1 << bits) - 1)
        gone = after[row, at]
        token[row, at] = best >> bits
        token[row, gone] = -1
        follow = after[row, gone]
        after[row, at] = follow
        there = follow < length[row]
        before[row[there], follow[there]] = at[there]
        put(row, gone, NONE)
        value = np.full(len(row), NONE, dtype=np.int64)
        r = m.look(token[row[there], at[there]], token[row[there], follow[there]])
        value[there] = np.where(r == NONE, NONE, (r << bits) + at[there])
        put(row, at, value)
        prior = before[row, at]
        has = prior >= 0
        r = m.look(token[row[has], prior[has]], token[row[has], at[has]])
        put(row[has], prior[has], np.where(r == NONE, NONE, (r << bits) + prior[has]))
        row = row[tree[row, 1] != NONE]
    live = token >= 0
    return token[live], live.sum(axis=1)


def encode_alone(piece: bytes, m: Merges) -> list[int]:
    """Token ids of one piece of any length, by a scalar segment tree."""
    n = len(piece)
    leaves = 1 << max(0, (n - 1).bit_length())
    none, pairs, size = NONE, m.pairs, m.size
    token = m.byte[np.frombuffer(piece, dtype=np.uint8)].tolist()
    after, before = list(range(1, n + 1)), list(range(-1, n - 1))
    tree = [none] * (2 * leaves)
    for i in range(n - 1):
        r = pairs.get(token[i] * size + token[i + 1])
        if r is not None:
            tree[leaves + i] = r * leaves + i
    for k in range(leaves - 1, 0, -1):
        a, b = tree[2 * k], tree[2 * k + 1]
        tree[k] = a if a < b else b

    def put(at, value):
        k = at + leaves
        tree[k] = value
        while k > 1:
            k >>= 1
            a, b = tree[2 * k], tree[2 * k + 1]
            low = a if a < b else b
            if tree[k] == low:
                return
            tree[k] = low

    while n > 1 and tree[1] != none:
        rank, at = divmod(tree[1], leaves)
        gone = after[at]
        follow = after[gone]
        token[at], token[gone] = rank, -1
        after[at] = follow
        put(gone, none)
        if follow < n:
            before[follow] = at
            r = pairs.get(rank * size + token[follow])
            put(at, none if r is None else r * leaves + at)
        else:
            put(at, none)
        prior = before[at]
        if prior >= 0:
            r = pairs.get(token[prior] * size + rank)
            put(prior, none if r is None else r * leaves + prior)
    return [t for t in token if t >= 0]


def _begin(count: np.ndarray) -> np.ndarray:
    return np.cumsum(count) - count


def _bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a binary column without nulls."""
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    return np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8), offsets


@dataclass
class Known:
    """Pieces and their token ids, one piece after another."""

    pieces: pa.Array
    count: np.ndarray
    ids: np.ndarray

    def with_(self, other: Known) -> Known:
        return Known(pa.concat_arrays([self.pieces, other.pieces]), np.concatenate([self.count, other.count]), np.concatenate([self.ids, other.ids]))

    def take(self, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids one piece after another, ids per piece) of the pieces numbered ``at``."""
        count = self.count[at]
        return self.ids[spans(_begin(self.count)[at], count)], count


NOTHING = Known(pa.array([], pa.large_binary()), np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64))


class Codec:
    """Encoder and decoder of one vocabulary and pattern."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.merges = Merges(ranks)
        self.find = regex.compile(pattern).findall
        token = self.merges.token
        self.tokens = pa.array([token.get(i, b"") for i in range(self.merges.size)], pa.large_binary())
        self.written = pa.array([b"%d " % i for i in range(self.merges.size)], pa.large_binary())
        self.known = NOTHING

    def trim(self) -> None:
        """Forget the pieces; the worker may go on to other work."""
        self.known = NOTHING

    def learn(self, pieces: pa.Array) -> Known:
        """The ids of distinct pieces."""
        n = len(pieces)
        count = np.ones(n, dtype=np.int64)
        whole = pc.fill_null(pc.index_in(pieces, self.tokens), -1).to_numpy(zero_copy_only=False).astype(np.int64)
        raw, offsets = _bytes(pieces)
        length = np.diff(offsets)
        open_ = np.flatnonzero(whole < 0)
        parts, owner = [whole[whole >= 0]], [np.flatnonzero(whole >= 0)]
        for p in open_[length[open_] > WIDE].tolist():
            ids = np.array(encode_alone(raw[offsets[p] : offsets[p + 1]].tobytes(), self.merges), dtype=np.int64)
            count[p] = len(ids)
            parts.append(ids)
            owner.append(np.array([p]))
        low = 1
        while low < WIDE:  # pieces of low + 1 to 2 * low bytes have trees of one height
            group = open_[(length[open_] > low) & (length[open_] <= 2 * low)]
            rows = LEAVES // (2 * low)
            for lo in range(0, len(group), rows):
                part = group[lo : lo + rows]
                ids, count[part] = encode_side_by_side(raw, offsets[part], length[part], self.merges)
                parts.append(ids)
                owner.append(part)
            low *= 2
        out = np.empty(int(count.sum()), dtype=np.int64)
        order = np.concatenate(owner)
        out[spans(_begin(count)[order], count[order])] = np.concatenate(parts)
        return Known(pieces, count, out)

    def encode(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(token ids one text after another, where each text's ids begin and one past the last)."""
        found = list(map(self.find, texts))
        per_text = np.fromiter(map(len, found), dtype=np.int64, count=len(found))
        every = pa.array(list(chain.from_iterable(found)), pa.large_string()).dictionary_encode()
        del found
        pieces = every.dictionary.view(pa.large_binary())
        at = pc.index_in(pieces, self.known.pieces)
        new = self.learn(pieces.filter(pc.is_null(at)))
        if len(self.known.pieces) + len(new.pieces) > CACHE:
            kept = np.unique(pc.drop_null(at).to_numpy())
            ids, count = self.known.take(kept)
            self.known = Known(self.known.pieces.take(pa.array(kept)), count, ids)
        self.known = self.known.with_(new) if len(new.pieces) else self.known
        at = pc.index_in(pieces, self.known.pieces).to_numpy()
        ids, count = self.known.take(at[every.indices.to_numpy()])
        ends = np.append(0, np.cumsum(count))
        return ids, ends[np.append(0, np.cumsum(per_text))]

    def decode(self, ids: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes, where each row's bytes begin and one past the last) of rows of ids."""
        raw, offsets = _bytes(self.tokens.take(pa.array(ids)))
        return raw, offsets[begin]

    def write(self, ids: np.ndarray, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """As ``decode`` for the decimal ids, each with a space after it."""
        raw, offsets = _bytes(self.written.take(pa.array(ids)))
        return raw, offsets[begin]


def _sha256(raw: np.ndarray, begin: np.ndarray, end: np.ndarray) -> list[str]:
    view = memoryview(np.ascontiguousarray(raw))
    return [hashlib.sha256(view[a:b]).hexdigest() for a, b in zip(begin.tolist(), end.tolist(), strict=True)]


@lru_cache(maxsize=2)
def _codec(name: str, pattern: str) -> Codec:
    return Codec(read_ranks(SparkFiles.get(name)), pattern)


def _ship(df: DataFrame, path: str) -> str:
    """Send the vocabulary file to all executors; its name there."""
    ship_package(df.sparkSession)
    df.sparkSession.sparkContext.addFile(path)
    return path.rsplit("/", 1)[-1]


def _over(codec: Codec, column: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """``Codec.encode`` of the texts, a few megabytes at a time."""
    _, offsets = buffers(column)
    for lo, hi in chunks(offsets, PASS_BYTES):
        yield codec.encode([t or "" for t in column.slice(lo, hi - lo).to_pylist()])


def encode(df: DataFrame, path: str, pattern: str, text: str = "text", into: str = "ids") -> DataFrame:
    """``df`` with the token ids of ``text`` in a new column ``into`` (null text: no ids).

    A column of that name is replaced; all others stay.
    """
    name = _ship(df, path)
    rest = [c for c in df.columns if c != into]

    def run(batches):
        codec = _codec(name, pattern)
        for batch in batches:
            at = 0
            for ids, begin in _over(codec, batch.column(text)):
                part, at = batch.slice(at, len(begin) - 1), at + len(begin) - 1
                lists = pa.ListArray.from_arrays(pa.array(begin, pa.int32()), pa.array(ids, pa.int32()))
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in rest), lists], [*rest, into])
        codec.trim()

    return df.mapInArrow(settled(run), T.StructType([*(df.schema[c] for c in rest), T.StructField(into, T.ArrayType(T.IntegerType()))]))


def decode(df: DataFrame, path: str, pattern: str, ids: str = "ids", into: str = "decoded") -> DataFrame:
    """``df`` with the bytes that the ids stand for in a new column ``into`` (null ids: empty)."""
    name = _ship(df, path)
    rest = [c for c in df.columns if c != into]

    def run(batches):
        codec = _codec(name, pattern)
        for batch in batches:
            lists = batch.column(ids)
            count = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
            raw, begin = codec.decode(lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64), np.append(0, np.cumsum(count)))
            back = pa.Array.from_buffers(pa.large_binary(), len(lists), [None, pa.py_buffer(np.ascontiguousarray(begin)), pa.py_buffer(raw)])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in rest), back.cast(pa.binary())], [*rest, into])

    return df.mapInArrow(settled(run), T.StructType([*(df.schema[c] for c in rest), T.StructField(into, T.BinaryType())]))


DIGEST = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def encoding_digests(documents: DataFrame, path: str, pattern: str) -> DataFrame:
    """Per document row: number of ids, digest of the ids, digest of the decoded bytes.

    Ids and decoded bytes are those of ``encode`` and ``decode``; they are digested where they
    are made, so they need not leave the worker.  Null text counts as empty; rows are independent.
    """
    name = _ship(documents, path)

    def run(batches):
        codec = _codec(name, pattern)
        for batch in batches:
            at = 0
            for ids, begin in _over(codec, batch.column("text")):
                part, at = batch.slice(at, len(begin) - 1), at + len(begin) - 1
                count = np.diff(begin)
                written, start = codec.write(ids, begin)
                said = _sha256(written, start[:-1], start[1:] - (count > 0))  # no space after the last id
                back, start = codec.decode(ids, begin)
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(count, pa.int64()), pa.array(said, pa.string()), pa.array(_sha256(back, start[:-1], start[1:]), pa.string())],
                    ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"],
                )
        codec.trim()

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(settled(run), DIGEST)
