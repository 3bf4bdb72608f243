"""Line dedup by an exact set-similarity join.

A line is the set of its distinct lower-cased words.  A line is removed when an earlier
line of the corpus has a word set with Jaccard ``num / den`` or more; lines are ordered by
(document id, line number), and whether the earlier line is itself removed does not
matter.  Lines without words stay.

*Order.*  Words are ordered by rarity: the logarithm of a count over the whole corpus,
kept in a table of ``2**SKETCH_BITS`` counters whatever the size of the corpus, then the hash.
Any fixed order gives the same result; a better one fewer candidates.

*Prefix filter.*  Two lines that match share a word within the first
``n - ceil(n * num / den) + 1`` words of both.  Equal sets form one class, represented by
its first line.  Lines whose only possible partners are equal sets emit nothing, and so
does a word that occurs once in the corpus.

*Length and positional filters* bound what two lines can share from their sizes and from
where the shared word stands; parity words per line (64 bits in the buckets, 512 before sets
are compared) bound how much they differ.

*Exchange.*  Prefix entries and line digests are packed by target partition into compressed
binary rows, one exchange carries both, and each partition is joined in arrays.  The
number of partitions follows the count of words.  A word so frequent that its bucket might not fit is
cut into blocks of lines, and every pair of blocks is a bucket of its own.

*Large groups.*  Within a bucket a line is first paired with its ``first`` earliest candidates.
Buckets in which one has more are kept, and lines that these did not settle are then
joined with all others there.  A group of near copies so costs about a linear number of
pairs, and the result is exact.

Defined results: null text stays null; rows with one id are one position per line number, so
identical rows do not remove each other's lines; null ids count as one id before all others;
very long lines are lines like any other; empty tables give empty results; all other columns are
kept, whatever their names (see ``dedup_lines`` for the names of the added ones).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closure_engine.shipping import ship_package

from . import bits
from .store import Scratch
from .textkit import ALNUM, Words, buffers, chunks, mix, own, settled, spans, split_words

SKETCH_BITS = 20
CELLS = 1 << 16  # counters in one row of the sketch
FAN_IN = 256  # counter tables that one task adds up
LEVELS = 6  # rarity levels per doubling of the count
BUCKET = 1 << 21  # occurrences of a word beyond which its bucket is cut
WORDS_PER_PART = 2_000_000
FLUSH = 400_000
SMALL = 512
SKETCH_WORDS = 8
BITS = [f"s{k}" for k in range(SKETCH_WORDS)]
_D1, _D2 = np.uint64(0x8CB92BA72F3D8DD7), np.uint64(0xABC98388FB8FAC03)

LINE = np.dtype([("doc", "<i8"), ("mark", "<i8"), ("line", "<i4"), ("n", "<i4"), ("d1", "<u8"), ("d2", "<u8"), ("bits", "<u8"), ("prefix", "<i4")])
ENTRY = np.dtype([("key", "<u8"), ("doc", "<i8"), ("line", "<i4"), ("n", "<i4"), ("pos", "<i4"), ("tag", "<i4"), ("bits", "<u8")])
HEAD = np.dtype([("doc", "<i8"), ("mark", "<i8"), ("line", "<i4"), ("d1", "<u8"), ("d2", "<u8")])

PACKED = "kind int, part int, n int, data binary"
FOUND = pa.schema([(c, pa.int32() if c in ("kind", "line", "tag", "a_line", "a_tag", "n", "pos") else pa.int64()) for c in ("kind", "doc_id", "mark", "line", "tag", "a_doc", "a_line", "a_tag", "bucket", "n", "pos", "bits")])
FOUND_SQL = ", ".join(f"{f.name} {'int' if f.type == pa.int32() else 'long'}" for f in FOUND)


def pack(rows: np.ndarray) -> bytes:
    """Columns one after another, ids as differences, compressed."""
    columns = [np.diff(rows[c], prepend=0) if c == "doc" else rows[c] for c in rows.dtype.names]
    return pa.compress(b"".join(np.ascontiguousarray(c).tobytes() for c in columns), codec="zstd", asbytes=True)


def unpack(data: bytes, n: int, dtype: np.dtype) -> np.ndarray:
    flat, out, at = pa.decompress(data, n * dtype.itemsize, codec="zstd", asbytes=True), np.empty(n, dtype=dtype), 0
    for c in dtype.names:
        size = n * dtype[c].itemsize
        column = np.frombuffer(flat[at : at + size], dtype=dtype[c])
        out[c] = np.cumsum(column) if c == "doc" else column
        at += size
    return out


def _lines(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(line offsets, number of the first line of each text and one past the last)."""
    breaks = np.flatnonzero(raw == 10) + 1
    starts = np.concatenate([offsets[:-1], breaks])
    text = np.concatenate([np.arange(len(offsets) - 1), np.searchsorted(offsets, breaks - 1, side="right") - 1])
    order = np.lexsort((starts, text))
    starts, text = starts[order], text[order]
    return np.append(starts, offsets[-1]), np.searchsorted(text, np.arange(len(offsets)))


def _cell(h: np.ndarray) -> np.ndarray:
    return (h >> np.uint64(64 - SKETCH_BITS)).astype(np.int64)


def _counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Word counts of one task, as rows of CELLS counters."""
    total, some = np.zeros(1 << SKETCH_BITS, dtype=np.int64), False
    for batch in batches:
        some = True
        raw, offsets = buffers(batch.column("text"))
        for lo, hi in chunks(offsets):
            total += np.bincount(_cell(split_words(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], ALNUM).hashes), minlength=len(total))
    if some:
        task = TaskContext.get().partitionId() if TaskContext.get() else 0
        yield from _counters({(b, task): total[b * CELLS : (b + 1) * CELLS] for b in range(len(total) // CELLS)})


def _counters(sums: dict[tuple[int, int], np.ndarray]) -> Iterator[pa.RecordBatch]:
    for (block, lot), n in sums.items():
        yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([lot], pa.int32()), pa.array([pa.compress(n.tobytes(), codec="zstd", asbytes=True)], pa.binary())], ["block", "lot", "data"])


def _sums(batches: Iterator[pa.RecordBatch]) -> dict[tuple[int, int], np.ndarray]:
    out: dict[tuple[int, int], np.ndarray] = {}
    for batch in batches:
        for block, lot, data in zip(*(batch.column(c).to_pylist() for c in ("block", "lot", "data")), strict=True):
            part = np.frombuffer(pa.decompress(data, CELLS * 8, codec="zstd", asbytes=True), dtype=np.int64)
            out[block, lot] = out[block, lot] + part if (block, lot) in out else part
    return out


def _merge_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Counters added up by block and lot."""
    yield from _counters(_sums(batches))


def _rarity(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rarity level of every counter (0: none, 1: one), and the sum, by block."""
    for (block, _), n in _sums(batches).items():
        level = np.where(n > 0, np.minimum(255, 1 + (LEVELS * np.log2(np.maximum(n, 1))).astype(np.int64)), 0).astype(np.uint8)
        yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([level.tobytes()], pa.binary()), pa.array([int(n.sum())])], ["block", "data", "n"])


def _blocks(level: np.ndarray) -> np.ndarray:
    """Number of blocks of a word's bucket, from its level."""
    return np.maximum(1, np.ceil(2.0 ** (level.astype(np.float64) / LEVELS) / BUCKET)).astype(np.int64)


def word_sets(words: Words, level: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(line, word) of the distinct words of each line, ordered by line and then rarity."""
    h = words.hashes
    rank = level[_cell(h)]
    line = words.text_of
    if len(line) and int(line[-1]) < 1 << 22:
        packed = (line.astype(np.uint64) << np.uint64(42)) | (rank.astype(np.uint64) << np.uint64(34)) | (h >> np.uint64(30))
        order = np.argsort(packed)
        tie = packed[order[1:]] == packed[order[:-1]]
        if (h[order[1:]][tie] != h[order[:-1]][tie]).any():
            order = np.lexsort((h, rank, line))
    else:
        order = np.lexsort((h, rank, line))
    h, line = h[order], line[order]
    new = np.ones(len(h), dtype=bool)
    new[1:] = (h[1:] != h[:-1]) | (line[1:] != line[:-1])
    return line[new], h[new]


def _read_lines(raw: np.ndarray, offsets: np.ndarray, level: np.ndarray, wanted=None):
    """(LINE rows of lines with words and the text of each; words of all lines; where each line's words begin).

    ``wanted`` maps (texts, line numbers) to a mask; lines outside it are not split.
    """
    bounds, first = _lines(raw, offsets)
    if wanted is not None:
        text = np.repeat(np.arange(len(first) - 1), np.diff(first))
        some = np.flatnonzero(wanted(text, np.arange(len(text)) - first[text]))
        size = np.diff(bounds)[some]
        raw = raw[spans(bounds[some], size)]
        bounds = np.append(0, np.cumsum(size))
    else:
        some = np.arange(len(bounds) - 1)
    line, h = word_sets(split_words(raw, bounds, ALNUM), level)  # a line feed is no word byte
    n = np.bincount(line, minlength=len(some))
    at = np.flatnonzero(n)
    begin = (np.cumsum(n) - n)[at]
    text = np.searchsorted(first, some[at], side="right") - 1
    rows = np.zeros(len(at), dtype=LINE)
    rows["line"], rows["n"] = some[at] - first[text], n[at]
    if len(at):
        second = mix(h ^ _D2)
        rows["d1"], rows["d2"] = np.add.reduceat(mix(h ^ _D1), begin), np.bitwise_xor.reduceat(second, begin)
        rows["bits"] = np.bitwise_xor.reduceat(np.uint64(1) << (second & np.uint64(63)), begin)
    return rows, text, h, begin


def _tag(d1: np.ndarray) -> np.ndarray:
    return (d1 >> np.uint64(32)).astype(np.uint32).view(np.int32)


def _sender(level, num: int, den: int, parts: int):
    """Arrow function: packed rows of line digests (kind 0), prefix entries (1) and repeats seen here (2)."""

    def flush(lines: np.ndarray, keys: np.ndarray):
        if not len(lines):
            return
        begin = np.cumsum(lines["prefix"], dtype=np.int64) - lines["prefix"]
        order = np.lexsort((lines["line"], lines["doc"], lines["d2"], lines["d1"]))
        s = lines[order]
        again = np.zeros(len(s), dtype=bool)
        again[1:] = (s["d1"][1:] == s["d1"][:-1]) & (s["d2"][1:] == s["d2"][:-1])
        leader = np.maximum.accumulate(np.where(again, 0, np.arange(len(s))))
        repeat = again & ((s["doc"] != s["doc"][leader]) | (s["line"] != s["line"][leader]))
        heads = np.empty(len(s), dtype=HEAD)
        for c in HEAD.names:
            heads[c] = s[c]
        single = np.sort(order[~again])
        size = lines["prefix"][single].astype(np.int64)
        which = np.repeat(single, size)
        pos = np.arange(len(which)) - np.repeat(np.cumsum(size) - size, size)
        key = keys[spans(begin[single], size)]
        rank = level.value[_cell(key)]
        shared = rank != 1
        which, pos, key, rank = which[shared], pos[shared], key[shared], rank[shared]
        blocks = _blocks(rank)
        own = (lines["d1"][which] % blocks.astype(np.uint64)).astype(np.int64)
        other = np.arange(int(blocks.sum())) - np.repeat(np.cumsum(blocks) - blocks, blocks)
        which, pos, key, own, wide = (np.repeat(x, blocks) for x in (which, pos, key, own, blocks))
        cut = wide > 1
        key[cut] = mix(key[cut] ^ mix((np.minimum(own, other) * wide + np.maximum(own, other))[cut].astype(np.uint64)))
        entries = np.empty(len(which), dtype=ENTRY)
        for c in ("doc", "line", "n", "bits"):
            entries[c] = lines[c][which]
        entries["key"], entries["pos"], entries["tag"] = key, pos, _tag(lines["d1"][which])
        kinds, part_of, counts, data = [], [], [], []
        for kind, rows, place in ((0, heads[~repeat], heads["d1"][~repeat]), (1, entries, entries["key"]), (2, heads[repeat], heads["d1"][repeat] ^ heads["doc"][repeat].view(np.uint64))):
            part = (mix(place) % np.uint64(parts)).astype(np.int64)
            by = np.argsort(part, kind="stable")
            rows, part = rows[by], part[by]
            cuts = np.append(np.flatnonzero(np.diff(part, prepend=-1)), len(part))
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                kinds.append(kind)
                part_of.append(int(part[lo]))
                counts.append(int(hi - lo))
                data.append(pack(rows[lo:hi]))
        yield pa.RecordBatch.from_arrays([pa.array(kinds, pa.int32()), pa.array(part_of, pa.int32()), pa.array(counts, pa.int32()), pa.array(data, pa.binary())], ["kind", "part", "n", "data"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, keys, total = [], [], 0
        for batch in batches:
            raw, offsets = buffers(batch.column("text"))
            ids, marks = batch.column("doc_id").to_numpy(zero_copy_only=False), batch.column("mark").to_numpy(zero_copy_only=False)
            for lo, hi in chunks(offsets):
                rows, text, h, begin = _read_lines(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], level.value)
                rows["doc"], rows["mark"] = ids[lo:hi][text], marks[lo:hi][text]
                n = rows["n"].astype(np.int64)
                alone = (n * den // num == n) & (-(-n * num // den) == n)
                rows["prefix"] = np.where(alone, 0, n - -(-n * num // den) + 1)
                held.append(rows)
                keys.append(h[spans(begin, rows["prefix"].astype(np.int64))])
                total += len(keys[-1]) + len(rows)
                if total >= FLUSH:
                    yield from flush(np.concatenate(held), np.concatenate(keys))
                    held, keys, total = [], [], 0
        if held:
            yield from flush(np.concatenate(held), np.concatenate(keys))

    return run


def repeats(heads: np.ndarray) -> np.ndarray:
    """The lines that are not the first of their class."""
    s = heads[np.lexsort((heads["line"], heads["doc"], heads["d2"], heads["d1"]))]
    again = np.zeros(len(s), dtype=bool)
    again[1:] = (s["d1"][1:] == s["d1"][:-1]) & (s["d2"][1:] == s["d2"][:-1])
    leader = np.maximum.accumulate(np.where(again, 0, np.arange(len(s))))
    return s[(s["doc"] != s["doc"][leader]) | (s["line"] != s["line"][leader])]


def _keep_earliest(e: np.ndarray, code: np.ndarray) -> np.ndarray:
    """Entries without repeats of one class in a bucket; the earliest stays."""
    same = mix(code ^ mix(e["bits"] ^ (e["tag"].view(np.uint32).astype(np.uint64) << np.uint64(7))))
    order = np.argsort(same)
    twin = same[order[1:]] == same[order[:-1]]
    if not twin.any():
        return np.arange(len(e))
    involved = np.zeros(len(e), dtype=bool)
    involved[order[1:][twin]] = involved[order[:-1][twin]] = True
    some = np.flatnonzero(involved)
    some = some[np.lexsort((e["line"][some], e["doc"][some], same[some]))]
    later = np.append(False, same[some[1:]] == same[some[:-1]])
    gone = np.zeros(len(e), dtype=bool)
    gone[some[later]] = True
    return np.flatnonzero(~gone)


def _before(e: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Whether entry a stands before entry b, by (document, line)."""
    da, db = e["doc"][a], e["doc"][b]
    return (da < db) | ((da == db) & (e["line"][a] < e["line"][b]))


def candidates(e: np.ndarray, num: int, den: int, first: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(earlier entry, later entry, entries to keep, their buckets).

    Of each later entry the earliest candidates in its bucket are paired with it, ``first`` at
    most; a bucket in which one has more is returned as a whole, for later rounds.
    """
    code = (e["key"] & ~np.uint64(0xFFFF)) | np.minimum(e["n"], 0xFFFF).astype(np.uint64)
    e_at = _keep_earliest(e, code)
    by = e_at[np.argsort(code[e_at])]
    code = code[by]
    key = code >> np.uint64(16)
    bucket = np.cumsum(np.append(False, key[1:] != key[:-1])) if len(key) else np.zeros(0, dtype=np.int64)
    m = np.bincount(bucket)[bucket] if len(by) else bucket
    n_all, bits_all, pos_all = e["n"].astype(np.int64), e["bits"], e["pos"].astype(np.int64)
    open_buckets, out_a, out_b = [], [], []
    involved = np.zeros(len(e), dtype=bool)  # has a candidate at all

    def passing(a, b):
        both = n_all[a] + n_all[b]
        ok = np.flatnonzero(np.bitwise_count(bits_all[a] ^ bits_all[b]).astype(np.int64) * (den + num) <= both * (den - num))
        a, b = a[ok], b[ok]
        na, nb = n_all[a], n_all[b]
        fine = np.minimum(na - pos_all[a], nb - pos_all[b]) * (den + num) >= num * both[ok]
        fine &= (na * den >= nb * num) & (nb * den >= na * num)
        fine &= (e["doc"][a] != e["doc"][b]) | (e["line"][a] != e["line"][b])
        return ok[fine]

    small = np.flatnonzero((m > 1) & (m <= SMALL))
    if len(small):
        at, c = by[small], code[small]
        reach = np.minimum(n_all[at] * den // num, 0xFFFF).astype(np.uint64)
        top = np.searchsorted(c, (c & ~np.uint64(0xFFFF)) | reach, side="right")
        fan = top - np.arange(len(at)) - 1
        done = np.append(0, np.cumsum(fan))
        lo, pairs_a, pairs_b = 0, [], []
        while lo < len(at):
            hi = max(lo + 1, int(np.searchsorted(done, done[lo] + (1 << 19), side="right")) - 1)
            left, right = at[np.repeat(np.arange(lo, hi), fan[lo:hi])], at[spans(np.arange(lo, hi) + 1, fan[lo:hi])]
            ok = passing(left, right)
            pairs_a.append(left[ok])
            pairs_b.append(right[ok])
            lo = hi
        a, b = np.concatenate(pairs_a), np.concatenate(pairs_b)
        swap = ~_before(e, a, b)
        a, b = np.where(swap, b, a), np.where(swap, a, b)
        o = np.lexsort((e["line"][a], e["doc"][a], b))
        a, b = a[o], b[o]
        start = np.flatnonzero(np.diff(b, prepend=-1)) if len(b) else np.zeros(0, dtype=np.int64)
        length = np.diff(np.append(start, len(b)))
        number = np.arange(len(b)) - np.repeat(start, length)
        out_a, out_b = [a[number < first]], [b[number < first]]
        bucket_of = np.zeros(len(e), dtype=np.int64)
        bucket_of[by] = bucket
        open_buckets.append(bucket_of[b[start[length > first]]])
        involved[a] = involved[b] = True
    large = np.flatnonzero(m > SMALL)
    for group in np.split(large, np.flatnonzero(np.diff(bucket[large])) + 1) if len(large) else []:
        at = by[group]
        at = at[np.lexsort((e["line"][at], e["doc"][at]))]
        over = False
        for lo in range(0, len(at), 256):
            late = at[lo : lo + 256]
            count = np.zeros(len(late), dtype=np.int64)
            live, done = np.arange(len(late)), 0
            while done < lo + len(late) and len(live):
                step = min(lo + len(late) - done, max(256, done), 4096)
                early = at[done : done + step]
                x, y = np.repeat(late[live], step), np.tile(early, len(live))
                grid = np.zeros(len(x), dtype=bool)
                ok = passing(y, x)
                grid[ok] = _before(e, y[ok], x[ok])
                grid = grid.reshape(len(live), step)
                upto = np.cumsum(grid, axis=1) + count[live][:, None]
                i, j = np.nonzero(grid & (upto <= first))
                out_a.append(early[j])
                out_b.append(late[live[i]])
                count[live] = upto[:, -1]
                done += step
                live = live[count[live] <= first]
            over |= bool((count > first).any())
        if over:
            open_buckets.append(bucket[group[:1]])
            involved[at] = True
    none = np.zeros(0, dtype=np.int64)
    whole = np.isin(bucket, np.concatenate([none, *open_buckets])) & involved[by]
    return np.concatenate([none, *out_a]), np.concatenate([none, *out_b]), by[whole], key[whole].astype(np.int64)


def _joiner(num: int, den: int, first: int):
    """Arrow function over packed rows sorted by part: lines to remove (kind 0), candidate pairs (1), open buckets (3)."""

    def table(kind, **columns):
        size = len(next(iter(columns.values())))
        columns["kind"] = np.full(size, kind, dtype=np.int32)
        return pa.RecordBatch.from_arrays([pa.array(columns[f.name], f.type) if f.name in columns else pa.nulls(size, f.type) for f in FOUND], [f.name for f in FOUND])

    def out(part):
        for kind in (0, 2):
            if part[kind]:
                r = np.concatenate(part[kind])
                r = repeats(r) if kind == 0 else r
                yield table(0, doc_id=r["doc"], mark=r["mark"], line=r["line"])
        if part[1]:
            e = np.concatenate(part[1])
            a, b, kept, bucket = candidates(e, num, den, first)
            x, y, z = e[a], e[b], e[kept]
            yield table(1, doc_id=y["doc"], line=y["line"], tag=y["tag"], a_doc=x["doc"], a_line=x["line"], a_tag=x["tag"])
            yield table(3, doc_id=z["doc"], line=z["line"], tag=z["tag"], bucket=bucket, n=z["n"], pos=z["pos"], bits=z["bits"].view(np.int64))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, last = {0: [], 1: [], 2: []}, None
        for batch in batches:
            for kind, part, n, data in zip(*(batch.column(c).to_pylist() for c in ("kind", "part", "n", "data")), strict=True):
                if part != last:
                    yield from out(held)
                    held, last = {0: [], 1: [], 2: []}, part
                held[kind].append(unpack(data, n, ENTRY if kind == 1 else HEAD))
        yield from out(held)

    return run


_SPREAD = 2654435761  # odd, so that line numbers fall far apart
LINE_CELL = f"{bits.ID_CELL} ^ (line * {_SPREAD}L)"


def _set_reader(level, of_line, of_text):
    """Arrow function: the words of the lines that may be needed; other lines are not split."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            batch = batch.filter(pa.array(bits.hit(of_text.value, bits.id_cell(ids))))
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            raw, offsets = buffers(batch.column("text"))
            for lo, hi in chunks(offsets):
                cells = bits.id_cell(ids[lo:hi])
                rows, text, words, _ = _read_lines(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], level.value, lambda t, line: bits.hit(of_line.value, cells[t] ^ (line * _SPREAD)))  # noqa: B023
                n = rows["n"].astype(np.int64)
                sketch = np.zeros(SKETCH_WORDS * len(rows), dtype=np.uint64)
                place = mix(words ^ _D1)
                np.bitwise_xor.at(sketch, np.repeat(np.arange(len(rows)), n) * SKETCH_WORDS + (place & np.uint64(SKETCH_WORDS - 1)).astype(np.int64), np.uint64(1) << (place >> np.uint64(58)))
                sketch = sketch.view(np.int64).reshape(len(rows), SKETCH_WORDS)
                take = pa.array(text + lo)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").take(take), batch.column("mark").take(take), pa.array(rows["line"]), pa.array(_tag(rows["d1"])), pa.array(n.astype(np.int32)), *(pa.array(np.ascontiguousarray(sketch[:, k])) for k in range(SKETCH_WORDS)), pa.ListArray.from_arrays(pa.array(np.append(0, np.cumsum(n)), pa.int32()), pa.array(words.view(np.int64)))],
                    ["doc_id", "mark", "line", "tag", "n", *BITS, "words"],
                )

    return run


NODE = ["doc_id", "line", "tag"]


class LineDedup:
    """One run over ``documents(doc_id, text)``."""

    def __init__(self, documents: DataFrame, num: int = 80, den: int = 100, first: int = 4):
        self.spark = documents.sparkSession
        ship_package(self.spark)
        self.scratch = Scratch(self.spark, "lines")
        self.num, self.den, self.first = num, den, first
        text = F.col("text").cast("string")
        self.texts = documents.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("doc_id"), F.xxhash64(text).alias("mark"), text.alias("text"))
        self.level, words = self._levels()
        self.parts = max(1, -(-words // WORDS_PER_PART))

    def _levels(self):
        """Rarity level of each counter, broadcast, and the number of words; the table has a fixed number of cells."""
        kind, blocks = "block int, lot int, data binary", (1 << SKETCH_BITS) // CELLS
        counts, lots = self.texts.select("text").mapInArrow(settled(_counts), kind), self.texts.rdd.getNumPartitions()
        while lots > FAN_IN:  # no reducer reads more than about FAN_IN tables of one block
            lots = -(-lots // FAN_IN)
            counts = counts.withColumn("lot", F.expr(f"cast(lot div {FAN_IN} AS int)")).repartition(lots * blocks, "block", "lot").mapInArrow(settled(_merge_counts), kind)
        level, words = np.zeros(1 << SKETCH_BITS, dtype=np.uint8), 0
        for r in counts.withColumn("lot", F.lit(0)).repartition(blocks, "block").mapInArrow(settled(_rarity), "block int, data binary, n long").collect():
            level[r.block * CELLS : (r.block + 1) * CELLS] = np.frombuffer(r.data, dtype=np.uint8)
            words += r.n
        return self.spark.sparkContext.broadcast(level), words

    def _find(self) -> DataFrame:
        sent = self.texts.mapInArrow(settled(_sender(self.level, self.num, self.den, self.parts)), PACKED)
        dealt = sent.repartition(self.parts, "part").sortWithinPartitions("part")
        found = self.scratch.keep(dealt.mapInArrow(settled(_joiner(self.num, self.den, self.first)), FOUND_SQL), "found")
        del sent, dealt
        self.scratch.release()
        return found

    def _sets(self, nodes: DataFrame) -> DataFrame:
        """(doc_id, mark, line, tag, n, parity words, words) of the lines in ``nodes``.

        Bit tables of a fixed size let most other texts and lines be left out before the exchange.
        """
        of_line, of_text = bits.tables(nodes, LINE_CELL, bits.ID_CELL)
        sets = self.texts.mapInArrow(settled(_set_reader(self.level, of_line, of_text)), f"doc_id long, mark long, line int, tag int, n int, {', '.join(f'{c} long' for c in BITS)}, words array<long>")
        sets = self.scratch.keep(sets.join(nodes, NODE, "left_semi"), "sets")
        self.scratch.release()
        return sets

    def _bounded(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """The pairs whose parity words (512 bits) do not differ in too many places."""
        num, den = self.num, self.den
        near = ["a_doc", "a_line", "a_tag"]
        x = sets.select(F.col("doc_id").alias("a_doc"), F.col("line").alias("a_line"), F.col("tag").alias("a_tag"), F.col("n").alias("__n"), *(F.col(c).alias(f"__{c}") for c in BITS)).distinct()
        y = sets.select(*NODE, "n", *BITS).distinct()
        apart = F.bit_count(F.col("s0").bitwiseXOR(F.col("__s0")))
        for c in BITS[1:]:
            apart = apart + F.bit_count(F.col(c).bitwiseXOR(F.col(f"__{c}")))
        joined = pairs.select(*near, *NODE).join(x, near).join(y, NODE)
        return joined.where(apart * (den + num) <= (F.col("n") + F.col("__n")) * (den - num)).select(*near, *NODE)

    def _verify(self, pairs: DataFrame, sets: DataFrame) -> DataFrame:
        """(doc_id, mark, line, tag) of the later lines that match their earlier one."""
        x = sets.select(F.col("doc_id").alias("a_doc"), F.col("line").alias("a_line"), F.col("tag").alias("a_tag"), F.col("words").alias("x"))
        y = sets.select(*NODE, "mark", F.col("words").alias("y"))
        common = F.size(F.array_intersect("x", "y"))
        joined = pairs.join(x, ["a_doc", "a_line", "a_tag"]).join(y, NODE).select("doc_id", "mark", "line", "tag", common.alias("c"), (F.size("x") + F.size("y") - common).alias("u"))
        return joined.where(F.col("c") * self.den >= F.col("u") * self.num).select("doc_id", "mark", "line", "tag").distinct()

    def _rest(self, kept: DataFrame, gone: DataFrame, known: DataFrame) -> DataFrame:
        """Candidate pairs of open buckets for the lines not yet matched, without those known."""
        num, den = self.num, self.den
        late = kept.join(gone, NODE, "left_anti").alias("q")
        early = kept.alias("p")
        c = F.col
        size = c("p.n") + c("q.n")
        ordered = (c("p.doc_id") < c("q.doc_id")) | ((c("p.doc_id") == c("q.doc_id")) & (c("p.line") < c("q.line")))
        length = (c("p.n") * den >= c("q.n") * num) & (c("q.n") * den >= c("p.n") * num)
        parity = F.bit_count(c("p.bits").bitwiseXOR(c("q.bits"))) * (den + num) <= size * (den - num)
        place = F.least(c("p.n") - c("p.pos"), c("q.n") - c("q.pos")) * (den + num) >= size * num
        pairs = early.join(late, (c("p.bucket") == c("q.bucket")) & ordered & length & parity & place)
        pairs = pairs.select(c("p.doc_id").alias("a_doc"), c("p.line").alias("a_line"), c("p.tag").alias("a_tag"), *(c(f"q.{x}").alias(x) for x in NODE)).distinct()
        return pairs.join(known, known.columns, "left_anti").select(*known.columns)

    def removed(self) -> DataFrame:
        """(doc_id, mark, lines): numbers of the lines to remove from each text."""
        keep = self.scratch.keep
        found = self._find()
        exact = found.where("kind = 0").select("doc_id", "mark", "line")
        near = ["a_doc", "a_line", "a_tag"]
        order = Window.partitionBy(*NODE).orderBy(*near)
        pairs = keep(found.where("kind = 1").select(*near, *NODE).distinct(), "pairs")
        kept = found.where("kind = 3").select("bucket", "n", "pos", "bits", *NODE)
        earlier = pairs.select(F.col("a_doc").alias("doc_id"), F.col("a_line").alias("line"), F.col("a_tag").alias("tag"))
        nodes = keep(earlier.unionByName(pairs.select(*NODE)).unionByName(kept.select(*NODE)).distinct(), "nodes")
        sets = self._sets(nodes)
        close = keep(self._bounded(pairs, sets).withColumn("turn", F.row_number().over(order)), "close")
        gone = keep(self._verify(close.where("turn = 1"), sets), "gone")
        self.scratch.release()
        # later candidates, and those of open buckets, only for lines that the earliest did not settle
        rest = self._bounded(self._rest(kept, gone, pairs), sets)
        rest = keep(close.where("turn > 1").select(*near, *NODE).join(gone, NODE, "left_anti").select(*near, *NODE).unionByName(rest), "rest")
        if rest.limit(1).count():
            gone = keep(gone.unionByName(self._verify(rest, sets)), "gone")
        self.scratch.release()
        every = exact.unionByName(gone.select("doc_id", "mark", "line"))
        out = keep(every.groupBy("doc_id", "mark").agg(F.collect_set("line").alias("lines")), "removed")
        self.scratch.drop(found, pairs, nodes, sets, close, rest, gone)
        del found, exact, pairs, kept, earlier, nodes, sets, close, rest, gone, every
        self.scratch.release()
        return out


MARKS = ("__n_lines", "__n_removed", "__emptied")


def dedup_lines(documents: DataFrame, num: int = 80, den: int = 100, marks: tuple[str, str, str] = MARKS) -> DataFrame:
    """``documents`` with later matches removed from ``text``, and three columns named by ``marks``.

    They hold the number of lines, the number removed, and whether lines were removed and no word
    is left.  ``documents`` must not have columns of these names (``textkit.own`` finds free ones).
    """
    columns = documents.columns
    if taken := {c.lower() for c in columns} & {m.lower() for m in marks}:
        raise ValueError(f"documents have columns named {sorted(taken)}")
    n_lines, n_removed, emptied = marks
    id_, mark, lost = own([*columns, *marks], "id_", "mark", "lost")
    gone = LineDedup(documents, num, den).removed()
    text = F.col("text").cast("string")
    keyed = documents.withColumns({id_: F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))), mark: F.xxhash64(text)})
    # one small row per text that lost lines is hashed, so that whole texts need no sort
    joined = keyed.join(gone.select(F.col("doc_id").alias(id_), F.col("mark").alias(mark), F.col("lines").alias(lost)).hint("shuffle_hash"), [id_, mark], "left")
    parts = F.split(text, "\n", -1)
    left = F.array_join(F.filter(parts, lambda x, i: ~F.array_contains(F.col(lost), i)), "\n")
    cleaned = F.when(F.col(lost).isNull(), text).otherwise(left)
    flagged = joined.withColumn(n_lines, F.when(text.isNull(), 0).otherwise(F.size(parts)).cast("long"))
    flagged = flagged.withColumn(n_removed, F.when(F.col(lost).isNull(), 0).otherwise(F.size(lost)).cast("long"))
    flagged = flagged.withColumn("text", cleaned)
    return flagged.withColumn(emptied, (F.col(n_removed) > 0) & ~F.col("text").rlike("[0-9A-Za-z\\x{80}-\\x{10FFFF}]")).select(*columns, *marks)
