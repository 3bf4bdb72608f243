"""Benchmark decontamination by a prefix-filtered set join.

Every benchmark item is cut into windows of ``window`` words (one shorter window for a
shorter item).  A window is a set of positioned word shingles; for exact containment
the necessary prefix of that set is its single rarest shingle, rarity being counted over
the whole corpus in a first pass.  Documents are probed with these prefix shingles only.
A meeting fixes where the window would have to start; the positional bound (start not
before the text) and the length bound (end not beyond it) are applied, then every word
of the window is compared.

The benchmark is the stated query set.  It is read in blocks of at most ``block_bytes``
of text (one longer item is a block of its own).  A block becomes arrays of words, windows and
shingles, one broadcast index of a bounded size and one narrow pass over the documents; with more
than one block the documents with their hits so far are written between the passes, so that one
index is alive at a time.  Nothing is shuffled but the shingle counts.

Words are compared by 64-bit hashes first; every window found is then compared byte by byte.

Defined results: null, empty or wordless text has no words and no hits; null items and
items without words have no window; repeated rows give repeated result rows; a null item
id is written ``null``; other columns of both tables are ignored or, in ``remove_contaminated``, kept
under any name.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closure_engine.shipping import ship_package

from .store import Scratch
from .textkit import ALNUM, LOWER, Words, as_long, buffers, chunks, own, settled, shingles, spans, split_words

SLICE = 1 << 18
_OTHER = np.uint64(0xC2B2AE3D27D4EB4F)


@dataclass
class Windows:
    """Distinct windows of one block of items, on the block's words."""

    low: np.ndarray  # lower-cased bytes of the block
    words: Words
    begin: np.ndarray  # per window: its first word
    size: np.ndarray  # per window: number of words
    slot: np.ndarray  # per window: where its items begin in ``items``, and one past the last
    items: np.ndarray  # item ids as strings


@dataclass
class Index:
    """Windows addressed by their prefix shingle."""

    windows: Windows
    by_width: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]  # width -> sorted prefix hashes, slot starts, windows, offsets


def cut_windows(items: pa.Table, window: int) -> Windows:
    """Distinct windows of (item_id, text) rows; equal ones are one window with all its items."""
    raw, offsets = buffers(items.column("text"))
    words = split_words(raw, offsets, ALNUM)
    n = words.counts
    parts = []
    for size in np.unique(np.minimum(n[n > 0], window)).tolist():
        one, at = shingles(words, size)
        two, _ = shingles(words, size, _OTHER)
        whole = (n[words.text_of[at]] >= window) if size == window else (n[words.text_of[at]] == size)
        parts.append((np.full(int(whole.sum()), size), one[whole], two[whole], at[whole]))
    size, one, two, at = (np.concatenate(x) for x in zip(*parts, strict=True)) if parts else (np.zeros(0, dtype=np.int64),) * 4
    order = np.lexsort((at, two, one, size))
    size, one, two, at = size[order], one[order], two[order], at[order]
    new = np.ones(len(at), dtype=bool)
    new[1:] = (size[1:] != size[:-1]) | (one[1:] != one[:-1]) | (two[1:] != two[:-1])
    names = np.array(["null" if x is None else x for x in items.column("item_id").to_pylist()], dtype=object)
    return Windows(LOWER[raw], words, at[new], size[new], np.append(np.flatnonzero(new), len(at)), names[words.text_of[at]])


def _tokens(w: Windows, width: int) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(shingle width, windows that use it, hash of the shingle at every word of the block)."""
    for q in range(1, width + 1):
        use = np.flatnonzero(np.minimum(w.size, width) == q)
        if len(use):
            h, at = shingles(w.words, q)
            every = np.zeros(len(w.words.hashes), dtype=np.uint64)
            every[at] = h
            yield q, use, every


def vocabulary(w: Windows, width: int) -> dict[int, np.ndarray]:
    """Sorted distinct shingles of all windows, by width."""
    return {q: np.unique(every[spans(w.begin[use], w.size[use] - q + 1)]) for q, use, every in _tokens(w, width)}


def build_index(w: Windows, width: int, known: dict[int, np.ndarray], count: dict[int, np.ndarray]) -> Index:
    """Index of the windows by their rarest shingle; ``count`` goes with the shingles ``known``."""
    by_width = {}
    for q, use, every in _tokens(w, width):
        best = np.full(len(use), np.iinfo(np.int64).max)
        token, offset = np.zeros(len(use), dtype=np.uint64), np.zeros(len(use), dtype=np.int64)
        for k in range(int(w.size[use].max()) - q + 1):
            due = np.flatnonzero(w.size[use] - q >= k)
            h = every[w.begin[use[due]] + k]
            n = count[q][np.searchsorted(known[q], h)]
            rarer = (n < best[due]) | ((n == best[due]) & (h < token[due]))
            at = due[rarer]
            best[at], token[at], offset[at] = n[rarer], h[rarer], k
        order = np.argsort(token, kind="stable")
        distinct, start = np.unique(token[order], return_index=True)
        by_width[q] = (distinct, np.append(start, len(order)), use[order], offset[order])
    return Index(w, by_width)


def _meet(sorted_hashes: np.ndarray, h: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Positions in ``h`` of known hashes, and which."""
    slot = np.minimum(np.searchsorted(sorted_hashes, h), len(sorted_hashes) - 1)
    at = np.flatnonzero(sorted_hashes[slot] == h)
    return at, slot[at]


def _same_bytes(words: Words, low: np.ndarray, start: np.ndarray, w: Windows, win: np.ndarray) -> np.ndarray:
    """Whether the words from ``start`` on are those of the windows, byte by byte."""
    size = w.size[win]
    mine, theirs = spans(start, size), spans(w.begin[win], size)
    length = words.ends[mine] - words.starts[mine]
    same = length == w.words.ends[theirs] - w.words.starts[theirs]
    at = np.flatnonzero(same)
    length = length[at]
    unlike = low[spans(words.starts[mine[at]], length)] != w.low[spans(w.words.starts[theirs[at]], length)]
    same[np.repeat(at, length)[unlike]] = False
    return np.logical_and.reduceat(same, np.cumsum(size) - size) if len(size) else same


def occurrences(words: Words, low: np.ndarray, index: Index) -> tuple[np.ndarray, np.ndarray]:
    """(first word, window) of every occurrence of a window."""
    starts, which, w = [], [], index.windows
    for q, (tokens, slots, wins, offs) in index.by_width.items():
        h, at = shingles(words, q)
        if not len(h):
            continue
        hit, slot = _meet(tokens, h)
        fan = slots[slot + 1] - slots[slot]
        cuts = np.searchsorted(np.cumsum(fan), np.arange(SLICE, int(fan.sum()) + SLICE, SLICE))
        for lo, hi in zip(np.append(0, cuts), np.append(cuts, len(hit)), strict=True):
            if hi <= lo:
                continue
            entry = spans(slots[slot[lo:hi]], fan[lo:hi])
            start = np.repeat(at[hit[lo:hi]], fan[lo:hi]) - offs[entry]
            text = np.repeat(words.text_of[at[hit[lo:hi]]], fan[lo:hi])
            win = wins[entry]
            fits = (start >= words.first[text]) & (start + w.size[win] <= words.first[text + 1])
            start, win = start[fits], win[fits]
            for k in range(int(w.size[win].max(initial=0))):
                due = w.size[win] > k
                same = ~due
                same[due] = words.hashes[start[due] + k] == w.words.hashes[w.begin[win[due]] + k]
                start, win = start[same], win[same]
            same = _same_bytes(words, low, start, w, win)
            starts.append(start[same])
            which.append(win[same])
    if not starts:
        return np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    return np.concatenate(starts), np.concatenate(which)


def _counter(vocabulary):
    """Pass one: how often each benchmark shingle occurs in the corpus."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = {q: np.zeros(len(v), dtype=np.int64) for q, v in vocabulary.value.items()}
        for batch in batches:
            raw, offsets = buffers(batch.column("text"))
            for lo, hi in chunks(offsets):
                words = split_words(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], ALNUM)
                for q, v in vocabulary.value.items():
                    h, _ = shingles(words, q)
                    if len(h):
                        total[q] += np.bincount(_meet(v, h)[1], minlength=len(v))
        for q, v in vocabulary.value.items():
            seen = np.flatnonzero(total[q])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(seen), q)), pa.array(as_long(v[seen])), pa.array(total[q][seen])], ["width", "token", "n"])

    return run


@dataclass
class Marked:
    """Document rows with the names of the added columns: word count, hit words, item ids."""

    rows: DataFrame
    n_words: str
    hits: str
    items: str

    def contaminated(self):
        """At least 5 % of the words, and at least one, are hit."""
        n_hit = F.size(self.hits).cast("long")
        return (n_hit > 0) & (n_hit * 20 >= F.col(self.n_words))


def _marker(index, carried: list[str], text: str, n_words: str, hits: str, items: str):
    """Pass two: extend each document's hit words and items by those of one block."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            w = index.value.windows
            raw, offsets = buffers(batch.column(text))
            for lo, hi in chunks(offsets):
                own_bytes = raw[offsets[lo] : offsets[hi]]
                words = split_words(own_bytes, offsets[lo : hi + 1] - offsets[lo], ALNUM)
                start, win = occurrences(words, LOWER[own_bytes], index.value)
                order = np.lexsort((win, start))
                start, win = start[order], win[order]
                bound = np.searchsorted(start, words.first)
                part = batch.slice(lo, hi - lo)
                hit_words, ids = part.column(hits).to_pylist(), part.column(items).to_pylist()
                for i in np.flatnonzero(np.diff(bound)):
                    at, found = start[bound[i] : bound[i + 1]], win[bound[i] : bound[i + 1]]
                    places = np.unique(spans(at, w.size[found])) - words.first[i]
                    hit_words[i] = np.union1d(hit_words[i], places).astype(np.int64).tolist()
                    found = np.unique(found)
                    ids[i] = sorted({*ids[i], *w.items[spans(w.slot[found], w.slot[found + 1] - w.slot[found])]})
                yield pa.RecordBatch.from_arrays(
                    [*(part.column(c) for c in carried), pa.array(words.counts), pa.array(hit_words, pa.list_(pa.int64())), pa.array(ids, pa.list_(pa.string()))],
                    [*carried, n_words, hits, items],
                )

    return run


def mark(documents: DataFrame, benchmark: DataFrame, keep: list[str], window: int = 13, width: int = 3, block_bytes: int = 8 << 20) -> Marked:
    """Columns ``keep`` of every document row, with word count, hit word numbers and item ids."""
    spark = documents.sparkSession
    ship_package(spark)
    text, n_words, hits, items = own(keep, "text_", "n_words", "hit_words", "item_ids")
    state = documents.select(*keep, F.col("text").cast("string").alias(text), F.lit(0).cast("long").alias(n_words), F.array().cast("array<long>").alias(hits), F.array().cast("array<string>").alias(items))
    given = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text"))
    total = given.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-total // block_bytes))
    parts, scratch = given.withColumn("block", F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks))), Scratch(spark, "decontaminate")
    for b in range(blocks):
        found = cut_windows(parts.where(F.col("block") == b).select("item_id", "text").toArrow(), window)  # about block_bytes of text
        known = vocabulary(found, width)
        count = {q: np.zeros(len(v), dtype=np.int64) for q, v in known.items()}
        if known:
            sent = spark.sparkContext.broadcast(known)
            texts = documents.select(F.col("text").cast("string").alias("text"))
            counts = texts.mapInArrow(settled(_counter(sent)), "width long, token long, n long").groupBy("width", "token").agg(F.sum("n").alias("n")).toArrow()  # at most the shingles of one block
            widths, tokens, n = (counts.column(c).to_numpy() for c in ("width", "token", "n"))
            for q, v in known.items():
                mine = widths == q
                count[q][np.searchsorted(v, tokens[mine].view(np.uint64))] = n[mine]
            sent.destroy()
        index = spark.sparkContext.broadcast(build_index(found, width, known, count))
        last = b == blocks - 1
        carried = [*keep, *([] if last else [text])]
        fields = [f for f in state.schema.fields if f.name in (*carried, n_words, hits, items)]
        state = state.mapInArrow(settled(_marker(index, carried, text, n_words, hits, items)), T.StructType(fields))
        if not last:
            state = scratch.keep(state, "hits")
            index.destroy()
    return Marked(state, n_words, hits, items)


def contamination_report(documents: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """Per document row: hit words and item ids, counts, digest of the ids, and the verdict."""
    marked = mark(documents, benchmark, ["doc_id"], **options)
    return marked.rows.select(
        "doc_id",
        F.col(marked.n_words).alias("n_words"),
        F.size(marked.hits).cast("long").alias("n_hit"),
        F.size(marked.items).cast("long").alias("n_items"),
        F.sha2(F.array_join(marked.items, ","), 256).alias("items_sha256"),
        marked.contaminated().alias("contaminated"),
        F.col(marked.hits).alias("hit_words"),
        F.col(marked.items).alias("item_ids"),
    )


def remove_contaminated(documents: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The document rows that are not contaminated, with their columns."""
    marked = mark(documents, benchmark, documents.columns, **options)
    return marked.rows.where(~marked.contaminated()).select(*documents.columns)
