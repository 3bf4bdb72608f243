"""N-gram Jaccard join by parity sketches.

A document is the set of its distinct word shingles (shorter documents: the whole
sequence as one).  Two documents link when ``den * |A & B| >= num * |A | B|``.

*Sketch.*  Every shingle hash flips one bit of a long sketch that is cut into
segments; two sketches differ in at most as many bits as the sets differ in elements.
A pair that links differs in at most ``(|A| + |B|) * (den - num) / (den + num)``
elements, so among one more segments at least one is equal (pigeonhole).  The segments
are sparse, so each is carried as a linear 64-bit fingerprint (XOR of a random word per
flipped bit); folded sketches are kept in full for Hamming filters, 256 bits beside the
segments and 2048 bits before whole sets are compared.

*Size bands.*  The number of segments follows the band of the larger set.  A document
emits its segments in the layout of its own band and, where a larger partner may lie in
the next band, in that one too.

*Empty segments* would be shared by chance.  A document with enough non-empty segments
leaves the empty ones out: differing non-empty segments each cost an element, so one of
its non-empty segments must be equal.  Without enough of them it emits all.

*Hot buckets.*  Equal sets are one class, with the smallest id as representative.  The
ends of the few keys that hold a notable share of all rows are found by partial
aggregation, and their rows are dealt by document; all others share a window.  A
bucket of representatives is first joined as two stars, to its smallest and its largest
member.  Links found make components; only buckets that still hold several components
are joined in full, and only across components, under size and Hamming bounds.  No
link between different components is lost, and a group of near copies costs a linear
number of pairs.

Verification compares whole sets of 64-bit shingle hashes.

Defined results: null, empty or wordless texts have an empty set, link with nothing and
form their own component; rows with the same id and equal text give equal rows; rows
that share an id with different texts are one node (their links are united); null ids
link with nothing.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from closure_engine.shipping import ship_package

from . import bits
from .components import components
from .store import Scratch
from .textkit import NONSPACE, as_long, buffers, chunks, mix, settled, shingles, split_words

SIGNATURE = "doc_id long, n_shingles long, d1 long, d2 long, s0 long, s1 long, s2 long, s3 long, segments array<long>"
_TO_SEGMENT = np.uint64(0xA0761D6478BD642F)
_TO_WORD = np.uint64(0xE7037ED1A0B428DB)
_TO_WIDE = np.uint64(0x8EBC6AF09C88C6E3)
WIDE_WORDS = 32
CELLS = 1 << 14
#: keys with at most so many rows are never worth splitting
FREQUENT = 256


class Layout:
    """Size bands and segment counts for the threshold num / den."""

    def __init__(self, num: int, den: int, largest: int = 1 << 34):
        if not 0 < num < den:
            raise ValueError("the threshold must lie between 0 and 1")
        self.num, self.den = num, den
        edges, ratio = [1], (den / num) ** 2
        while edges[-1] <= largest:
            edges.append(max(edges[-1] + 1, math.ceil(edges[-1] * ratio)))
        self.edges = np.array(edges, dtype=np.int64)
        self.segments = np.array([self._segments(a, self.apart(2 * (b - 1)) + 1) for a, b in zip(edges, edges[1:], strict=False)] + [1], dtype=np.int64)

    def apart(self, both):
        """Most elements by which linked sets with ``both`` elements in sum differ."""
        return both * (self.den - self.num) // (self.den + self.num)

    @staticmethod
    def _segments(least: int, needed: int) -> int:
        """Enough segments for ``needed`` non-empty ones with ``least`` elements, if that can be."""
        m = needed
        while m < needed * 1.25 and m * (1 - math.exp(-least / m)) < needed + 2 * math.sqrt(m * math.exp(-least / m)):
            m += max(1, needed // 200)
        return m

    def band(self, n: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.edges, n, side="right") - 1

    def emits(self, n: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
        """(documents, band, most differing elements) for the own band, then the next."""
        at = np.flatnonzero(n > 0)
        own = self.band(n[at])
        top = np.minimum(self.edges[own + 1] - 1, n[at] * self.den // self.num)
        out = [(at, own, self.apart(n[at] + top))]
        up = n[at] * self.den >= self.num * self.edges[own + 1]
        out.append((at[up], own[up] + 1, self.apart(n[at][up] + n[at][up] * self.den // self.num)))
        return [(d[a > 0], b[a > 0], a[a > 0]) for d, b, a in out]  # with none apart only equal sets link


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of the distinct shingles of each text, ordered by both."""
    words = split_words(raw, offsets, NONSPACE)
    h, at = shingles(words, width)
    text = words.text_of[at] if len(at) else at
    for q in range(1, width):  # short texts: the whole sequence
        few = np.flatnonzero(words.counts == q)
        if len(few):
            hq, aq = shingles(words, q)
            own = np.isin(words.text_of[aq], few)
            h, text = np.concatenate([h, hq[own] + np.uint64(q)]), np.concatenate([text, words.text_of[aq][own]])
    order = np.lexsort((h, text))
    h, text = h[order], text[order]
    new = np.ones(len(h), dtype=bool)
    new[1:] = (h[1:] != h[:-1]) | (text[1:] != text[:-1])
    return text[new], h[new]


def _signatures(width: int, layout: Layout):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = buffers(batch.column("text"))
            for lo, hi in chunks(offsets):
                rows = hi - lo
                text, h = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                n = np.bincount(text, minlength=rows)
                first = np.cumsum(n) - n
                place, word = mix(h ^ _TO_SEGMENT), mix(h ^ _TO_WORD)
                d1, d2, sketch = (np.zeros(k * rows, dtype=np.uint64) for k in (1, 1, 4))
                np.add.at(d1, text, word)
                np.bitwise_xor.at(d2, text, mix(place))
                np.bitwise_xor.at(sketch, text * 4 + (place & np.uint64(3)).astype(np.int64), np.uint64(1) << ((place >> np.uint64(2)) & np.uint64(63)))
                keys, owner = [], []
                for docs, band, apart in layout.emits(n):
                    m = layout.segments[band]
                    base = np.cumsum(m) - m
                    size = n[docs]
                    pick = np.repeat(first[docs] - (np.cumsum(size) - size), size) + np.arange(int(size.sum()))
                    which = np.repeat(np.arange(len(docs)), size)
                    cell = base[which] + ((place[pick] >> np.uint64(32)) * m[which].astype(np.uint64) >> np.uint64(32)).astype(np.int64)
                    value, full = np.zeros(int(m.sum()), dtype=np.uint64), np.zeros(int(m.sum()), dtype=bool)
                    np.bitwise_xor.at(value, cell, word[pick])
                    full[cell] = True
                    of = np.repeat(np.arange(len(docs)), m)
                    enough = np.bincount(of[full], minlength=len(docs)) > apart
                    number = (np.arange(len(value)) - base[of]).astype(np.uint64) + (band[of].astype(np.uint64) << np.uint64(40))
                    out = full | ~enough[of]
                    keys.append(mix(value ^ mix(number))[out])
                    owner.append(docs[of[out]])
                owner, keys = np.concatenate(owner), np.concatenate(keys)
                keys = keys[np.argsort(owner, kind="stable")]
                ends = np.append(0, np.cumsum(np.bincount(owner, minlength=rows)))
                sketch = as_long(sketch).reshape(rows, 4)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(lo, rows), pa.array(n), pa.array(as_long(d1)), pa.array(as_long(d2)), *(pa.array(np.ascontiguousarray(sketch[:, k])) for k in range(4)), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(as_long(keys)))],
                    ["doc_id", "n_shingles", "d1", "d2", "s0", "s1", "s2", "s3", "segments"],
                )

    return run


def _sets(width: int, wanted):
    """Arrow function: the shingle sets of the texts that may be needed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(pa.compute.is_valid(batch.column("doc_id")))
            batch = batch.filter(pa.array(bits.hit(wanted.value, bits.id_cell(batch.column("doc_id").to_numpy(zero_copy_only=False)))))
            raw, offsets = buffers(batch.column("text"))
            for lo, hi in chunks(offsets):
                rows = hi - lo
                text, h = shingle_sets(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo], width)
                n = np.bincount(text, minlength=rows)
                place, wide = mix(h ^ _TO_WIDE), np.zeros(rows * WIDE_WORDS, dtype=np.uint64)
                np.bitwise_xor.at(wide, text * WIDE_WORDS + (place & np.uint64(WIDE_WORDS - 1)).astype(np.int64), np.uint64(1) << (place >> np.uint64(58)))
                lists = lambda ends, values: pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(as_long(values)))
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(lo, rows), pa.array(n), lists(np.arange(0, len(wide) + 1, WIDE_WORDS), wide), lists(np.append(0, np.cumsum(n)), h)],
                    ["doc_id", "n", "sketch", "shingles"],
                )

    return run


class ParityJoin:
    """One run of the join over ``documents(doc_id, text)``."""

    def __init__(self, documents: DataFrame, width: int = 5, num: int = 80, den: int = 100):
        self.documents = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
        self.width, self.layout = width, Layout(num, den)
        ship_package(documents.sparkSession)
        self.scratch = Scratch(documents.sparkSession, "parity")

    def _pair_filter(self, a: str, b: str):
        """Size and Hamming bounds for two aliased nodes."""
        num, den = self.layout.num, self.layout.den
        na, nb = F.col(f"{a}.n_shingles"), F.col(f"{b}.n_shingles")
        apart = sum((F.bit_count(F.col(f"{a}.s{k}").bitwiseXOR(F.col(f"{b}.s{k}"))) for k in range(1, 4)), F.bit_count(F.col(f"{a}.s0").bitwiseXOR(F.col(f"{b}.s0"))))
        return (na * den >= nb * num) & (nb * den >= na * num) & (apart * (den + num) <= (na + nb) * (den - num))

    def _verify(self, pairs: DataFrame) -> DataFrame:
        """The candidate pairs (a, b) whose sets reach the threshold, as a table; pairs of repeated ids may repeat."""
        needed = self.scratch.keep(pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), "needed")
        sets = self.documents.mapInArrow(settled(_sets(self.width, bits.tables(needed, bits.ID_CELL)[0])), "doc_id long, n long, sketch array<long>, shingles array<long>")
        sets = self.scratch.keep(sets.join(needed, "doc_id", "left_semi"), "sets")
        self.scratch.release()
        num, den = self.layout.num, self.layout.den
        one = sets.select(F.col("doc_id").alias("a"), F.col("n").alias("na"), F.col("sketch").alias("sa"))
        two = sets.select(F.col("doc_id").alias("b"), F.col("n").alias("nb"), F.col("sketch").alias("sb"))
        apart = F.aggregate(F.zip_with("sa", "sb", lambda p, q: F.bit_count(p.bitwiseXOR(q))), F.lit(0), lambda t, x: t + x)
        close = pairs.join(one, "a").join(two, "b").where(apart * (den + num) <= (F.col("na") + F.col("nb")) * (den - num)).select("a", "b")
        # distinct on what was written: behind the join it would keep a hub's rows in one task
        close = self.scratch.keep(close, "close")
        pairs = close.distinct()
        left = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("x"))
        right = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("y"))
        common = F.size(F.array_intersect("x", "y"))
        reached = (
            pairs.join(left, "a")
            .join(right, "b")
            .select("a", "b", common.alias("common"), (F.size("x") + F.size("y") - common).alias("united"))
            .where(F.col("common") * self.layout.den >= F.col("united") * self.layout.num)
            .select("a", "b")
        )
        linked = self.scratch.keep(reached, "linked")
        self.scratch.drop(needed, sets, close)
        self.scratch.release()
        return linked

    def classes(self) -> tuple[DataFrame, DataFrame]:
        """(all signatures, smallest id of each class of equal sets).

        The segments would take about the space of the texts, and their exchange takes it again.
        So they are not stored but made anew by every reader; ``self.nodes`` has the rest as a table.
        """
        every = self.documents.mapInArrow(settled(_signatures(self.width, self.layout)), SIGNATURE)
        self.nodes = self.scratch.keep(every.drop("segments"), "nodes")
        heads = self.scratch.keep(self.nodes.where("n_shingles > 0 and doc_id is not null").groupBy("d1", "d2").agg(F.min("doc_id").alias("head")), "heads")
        return every, heads

    def _frequent(self, every: DataFrame, heads: DataFrame) -> DataFrame:
        """(key, low, high) of the keys that hold over ``4 / CELLS`` of all rows.

        So they are fewer than ``CELLS / 4`` at any size of the input, which bounds the broadcast.
        Counts by cell tell where such keys can be; only those cells are counted by key.
        """
        usable = every.where("n_shingles > 0 and doc_id is not null").select("doc_id", F.explode("segments").alias("key"))
        usable = usable.withColumn("cell", F.pmod(F.xxhash64("key"), F.lit(CELLS)))
        cells, seen = self.scratch.keep_counted(usable.groupBy("cell").agg(F.count("*").alias("n")), "cells", total=F.sum("n"))
        least = max(FREQUENT, 4 * seen["total"] // CELLS)
        rows = usable.join(F.broadcast(cells.where(F.col("n") > least).select("cell")), "cell", "left_semi")
        rows = rows.join(heads.select(F.col("head").alias("doc_id")), "doc_id", "left_semi")
        ends = rows.groupBy("key").agg(F.count("*").alias("n"), F.min("doc_id").alias("low"), F.max("doc_id").alias("high"))
        return self.scratch.keep(ends.where(F.col("n") > least).select("key", "low", "high"), "frequent")

    def run(self) -> tuple[DataFrame, DataFrame]:
        """(doc_id, n_shingles, head, component_id) per document row; links (a, b) between heads.

        The links are enough to connect each component, not all links inside it.
        """
        keep = self.scratch.keep
        self.scratch.release()  # what the caller's own exchanges have left
        signatures, heads = self.classes()
        every = self.nodes
        nodes = ["doc_id", "n_shingles", "s0", "s1", "s2", "s3"]
        emitted = signatures.join(heads.select(F.col("head").alias("doc_id")), "doc_id", "left_semi").select("doc_id", F.explode("segments").alias("key"))
        frequent = F.broadcast(self._frequent(signatures, heads))
        # one exchange of all keys; a second one, for a join with aggregated ends, would double the disk
        part = F.when(F.col("often"), F.pmod(F.xxhash64("doc_id"), F.lit(CELLS))).otherwise(0).cast("int")
        dealt = emitted.join(frequent.select("key", F.lit(True).alias("often")), "key", "left").select("key", "doc_id", part.alias("part"))
        same = Window.partitionBy("key", "part")
        ends = dealt.select("key", "doc_id", F.min("doc_id").over(same).alias("first"), F.max("doc_id").over(same).alias("last")).join(frequent, "key", "left")
        shared = keep(ends.select("key", "doc_id", F.coalesce("low", "first").alias("low"), F.coalesce("high", "last").alias("high")).where("low < high"), "shared")
        self.scratch.release()
        stars = shared.select(F.col("low").alias("a"), F.col("doc_id").alias("b")).unionByName(shared.select(F.col("doc_id").alias("a"), F.col("high").alias("b"))).where("a < b").distinct()
        members = keep(every.join(heads.select(F.col("head").alias("doc_id")), "doc_id", "left_semi").join(shared.select("doc_id").distinct(), "doc_id", "left_semi").select(*nodes).distinct(), "members")
        first = keep(self._bounded(stars, members), "stars")
        self.scratch.release()
        linked = self._verify(first)
        found = components(linked, self.scratch)
        placed = shared.select("key", "doc_id").join(found.withColumnRenamed("node", "doc_id"), "doc_id", "left").withColumn("component", F.coalesce("component", "doc_id"))
        several = placed.groupBy("key").agg(F.min("component").alias("one"), F.max("component").alias("other")).where("one < other").select("key")
        open_ = keep(placed.select("key", "doc_id", "component").join(several, "key").join(members, "doc_id"), "open")
        across = open_.alias("p").join(open_.alias("q"), (F.col("p.key") == F.col("q.key")) & (F.col("p.component") < F.col("q.component")) & self._pair_filter("p", "q"))
        pairs = across.select(F.least("p.doc_id", "q.doc_id").alias("a"), F.greatest("p.doc_id", "q.doc_id").alias("b")).distinct().join(first, ["a", "b"], "left_anti")
        pairs = keep(pairs, "across")
        if pairs.limit(1).count():
            linked = keep(linked.unionByName(self._verify(pairs)), "linked")
            found = components(linked, self.scratch)
        self.scratch.drop(shared, members, first, open_, pairs)
        self.scratch.release()
        place = found.select(F.col("node").alias("head"), "component")
        rows = (
            every.select("doc_id", "n_shingles", "d1", "d2")
            .join(heads, ["d1", "d2"], "left")
            .join(place, "head", "left")
            .select("doc_id", "n_shingles", *(F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), c).alias(n) for c, n in ((F.col("head"), "head"), (F.coalesce("component", "head"), "component"))))
            .select("doc_id", "n_shingles", F.coalesce("head", "doc_id").alias("head"), F.coalesce("component", "doc_id").alias("component_id"))
        )
        return rows, linked.distinct()

    def _bounded(self, pairs: DataFrame, members: DataFrame) -> DataFrame:
        """The pairs within the bounds; those of ids with several texts may repeat."""
        left = members.select(*(F.col(c).alias(c) for c in members.columns)).alias("p")
        right = members.alias("q")
        return pairs.join(left, F.col("a") == F.col("p.doc_id")).join(right, F.col("b") == F.col("q.doc_id")).where(self._pair_filter("p", "q")).select("a", "b")


def jaccard_components(documents: DataFrame, width: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """(doc_id, n_shingles, head, component_id) per document row."""
    return ParityJoin(documents, width, num, den).run()[0]


def keep_one_per_group(documents: DataFrame, width: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """Document rows that are the smallest id of their component, all columns kept; rows without words stay."""
    found = jaccard_components(documents, width, num, den)
    rest = found.where("doc_id <> component_id").select("doc_id").distinct()
    return documents.join(rest, "doc_id", "left_anti").select(*documents.columns)
