"""Sharding by best-fit-decreasing bin packing of indivisible groups.

Groups (rows with equal text) are sorted by size and each enters the bin with the tightest
remaining capacity that still takes it; the bins stand in a balanced search tree ordered by
remaining capacity.  For a fixed number of shards the smallest capacity is searched with
which the packing needs no more bins, which makes shards nearly equal.

At scale only a bounded number of items is packed: a group of at least 1 / ``GRAIN`` of a
shard is an item of its own (at most shards * GRAIN of them); smaller groups are hashed into
crates of that size, and a crate is one item.  Groups stay whole.  Only item sizes reach
the driver, and the item-to-shard table is the only one broadcast.

Slots are numbered without gaps in two levels: rows of a shard fall into sub-buckets by a
hash of the id, and sub-bucket counts give each its first slot, so no task sorts a shard.

Defined results: null and empty text form one group; null ids are allowed; repeated rows each
get a slot; an empty table gives an empty result.
"""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import Scratch

GRAIN = 512
ROWS_PER_BUCKET = 20_000


class BinTree:
    """Treap of (remaining capacity, bin)."""

    def __init__(self):
        self.root = None
        self.draw = random.Random(7).random

    def _split(self, node, key):
        """(nodes below key, the others)"""
        if node is None:
            return None, None
        if node[0] < key:
            a, b = self._split(node[3], key)
            node[3] = a
            return node, b
        a, b = self._split(node[2], key)
        node[2] = b
        return a, node

    def _join(self, a, b):
        if a is None or b is None:
            return a or b
        if a[1] > b[1]:
            a[3] = self._join(a[3], b)
            return a
        b[2] = self._join(a, b[2])
        return b

    def put(self, remaining: int, number: int) -> None:
        below, above = self._split(self.root, (remaining, number))
        self.root = self._join(self._join(below, [(remaining, number), self.draw(), None, None]), above)

    def take_tightest(self, size: int) -> tuple[int, int] | None:
        """Remove and return the bin with the least remaining capacity of at least ``size``."""
        below, above = self._split(self.root, (size, -1))
        if above is None:
            self.root = below
            return None
        node = above
        while node[2] is not None:
            node = node[2]
        best = node[0]
        _, rest = self._split(above, (best[0], best[1] + 1))
        self.root = self._join(below, rest)
        return best


def best_fit_decreasing(sizes: list[int], capacity: int) -> list[int]:
    """Bin of every item; bins are numbered as they are opened, with as few as the rule needs."""
    if sizes and max(sizes) > capacity:
        raise ValueError("an item exceeds the capacity")
    tree, bins, placed = BinTree(), 0, [0] * len(sizes)
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        found = tree.take_tightest(sizes[i])
        if found is None:
            found, bins = (capacity, bins), bins + 1
        placed[i] = found[1]
        tree.put(found[0] - sizes[i], found[1])
    return placed


def pack_into(sizes: list[int], shards: int) -> list[int]:
    """Bins 0..shards-1 by the smallest capacity found with which best-fit-decreasing needs no more.

    An item of more than an equal share takes a bin of its own, so that it does not set the
    capacity of the others.
    """
    if not sizes:
        return []
    order = sorted(range(len(sizes)), key=lambda i: (-sizes[i], i))
    rest, alone = sum(sizes), 0
    while alone < shards - 1 and sizes[order[alone]] * (shards - alone) > rest:
        rest -= sizes[order[alone]]
        alone += 1
        if alone == len(sizes):
            break
    if alone:
        placed = dict(zip(order[:alone], range(alone), strict=True))
        others = order[alone:]
        placed.update(zip(others, (alone + b for b in pack_into([sizes[i] for i in others], shards - alone)), strict=True))
        return [placed[i] for i in range(len(sizes))]
    low = max(max(sizes), -(-sum(sizes) // shards))
    fit = lambda c: best_fit_decreasing(sizes, c)
    placed = fit(low)
    if max(placed) < shards:
        return placed
    step, high = max(1, low >> 14), low
    while max(placed) >= shards:
        low, high = high, high + step
        step *= 2
        placed = fit(high)
    while high - low > max(1, high >> 14):
        middle = (low + high) // 2
        tried = fit(middle)
        if max(tried) < shards:
            high, placed = middle, tried
        else:
            low = middle
    return placed


def shard_documents(documents: DataFrame, shards: int = 16) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot) per document row."""
    spark = documents.sparkSession
    scratch = Scratch(spark, "shards")
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    rows = scratch.keep(
        documents.select(F.col("doc_id").cast("long").alias("doc_id"), (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.md5(text.cast("binary")).alias("mark")), "rows"
    )
    groups = scratch.keep(rows.groupBy("mark").agg(F.sum("size").alias("bytes"), F.count("*").alias("n")), "groups")
    total, n_rows = groups.agg(F.sum("bytes"), F.sum("n")).first()
    if not total:
        return rows.select("doc_id", "size", "text_crc32", F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"))
    unit = max(1, total // (shards * GRAIN))
    small = groups.where(F.col("bytes") < unit).agg(F.sum("bytes")).first()[0] or 0
    crates = max(1, -(-small // unit))
    item = F.when(F.col("bytes") >= unit, F.col("mark")).otherwise(F.concat(F.lit("c"), F.pmod(F.xxhash64("mark"), F.lit(crates)).cast("string")))
    tagged = groups.select("mark", "bytes", item.alias("item"))
    sizes = tagged.groupBy("item").agg(F.sum("bytes").alias("bytes")).orderBy("item").collect()  # at most 2 * shards * GRAIN rows
    placed = spark.createDataFrame(list(zip((r.item for r in sizes), pack_into([r.bytes for r in sizes], shards), strict=True)), "item string, shard int")
    where = tagged.join(F.broadcast(placed), "item").select("mark", "shard")
    buckets = max(1, -(-n_rows // (shards * ROWS_PER_BUCKET)))
    put = rows.join(where, "mark").withColumn("bucket", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(buckets)))
    put = scratch.keep(put, "put")
    before = Window.partitionBy("shard").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    offsets = put.groupBy("shard", "bucket").agg(F.count("*").alias("n")).select("shard", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("offset"))
    inside = Window.partitionBy("shard", "bucket").orderBy("doc_id", "text_crc32")
    return put.withColumn("place", F.row_number().over(inside)).join(offsets, ["shard", "bucket"]).select("doc_id", "size", "text_crc32", "shard", (F.col("offset") + F.col("place") - 1).cast("long").alias("slot"))


def write_shards(documents: DataFrame, path: str, shards: int = 16) -> None:
    """Write whole rows below ``path``/shard=k in slot order within each file."""
    at = shard_documents(documents.select("doc_id", "text"), shards).select(F.col("doc_id").alias("__id"), F.col("text_crc32").alias("__crc"), "shard", "slot").dropDuplicates(["__id", "__crc"])
    crc = F.crc32(F.coalesce(F.col("text"), F.lit("")).cast("binary"))
    joined = documents.join(at, documents["doc_id"].eqNullSafe(at["__id"]) & (crc == at["__crc"])).drop("__id", "__crc")
    joined.repartition("shard", F.expr("slot div 100000")).sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)
