"""Near-duplicate embeddings by random-hyperplane signs in several tables.

Only vectors of one label and length are compared.  Equal vectors form one class with a
multiplicity; the smallest id stands for it.  In each table a class gets a bucket from the
signs of its products with random hyperplanes; classes in one bucket are compared by exact
cosine in double precision.  The number of bits follows the logarithm of the number of
classes, the number of tables is what gives a pair at the threshold the wanted recall.

Large buckets are cut into blocks, and every pair of blocks is one piece of work, so no task
holds a whole bucket.  A pair of classes is counted in the first table in which it meets, by
comparing codes, so pairs are never written out: a piece of work returns link counts per
class and a star of edges per local component.  Components are then joined across pieces.

Defined results: vectors without a label, null, zero, or with a null or non-finite component
link with nothing; repeated rows are vectors of their own (rows with one id share their
component); an empty table gives an empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closure_engine.shipping import ship_package

from .textkit import settled

from .components import components
from .store import Scratch

BLOCK = 1024
PER_BUCKET = 256


def plan_tables(classes: int, threshold: float, recall: float) -> tuple[int, int]:
    """(bits, tables) for so many vectors."""
    bits = min(40, max(4, math.ceil(math.log2(max(1, classes) / PER_BUCKET))))
    agree = (1 - math.acos(threshold) / math.pi) ** bits
    return bits, max(2, math.ceil(math.log(1 - recall) / math.log(1 - agree)))


def _coder(bits: int, tables: int, seed: int):
    """Arrow function: the code of every vector in every table."""
    planes: dict[int, np.ndarray] = {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        power = 1 << np.arange(bits, dtype=np.int64)
        for batch in batches:
            size = np.array([len(v) for v in batch.column("vector").to_pylist()], dtype=np.int64)
            codes = np.zeros((len(size), tables), dtype=np.int64)
            flat = batch.column("vector").flatten().to_numpy(zero_copy_only=False).astype(np.float64)
            begin = np.cumsum(size) - size
            for dim in np.unique(size):
                if dim not in planes:
                    planes[dim] = np.random.Generator(np.random.PCG64([seed, dim])).standard_normal((dim, tables * bits))
                at = np.flatnonzero(size == dim)
                signs = flat[begin[at][:, None] + np.arange(dim)[None, :]] @ planes[dim] > 0
                codes[at] = signs.reshape(len(at), tables, bits) @ power
            ends = np.arange(0, codes.size + 1, tables)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(codes.ravel()))], [*batch.schema.names, "codes"])

    return run


def _compare(x, y, same: bool, table: int, threshold: float):
    """(ids, link counts, local roots) of two blocks of (ids, multiplicities, unit vectors, codes)."""
    (xi, xn, xv, xc), (yi, yn, yv, yc) = x, y
    near = xv @ yv.T >= threshold
    if same:
        near &= ~np.eye(len(xi), dtype=bool)
    if not near.any():
        return None
    a, b = np.nonzero(near)
    linked = near.copy()
    for t in range(table):  # counted before, in a table in which they also meet
        met = xc[a, t] == yc[b, t]
        near[a[met], b[met]] = False
    count_x, count_y = near @ yn, (near.T @ xn if not same else None)
    if same:
        count_x = near @ xn
    lx, ly = xi.copy(), yi.copy()
    far = np.iinfo(np.int64).max
    while True:
        new_x = np.minimum(lx, np.where(linked, ly[None, :], far).min(axis=1))
        new_y = np.minimum(ly, np.where(linked, new_x[:, None], far).min(axis=0))
        if same:
            new_x = new_y = np.minimum(new_x, new_y)
        if (new_x == lx).all() and (new_y == ly).all():
            break
        lx, ly = new_x, new_y
    if same:
        keep = linked.any(axis=1)
        return xi[keep], count_x[keep], lx[keep]
    kx, ky = linked.any(axis=1), linked.any(axis=0)
    return np.concatenate([xi[kx], yi[ky]]), np.concatenate([count_x[kx], count_y[ky]]), np.concatenate([lx[kx], ly[ky]])


def _worker(threshold: float):
    """Arrow function over rows sorted by piece of work; each piece is held alone."""

    def side(rows: list[pa.RecordBatch], second: bool):
        t = pa.Table.from_batches(rows)
        t = t.filter(pa.compute.equal(t.column("side"), 1 if second else 0))
        v = np.array(t.column("vector").combine_chunks().flatten().to_numpy(zero_copy_only=False), dtype=np.float64).reshape(t.num_rows, -1)
        with np.errstate(all="ignore"):
            v = v / np.abs(v).max(axis=1, keepdims=True)
            v /= np.sqrt((v * v).sum(axis=1, keepdims=True))
        c = t.column("codes").combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(t.num_rows, -1)
        return t.column("head").to_numpy(), t.column("n").to_numpy(), v, c

    def piece(rows: list[pa.RecordBatch]):
        first = rows[0].slice(0, 1).to_pylist()[0]
        if first["i"] == first["j"]:
            if sum(r.num_rows for r in rows) < 2:
                return None
            x = side(rows, False)
            return _compare(x, x, True, first["t"], threshold)
        if len({s for r in rows for s in r.column("side").unique().to_pylist()}) < 2:
            return None
        return _compare(side(rows, False), side(rows, True), False, first["t"], threshold)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        last = None

        def out(rows):
            if rows and (found := piece(rows)):
                ids, counts, roots = found
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(counts.astype(np.int64)), pa.array(roots)], ["head", "links", "root"])

        for batch in batches:
            key = np.stack([batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("label", "dim", "t", "code", "i", "j")], axis=1)
            cuts = [0, *(np.flatnonzero((key[1:] != key[:-1]).any(axis=1)) + 1).tolist(), len(key)]
            for lo, hi in zip(cuts, cuts[1:], strict=False):
                if hi == lo:
                    continue
                this = tuple(key[lo])
                if this != last:
                    yield from out(held)
                    held, last = [], this
                held.append(batch.slice(lo, hi - lo))
        yield from out(held)

    return run


def embedding_components(embeddings: DataFrame, threshold: float = 0.93, recall: float = 0.98, seed: int = 11) -> DataFrame:
    """(vec_id, n_links, component_id, kept) per row of ``embeddings(vec_id, embedding, label)``."""
    spark = embeddings.sparkSession
    ship_package(spark)
    scratch = Scratch(spark, "vectors")
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("vector"), F.col("label").cast("long").alias("label"))
    finite = lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))
    usable = F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & F.forall("vector", finite) & F.exists("vector", lambda x: x != 0), F.lit(False))
    marked = rows.withColumn("usable", usable).withColumn("mark", F.when(F.col("usable"), F.md5(F.to_json(F.struct("vector")).cast("binary"))))
    classes = scratch.keep(marked.where("usable").groupBy("label", "mark").agg(F.min("vec_id").alias("head"), F.count("*").alias("n"), F.first("vector").alias("vector")), "classes")
    bits, tables = plan_tables(classes.count(), threshold, recall)
    coded = classes.select("head", "n", "label", F.size("vector").alias("dim"), F.col("vector").cast("array<double>").alias("vector"))
    coded = coded.mapInArrow(settled(_coder(bits, tables, seed)), "head long, n long, label long, dim int, vector array<double>, codes array<long>")
    coded = scratch.keep(coded, "coded")
    spread = coded.select("head", F.posexplode("codes").alias("t", "code"), "label", "dim")
    bucket = ["label", "dim", "t", "code"]
    sizes = scratch.keep(spread.groupBy(bucket).agg(F.count("*").alias("m")).where("m > 1").select(*bucket, F.ceil(F.col("m") / BLOCK).cast("int").alias("blocks")), "sizes")
    full = coded.select("*", F.posexplode("codes").alias("t", "code")).join(sizes, bucket)
    own = F.pmod(F.xxhash64("head"), F.col("blocks")).cast("int")
    pairs = F.expr("transform(sequence(0, blocks - 1), o -> struct(least(o, own) as i, greatest(o, own) as j, if(own <= o, 0, 1) as side))")
    pieces = full.withColumn("own", own).withColumn("p", F.explode(pairs)).select(*bucket, "p.i", "p.j", "p.side", "head", "n", "vector", "codes")
    key = [*bucket, "i", "j"]
    found = pieces.repartition(*key).sortWithinPartitions(*key).mapInArrow(settled(_worker(threshold)), "head long, links long, root long")
    found = scratch.keep(found, "found")
    links = found.groupBy("head").agg(F.sum("links").alias("links"))
    placed = components(found.select(F.col("head").alias("a"), F.col("root").alias("b")), scratch)
    heads = classes.join(links, "head", "left").join(placed.withColumnRenamed("node", "head"), "head", "left")
    heads = heads.select("label", "mark", "head", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("component", "head").alias("component_id"))
    out = marked.select("vec_id", "label", "mark").join(heads, ["label", "mark"], "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.coalesce("component_id", "vec_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))
