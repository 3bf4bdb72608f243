"""Readers, writers and blocks."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

EDGE = "src bigint, dst bigint"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Table ``name`` of a folder of Parquet tables."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def facts(spark: SparkSession, rows: Iterable[tuple], schema: str = EDGE) -> DataFrame:
    """Ground facts given in the program."""
    return spark.createDataFrame(list(rows), schema)


def read_facts(spark: SparkSession, path: str, kind: str = "csv", schema: str = EDGE) -> DataFrame:
    """Facts from CSV (no header) or JSON lines; rows with a null endpoint are no facts."""
    return spark.read.schema(schema).format(kind).load(path).dropna().distinct()


def numbered(df: DataFrame, order: list, spread: int, bucket, into: str = "row_no") -> DataFrame:
    """``df`` with gapless row numbers from 1 by ``order``.

    ``bucket`` must not decrease along ``order`` and takes about ``spread`` values.  Rows are
    numbered inside their bucket and shifted by the sizes of the buckets before, so no task
    sorts the whole table.
    """
    tagged = df.withColumn("__bucket", bucket)
    before = Window.orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)  # over bucket totals only
    sizes = tagged.groupBy("__bucket").agg(F.count("*").alias("__n"))
    shift = sizes.select("__bucket", F.coalesce(F.sum("__n").over(before), F.lit(0)).alias("__shift"))
    inside = Window.partitionBy("__bucket").orderBy(*order)
    return tagged.withColumn("__place", F.row_number().over(inside)).join(shift, "__bucket").withColumn(into, F.col("__place") + F.col("__shift")).drop("__bucket", "__place", "__shift", "__n")


def running(df: DataFrame, order: str, values: dict[str, Column], width: int = 1 << 16) -> DataFrame:
    """``df`` with running totals of ``values`` along the integer column ``order``, one row each.

    Rows are added up inside ranges of ``width`` and shifted by the totals of the ranges before, so a
    task holds one range and the window without a key runs over range totals only.
    """
    tagged = df.withColumn("__range", F.floor(F.col(order) / width))
    before = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    totals = tagged.groupBy("__range").agg(*(F.sum(v).alias(f"__t_{k}") for k, v in values.items()))
    shift = totals.select("__range", *(F.coalesce(F.sum(f"__t_{k}").over(before), F.lit(0)).alias(f"__s_{k}") for k in values))
    inside = Window.partitionBy("__range").orderBy(order).rowsBetween(Window.unboundedPreceding, 0)
    added = tagged.withColumns({f"__i_{k}": F.sum(v).over(inside) for k, v in values.items()}).join(shift, "__range")
    return added.select(*df.columns, *((F.col(f"__i_{k}") + F.col(f"__s_{k}")).alias(k) for k in values))


#: rows that one task numbers
RUN_ROWS = 1_000_000


def to_blocks(edges: DataFrame, rows: int, key: str = "src", spread: int | None = None) -> DataFrame:
    """(src, dst, block_no): blocks of ``rows`` edges in a scrambled order of ``key``.

    The multiplicative scramble breaks the tie between key order and chain order, so that
    keys are spread evenly over blocks.  ``spread``, the number of ranges sorted side by side,
    follows the number of edges.
    """
    spread = spread or max(64, -(-edges.count() // RUN_ROWS))
    other = "dst" if key == "src" else "src"
    scrambled = (F.col(key) * F.lit(2654435761)) % F.lit(4294967296)
    mixed = edges.withColumn("__mix", scrambled)
    out = numbered(mixed, ["__mix", key, other], spread, F.floor(F.col("__mix") / F.lit(4294967296 // spread + 1)))
    return out.select("src", "dst", (F.floor((F.col("row_no") - 1) / rows) + 1).cast("bigint").alias("block_no"))


def write_blocks(blocks: DataFrame, path: str) -> None:
    """One Parquet file per block below ``path``, for streaming."""
    blocks.repartition("block_no").write.partitionBy("block_no").parquet(path)


def block_stream(spark: SparkSession, path: str, per_batch: int = 1) -> DataFrame:
    """Stream of blocked edges, ``per_batch`` block files per micro-batch."""
    return spark.readStream.schema("src bigint, dst bigint, block_no bigint").option("maxFilesPerTrigger", per_batch).parquet(path)


def save_waves(waves: DataFrame, path: str) -> None:
    """Waves partitioned by depth, for pruned reads of single depths."""
    waves.write.partitionBy("depth").parquet(path)


def bucket_edges(edges: DataFrame, name: str, by: str, buckets: int) -> None:
    """Edges as a table bucketed and sorted by one endpoint: growing a wave then moves the wave only."""
    edges.write.bucketBy(buckets, by).sortBy(by).mode("overwrite").saveAsTable(name)
