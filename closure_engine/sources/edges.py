"""Edge views (src, dst) on the given tables; a null endpoint is no fact."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import nearest
from ..shipping import ship_package
from .io import load
from .scratch import Scratch

#: vectors of a label that are packed and compared together
VECTORS = 2048


def as_edges(df: DataFrame, src, dst) -> DataFrame:
    """Distinct edges of two columns."""
    return df.select(F.col(src).cast("bigint").alias("src") if isinstance(src, str) else src.cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst") if isinstance(dst, str) else dst.cast("bigint").alias("dst")).dropna().distinct()


def next_in(df: DataFrame, part: str, order: list[str], node: str, ahead: int = 1) -> DataFrame:
    """Edge from each row to the ``ahead``-th next row of the same ``part``."""
    follow = F.lead(node, ahead).over(Window.partitionBy(part).orderBy(*order))
    return as_edges(df.select(F.col(node).alias("src"), follow.alias("dst")), "src", "dst")


def next_overall(df: DataFrame, order: list[str], bucket, node: str) -> DataFrame:
    """Edge from each row to the next one of the whole table, without sorting it in one task.

    ``bucket`` must not decrease along ``order``.  Inside a bucket a window finds the next
    row; the last row of a bucket meets the first of the next bucket that has rows.
    """
    tagged = df.select(*order, node, bucket.alias("__bucket")) if node not in order else df.select(*order, bucket.alias("__bucket"))
    key = F.struct(*order, node)
    inside = tagged.select("__bucket", F.col(node).alias("src"), F.lead(node).over(Window.partitionBy("__bucket").orderBy(*order)).alias("dst"))
    ends = tagged.groupBy("__bucket").agg(F.min(key).alias("head"), F.max(key).alias("tail"))
    across = ends.select(F.col(f"tail.{node}").alias("src"), F.lead(f"head.{node}").over(Window.orderBy("__bucket")).alias("dst"))  # over bucket ends only
    return as_edges(inside.unionByName(across.withColumn("__bucket", F.lit(None).cast(tagged.schema["__bucket"].dataType)).select("__bucket", "src", "dst")), "src", "dst")


def order_chain(spark: SparkSession, d: str) -> DataFrame:
    return next_in(load(spark, d, "orders"), "o_custkey", ["o_orderdate", "o_orderkey"], "o_orderkey")


def event_chain(spark: SparkSession, d: str) -> DataFrame:
    return next_in(load(spark, d, "events"), "user_id", ["ts", "event_id"], "event_id")


def event_fan(spark: SparkSession, d: str, fan: int = 3) -> DataFrame:
    """Each event to the next ``fan`` events of its user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(1, fan)
    events = load(spark, d, "events").select(F.col("event_id").alias("src"), F.collect_list("event_id").over(w).alias("next"))
    return as_edges(events.select("src", F.explode("next").alias("dst")), "src", "dst")


def part_tree(spark: SparkSession, d: str) -> DataFrame:
    return as_edges(load(spark, d, "part").where("p_partkey > 0").select(F.col("p_partkey").alias("src"), F.expr("p_partkey div 2").alias("dst")), "src", "dst")


def nation_ring(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("n_regionkey")
    o = w.orderBy("n_nationkey")
    nations = load(spark, d, "nation").select(F.col("n_nationkey").alias("src"), F.coalesce(F.lead("n_nationkey").over(o), F.min("n_nationkey").over(w)).alias("dst"))
    return as_edges(nations, "src", "dst")


def user_next(spark: SparkSession, d: str) -> DataFrame:
    return next_overall(load(spark, d, "events"), ["ts", "event_id"], F.date_trunc("hour", "ts"), "user_id")


def part_next(spark: SparkSession, d: str) -> DataFrame:
    return next_in(load(spark, d, "lineitem"), "l_orderkey", ["l_linenumber", "l_partkey", "l_suppkey"], "l_partkey").where("src <> dst")


def part_next_up(spark: SparkSession, d: str) -> DataFrame:
    return part_next(spark, d).where("src < dst")


def nation_trade(spark: SparkSession, d: str) -> DataFrame:
    lines = load(spark, d, "lineitem").select("l_orderkey", "l_suppkey")
    supplier = load(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), F.col("s_nationkey").alias("src"))
    customer = load(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").alias("dst"))
    orders = load(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey")
    return as_edges(lines.join(supplier, "l_suppkey").join(orders, "l_orderkey").join(customer, "o_custkey"), "src", "dst")


def turn_chain(spark: SparkSession, d: str) -> DataFrame:
    turns = load(spark, d, "conversations").select("conv_id", "turn", (F.col("conv_id") * 1000 + F.col("turn")).alias("node"))
    return next_in(turns, "conv_id", ["turn"], "node")


def near_vec(spark: SparkSession, d: str, k: int = 3) -> DataFrame:
    """Each vector to its ``k`` nearest by cosine among those of its label; ties by id.

    The vectors of a label are dealt into packed sets, and every pair of sets is compared in one step.
    """
    v = load(spark, d, "embeddings").select("vec_id", "label", F.transform("embedding", lambda x: x.cast("double")).alias("e")).where("label is not null and e is not null")
    norm = F.sqrt(F.aggregate("e", F.lit(0.0), lambda s, x: s + x * x))
    unit = v.withColumn("norm", norm).where("norm > 0").select("vec_id", "label", F.transform("e", lambda x: x / F.col("norm")).alias("u"))
    unit = unit.where("vec_id is not null").select(F.col("vec_id").cast("bigint").alias("vec_id"), "label", "u", F.size("u").alias("width"))
    of = ["label", "width"]
    dealt = unit.join(unit.groupBy(*of).agg(F.ceil(F.count("*") / VECTORS).cast("int").alias("parts")), of)
    dealt = dealt.withColumn("part", F.pmod(F.xxhash64("vec_id"), "parts").cast("int"))
    ship_package(spark)
    schema = f"label {unit.schema['label'].dataType.simpleString()}, width int, parts int, part int, {nearest.PACKED}"

    def packed(rows):
        out = rows.select([*of, "parts", "part"]).slice(0, 1)
        for name, value in zip(("__ids", "__units"), nearest.pack(rows), strict=True):
            out = out.append_column(name, pa.array([value], pa.binary()))
        return out

    sets = Scratch(spark, "vectors").keep(dealt.groupBy(*of, "part").applyInArrow(packed, schema), "sets")
    every = F.explode(F.sequence(F.lit(0), F.col("parts") - 1))
    one = sets.select(*of, F.col("part").alias("p"), every.alias("q"), F.col("__ids").alias("a_ids"), F.col("__units").alias("a_units"))
    two = sets.select(*of, F.col("part").alias("q"), every.alias("p"), F.col("__ids").alias("b_ids"), F.col("__units").alias("b_units"))
    pairs = one.join(two.hint("shuffle_hash"), [*of, "p", "q"]).select("a_ids", "a_units", "b_ids", "b_units")
    found = pairs.mapInArrow(nearest.nearest(k), "src bigint, dst bigint, c double").withColumn("c", F.round("c", 6))
    return found.withColumn("r", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("c"), "dst"))).where(F.col("r") <= k).select("src", "dst")


def doc_twin(spark: SparkSession, d: str) -> DataFrame:
    docs = load(spark, d, "documents").select("doc_id", F.md5(F.col("text").cast("binary")).alias("mark")).where("mark is not null")
    return next_in(docs, "mark", ["doc_id"], "doc_id")


def within(events: DataFrame, seconds: int) -> DataFrame:
    """Each event to the next one of its user if at most ``seconds`` later (interval as-of edge)."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = events.select(F.col("event_id").alias("src"), F.lead("event_id").over(w).alias("dst"), "ts", F.lead("ts").over(w).alias("next_ts"))
    return as_edges(rows.where(F.unix_micros(F.col("next_ts").cast("timestamp")) - F.unix_micros(F.col("ts").cast("timestamp")) <= seconds * 1_000_000), "src", "dst")


def label_from_props(events: DataFrame) -> DataFrame:
    """Event chain with the ``k`` of the event's JSON properties as a label."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = events.select(F.col("event_id").alias("src"), F.lead("event_id").over(w).alias("dst"), F.get_json_object("props", "$.k").alias("k"))
    return rows.where("dst is not null")


def page_tokens(pages: DataFrame) -> DataFrame:
    """(page_id, token): last path word of every link of a page."""
    href = F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), F.lit(1)))
    return pages.select("page_id", href.alias("h")).select("page_id", F.regexp_extract("h", r"([A-Za-z0-9]+)[^A-Za-z0-9]*$", 1).alias("token")).distinct()


# typed triples (M, F, P) of the general linear rule


def triple_orders_parts(spark: SparkSession, d: str):
    return order_chain(spark, d), as_edges(load(spark, d, "lineitem"), "l_orderkey", "l_partkey"), part_tree(spark, d)


def triple_same_generation(spark: SparkSession, d: str):
    up = part_tree(spark, d)
    flat = load(spark, d, "part").where("p_size % 2 = 0")
    return up, as_edges(flat, "p_partkey", "p_partkey"), up.select(F.col("dst").alias("src"), F.col("src").alias("dst"))


def triple_cyclic(spark: SparkSession, d: str):
    n = load(spark, d, "nation").select(F.col("n_nationkey").cast("bigint").alias("k"))
    return as_edges(n, F.col("k"), (F.col("k") + 5) % 25), as_edges(n, F.col("k"), F.col("k")), as_edges(n, F.col("k"), (F.col("k") + 1) % 25)


def triple_event_user(spark: SparkSession, d: str):
    return event_chain(spark, d), as_edges(load(spark, d, "events"), "event_id", "user_id"), user_next(spark, d)


VIEWS = {
    "order_chain": order_chain,
    "event_chain": event_chain,
    "event_fan": event_fan,
    "part_tree": part_tree,
    "nation_ring": nation_ring,
    "user_next": user_next,
    "part_next": part_next,
    "part_next_up": part_next_up,
    "nation_trade": nation_trade,
    "turn_chain": turn_chain,
    "near_vec": near_vec,
    "doc_twin": doc_twin,
}
