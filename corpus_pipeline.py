"""Corpus pipeline: five stages over ``documents``, each written as Parquet and read again.

Every stage but the last returns the columns of ``documents`` and works on all rows that its
predecessor kept:

1. toxicity: documents that the classifier chain rejects go;
2. line_dedup: lines that match an earlier line of the corpus go; a document that lost lines
   and has no word left goes, all others stay with their remaining text;
3. near_duplicates: of each group of near copies (five-word shingles, Jaccard 0.8) the document
   with the smallest id stays;
4. decontaminate: documents that hold benchmark passages (5 % of their words) go;
5. byte_bpe: every remaining text is encoded and decoded.

The order is given.  Since the second stage empties or shortens copies, the third finds near copies
only among what is left of them; each stage is tested on its own input.

Defined results: rows with null, empty or wordless texts pass all stages; repeated rows are treated
alike and stay repeated, but for a row whose copy has a smaller id; null ids are kept; an empty
table gives an empty result; further columns of any name are kept up to the last stage.
"""

from __future__ import annotations

from closure_engine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closure_engine.llm import byte_bpe, decontaminate, line_dedup, parity_join, toxicity
from closure_engine.llm.store import Scratch
from closure_engine.llm.textkit import own


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.remove_toxic(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    marks = own(docs.columns, *line_dedup.MARKS)
    _, n_removed, emptied = marks
    cleaned = line_dedup.dedup_lines(docs, marks=marks).where(~F.coalesce(emptied, F.lit(False)))
    if "n_chars" in docs.columns:
        changed = F.col(n_removed) > 0
        cleaned = cleaned.withColumn("n_chars", F.when(changed, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return cleaned.select(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return parity_join.keep_one_per_group(docs, width=5, num=80, den=100)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.remove_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return byte_bpe.encoding_digests(docs, _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_duplicates", drop_near_duplicates),
    ("decontaminate", drop_contaminated),
    ("byte_bpe", encode),
]

#: the classifier of the first stage cannot be expressed in SQL
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over the documents of ``sf_dir``."""
    scratch = Scratch(spark, "pipeline")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = scratch.keep(stage(spark, docs, sf_dir), name)
    return scratch.keep(STAGES[-1][1](spark, docs, sf_dir), STAGES[-1][0])
