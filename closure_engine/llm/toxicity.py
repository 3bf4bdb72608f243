"""Toxicity by a classifier chain of linear models.

Categories are predicted in a fixed order.  The model of each is a logistic regression on
the words of the text and on the probabilities that the earlier models give.  While training,
those probabilities are out of fold: the rows are cut into folds, and a row's value comes from
models that have not seen it.  The final models are fitted on all rows.

Features are presence of a word or of a word's first bytes (``PREFIXES``), chosen per category
by chi-square over the training rows and weighted by their smoothed log-odds ratio.

Fitting reads at most ``max_rows`` labelled documents, picked by a hash of the id, and keeps ``size``
features a category; the word
statistics of these are aggregated on the executors, and only the chosen features reach the
driver.  Scoring is one narrow pass over whole texts with a model of bounded size.

Defined results: null, empty or wordless text scores by the intercepts; rows without a
label are not used for fitting; repeated rows score alike, and a repeated labelled row counts as
often as it is there; with no labelled row, or only one class of a category, that category's model
is a constant (below one half without any); empty documents give an empty result; other columns may have any name.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from closure_engine.shipping import ship_package

from .store import Scratch
from .textkit import ALNUM, LOWER, Blocks, as_long, buffers, chunks, mix, own, settled, split_words

PREFIXES = (4, 6, 8)
LEAST_ROWS = 3


def features(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of every word and of longer words' prefixes, with repeats."""
    words = split_words(raw, offsets, ALNUM)
    if not len(words.hashes):
        return words.text_of, words.hashes
    blocks, text, code = Blocks(LOWER[raw]), [words.text_of], [words.hashes]
    for size in PREFIXES:
        longer = np.flatnonzero(words.ends - words.starts > size)
        text.append(words.text_of[longer])
        code.append(mix(blocks.at(words.starts[longer], size) ^ mix(np.array([size], dtype=np.uint64))))
    return np.concatenate(text), np.concatenate(code)


def _distinct(text: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((code, text))
    text, code = text[order], code[order]
    new = np.ones(len(code), dtype=bool)
    new[1:] = (code[1:] != code[:-1]) | (text[1:] != text[:-1])
    return text[new], code[new]


def _per_row(chosen: np.ndarray | None):
    """Arrow function: array of distinct features per row, or of the numbers of the chosen ones."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, offsets = buffers(batch.column("text"))
            others = [c for c in batch.schema.names if c != "text"]
            for lo, hi in chunks(offsets):
                text, code = features(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo])
                if chosen is not None:
                    text, code = _known(text, code, chosen)
                text, code = _distinct(text, code)
                ends = np.append(0, np.cumsum(np.bincount(text, minlength=hi - lo)))
                part = batch.slice(lo, hi - lo)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in others), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(as_long(code)))], [*others, "features"])

    return run


def _known(text: np.ndarray, code: np.ndarray, chosen: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(chosen):
        return text[:0], np.zeros(0, dtype=np.int64)
    slot = np.minimum(np.searchsorted(chosen, code), len(chosen) - 1)
    at = chosen[slot] == code
    return text[at], slot[at]


@dataclass
class Linear:
    """Weights over the chosen features, over the earlier categories, and the intercept."""

    words: np.ndarray
    earlier: np.ndarray
    bias: float


@dataclass
class Chain:
    categories: list[str]
    chosen: np.ndarray
    models: list[Linear] = field(default_factory=list)

    def scores(self, text: np.ndarray, number: np.ndarray, rows: int) -> np.ndarray:
        """Probabilities (rows, categories) from distinct (text, feature) pairs."""
        out = np.zeros((rows, len(self.models)))
        for k, m in enumerate(self.models):
            out[:, k] = probability(np.bincount(text, weights=m.words[number], minlength=rows)[:rows] + out[:, :k] @ m.earlier + m.bias)
        return out


def probability(odds: np.ndarray) -> np.ndarray:
    """From log-odds."""
    return 1 / (1 + np.exp(-np.clip(odds, -30, 30)))


def fit_linear(row: np.ndarray, col: np.ndarray, size: int, extra: np.ndarray, y: np.ndarray, l2: float = 1e-3, steps: int = 150) -> Linear:
    """Logistic regression on presence pairs (row, col) and dense columns ``extra``."""
    n, k = len(y), extra.shape[1]
    if n == 0 or y.min() == y.max():
        p = (y.sum() + 0.5) / (n + 2)
        return Linear(np.zeros(size), np.zeros(k), float(np.log(p / (1 - p))))
    with_y, base = np.bincount(col, weights=y[row], minlength=size), np.bincount(col, minlength=size)
    ratio = np.log((with_y + 1) / (y.sum() + 2)) - np.log((base - with_y + 1) / (n - y.sum() + 2))
    scale = np.abs(extra).max(axis=0) + 1e-9
    w = np.concatenate([np.full(size, 0.5), np.zeros(k), [np.log(y.mean() / (1 - y.mean()))]])
    first, second = np.zeros_like(w), np.zeros_like(w)
    dense = extra / scale
    for step in range(1, steps + 1):
        z = np.bincount(row, weights=(w[:size] * ratio)[col], minlength=n) + dense @ w[size:-1] + w[-1]
        gap = (probability(z) - y) / n
        g = np.concatenate([np.bincount(col, weights=gap[row], minlength=size) * ratio + l2 * w[:size] / 10, dense.T @ gap + l2 * w[size:-1], [gap.sum()]])
        first, second = 0.9 * first + 0.1 * g, 0.99 * second + 0.01 * g * g
        w = w - 0.1 * (first / (1 - 0.9**step)) / (np.sqrt(second / (1 - 0.99**step)) + 1e-8)
    return Linear(w[:size] * ratio, w[size:-1] / scale, float(w[-1]))


def fit_chain(documents: DataFrame, labels: DataFrame, categories: dict[str, str], max_rows: int = 12_000, folds: int = 5, size: int = 4096, steps: int = 150) -> Chain:
    """Chain over ``categories`` (name -> SQL expression over ``labels`` giving 0, 1 or null), in their order."""
    spark = documents.sparkSession
    ship_package(spark)
    scratch = Scratch(spark, "toxicity")
    names = list(categories)
    marks = labels.select(F.col("doc_id").alias("id"), *(F.expr(e).cast("int").alias(f"y{k}") for k, e in enumerate(categories.values()))).dropna()
    # at most max_rows rows of a few integers
    picked = marks.orderBy(F.xxhash64("id"), *marks.columns).limit(max_rows)
    texts = documents.select(F.col("doc_id").alias("id"), F.col("text").cast("string").alias("text"))
    rows = texts.join(F.broadcast(picked), "id").select("id", *(f"y{k}" for k in range(len(names))), F.pmod(F.xxhash64(F.lit(5), "id"), F.lit(folds)).cast("int").alias("fold"), "text")
    kind = f"id long, {', '.join(f'y{k} int' for k in range(len(names)))}, fold int"
    sample = scratch.keep(rows.withColumn("id", F.col("id").cast("long")), "sample")
    sizes = sample.agg(F.count("*"), *(F.sum(f"y{k}") for k in range(len(names)))).first()
    per = sample.mapInArrow(settled(_per_row(None)), f"{kind}, features array<long>").select(F.explode("features").alias("feature"), *(f"y{k}" for k in range(len(names))))
    seen = scratch.keep(per.groupBy("feature").agg(F.count("*").alias("n"), *(F.sum(f"y{k}").alias(f"y{k}") for k in range(len(names)))).where(F.col("n") >= LEAST_ROWS), "seen")
    chosen: set[int] = set()
    for k in range(len(names)):
        total, with_y = sizes[0], sizes[k + 1] or 0
        a, b = F.col(f"y{k}").cast("double"), (F.col("n") - F.col(f"y{k}")).cast("double")
        c, d = F.lit(float(with_y)) - a, F.lit(float(total - with_y)) - b
        chi = F.pow(a * d - b * c, F.lit(2.0)) * total / ((a + b) * (c + d + 1) * (a + c + 1) * (b + d + 1))
        chosen.update(r.feature & 0xFFFFFFFFFFFFFFFF for r in seen.select("feature", chi.alias("chi")).orderBy(F.desc("chi"), "feature").limit(size).collect())
    model = Chain(names, np.array(sorted(chosen), dtype=np.uint64))
    data = sample.mapInArrow(settled(_per_row(model.chosen)), f"{kind}, features array<long>").orderBy("id").toArrow().combine_chunks()  # at most max_rows rows of chosen features
    scratch.drop(sample, seen)
    lists = data.column("features").combine_chunks()
    row = np.repeat(np.arange(len(data)), np.diff(lists.offsets.to_numpy()))
    col = lists.flatten().to_numpy(zero_copy_only=False).astype(np.int64)
    fold = data.column("fold").to_numpy()
    earlier = np.zeros((len(data), 0))
    for k in range(len(names)):
        y = data.column(f"y{k}").to_numpy().astype(float)
        model.models.append(fit_linear(row, col, len(chosen), earlier, y, steps=steps))
        if k + 1 == len(names):
            break
        held = np.zeros(len(data))
        for f in range(folds):
            out = fold == f
            inside = ~out[row]
            number = np.cumsum(~out) - 1
            part = fit_linear(number[row[inside]], col[inside], len(chosen), earlier[~out], y[~out], steps=steps)
            z = np.bincount(row, weights=part.words[col], minlength=len(data)) + earlier @ part.earlier + part.bias
            held[out] = probability(z[out])
        earlier = np.column_stack([earlier, held])
    return model


def score_documents(documents: DataFrame, model: Chain, keep: list[str], into: str = "__p") -> DataFrame:
    """Columns ``keep`` of every row and, in ``into``, the probabilities of the categories in order."""
    spark, body = documents.sparkSession, own([*keep, into], "text_")[0]
    ship_package(spark)
    sent = spark.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        chain = sent.value
        for batch in batches:
            raw, offsets = buffers(batch.column(body))
            for lo, hi in chunks(offsets):
                text, number = _known(*features(raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]), chain.chosen)
                text, number = _distinct(text, number)
                p = chain.scores(text, number, hi - lo)
                part = batch.slice(lo, hi - lo)
                ends = np.arange(0, p.size + 1, p.shape[1] or 1)[: hi - lo + 1]
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in keep), pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(p.ravel()))], [*keep, into])

    rows = documents.select(*keep, F.col("text").cast("string").alias(body))
    schema = T.StructType([*(rows.schema[c] for c in keep), T.StructField(into, T.ArrayType(T.DoubleType()))])
    return rows.mapInArrow(settled(run), schema)


#: the labelled categories, in chain order
CATEGORIES = {"low_quality": "1 - quality", "toxic": "toxic"}


def toxicity_report(documents: DataFrame, labels: DataFrame, threshold: float = 0.5, **options) -> DataFrame:
    """(doc_id, p_<category>..., toxic) per document row."""
    model = fit_chain(documents, labels, CATEGORIES, **options)
    scored = score_documents(documents.select(F.col("doc_id").cast("long").alias("doc_id"), "text"), model, ["doc_id"])
    p = [F.element_at("__p", k + 1).alias(f"p_{name}") for k, name in enumerate(model.categories)]
    return scored.select("doc_id", *p, (F.element_at("__p", len(p)) >= threshold).alias("toxic"))


def remove_toxic(documents: DataFrame, labels: DataFrame, threshold: float = 0.5, **options) -> DataFrame:
    """The document rows whose last category is below the threshold, with their columns."""
    model = fit_chain(documents, labels, CATEGORIES, **options)
    (into,) = own(documents.columns, "p")
    scored = score_documents(documents, model, documents.columns, into)
    return scored.where(F.element_at(into, -1) < threshold).select(*documents.columns)
