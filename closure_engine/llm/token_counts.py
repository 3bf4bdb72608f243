"""Token counts of whole texts by a published tokenizer, lengths only.

Texts are encoded in Arrow functions.  A text longer than ``SPLIT`` characters is cut at
safe boundaries, where no token can span the cut, so its count is the sum over the parts;
parts then fill batches of about ``BATCH`` bytes of UTF-8, so one very long text or thousands
of short ones cost a batch the same.  Ids never leave the worker.

Safe boundaries of a sentence-piece model are found from its own vocabulary: a cut before a
space is safe when the character before it is no space and no piece holds a space
mark behind another character.  The model puts a space mark before every text it gets, so a
part drops the space it begins with.  A model that breaks these conditions gets whole texts, and so
does a text without such a place: it is one part, and one batch, of its own size.

Defined results: null text counts as empty and has no tokens; rows are independent, so repeated
rows repeat their counts; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark import SparkFiles
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from closure_engine.shipping import ship_package

from .textkit import buffers, chunks, settled

SPLIT = 1 << 13
BATCH = 1 << 17
PASS_BYTES = 1 << 21
MARK = "▁"


def safe_parts(text: str, length: int = SPLIT) -> Iterator[str]:
    """Parts whose counts add up to that of ``text``."""
    at = 0
    while len(text) - at > length:
        cut = text.find(" ", at + length)
        while 0 < cut < len(text) and text[cut - 1] in (" ", MARK):
            cut = text.find(" ", cut + 1)
        if cut < 0 or cut + 1 >= len(text):
            break
        yield text[at:cut]
        at = cut + 1
    yield text[at:]


def byte_batches(texts: list[str], split: Callable[[str], Iterator[str]], limit: int = BATCH) -> Iterator[tuple[list[int], list[str]]]:
    """(text numbers, parts) in batches of about ``limit`` bytes."""
    owner, parts, total = [], [], 0
    for i, text in enumerate(texts):
        for part in split(text):
            owner.append(i)
            parts.append(part)
            total += len(part) if part.isascii() else len(part.encode())
            if total >= limit:
                yield owner, parts
                owner, parts, total = [], [], 0
    if parts:
        yield owner, parts


@lru_cache(maxsize=4)
def _counter(name: str) -> tuple[Callable[[list[str]], list[int]], Callable[[str], Iterator[str]]]:
    """(counts of a list of texts, splitter) of the model file sent as ``name``."""
    path = SparkFiles.get(name)
    whole = lambda text: iter((text,))
    if name.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        pieces = [model.id_to_piece(i) for i in range(model.get_piece_size())]
        mixed = any(MARK in p[1:] and p.strip(MARK) for p in pieces)
        spaces = model.encode(" x  y ") == model.encode("x  y ")  # it strips spaces, so parts would differ
        return (lambda texts: list(map(len, model.encode(texts, num_threads=1)))), (whole if mixed or spaces else safe_parts)
    if name.endswith(".json"):
        from tokenizers import Tokenizer

        model = Tokenizer.from_file(path)
        model.no_truncation()
        model.no_padding()
        return (lambda texts: [len(e.ids) for e in model.encode_batch(texts, add_special_tokens=False)]), whole
    raise ValueError(f"no tokenizer library for {name}")


def count_tokens(documents: DataFrame, path: str, limit: int = 4096) -> DataFrame:
    """(doc_id, n_bytes, n_tokens, over_limit) per document row; null text counts as empty.

    ``path`` is a ``.model`` (sentencepiece) or ``.json`` (tokenizers) file on the driver.
    """
    ship_package(documents.sparkSession)
    documents.sparkSession.sparkContext.addFile(path)
    name = path.rsplit("/", 1)[-1]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count, split = _counter(name)
        for batch in batches:
            _, offsets = buffers(batch.column("text"))
            tokens = [0] * batch.num_rows
            for lo, hi in chunks(offsets, PASS_BYTES):
                texts = [t or "" for t in batch.column("text").slice(lo, hi - lo).to_pylist()]
                for owner, parts in byte_batches(texts, split):
                    for i, n in zip(owner, count(parts), strict=True):
                        tokens[lo + i] += n
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("n_bytes"), pa.array(tokens, pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    rows = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"))
    return rows.mapInArrow(settled(run), "doc_id long, n_bytes long, n_tokens long").withColumn("over_limit", F.col("n_tokens") > limit)
