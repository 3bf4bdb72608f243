"""Bit tables of a fixed size that let rows be left out before an exchange.

A table says of a key that it is surely absent or may be present, so what passes is joined
exactly afterwards.  Its size does not depend on the data; on very large inputs it fills up and
then spares nothing, while results stay the same.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BITS = 1 << 24
#: cell of an id, for ``hit`` as NumPy and for ``table`` as SQL
ID_CELL = "doc_id ^ shiftright(doc_id, 24)"


def id_cell(ids: np.ndarray) -> np.ndarray:
    return ids ^ (ids >> 24)


def tables(rows: DataFrame, *cells: str) -> list:
    """Broadcast bit tables with the bits of the SQL expressions ``cells`` set, in one pass; at most BITS / 64 words each reach the driver."""
    places = ", ".join(f"struct({k} AS kind, ({cell}) & {BITS - 1} AS cell)" for k, cell in enumerate(cells))
    marked = rows.select(F.inline(F.expr(f"array({places})"))).dropna()
    words = marked.groupBy("kind", F.expr("shiftright(cell, 6)").alias("word")).agg(F.expr("bit_or(shiftleft(1L, cast(cell & 63 AS int)))").alias("bits")).toArrow()
    out = np.zeros((len(cells), BITS >> 6), dtype=np.int64)
    out[words.column("kind").to_numpy(), words.column("word").to_numpy()] = words.column("bits").to_numpy()
    return [rows.sparkSession.sparkContext.broadcast(x.view(np.uint64)) for x in out]


def hit(words: np.ndarray, cell: np.ndarray) -> np.ndarray:
    cell = cell & (BITS - 1)
    return (words[cell >> 6] >> (cell & 63).astype(np.uint64)) & np.uint64(1) > 0
