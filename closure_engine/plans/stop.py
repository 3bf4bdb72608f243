"""When a level loop ends."""

from __future__ import annotations

from pyspark.sql import DataFrame


def on_empty(wave: DataFrame) -> bool:
    """A wave without rows: the relation is exhausted."""
    return not wave.limit(1).count()


def on_subset(wave: DataFrame, seen: DataFrame, on: list[str]) -> bool:
    """A wave inside the union of its earlier waves: cyclic data gives nothing new."""
    return not wave.join(seen.select(*on), on, "left_anti").limit(1).count()
