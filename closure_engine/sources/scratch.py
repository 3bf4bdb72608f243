"""Intermediate tables in the shared folder of the cluster.

Lineage is cut by writing Parquet below ``spark.checkpoint.dir``: every executor and
the driver see that folder, so a lost executor costs a task retry and nothing else.
Only where the setting is missing (local tests) a folder of this machine is used.
"""

from __future__ import annotations

import atexit
import contextlib
import gc
import tempfile
import uuid

from pyspark.sql import DataFrame, Observation, SparkSession

_LOCAL: list[str] = []
_ROOTS: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder for intermediate tables."""
    if folder := spark.conf.get("spark.checkpoint.dir", None):
        return folder.rstrip("/")
    if not spark.sparkContext.master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if not _LOCAL:
        _LOCAL.append(tempfile.mkdtemp(prefix="engine-scratch-"))
    return f"file://{_LOCAL[0]}"


class Scratch:
    """Tables of one run of an operator; ``drop`` frees those no longer needed."""

    def __init__(self, spark: SparkSession, tag: str):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/{tag}-{uuid.uuid4().hex[:12]}"
        self.paths: dict[int, str] = {}
        _ROOTS.append(self.root)

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Write ``df`` and return it read back."""
        path = f"{self.root}/{name}-{len(self.paths)}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        self.paths[id(out)] = path
        self._held = [*getattr(self, "_held", []), out]
        return out

    def keep_counted(self, df: DataFrame, name: str, **counts) -> tuple[DataFrame, dict[str, int]]:
        """``keep``, and the named aggregates of ``df``, observed while it is written."""
        seen = Observation()
        out = self.keep(df.observe(seen, *(c.alias(k) for k, c in counts.items())), name)
        found = seen.get
        # an empty input can let the optimiser drop the observed node
        return out, {k: found.get(k) or 0 for k in counts}

    def settle(self, df: DataFrame) -> DataFrame:
        """``keep`` the result of the run and delete all its other tables."""
        before = set(self.paths.values())
        out = self.keep(df, "result")
        for path in before:
            _delete(self.spark, path)
        self._held = [out]
        return out

    def release(self) -> None:
        """Let Spark delete the shuffle files of finished plans now.

        They go when the driver's JVM collects the plans, which on an idle heap may take longer
        than the job; called after large exchanges whose result has been written.
        """
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, *frames: DataFrame) -> None:
        for frame in frames:
            if path := self.paths.get(id(frame)):
                _delete(self.spark, path)


def _delete(spark: SparkSession, path: str) -> None:
    with contextlib.suppress(Exception):  # a leftover folder costs disk only
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def clean(spark: SparkSession) -> None:
    """Delete all tables that runs of this process have left; frames that read them are void afterwards."""
    while _ROOTS:
        _delete(spark, _ROOTS.pop())


def _at_exit() -> None:
    spark = SparkSession.getActiveSession()
    if spark is not None and _ROOTS:
        clean(spark)


atexit.register(_at_exit)
