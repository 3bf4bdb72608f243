"""Make the package importable in the Python workers of a session.

Functions given to ``mapInArrow`` and the like are pickled by reference, so executors need
the package.  It is small: a zip of its sources is sent once per Spark context.
"""

from __future__ import annotations

import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship_package(spark: SparkSession) -> None:
    """Send this package to the executors, once."""
    context = spark.sparkContext
    if getattr(context, "_closure_engine_sent", False):
        return
    here = Path(__file__).resolve().parent
    if here.is_dir():
        folder = Path(tempfile.mkdtemp(prefix="closure-engine-"))
        staged = folder / "staged" / here.name
        shutil.copytree(here, staged, ignore=shutil.ignore_patterns("__pycache__"))
        context.addPyFile(shutil.make_archive(str(folder / here.name), "zip", folder / "staged"))
        shutil.rmtree(folder / "staged")
    context._closure_engine_sent = True
