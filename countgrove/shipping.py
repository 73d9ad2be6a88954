"""Sends this package to the executors, which need not have it installed."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Once per application."""
    sc = spark.sparkContext
    if getattr(sc, "_countgrove_shipped", False):
        return
    root = Path(__file__).resolve().parents[1]
    folder = os.path.realpath(tempfile.mkdtemp())  # Spark's file server reads it as long as the application runs
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "countgrove_src.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted((root / "countgrove").rglob("*.py")):
            z.write(p, str(p.relative_to(root)))
    sc.addPyFile(target)
    sc._countgrove_shipped = True
