"""Sending this package's code to the executors, for sessions whose workers cannot import it by themselves."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Adds the package to the session's Python files, once; Spark's file server hands it to the executors."""
    context = spark.sparkContext
    if getattr(context, "_fairshare_shipped", False):
        return
    top = Path(__file__).resolve().parent
    handle, name = tempfile.mkstemp(prefix="fairshare-", suffix=".zip")
    os.close(handle)
    with zipfile.ZipFile(name, "w") as z:
        for p in sorted(top.rglob("*.py")):
            z.write(p, p.relative_to(top.parent))
    context.addPyFile(name)
    context._fairshare_shipped = True
