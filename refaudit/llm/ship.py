"""Sends this package to the executors, for sessions that were started without it."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> SparkSession:
    """Adds the package's sources to the session once; Spark hands the file to every executor."""
    context = spark.sparkContext
    if not getattr(context, "_refaudit_shipped", False):
        package = Path(__file__).resolve().parent.parent
        handle, path = tempfile.mkstemp(prefix="refaudit-", suffix=".zip")
        os.close(handle)
        with zipfile.ZipFile(path, "w") as archive:
            for source in sorted(package.rglob("*.py")):
                archive.write(source, source.relative_to(package.parent))
        context.addPyFile(path)
        context._refaudit_shipped = True
    return spark
