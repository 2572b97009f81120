"""Sends this package to the Python workers, wherever the driver found it."""

from __future__ import annotations

import functools
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Once for each Spark context; as a Python file of the application, so new executors get it as well."""
    context = spark.sparkContext
    if getattr(context, "_latticetext_shipped", False):
        return
    root = Path(__file__).resolve().parent
    to = Path(tempfile.mkdtemp(prefix="latticetext-")) / "latticetext.zip"
    with zipfile.ZipFile(to, "w", zipfile.ZIP_DEFLATED) as z:
        for p in sorted(root.rglob("*.py")):
            z.write(p, p.relative_to(root.parent))
    context.addPyFile(str(to))
    context._latticetext_shipped = True


def shipped(query):
    """A query (spark, ...) that ships the package first."""

    @functools.wraps(query)
    def run(spark: SparkSession, *rest, **named):
        ship(spark)
        return query(spark, *rest, **named)

    return run
