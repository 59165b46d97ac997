"""Executors get this package's code, so that user functions need no installed copy there."""

from __future__ import annotations

import os
import tempfile
import zipfile

from pyspark.sql import SparkSession


def ship_package(spark: SparkSession) -> None:
    """Add the package to the session's Python files, once; Spark serves them to every executor."""
    context = spark.sparkContext
    if getattr(context, "_ctxseek_shipped", False):
        return
    top = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    path = os.path.join(os.path.realpath(tempfile.mkdtemp(prefix="ctxseek-")), "ctxseek_code.zip")
    with zipfile.ZipFile(path, "w") as z:
        for folder, _, names in os.walk(top):
            for name in (n for n in names if n.endswith(".py")):
                full = os.path.join(folder, name)
                z.write(full, os.path.join("ctxseek", os.path.relpath(full, top)))
    context.addPyFile(path)
    context._ctxseek_shipped = True
