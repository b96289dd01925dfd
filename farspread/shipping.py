"""Makes the package importable on executors that do not share the driver's Python path."""

from __future__ import annotations

import os
import shutil
import tempfile

from pyspark.sql import SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send the package to the executors, once for each application."""
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    here = os.path.dirname(os.path.abspath(__file__))
    folder = tempfile.mkdtemp(prefix="farspread-ship-")
    copy = os.path.join(folder, "tree")
    shutil.copytree(here, os.path.join(copy, "farspread"), ignore=shutil.ignore_patterns("__pycache__", "*.pyc"))
    context.addPyFile(shutil.make_archive(os.path.join(folder, "farspread"), "zip", copy))
    _SHIPPED.add(context.applicationId)
