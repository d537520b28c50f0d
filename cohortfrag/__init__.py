"""Similarity-clustered fragmentation and cohort answering on Spark."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Make this package importable in the session's Python workers, once for an application.

    Nothing is sent where the environment's PYTHONPATH, which workers share, has it already.
    """
    here = Path(__file__).resolve().parent
    app = spark.sparkContext.applicationId
    if app in _SHIPPED or str(here.parent) in map(os.path.abspath, filter(None, os.environ.get("PYTHONPATH", "").split(":"))):
        return
    path = os.path.join(tempfile.mkdtemp(prefix="package-"), f"{here.name}.zip")
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(here.rglob("*.py")):
            z.write(f, f.relative_to(here.parent))
    spark.sparkContext.addPyFile(path)
    _SHIPPED.add(app)
