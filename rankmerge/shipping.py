"""Gives executors this package: they need not see the driver's folders."""

from __future__ import annotations

import os
import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parents[1]


def ship(spark: SparkSession) -> None:
    """Adds the package to what executors import, once for each context."""
    context = spark.sparkContext
    if getattr(context, "_rankmerge_shipped", False):
        return
    path = os.path.join(tempfile.mkdtemp(), "rankmerge_pkg.zip")  # on the driver; Spark sends it to executors
    with zipfile.ZipFile(path, "w") as out:
        for p in sorted((ROOT / "rankmerge").rglob("*.py")):
            out.write(p, p.relative_to(ROOT))
    context.addPyFile(path)
    context._rankmerge_shipped = True
