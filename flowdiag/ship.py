"""Sends this package to the executors, so that Python workers find it wherever the driver was started."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession


def ship(spark: SparkSession) -> None:
    """Once a Spark context; the file travels by Spark's own file server."""
    context = spark.sparkContext
    if getattr(context, "_flowdiag_shipped", False):
        return
    package = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="flowdiag-")) / "flowdiag.zip"
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(package.rglob("*.py")):
            z.write(p, p.relative_to(package.parent))
    context.addPyFile(str(target))
    context._flowdiag_shipped = True
