"""Sends this package to the executors, as --py-files does, so that a session started elsewhere can run it."""

from __future__ import annotations

import tempfile
import zipfile
from pathlib import Path

from pyspark.sql import SparkSession

_sent: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Once for each application. Spark's file server hands the archive to the executors."""
    if spark.sparkContext.applicationId in _sent:
        return
    top = Path(__file__).resolve().parent
    archive = Path(tempfile.mkdtemp()) / "driftcontrast.zip"
    with zipfile.ZipFile(archive, "w", zipfile.ZIP_DEFLATED) as out:
        for p in sorted(top.rglob("*.py")):
            out.write(p, p.relative_to(top.parent))
    spark.sparkContext.addPyFile(str(archive))
    _sent.add(spark.sparkContext.applicationId)
