"""Sending the package to Python workers that cannot import it."""

from __future__ import annotations

import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

_shipped: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Add the package as a zip file, once per application, unless workers find it on their path already."""
    root, app = Path(__file__).resolve().parents[2], spark.sparkContext.applicationId
    known = [os.getcwd(), *os.environ.get("PYTHONPATH", "").split(os.pathsep)]
    if app in _shipped or any(p and Path(p).resolve() == root for p in known):
        return
    archive = shutil.make_archive(str(Path(tempfile.mkdtemp()) / "blockvar"), "zip", root, "blockvar")
    spark.sparkContext.addPyFile(archive)
    _shipped.add(app)
