"""Bring this package to Python workers that cannot import it from their own path."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

ROOT = Path(__file__).resolve().parents[2]
_done: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Add the package as a zip file to the session's files, unless workers inherit a path that has it."""
    context = spark.sparkContext
    inherited = [*os.environ.get("PYTHONPATH", "").split(os.pathsep), os.getcwd()]
    if context.applicationId in _done or any(p and Path(p).resolve() == ROOT for p in inherited):
        return
    folder = tempfile.mkdtemp(prefix="ship-")
    atexit.register(shutil.rmtree, folder, True)
    context.addPyFile(shutil.make_archive(os.path.join(folder, "joinsampler_code"), "zip", ROOT, "joinsampler"))
    _done.add(context.applicationId)
