"""The package on Python workers."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
from pathlib import Path

from pyspark.sql import SparkSession

_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> SparkSession:
    """Lets Python workers import this package where PYTHONPATH doesn't have it."""
    top, app = Path(__file__).resolve().parents[1], spark.sparkContext.applicationId
    if app not in _SHIPPED and str(top) not in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        d = tempfile.mkdtemp(prefix="fedgraph-")  # the driver serves it to the executors
        atexit.register(shutil.rmtree, d, ignore_errors=True)
        spark.sparkContext.addPyFile(shutil.make_archive(f"{d}/fedgraph", "zip", top, "fedgraph"))
    _SHIPPED.add(app)
    return spark
