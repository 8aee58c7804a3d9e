"""Tables in the folder that all executors share, named by ``spark.checkpoint.dir``."""

from __future__ import annotations

import atexit
import contextlib
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Hashable

from pyspark.sql import DataFrame, SparkSession

_LOCAL: str | None = None
_MADE: list[str] = []
_ONCE: dict[Hashable, str] = {}
_LOCKS: dict[Hashable, threading.Lock] = {}


def shared_dir(spark: SparkSession) -> str:
    """Only a local session (tests) without that setting gets a folder of its own."""
    global _LOCAL
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    if _LOCAL is None:
        _LOCAL = tempfile.mkdtemp(prefix="fedgraph-")
        atexit.register(shutil.rmtree, _LOCAL, ignore_errors=True)
    return f"file://{_LOCAL}"


def new_path(spark: SparkSession, name: str) -> str:
    """A folder for this application; it is deleted when that ends."""
    path = f"{shared_dir(spark)}/fedgraph/{name}-{uuid.uuid4().hex}"
    _MADE.append(path)
    return path


@atexit.register
def _at_exit() -> None:
    spark = SparkSession.getActiveSession()
    if spark is not None and spark.sparkContext._jsc is not None:
        for path in _MADE:
            with contextlib.suppress(Exception):  # the session may have been stopped by others
                where = spark._jvm.org.apache.hadoop.fs.Path(path)
                where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def once(spark: SparkSession, key: Hashable, name: str, make: Callable[[], DataFrame]) -> DataFrame:
    """The table of ``make``, written at its first use in the application and read from then on."""
    key = (spark.sparkContext.applicationId, key)
    with _LOCKS.setdefault(key, threading.Lock()):
        if key not in _ONCE:
            path = new_path(spark, name)
            make().write.parquet(path)
            _ONCE[key] = path
        return spark.read.parquet(_ONCE[key])


def forget(spark: SparkSession, key: Hashable) -> None:
    """The next use makes the table anew."""
    _ONCE.pop((spark.sparkContext.applicationId, key), None)
