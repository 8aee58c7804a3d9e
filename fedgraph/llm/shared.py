"""Tables in the folder that all executors share.

Lineage is cut by writing a table below ``spark.checkpoint.dir`` and reading
it again: after the loss of an executor only unfinished tasks run again.
"""

from __future__ import annotations

import atexit
import contextlib
import gc
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from ..shipping import ship as ship

_LOCAL: str | None = None


def shared_dir(spark: SparkSession) -> str:
    """The folder named by ``spark.checkpoint.dir``.

    Only a local session (tests) without that setting gets a folder of its own.
    """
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
    return f"{shared_dir(spark)}/fedgraph-llm/{name}-{uuid.uuid4().hex}"


_STORED: list[str] = []


def stored(df: DataFrame, name: str) -> DataFrame:
    """``df`` written as Parquet to the shared folder and read back."""
    path = new_path(df.sparkSession, name)
    _STORED.append(path)
    df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def stored_so_far() -> int:
    return len(_STORED)


def _delete(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def drop_since(mark: int, last: DataFrame, *names: str) -> None:
    """Deletes the tables that ``stored`` has written since ``mark``, but ``last`` and those of these names: nothing reads them any more."""
    keep = {f.rsplit("/", 2)[-2] for f in last.inputFiles()}
    for i, path in enumerate(_STORED[mark:], mark):
        name = path.rsplit("/", 1)[-1]
        if path and name not in keep and name.rsplit("-", 1)[0] not in names:
            _delete(last.sparkSession, path)
            _STORED[i] = ""
    gc.collect()
    last.sparkSession._jvm.System.gc()


@atexit.register
def _at_exit() -> None:
    """What lazy results still read goes with the application; manifests stay beside their files."""
    spark = SparkSession.getActiveSession()
    if spark is not None and spark.sparkContext._jsc is not None:
        for path in _STORED:
            if path and not path.rsplit("/", 1)[-1].startswith("manifest-"):
                with contextlib.suppress(Exception):  # the session may have been stopped by others
                    _delete(spark, path)


def drop(*tables: DataFrame) -> None:
    """Deletes the files behind tables made by ``stored``; nothing may read them later.

    Shuffle files go once the driver collects its garbage, so it does that here.
    """
    for df in tables:
        spark = df.sparkSession
        folders = {f.rsplit("/", 1)[0] for f in df.inputFiles() if "/fedgraph-llm/" in f}
        for folder in folders:
            path = spark._jvm.org.apache.hadoop.fs.Path(folder)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    gc.collect()
    tables[0].sparkSession._jvm.System.gc()
