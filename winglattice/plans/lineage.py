"""Cutting lineage between rounds with tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import contextlib
import re
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_fallback: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base:
        return base.rstrip("/")
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    if not _fallback:
        _fallback.append(tempfile.mkdtemp(prefix="wl-shared-"))
        atexit.register(shutil.rmtree, _fallback[0], ignore_errors=True)
    return _fallback[0]


#: Spark then deletes the shuffle files of a statement as it ends, on all executors, and not when the driver collects garbage.
RELEASE = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextlib.contextmanager
def releasing(spark: SparkSession):
    """Frames that are made herein and run once leave no shuffle files."""
    before = spark.conf.get(RELEASE, "false")
    spark.conf.set(RELEASE, "true")
    try:
        yield
    finally:
        spark.conf.set(RELEASE, before)


def _write(df: DataFrame, path: str) -> None:
    with releasing(df.sparkSession):
        df.write.parquet(path)


def _at(spark: SparkSession, path: str):
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at, at.getFileSystem(spark._jsc.hadoopConfiguration())


def cut(df: DataFrame, tag: str) -> DataFrame:
    """Write ``df`` and read it back. Shuffles that it took are gone with the write."""
    path = f"{shared_dir(df.sparkSession)}/{tag}-{uuid.uuid4().hex}"
    at, files = _at(df.sparkSession, path)
    files.deleteOnExit(at)  # intermediate tables go with the session
    _write(df, path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._cut_at = path
    return out


def drop(df: DataFrame) -> None:
    """Delete the table that ``cut`` or ``hold`` wrote for ``df``: nothing may read it any more."""
    at, files = _at(df.sparkSession, df._cut_at)
    files.delete(at, True)
