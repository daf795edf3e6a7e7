"""Intermediate and kept tables in the folder that driver and executors share, so lost executors cost no recompute."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """As the cluster sets it; where it is unset, a session on one machine uses the warehouse folder."""
    path = spark.conf.get("spark.checkpoint.dir", None)
    if not path and not spark.sparkContext.master.startswith("local["):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return path or f"{spark.conf.get('spark.sql.warehouse.dir')}/shared"


def stage(df: DataFrame, what: str) -> DataFrame:
    """df written as Parquet and reread; the files go when the driver ends."""
    path = f"{shared_folder(df.sparkSession)}/{what}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    atexit.register(remove, df.sparkSession, path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._staged = path
    if _open:
        _open[-1].append(out)
    return out


_open: list[list[DataFrame]] = []  # frames staged within each open scratch()


def drop(*frames: DataFrame) -> None:
    """Remove the files of staged frames that nothing reads any more, and have the JVM let go of finished shuffles."""
    for df in frames:
        remove(df.sparkSession, df._staged)
    if frames:
        frames[0].sparkSession.sparkContext._jvm.System.gc()


@contextmanager
def scratch() -> Iterator:
    """Frames staged within are dropped at its end, but for those handed to the function it gives.

    What is kept belongs to the scratch() around, if there is one.
    """
    kept: list[DataFrame] = []
    _open.append([])

    def keep(df: DataFrame) -> DataFrame:
        kept.append(df)
        return df

    try:
        yield keep
    finally:
        own = _open.pop()
        held = {df._staged for df in kept}
        drop(*[df for df in own if df._staged not in held])
        if _open:
            _open[-1] += kept


def remove(spark: SparkSession, path: str) -> None:
    try:
        at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
    except Exception:  # the session may be gone by now; the cluster's own cleaning then applies
        pass


def bytes_of(spark: SparkSession, path: str) -> int:
    """Bytes of all files below a path, asked of the file system that holds it."""
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(at).getLength()
