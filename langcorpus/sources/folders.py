"""Folders that driver and executors share, and stages written to them."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid
from contextlib import contextmanager
from functools import lru_cache
from urllib.parse import urlparse

from pyspark.sql import DataFrame, SparkSession


@lru_cache(maxsize=1)
def _own_folder() -> str:
    path = tempfile.mkdtemp(prefix="langcorpus-")
    atexit.register(shutil.rmtree, path, True)
    return "file://" + path


def base_folder(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a folder of this process where Spark runs on one machine and names none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return _own_folder()


def shared_folder(spark: SparkSession, name: str) -> str:
    """A new folder's path below the shared one; nothing is created yet."""
    return f"{base_folder(spark)}/{name}-{uuid.uuid4().hex}"


@contextmanager
def held(spark: SparkSession, key: str, value: str):
    """The session's setting has this value inside."""
    before = spark.conf.get(key, None)
    spark.conf.set(key, value)
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(key)
        else:
            spark.conf.set(key, before)


def shuffles_freed(spark: SparkSession):
    """Shuffle files of the writes inside go when each write ends, not when the driver next collects its garbage."""
    return held(spark, "spark.sql.classic.shuffleDependency.fileCleanup.enabled", "true")


def batches_of(spark: SparkSession, rows: int | None):
    """Writes inside give Python workers Arrow batches of so many rows at most, or of fewer where the session says so."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    now = int(spark.conf.get(key, "10000"))
    return held(spark, key, str(rows if rows and (now <= 0 or rows < now) else now))


def staged(df: DataFrame, name: str, batch_rows: int | None = None) -> DataFrame:
    """The rows written as Parquet and read back: cuts the lineage, and a lost executor costs no rerun.

    ``batch_rows`` bounds the Arrow batches that Python workers are given."""
    path = shared_folder(df.sparkSession, name)
    with shuffles_freed(df.sparkSession), batches_of(df.sparkSession, batch_rows):
        df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def discard(df: DataFrame) -> None:
    """Removes the files of a stage that nothing reads any more."""
    spark = df.sparkSession
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(df._staged_at)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def cut(df: DataFrame) -> DataFrame:
    """A checkpoint in the shared folder, for rows whose schema Parquet would not keep."""
    context = df.sparkSession.sparkContext
    if context.getCheckpointDir() is None:
        context.setCheckpointDir(base_folder(df.sparkSession))
    return df.checkpoint()


def open_fs(uri: str):
    """(pyarrow file system, path) of a URI or a plain path."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri) if urlparse(uri).scheme else (fs.LocalFileSystem(), uri)
