"""Shared helpers of the training-data operators: the shared work folder, stages on disk, word patterns."""

from __future__ import annotations

import atexit
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.folders import base_folder, batches_of, open_fs, shuffles_freed  # noqa: F401

#: Words are maximal runs of anything but space, tab, line feed, vertical tab, form feed and carriage return.
WORD_BREAK = "[\\x20\\x09-\\x0D]+"
WORD_BREAK_CHARS = " \t\n\x0b\x0c\r"

_made: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that the driver and all executors share: ``spark.checkpoint.dir`` of the session.

    Only where Spark runs on one machine and names none a folder of this process serves; on a cluster that is an error.
    """
    return base_folder(spark)


def new_folder(spark: SparkSession, name: str) -> str:
    """A fresh path under the shared folder, removed when the driver's process ends if nobody removes it before."""
    if not _made:
        atexit.register(_remove_all)
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    _made.append((spark, path))
    return path


def _remove(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def _remove_all() -> None:
    for spark, path in _made:
        try:
            _remove(spark, path)
        except Exception:  # the session may be gone at exit; a left-over folder harms nothing
            return


def staged(df: DataFrame, name: str, partition_by: str | None = None, codec: str = "zstd", batch_rows: int | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage so that a lost executor costs no rerun.

    ``batch_rows`` bounds the Arrow batches that Python workers are given: a batch is in memory on both sides."""
    spark = df.sparkSession
    path = new_folder(spark, name)
    writer = df.write.option("compression", codec)
    with shuffles_freed(spark), batches_of(spark, batch_rows):
        (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._staged_at = path
    return out


def discard(*stages: DataFrame) -> None:
    """Remove the files of stages that nothing reads any more."""
    for df in stages:
        _remove(df.sparkSession, df._staged_at)
        _made[:] = [x for x in _made if x[1] != df._staged_at]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def words(text: str | Column) -> Column:
    """Array of the words of a text, empty for null; JVM-side."""
    col = F.col(text) if isinstance(text, str) else text
    return F.filter(F.split(F.coalesce(col, F.lit("")), WORD_BREAK), lambda w: w != "")


def n_words(text: str | Column) -> Column:
    """Number of words as BIGINT: pieces of the split less an empty one at either end."""
    col = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    parts = F.split(col, WORD_BREAK)
    empty = F.when(F.element_at(parts, 1) == "", 1).otherwise(0) + F.when(
        (F.size(parts) > 1) & (F.element_at(parts, -1) == ""), 1
    ).otherwise(0)
    return (F.size(parts) - empty).cast("bigint")


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit mixing generator, elementwise on uint64."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def text_slices(texts: pa.Array, most_rows: int = 500, most_bytes: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """(from, to) of runs of texts that are few and short together; a longer text is a run of its own."""
    ends = np.cumsum(pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False).astype(np.int64))
    lo, n = 0, len(texts)
    while lo < n:
        before = ends[lo - 1] if lo else 0
        hi = min(lo + most_rows, max(lo + 1, int(np.searchsorted(ends, before + most_bytes, side="right"))))
        yield lo, hi
        lo = hi
