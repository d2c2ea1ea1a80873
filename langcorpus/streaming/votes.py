"""The curation board on a stream of events: the same votes, tallies and windows as in batch.

The stream appends votes and expert actions to a table (Spark's file sink, each row exactly once); the board is a view
of that table.  A verification may arrive after votes that it closes out, or with an earlier time than votes already
counted, so the last valid vote of a user is known only from all of that user's votes: keeping just a running total
would be wrong, and keeping all votes as operator state would grow without end.  Windowed sums need only their window
and are kept as state behind a watermark.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators import curation


def event_stream(spark: SparkSession, path: str, files_per_batch: int = 100) -> DataFrame:
    """The Parquet files at ``path`` (a folder or a pattern) and those that arrive later, as a stream."""
    schema = spark.read.parquet(path).schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def log_votes(events: DataFrame, pages: DataFrame, folder: str) -> None:
    """Append the votes of all events that are there now to ``folder/log``; a later call goes on from there."""
    run = (
        curation.votes(events, pages)
        .writeStream.format("parquet")
        .option("checkpointLocation", f"{folder}/checkpoint")
        .trigger(availableNow=True)
        .start(f"{folder}/log")
    )
    run.awaitTermination()


def live_board(spark: SparkSession, pages: DataFrame, folder: str) -> DataFrame:
    """The board as of the votes logged so far."""
    return curation.board(pages, spark.read.parquet(f"{folder}/log"))


def log_windows(events: DataFrame, pages: DataFrame, folder: str, length: str, slide: str | None = None, late: str = "30 days") -> None:
    """Keep windowed sums of votes in ``folder/windows``: each batch writes the windows it changed.

    Votes later than ``late`` behind the newest one may be dropped.  A batch that is run again overwrites its own rows.
    """

    def put(changed: DataFrame, batch: int) -> None:
        changed.write.mode("overwrite").parquet(f"{folder}/windows/batch={batch}")

    log = curation.votes(events, pages).withWatermark("ts", late)
    run = (
        curation.windowed_votes(log, length, slide)
        .writeStream.outputMode("update")
        .option("checkpointLocation", f"{folder}/checkpoint")
        .trigger(availableNow=True)
        .foreachBatch(put)
        .start()
    )
    run.awaitTermination()


def live_windows(spark: SparkSession, folder: str) -> DataFrame:
    """(start, net, n): of each window the newest sums."""
    newest = F.row_number().over(Window.partitionBy("start").orderBy(F.desc("batch")))
    rows = spark.read.parquet(f"{folder}/windows").withColumn("k", newest)
    return rows.filter("k = 1").select("start", "net", "n")
