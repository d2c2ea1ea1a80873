"""Stream operators over the vote log, each run to the end of what is there and read back from its sink."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..sources.folders import shared_folder


def to_folder(rows: DataFrame, folder: str, mode: str = "append") -> None:
    """Run a stream over everything that is there now; a later call goes on from the checkpoint."""
    if mode == "append":
        run = rows.writeStream.format("parquet").option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).start(f"{folder}/rows")
    else:

        def put(batch: DataFrame, number: int) -> None:  # a batch that runs again overwrites its own rows
            batch.write.mode("overwrite").parquet(f"{folder}/rows/batch={number}")

        run = rows.writeStream.outputMode("update").option("checkpointLocation", f"{folder}/checkpoint").trigger(availableNow=True).foreachBatch(put).start()
    run.awaitTermination()


def late_rows(spark: SparkSession, events: DataFrame, first_day: int = 15) -> DataFrame:
    """(kept, dropped): a later half arrives first, so that the earlier half is behind the watermark and is dropped."""
    inbox, folder = shared_folder(spark, "inbox"), shared_folder(spark, "late")
    given = events.select("event_id", F.col("ts").cast("timestamp").alias("ts"))
    late = F.dayofmonth("ts") < first_day
    total = given.count()
    windows = None
    for part in (given.filter(~late), given.filter(late)):
        part.coalesce(1).write.mode("append").parquet(inbox)
        stream = spark.readStream.schema("event_id bigint, ts timestamp").parquet(inbox).withWatermark("ts", "1 hour")
        to_folder(stream.groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n")), folder, "update")
        windows = spark.read.parquet(f"{folder}/rows")
    newest = windows.groupBy("window").agg(F.max_by("n", "batch").alias("n"))
    return newest.agg(F.sum("n").alias("kept")).select("kept", (F.lit(total) - F.col("kept")).alias("dropped"))


def deduplicated(events: DataFrame, folder: str) -> DataFrame:
    """(user_id, event_type): one row per key inside the watermark."""
    rows = events.select(F.col("ts").cast("timestamp").alias("ts"), "user_id", "event_type").withWatermark("ts", "31 days")
    to_folder(rows.dropDuplicatesWithinWatermark(["user_id", "event_type"]), folder)
    return events.sparkSession.read.parquet(f"{folder}/rows").select("user_id", "event_type")


def with_directory(log: DataFrame, directory: DataFrame, folder: str) -> DataFrame:
    """(event_id, page_id, host): stream of votes joined with the stored directory."""
    to_folder(log.join(directory, "page_id").select("event_id", "page_id", "host"), folder)
    return log.sparkSession.read.parquet(f"{folder}/rows")


def near_actions(votes: DataFrame, actions: DataFrame, folder: str, hours: int = 24) -> DataFrame:
    """(event_id, action_id): votes at most so long before an expert's action on their page; two streams, both bounded."""
    v = votes.select(F.col("event_id"), F.col("page_id").alias("p"), F.col("ts").alias("at")).withWatermark("at", "1 hour")
    a = actions.select(F.col("event_id").alias("action_id"), "page_id", F.col("ts").alias("done")).withWatermark("done", "1 hour")
    soon = F.expr(f"p = page_id AND done >= at AND done <= at + INTERVAL {hours} HOURS")
    to_folder(v.join(a, soon).select("event_id", "action_id"), folder)
    return votes.sparkSession.read.parquet(f"{folder}/rows")


def _close(key: tuple, parts: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    closed, times = state.get if state.exists else (None, [])
    times = list(times)
    for part in parts:
        times += part.loc[part.kind == "vote", "us"].tolist()
        done = part.loc[part.kind != "vote", "us"]
        if len(done):
            closed = int(done.min()) if closed is None else min(closed, int(done.min()))
    if closed is not None:  # a vote after the closing never counts again; those before it may still be closed out
        times = [t for t in times if t < closed]
    state.update((closed, times))
    yield pd.DataFrame({"page_id": [key[0]], "counted": [len(times)], "closed_at": pd.array([closed], dtype="Int64")})


def closing_votes(log: DataFrame, folder: str) -> DataFrame:
    """(page_id, counted, closed_at): votes before the first action on their page, by state kept per page.

    A verification may come with an earlier time than votes seen before it, so their times stay in the state."""
    rows = log.select("page_id", "kind", F.unix_micros("ts").alias("us")).groupBy("page_id")
    found = rows.applyInPandasWithState(_close, "page_id bigint, counted bigint, closed_at bigint", "closed bigint, times array<bigint>", "update", GroupStateTimeout.NoTimeout)
    to_folder(found, folder, "update")
    newest = log.sparkSession.read.parquet(f"{folder}/rows").groupBy("page_id").agg(F.max_by(F.struct("counted", "closed_at"), "batch").alias("x"))
    return newest.select("page_id", "x.counted", "x.closed_at")


def upserted(spark: SparkSession, events: DataFrame, parts: int = 3) -> DataFrame:
    """(event_type, n): a table kept by batches, with the stream stopped and restarted from its checkpoint between files."""
    inbox, folder = shared_folder(spark, "inbox"), shared_folder(spark, "upsert")
    for k in range(parts):
        events.filter(F.col("event_id") % parts == k).select("event_id", "event_type").coalesce(1).write.mode("append").parquet(inbox)
        stream = spark.readStream.schema("event_id bigint, event_type string").parquet(inbox)
        to_folder(stream.groupBy("event_type").agg(F.count("*").alias("n")), folder, "update")
    rows = spark.read.parquet(f"{folder}/rows")
    return rows.groupBy("event_type").agg(F.max_by("n", "batch").alias("n"))
