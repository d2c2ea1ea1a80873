"""The board on a stream equals the board in batch, also when events come in several files and at several times."""

from langcorpus.operators import curation
from langcorpus.streaming import votes

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_live_board_and_windows(spark, tmp_path):
    pages, events = spark.read.parquet(f"{SF}/pages.parquet"), spark.read.parquet(f"{SF}/events.parquet")
    inbox, board, windows = (f"{tmp_path}/{x}" for x in ("in", "board", "windows"))
    for turn in (0, 1):
        events.filter(f"event_id % 2 = {turn}").repartition(3).write.mode("append").parquet(inbox)
        votes.log_votes(votes.event_stream(spark, inbox, 2), pages, board)
        seen = spark.read.parquet(inbox)
        assert rows(votes.live_board(spark, pages, board)) == rows(curation.board(pages, curation.votes(seen, pages)))
        votes.log_windows(votes.event_stream(spark, inbox, 2), pages, windows, "1 day", late="400 days")
        assert rows(votes.live_windows(spark, windows)) == rows(curation.windowed_votes(curation.votes(seen, pages), "1 day"))
