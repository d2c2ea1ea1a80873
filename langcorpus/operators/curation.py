"""The curation board: publishing, votes, actions of experts, decisions, sites that are discarded; the stream is in ``streaming``."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import LANGUAGES, TARGETS, host
from .order import numbered


def votes(events: DataFrame, pages: DataFrame) -> DataFrame:
    """(event_id, ts, user_id, page_id, vote, kind, lang, scope): the event log read as votes and actions of experts.

    Purchases and clicks are for a page, errors against it.  Every tenth user is an expert: their sign-ups verify, and
    their errors with ``k`` below 5 change the language to slot ``k mod 4``; from ``k`` 95 on an expert's action holds for the
    whole site.  Views, and sign-ups of others, are no votes.
    """
    place = numbered(pages.select("page_id"), ["page_id"], "k")
    total = pages.agg(F.count("*").alias("n"))
    expert = F.col("user_id") % 10 == 0
    slot = F.get_json_object("props", "$.k").cast("int")
    change = expert & (F.col("event_type") == "error") & (slot < 5)
    kind = F.when(change, "change").when(F.col("event_type").isin("purchase", "click", "error"), "vote").when((F.col("event_type") == "signup") & expert, "verify")
    vote = F.when(change, 0).when(F.col("event_type").isin("purchase", "click"), 1).when(F.col("event_type") == "error", -1).otherwise(0)
    lang = F.when(change, F.element_at(F.array(*[F.lit(x) for x in LANGUAGES]), slot % len(LANGUAGES) + 1))
    scope = F.when(kind != "vote", F.when(slot >= 95, "site").otherwise("page"))
    rows = events.crossJoin(F.broadcast(total)).withColumn("k", F.col("event_id") % F.col("n"))  # one row
    named = [vote.alias("vote"), kind.alias("kind"), lang.alias("lang"), scope.alias("scope")]
    return rows.join(place, "k").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", "page_id", *named).filter("kind is not null")


def actions(log: DataFrame, pages: DataFrame) -> DataFrame:
    """(page_id, ts, event_id, kind, lang, scope) of every page that an expert's action holds for: its own page, or all
    pages of its site.  Site actions are few and by experts, so their join fans out on purpose."""
    done = log.filter("kind <> 'vote'").select("event_id", "ts", "page_id", "kind", "lang", "scope")
    at = pages.select("page_id", host(F.col("url")).alias("host"))
    sites = done.filter("scope = 'site'").join(at, "page_id").drop("page_id")
    return done.filter("scope = 'page'").select("page_id", "ts", "event_id", "kind", "lang", "scope").unionByName(
        sites.join(at, "host").select("page_id", "ts", "event_id", "kind", "lang", "scope")
    )


def closings(done: DataFrame) -> DataFrame:
    """(page_id, closed_at): the first verification or change that holds for each page."""
    return done.groupBy("page_id").agg(F.min("ts").alias("closed_at"))


def tally(log: DataFrame, closed: DataFrame | None = None) -> DataFrame:
    """(page_id, net, n): the last vote of each user on each page, none after the page was closed."""
    rows = log.filter("kind = 'vote'")
    if closed is not None:
        rows = rows.join(closed, "page_id", "left").filter("closed_at is null or ts < closed_at")
    last = rows.groupBy("page_id", "user_id").agg(F.max_by("vote", F.struct("ts", "event_id")).alias("vote"))
    return last.groupBy("page_id").agg(F.sum("vote").cast("bigint").alias("net"), F.count("*").alias("n"))


def board(pages: DataFrame, log: DataFrame, min_votes: int = 3, least: int = 2) -> DataFrame:
    """(page_id, host, net, n, status): verified by an expert, rejected by clear votes, else open."""
    closed = closings(actions(log, pages))
    counted = tally(log, closed)
    net, n = F.coalesce("net", F.lit(0)), F.coalesce("n", F.lit(0))
    status = F.when(F.col("closed_at").isNotNull(), "verified").when((n >= min_votes) & (net <= -least), "rejected").otherwise("open")
    rows = pages.select("page_id", host(F.col("url")).alias("host")).join(counted, "page_id", "left").join(closed, "page_id", "left")
    return rows.select("page_id", "host", net.alias("net"), n.alias("n"), status.alias("status"))


def publish(pages: DataFrame, tags: DataFrame) -> DataFrame:
    """(page_id, url, lang): links of ``pages(page_id, url, text)`` without exact copies, with the most prominent target of
    ``tags(page_id, lang)``."""
    first = pages.groupBy(F.coalesce(F.md5("text"), F.concat(F.lit("null|"), F.col("page_id").cast("string"))).alias("k")).agg(F.min("page_id").alias("page_id")).drop("k")
    return pages.select("page_id", "url").join(first, "page_id", "left_semi").join(tags.select("page_id", "lang"), "page_id")


def language_history(done: DataFrame, published: DataFrame) -> DataFrame:
    """(page_id, seq, lang): the languages that a published page was given, the first by publication."""
    first = published.select("page_id", F.lit(0).alias("seq"), "lang")
    order = Window.partitionBy("page_id").orderBy("ts", "event_id")
    changed = done.filter("kind = 'change'").join(published.select("page_id"), "page_id", "left_semi")
    return first.unionByName(changed.select("page_id", F.row_number().over(order).alias("seq"), "lang"))


def current_language(history: DataFrame) -> DataFrame:
    """(page_id, lang, changes): the language in force and how often it was changed."""
    return history.groupBy("page_id").agg(F.max_by("lang", "seq").alias("lang"), F.max("seq").alias("changes"))


def triage(published: DataFrame, sentences: DataFrame, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Published links that people should see: those with a complete sentence in a target language, of
    ``sentences(page_id, lang)``."""
    found = sentences.filter(F.col("lang").isin(*targets)).select("page_id").distinct()
    return published.join(found, "page_id", "left_semi")


def board_counts(rows: DataFrame) -> DataFrame:
    """(published, verified, rejected, remaining, remaining_ppm)"""
    out = rows.agg(F.count("*").alias("published"), F.count_if(F.col("status") == "verified").alias("verified"), F.count_if(F.col("status") == "rejected").alias("rejected"))
    left = F.col("published") - F.col("rejected")
    return out.select("published", "verified", "rejected", left.alias("remaining"), F.call_function("div", left * 1_000_000, F.col("published")).alias("remaining_ppm"))


def discard_sites(rows: DataFrame, inspect: int = 3, junk: int = 2) -> DataFrame:
    """(host, inspected, bad): sites of whose first ``inspect`` pages ``junk`` or more were rejected."""
    k = F.row_number().over(Window.partitionBy("host").orderBy(F.md5(F.col("page_id").cast("string"))))
    seen = rows.withColumn("k", k).filter(F.col("k") <= inspect)
    return seen.groupBy("host").agg(F.count("*").alias("inspected"), F.count_if(F.col("net") < 0).alias("bad")).filter(F.col("bad") >= junk)


def windowed_votes(log: DataFrame, length: str, slide: str | None = None) -> DataFrame:
    """(start, net, n) of tumbling or sliding windows; the same plan runs on a stream behind a watermark."""
    at = F.window("ts", length, slide) if slide else F.window("ts", length)
    rows = log.filter("kind = 'vote'").groupBy(at.alias("w")).agg(F.sum("vote").cast("bigint").alias("net"), F.count("*").alias("n"))
    return rows.select(F.unix_micros("w.start").alias("start"), "net", "n")


def sessions(log: DataFrame, gap: str = "6 hours") -> DataFrame:
    """(user_id, start, n): a voter's sessions."""
    rows = log.filter("kind = 'vote'").groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"))
    return rows.select("user_id", F.unix_micros("w.start").alias("start"), "n")
