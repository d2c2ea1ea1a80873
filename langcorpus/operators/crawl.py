"""Crawl over a stored link graph: links, scope, seeds, breadth-first and focused order, caps, politeness, liveness.

A crawl is a loop over rounds with one plan per round.  What a round fetches is appended to a log (a folder per round
below the session's shared folder), and the frontier is written anew; so lineage is bounded, lost executors cost one
round at most, and pages already fetched are never written again.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import MEDIA, TARGETS, host, path_language
from ..sources.folders import shared_folder, staged
from .order import numbered


def page_links(pages: DataFrame) -> DataFrame:
    """(page_id, url, ordinal, href) of every anchor."""
    found = F.regexp_extract_all("html", F.lit('<a [^>]*href="([^"]*)"'), F.lit(1))
    return pages.select("page_id", "url", F.posexplode(found).alias("ordinal", "href"))


def text_links(links: DataFrame) -> DataFrame:
    """Links that may hold text: no media, no other schemes."""
    low = F.lower(F.regexp_replace("href", "[?#].*$", ""))
    return links.filter(~low.rlike(MEDIA) & ~F.col("href").rlike("^(mailto|javascript|tel):"))


def resolve(links: DataFrame) -> DataFrame:
    """(page_id, ordinal, target_url): relative links against their page, fragments dropped."""
    href = F.regexp_replace("href", "#.*$", "")
    root = F.regexp_extract("url", "^([a-zA-Z]+://[^/?#]*)", 1)
    folder = F.regexp_replace(F.regexp_replace("url", "[?#].*$", ""), "/[^/]*$", "/")
    target = F.when(href.rlike("^[a-zA-Z]+://"), href).when(href.startswith("/"), F.concat(root, href)).otherwise(F.concat(folder, href))
    return links.select("page_id", "ordinal", target.alias("target_url"))


def _slot(token: Column, n: Column) -> Column:
    return F.pmod(F.conv(F.substring(token, 1, 8), 16, 10).cast("bigint"), n)


def derived_graph(pages: DataFrame) -> DataFrame:
    """(src_id, dst_id): a synthetic graph, as no stored link leads to a stored page.  Half the links stay within the
    language of their page, the others go anywhere; places come from a digest of the link."""
    own = pages.select("page_id", path_language(F.col("url")).alias("lang"))
    total = own.agg(F.count("*").alias("n_all"))
    place = numbered(numbered(own, ["page_id"], "k_all"), ["page_id"], "k_lang", ["lang"])
    sizes = own.groupBy("lang").agg(F.count("*").alias("n_lang"))
    token = F.md5(F.concat_ws("|", "url", "href", F.col("ordinal").cast("string")))
    edges = page_links(pages).select("page_id", token.alias("token")).join(place.select("page_id", "lang"), "page_id").join(sizes, "lang")
    edges = edges.crossJoin(F.broadcast(total))  # one row
    near = F.substring("token", 9, 1) < "8"
    edges = edges.select(
        F.col("page_id").alias("src_id"), "lang", near.alias("near"), F.when(near, _slot(F.col("token"), F.col("n_lang"))).otherwise(_slot(F.col("token"), F.col("n_all"))).alias("k")
    )
    a = edges.filter("near").join(place.select("lang", F.col("k_lang").alias("k"), F.col("page_id").alias("dst_id")), ["lang", "k"])
    b = edges.filter("not near").join(place.select(F.col("k_all").alias("k"), F.col("page_id").alias("dst_id")), "k")
    return a.select("src_id", "dst_id").union(b.select("src_id", "dst_id"))


def relevant_pages(pages: DataFrame, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Ground truth of the tables: pages whose path names a target.  Crawls take relevance from identification instead."""
    return pages.filter(path_language(F.col("url")).isin(*targets)).select("page_id")


def choose_seeds(pages: DataFrame, per_tld: int = 1, known: DataFrame | None = None) -> DataFrame:
    """(tld, host, page_id): the sites with most links of each top-level domain, their smallest page as seed; and the
    smallest page of every site of ``known(host)``, sites known to hold a target language."""
    counted = pages.select("page_id", host(F.col("url")).alias("host"), F.size(F.regexp_extract_all("html", F.lit('<a [^>]*href="([^"]*)"'), F.lit(1))).alias("links"))
    sites = counted.groupBy("host").agg(F.sum("links").alias("links"), F.min("page_id").alias("page_id")).withColumn("tld", F.regexp_extract("host", "([a-z]+)$", 1))
    rank = F.row_number().over(Window.partitionBy("tld").orderBy(F.col("links").desc(), "host"))
    seeds = sites.withColumn("k", rank).filter(F.col("k") <= per_tld).select("tld", "host", "page_id")
    if known is None:
        return seeds
    return seeds.unionByName(sites.join(known.select("host").distinct(), "host", "left_semi").select("tld", "host", "page_id")).distinct()


def scoped(edges: DataFrame, pages: DataFrame, tlds: list[str]) -> DataFrame:
    """Edges between pages of the given top-level domains."""
    inside = pages.filter(F.regexp_extract(host(F.col("url")), "([a-z]+)$", 1).isin(*tlds)).select("page_id")
    one = edges.join(inside.withColumnRenamed("page_id", "src_id"), "src_id", "left_semi")
    return one.join(inside.withColumnRenamed("page_id", "dst_id"), "dst_id", "left_semi").select("src_id", "dst_id")


def breadth_first(edges: DataFrame, seeds: DataFrame, max_depth: int = 20, hosts: DataFrame | None = None, retire_after: int | None = None) -> DataFrame:
    """(page_id, depth) of every page within ``max_depth`` links of a seed; each level is appended to the log.

    ``retire_after``: a site's queue takes that many pages (by ``hosts(page_id, host)``) and no more; within a level the
    first by digest get in.
    """
    spark, folder = edges.sparkSession, shared_folder(edges.sparkSession, "crawl")
    schema = "page_id bigint, depth int"
    edges = staged(edges.select("src_id", "dst_id").distinct(), "edges")  # read for every depth
    sites = None if retire_after is None else staged(hosts.select("page_id", "host").dropDuplicates(["page_id"]), "sites")

    def admitted(found: DataFrame, seen: DataFrame | None) -> DataFrame:
        if sites is None:
            return found
        rank = F.row_number().over(Window.partitionBy("host").orderBy(F.md5(F.col("page_id").cast("string")), "page_id"))
        ranked = found.join(sites, "page_id").withColumn("k", rank)
        if seen is None:
            return ranked.filter(F.col("k") <= retire_after).select("page_id")
        before = seen.join(sites, "page_id").groupBy("host").agg(F.count("*").alias("n"))
        return ranked.join(before, "host", "left").filter(F.col("k") + F.coalesce("n", F.lit(0)) <= retire_after).select("page_id")

    def write(rows: DataFrame, depth: int) -> DataFrame:
        rows.select(F.col("page_id").cast("bigint"), F.lit(depth).alias("depth")).write.parquet(f"{folder}/level={depth}")
        return spark.read.schema(schema).parquet(f"{folder}/level={depth}")

    front = write(admitted(seeds.select("page_id").distinct(), None), 0)
    for depth in range(1, max_depth + 1):
        seen = spark.read.schema(schema).parquet(folder).select("page_id", "depth")
        new = edges.join(front, edges.src_id == front.page_id, "left_semi").select(F.col("dst_id").alias("page_id")).distinct()
        front = write(admitted(new.join(seen, "page_id", "left_anti"), seen), depth)
        if front.isEmpty():
            break
    return spark.read.schema(schema).parquet(folder).select("page_id", "depth")


#: Largest budget of a round that a top-k heap holds; beyond it the frontier is ranked by range partitions.
HEAP_BUDGET = 1_000_000
_LOG = "page_id bigint, round int, depth int, precedence int, misses int, relevant boolean"


def crawl(
    edges: DataFrame, seeds: DataFrame, relevant: DataFrame, rounds: int | None = None, budget: int = 20, order: str = "precedence", expand: str = "all", tolerance: int | None = None,
    hosts: DataFrame | None = None, per_host: int | None = None, preferred: DataFrame | None = None, min_yield_ppm: int | None = None, min_pages: int = 3,
) -> DataFrame:
    """(page_id, round, depth, precedence, misses, relevant): a crawl with ``budget`` pages a round.

    It goes on until nothing waits, or for ``rounds`` rounds.  ``relevant(page_id)`` holds what identification in the
    loop accepts.  A page found twice keeps its best precedence, least depth and least misses.

    ``order``: ``precedence`` takes links of relevant pages first (links of ``preferred(page_id)`` pages where given,
    such as those that declare a target language), ``breadth`` goes by depth alone.  ``expand``: ``all`` links, those of
    ``relevant`` pages only, or only the ``relevant_same_host`` ones of them.  ``tolerance``: go on while that many pages
    since the last relevant one were irrelevant.  ``per_host``: at most so many pages of one host a round, by
    ``hosts(page_id, host)``; pages without a host count as one host.  ``min_yield_ppm``: a site of which ``min_pages`` or more
    are fetched, and whose ``useful`` characters of all ``total`` ones (columns of ``hosts``) are fewer, is left for good.
    """
    spark, folder = edges.sparkSession, shared_folder(edges.sparkSession, "crawl")
    edges = edges.select("src_id", "dst_id").distinct()
    sites = None if hosts is None else staged(hosts.dropDuplicates(["page_id"]), "sites")
    if expand == "relevant_same_host":
        site = sites.select("page_id", "host")
        edges = edges.join(site.toDF("src_id", "a"), "src_id").join(site.toDF("dst_id", "b"), "dst_id").filter("a = b").select("src_id", "dst_id")
    edges = staged(edges, "edges")  # read in every round
    flags = relevant.select("page_id").distinct().withColumn("relevant", F.lit(True))
    if preferred is not None:
        flags = flags.join(preferred.select("page_id").distinct().withColumn("first", F.lit(True)), "page_id", "full")
    else:
        flags = flags.withColumn("first", F.lit(True))
    flags = staged(flags, "relevant")
    waiting = seeds.select(F.col("page_id").cast("bigint")).distinct().select("page_id", F.lit(0).alias("precedence"), F.lit(0).alias("depth"), F.lit(0).alias("misses"))
    first = ["precedence"] if order == "precedence" else []
    turn = [*first, "depth", "token", "page_id"]
    log = None
    for number in itertools.count(1) if rounds is None else range(1, rounds + 1):
        ready = waiting.withColumn("token", F.md5(F.col("page_id").cast("string")))
        if per_host is not None:
            place = F.row_number().over(Window.partitionBy("host").orderBy(*turn))
            ready = ready.join(sites.select("page_id", "host"), "page_id", "left").withColumn("place", place).filter(F.col("place") <= per_host).drop("host", "place")
        taken = ready.orderBy(*turn).limit(budget) if budget <= HEAP_BUDGET else numbered(ready, turn, "rank").filter(F.col("rank") < budget).drop("rank")
        taken = taken.join(flags, "page_id", "left").withColumns({"relevant": F.coalesce("relevant", F.lit(False)), "first": F.coalesce("first", F.lit(False))})
        misses = F.when(F.col("relevant"), 0).otherwise(F.col("misses") + 1)
        taken = taken.select("page_id", F.lit(number).alias("round"), "depth", "precedence", misses.alias("misses"), "relevant", "first")
        taken.write.parquet(f"{folder}/part={number}")
        taken = spark.read.schema(_LOG + ", first boolean").parquet(f"{folder}/part={number}")
        log = spark.read.schema(_LOG).parquet(folder).drop("part")
        if taken.isEmpty():
            break
        open_ = taken
        if expand != "all":
            open_ = open_.filter("relevant")
        if tolerance is not None:
            open_ = open_.filter(F.col("misses") <= tolerance)
        out = open_.select(F.col("page_id").alias("src_id"), "first", "depth", "misses").join(edges, "src_id")
        found = out.select(F.col("dst_id").alias("page_id"), F.when(F.col("first"), 0).otherwise(1).alias("precedence"), (F.col("depth") + 1).alias("depth"), "misses")
        merged = waiting.unionByName(found).join(log, "page_id", "left_anti").groupBy("page_id")
        waiting = merged.agg(F.min("precedence").alias("precedence"), F.min("depth").alias("depth"), F.min("misses").alias("misses"))
        if min_yield_ppm is not None:
            waiting = waiting.join(sites.join(black_list(log, sites, min_yield_ppm, min_pages), "host", "left_semi").select("page_id"), "page_id", "left_anti")
        waiting = staged(waiting, "frontier")
    return log


def site_yields(log: DataFrame, sites: DataFrame) -> DataFrame:
    """(host, fetched, yield_ppm): useful characters of all characters fetched from a site."""
    rows = log.select("page_id").join(sites, "page_id").groupBy("host").agg(F.count("*").alias("fetched"), F.sum("useful").alias("useful"), F.sum("total").alias("total"))
    return rows.select("host", "fetched", F.call_function("div", F.col("useful") * 1_000_000, F.greatest("total", F.lit(1))).alias("yield_ppm"))


def black_list(log: DataFrame, sites: DataFrame, min_yield_ppm: int, min_pages: int = 3) -> DataFrame:
    """(host) of sites that yield too little."""
    return site_yields(log, sites).filter((F.col("fetched") >= min_pages) & (F.col("yield_ppm") < min_yield_ppm)).select("host")


def live_queues(log: DataFrame, hosts: DataFrame) -> DataFrame:
    """(round, fetched, live): sites that still have a page to fetch in or after each round of a crawl."""
    rows = log.select("page_id", "round").join(hosts.select("page_id", "host"), "page_id")
    last = rows.groupBy("host").agg(F.max("round").alias("last")).groupBy("last").agg(F.count("*").alias("ends"))
    rounds = log.groupBy("round").agg(F.count("*").alias("fetched"))
    return rounds.join(last, F.col("last") >= F.col("round"), "left").groupBy("round", "fetched").agg(F.coalesce(F.sum("ends"), F.lit(0)).cast("bigint").alias("live"))


def harvest(log: DataFrame) -> DataFrame:
    """(round, fetched, hits, total_fetched, total_hits, ppm) along a crawl; one row per round."""
    rounds = log.groupBy("round").agg(F.count("*").alias("fetched"), F.count_if("relevant").alias("hits"))
    order = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0)
    total, hits = F.sum("fetched").over(order), F.sum("hits").over(order)
    return rounds.select("round", "fetched", "hits", total.alias("total_fetched"), hits.alias("total_hits"), F.call_function("div", hits * 1_000_000, total).alias("ppm"))


def queue_caps(links: DataFrame, cap: int = 100_000) -> DataFrame:
    """(host, queued, kept): distinct links of each site's queue and how many it takes before it is retired."""
    queued = links.select(host(F.col("target_url")).alias("host"), "target_url").distinct().groupBy("host").agg(F.count("*").alias("queued"))
    return queued.select("host", "queued", F.least("queued", F.lit(cap)).cast("bigint").alias("kept"))


def robots(pages: DataFrame) -> DataFrame:
    """(host, path_prefix, delay_ms): a derived fixture of directives, a row per site; an empty prefix forbids nothing."""
    h = F.conv(F.substring(F.md5("host"), 1, 2), 16, 10).cast("int")
    sites = pages.select(host(F.col("url")).alias("host")).distinct()
    return sites.select("host", F.when(h < 13, "/").when(h < 26, "/de").otherwise("").alias("path_prefix"), (500 + 10 * h).cast("bigint").alias("delay_ms"))


def allowed_pages(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """(page_id, host, delay_ms) of pages that no directive of their site forbids."""
    path = F.regexp_extract("url", "://[^/]*(/[^?#]*)", 1)
    rows = pages.select("page_id", host(F.col("url")).alias("host"), path.alias("path")).join(rules, "host")
    return rows.filter((F.col("path_prefix") == "") | ~F.col("path").startswith(F.col("path_prefix"))).select("page_id", "host", "delay_ms")


def schedule(pages: DataFrame, rules: DataFrame) -> DataFrame:
    """(page_id, host, start_ms): allowed pages, one at a time per site with its delay between them."""
    place = F.row_number().over(Window.partitionBy("host").orderBy("page_id")) - 1
    return allowed_pages(pages, rules).select("page_id", "host", (place * F.col("delay_ms")).cast("bigint").alias("start_ms"))


def simulate_rate(pages: DataFrame, rules: DataFrame, workers: int = 600, fetch_ms: int = 200) -> DataFrame:
    """(pages, hosts, longest_ms, work_ms, makespan_ms): the least time for all pages by so many workers; no site is
    fetched faster than its delay, and no worker fetches two pages at once."""
    site = allowed_pages(pages, rules).groupBy("host").agg(F.count("*").alias("n"), F.max("delay_ms").alias("delay_ms"))
    out = site.agg(F.sum("n").alias("pages"), F.count("*").alias("hosts"), F.max((F.col("n") - 1) * F.col("delay_ms") + fetch_ms).alias("longest_ms"), (F.sum("n") * fetch_ms).alias("work_ms"))
    return out.withColumn("makespan_ms", F.greatest(F.col("longest_ms"), F.call_function("div", F.col("work_ms") + workers - 1, F.lit(workers))))


def liveness(pages: DataFrame) -> DataFrame:
    """(page_id, host, status) of a second crawl: a derived fixture, whole sites blocked or single pages gone."""
    at = host(F.col("url"))
    blocked = F.conv(F.substring(F.md5(F.concat(at, F.lit("r"))), 1, 2), 16, 10).cast("int") < 64
    gone = F.conv(F.substring(F.md5(F.concat(F.col("url"), F.lit("r"))), 1, 2), 16, 10).cast("int") < 128
    return pages.select("page_id", at.alias("host"), F.when(blocked, "blocked").when(gone, "gone").otherwise("alive").alias("status"))


def link_rot(before: DataFrame, now: DataFrame) -> DataFrame:
    """(links, links_lost, links_ppm, sites, sites_lost, sites_ppm) of ``(page_id, host, status)`` of two crawls.

    A link is lost that worked before and does not now; a site is lost when no page of it works any more.  Pages that
    only the later crawl knows are no links of the first.
    """
    old = before.filter("status = 'alive'").select("page_id", "host")
    both = old.join(now.select("page_id", F.col("status").alias("now")), "page_id", "full").filter("host is not null")
    lost = F.coalesce(F.col("now") != "alive", F.lit(True))
    sites = both.groupBy("host").agg(F.count("*").alias("n"), F.count_if(lost).alias("lost"))
    out = sites.agg(F.sum("n").alias("links"), F.sum("lost").alias("links_lost"), F.count("*").alias("sites"), F.count_if(F.col("n") == F.col("lost")).alias("sites_lost"))
    ppm = lambda a, b: F.call_function("div", F.col(a) * 1_000_000, F.col(b))
    return out.select("links", "links_lost", ppm("links_lost", "links").alias("links_ppm"), "sites", "sites_lost", ppm("sites_lost", "sites").alias("sites_ppm"))
