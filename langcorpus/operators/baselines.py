"""Other ways to find texts in a language: word lists, addresses, metadata, lexicons, search queries.

Lists and lexicons are model tables cut to a stated number of rows, so broadcasting them is bounded by that number.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import TARGETS, strip_markup, tokens
from ..sources.folders import staged
from .identify import Models

NONE = "none"
#: Charsets that a language is known by; UTF-8 says nothing.
CHARSET_LANGUAGES = (("iso-8859-15", "fr"), ("windows-1252", "de"), ("iso-8859-1", "es"), ("us-ascii", "en"))


def top_words(models: Models, top: int, least: int = 1, min_chars: int = 1) -> DataFrame:
    """(lang, word, rank): the ``top`` commonest words of each language, ties by word."""
    order = Window.partitionBy("lang").orderBy(F.col("cnt").desc(), "feature")
    words = models.features.filter((F.col("order") == 0) & (F.col("cnt") >= least) & (F.length("feature") >= min_chars))
    return words.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).select("lang", F.col("feature").alias("word"), "rank")


def function_word_hits(docs: DataFrame, key: list[str], lists: DataFrame, text: str = "text") -> DataFrame:
    """(key..., lang, hits): tokens on each language's list; ``lists`` is short and broadcast."""
    found = docs.select(*key, F.explode(tokens(F.col(text))).alias("word"))
    return found.join(F.broadcast(lists.select("lang", "word")), "word").groupBy(*key, "lang").agg(F.count("*").alias("hits"))


def by_function_words(docs: DataFrame, key: list[str], lists: DataFrame, min_hits: int = 3, text: str = "text") -> DataFrame:
    """(key..., lang, hits): the language whose short frequent words occur most, ``none`` below ``min_hits``."""
    best = F.min(F.struct((-F.col("hits")).alias("n"), "lang"))
    top = function_word_hits(docs, key, lists, text).groupBy(*key).agg(best.alias("b"))
    out = docs.select(*key).join(top, key, "left")
    hits = F.coalesce(-F.col("b.n"), F.lit(0))
    return out.select(*key, F.when(hits >= min_hits, F.col("b.lang")).otherwise(NONE).alias("lang"), hits.alias("hits"))


def url_text(url: Column) -> Column:
    """An address without its language segment, whose words a classifier may learn."""
    return F.regexp_replace(url, "/[a-z]{2}/", "/")


def page_charset(html: Column) -> Column:
    return F.lower(F.regexp_extract(html, '(?i)<meta[^>]*charset="?([a-zA-Z0-9-]+)', 1))


def declared_language(html: Column) -> Column:
    return F.lower(F.regexp_extract(html, '(?i)<html[^>]*lang="([a-z]+)"', 1))


def by_charset(charset: Column) -> Column:
    out = F.lit(NONE)
    for name, lang in CHARSET_LANGUAGES:
        out = F.when(charset == name, lang).otherwise(out)
    return out


def by_lexicon(docs: DataFrame, key: list[str], lexicon: DataFrame, min_ppm: int = 500_000, text: str = "text") -> DataFrame:
    """(key..., words, known_ppm, pass): share of a text's words in a spelling lexicon ``(word)``; joined, not broadcast."""
    found = docs.select(*key, F.explode(tokens(F.col(text))).alias("word"))
    known = found.join(lexicon.select("word").distinct().withColumn("hit", F.lit(1)), "word", "left")
    out = known.groupBy(*key).agg(F.count("*").alias("words"), F.call_function("div", F.count("hit") * 1_000_000, F.count("*")).alias("known_ppm"))
    return out.withColumn("pass", F.col("known_ppm") >= min_ppm)


def suffixes(models: Models, lang: str, size: int = 3, top: int = 200) -> DataFrame:
    """(suffix): the commonest word endings of a language; a stand-in for a morphological analyser."""
    words = models.features.filter((F.col("order") == 0) & (F.col("lang") == lang) & (F.length("feature") > size))
    counted = words.groupBy(F.substring("feature", -size, size).alias("suffix")).agg(F.sum("cnt").alias("n"))
    return counted.orderBy(F.desc("n"), "suffix").limit(top).select("suffix")


def by_suffixes(rows: DataFrame, key: list[str], endings: DataFrame, text: str, size: int = 3, min_ppm: int = 600_000) -> DataFrame:
    """(key..., words, analysed_ppm): sentences of which enough longer words have a known ending."""
    found = rows.select(*key, F.explode(tokens(F.col(text))).alias("word")).filter(F.length("word") > size)
    met = found.withColumn("suffix", F.substring("word", -size, size)).join(F.broadcast(endings.withColumn("hit", F.lit(1))), "suffix", "left")
    out = met.groupBy(*key).agg(F.count("*").alias("words"), F.call_function("div", F.count("hit") * 1_000_000, F.count("*")).alias("analysed_ppm"))
    return out.filter(F.col("analysed_ppm") >= min_ppm)


def link_scores(pages: DataFrame, lists: DataFrame, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """(page_id, hits, words, article_ppm, score): frequent short words of the targets per word, and the share of the page
    that is no boilerplate; what a crawler may score the links of a page by."""
    given = pages.select("page_id", strip_markup(F.col("html")).alias("text"), strip_markup(F.col("html"), "article").alias("article"))
    sizes = given.select("page_id", F.size(tokens(F.col("text"))).cast("bigint").alias("words"), F.length("text").cast("bigint").alias("n"), F.length("article").cast("bigint").alias("a"))
    hits = function_word_hits(given.select("page_id", "text"), ["page_id"], lists.filter(F.col("lang").isin(*targets))).groupBy("page_id").agg(F.max("hits").alias("hits"))
    out = sizes.join(hits, "page_id", "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    ppm = lambda a, b: F.call_function("div", F.col(a) * 1_000_000, F.greatest(b, F.lit(1)))
    return out.select("page_id", "hits", "words", ppm("a", "n").alias("article_ppm"), (ppm("hits", "words") + ppm("a", "n")).alias("score"))


# --- search queries ------------------------------------------------------------------------------------------------


def doc_words(docs: DataFrame, min_chars: int = 1) -> DataFrame:
    """(doc_id, word, n): the searchable words of each document, written once for all queries."""
    rows = docs.select("doc_id", F.explode(tokens(F.col("text"))).alias("word")).filter(F.length("word") >= min_chars)
    return staged(rows.groupBy("doc_id", "word").agg(F.count("*").alias("n")), "doc-words")


def tuple_hits(index: DataFrame, tuples: list[tuple[str, ...]]) -> DataFrame:
    """(terms, doc_id, score): documents that hold every word of a tuple; the stated tuples are broadcast."""
    spark = index.sparkSession
    rows = [(" ".join(t), w, len(t)) for t in tuples for w in t]
    wanted = spark.createDataFrame(rows, "terms string, word string, size int")
    met = index.join(F.broadcast(wanted), "word").groupBy("terms", "size", "doc_id").agg(F.count("*").alias("found"), F.sum("n").alias("score"))
    return met.filter("found = size").select("terms", "doc_id", "score")


def seed_tuples(seeds: list[str], size: int = 3, n: int = 10) -> list[tuple[str, ...]]:
    """``n`` of all combinations of the seed words, first by digest."""
    from hashlib import md5

    made = list(combinations(sorted(seeds), size))
    return sorted(made, key=lambda t: (md5("|".join(t).encode()).hexdigest(), t))[:n]


def contrast_queries(index: DataFrame, labels: DataFrame, wanted: str, other: str, rounds: int = 3, start: int = 3, terms: int = 2) -> list[tuple]:
    """Rounds of (round, plus, minus, matches, doc_id, lang): a query asks for the terms that set relevant documents off
    and forbids those that set irrelevant ones off; its best hit not seen before joins the set that identification says.

    ``labels(doc_id, lang)`` is the identifier's answer.  The driver holds the few documents of both sets and the terms.
    """
    token = F.md5(F.col("doc_id").cast("string"))
    first = lambda x: [r.doc_id for r in labels.filter(F.col("lang") == x).orderBy(token, "doc_id").limit(start).collect()]
    good, bad, out = first(wanted), first(other), []
    for number in range(1, rounds + 1):
        side = F.when(F.col("doc_id").isin(*good), "a").when(F.col("doc_id").isin(*bad), "b")
        known = index.filter(F.col("doc_id").isin(*good, *bad)).withColumn("side", side)
        a, b = F.coalesce(F.sum(F.when(F.col("side") == "a", F.col("n"))), F.lit(0)), F.coalesce(F.sum(F.when(F.col("side") == "b", F.col("n"))), F.lit(0))
        counted = known.groupBy("word").agg(a.alias("a"), b.alias("b"))
        plus = [r.word for r in counted.filter("b = 0").orderBy(F.desc("a"), "word").limit(terms).collect()]
        minus = [r.word for r in counted.filter("a = 0").orderBy(F.desc("b"), "word").limit(terms).collect()]
        met = index.filter(F.col("word").isin(*plus, *minus))
        score = F.sum(F.when(F.col("word").isin(*plus), F.col("n")).otherwise(0))
        match = met.groupBy("doc_id").agg(F.count_if(F.col("word").isin(*plus)).alias("p"), F.count_if(F.col("word").isin(*minus)).alias("m"), score.alias("score"))
        match = match.filter((F.col("p") == len(plus)) & (F.col("m") == 0)).join(labels, "doc_id")
        matches = match.count()
        hit = match.filter(~F.col("doc_id").isin(*good, *bad)).orderBy(F.desc("score"), "doc_id").limit(1).collect()
        if hit:
            (good if hit[0].lang == wanted else bad).append(hit[0].doc_id)
        out.append((number, " ".join(plus), " ".join(minus), matches, hit[0].doc_id if hit else None, hit[0].lang if hit else None))
    return out
