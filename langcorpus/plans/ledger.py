"""One query per relational, stream and user-function operator that the methods stand on, over the given tables."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import registered
from ..functions import text as T
from ..functions.text import LANGUAGES, tokens
from ..operators import baselines as B, corpus, crawl, curation, identify as I, langset
from ..operators.order import numbered
from ..sources import archive
from ..sources.folders import shared_folder, staged
from ..streaming import ledger as S, votes as live
from . import oracle as O
from .catalog import ANSWER, ARRAYS, BOARD, CAND, DONE, LANG_LIST, PREDICTED, STATUS, TEST, VOTES, WINDOWS, doc_lines, doc_sentences, documents, model_folder, models, page_board, page_labels, pages, predicted, query, sets_sql, shares_sql, page_shares, testing, vote_log, with_
from .baselines import top_sql


def table(spark, sf, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


div = lambda a, b: F.call_function("div", a, b)

# --- sources and sinks ---------------------------------------------------------------------------------------------


@query("SELECT page_id, url, length(html) AS n FROM pages")
def o01_scan(spark, sf):
    return pages(spark, sf).select("page_id", "url", F.length("html").cast("bigint").alias("n"))


@query(with_(O.model(), top_sql("fl", 50), select="SELECT lang, word, CAST(rk AS INT) AS rank FROM fl"))
def o02_csv(spark, sf):
    path = shared_folder(spark, "csv")
    B.top_words(models(spark, sf), 50).write.option("header", True).csv(path)
    return spark.read.schema("lang string, word string, rank int").option("header", True).csv(path)


@query("SELECT page_id, lower(regexp_extract(html, '(?i)<meta[^>]*charset=\"?([a-zA-Z0-9-]+)', 1)) AS charset, lower(regexp_extract(html, '(?i)<html[^>]*lang=\"([a-z]+)\"', 1)) AS lang FROM pages")
def o03_json(spark, sf):
    path = shared_folder(spark, "json")
    h = F.col("html")
    pages(spark, sf).select("page_id", B.page_charset(h).alias("charset"), B.declared_language(h).alias("lang")).write.json(path)
    return spark.read.schema("page_id bigint, charset string, lang string").json(path)


@query(f"WITH {DONE} SELECT sentence AS value FROM done WHERE NOT contains(sentence, chr(13))")
def o04_text(spark, sf):
    """Sentences one per line (none with a carriage return, which readers take for the end of a line)."""
    path = shared_folder(spark, "text")
    doc_sentences(spark, sf).filter(~F.contains("sentence", F.lit("\r"))).select("sentence").write.text(path)
    return spark.read.text(path)


@query("SELECT doc_id, source FROM documents WHERE lang = 'es'")
def o05_partitions(spark, sf):
    path = shared_folder(spark, "by-lang")
    documents(spark, sf).select("doc_id", "source", "lang").write.partitionBy("lang").parquet(path)
    return spark.read.parquet(path).filter("lang = 'es'").select("doc_id", "source")


@query(f"WITH h AS (SELECT page_id, {O.HOST} AS host FROM pages) SELECT host, count(*) AS links FROM h JOIN (SELECT {O.HOST} AS host, unnest(regexp_extract_all(html, '<a [^>]*href=\"([^\"]*)\"', 1)) AS href FROM pages) USING (host) GROUP BY host")
def o06_buckets(spark, sf):
    """Pages and links in buckets by host: their join needs no exchange."""
    name = "langcorpus_" + shared_folder(spark, "b").rsplit("-", 1)[1]
    at = pages(spark, sf).select("page_id", T.host(F.col("url")).alias("host"))
    links = crawl.page_links(pages(spark, sf)).select(T.host(F.col("url")).alias("host"), "href")
    for kind, rows in (("p", at), ("l", links)):
        rows.write.bucketBy(8, "host").sortBy("host").option("path", shared_folder(spark, f"bucket-{kind}")).saveAsTable(f"{name}_{kind}")
    return spark.table(f"{name}_p").hint("merge").join(spark.table(f"{name}_l"), "host").groupBy("host").agg(F.count("*").alias("links"))


@query("SELECT doc_id, length(text) AS n, source FROM documents WHERE source = 'src3'")
def o07_archive(spark, sf):
    path = shared_folder(spark, "archive")
    archive.write_archive(documents(spark, sf).filter("text is not null"), path)
    return archive.read_archive(spark, path).filter("source = 'src3'").select("doc_id", F.length("text").cast("bigint").alias("n"), "source")


# --- projections and predicates ------------------------------------------------------------------------------------


@query(f"SELECT doc_id, len({O.tok()}) AS n_words, length({O.LETTERS}) * 1000000 // greatest(length(text), 1) AS letters_ppm FROM documents")
def o08_projection(spark, sf):
    t = F.col("text")
    letters = F.length(T.letters_only(t)).cast("bigint")
    return documents(spark, sf).select("doc_id", F.size(tokens(t)).cast("bigint").alias("n_words"), div(letters * 1_000_000, F.greatest(F.length(t), F.lit(1))).alias("letters_ppm"))


@query("SELECT doc_id FROM documents WHERE (lang IN ('de', 'fr') AND n_chars BETWEEN 500 AND 2000) OR (source IS NOT DISTINCT FROM 'src1' AND NOT lang = 'en')")
def o09_predicates(spark, sf):
    d = documents(spark, sf)
    return d.filter((d.lang.isin("de", "fr") & d.n_chars.between(500, 2000)) | (d.source.eqNullSafe("src1") & ~(d.lang == "en"))).select("doc_id")


@query(f"SELECT page_id FROM pages WHERE {O.HOST} LIKE '%spam%' OR regexp_matches(url, '(casino|pills)')")
def o10_patterns(spark, sf):
    u = F.col("url")
    return pages(spark, sf).filter(T.host(u).like("%spam%") | u.rlike("(casino|pills)")).select("page_id")


# --- joins ---------------------------------------------------------------------------------------------------------

ROLES = [("de", "target"), ("en", "dominant"), ("es", "target"), ("fr", "target"), ("se", "target")]
_ROLES = "roles(lang, role) AS (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in ROLES) + ")"


def roles(spark) -> DataFrame:
    return spark.createDataFrame(ROLES, "lang string, role string")


@query(f"WITH {_ROLES} SELECT doc_id, role FROM documents JOIN roles USING (lang)")
def o11_broadcast_join(spark, sf):
    return documents(spark, sf).join(F.broadcast(roles(spark)), "lang").select("doc_id", "role")


@query(with_(O.model(), TEST, "w AS (SELECT feature AS word, min(cost) AS cost FROM model WHERE o = 0 GROUP BY feature)", f"t AS (SELECT doc_id, unnest({O.tok()}) AS word FROM src)", select="SELECT doc_id, count(*) AS known, CAST(sum(cost) AS BIGINT) AS cost FROM t JOIN w USING (word) GROUP BY doc_id"))
def o12_shuffled_hash_join(spark, sf):
    words = models(spark, sf).features.filter("order = 0").groupBy(F.col("feature").alias("word")).agg(F.min("cost").alias("cost"))
    found = testing(spark, sf).select("doc_id", F.explode(tokens(F.col("text"))).alias("word"))
    return found.join(words.hint("shuffle_hash"), "word").groupBy("doc_id").agg(F.count("*").alias("known"), F.sum("cost").alias("cost"))


_DOC = "TRY_CAST(regexp_extract(url, '://[^/]*/[a-z]{2}/([0-9]+)', 1) AS BIGINT)"


@query(f"SELECT page_id, doc_id, lang FROM pages JOIN documents ON doc_id = {_DOC}")
def o13_sort_merge_join(spark, sf):
    at = pages(spark, sf).select("page_id", T.page_number(F.col("url")).alias("doc_id"))
    return at.join(documents(spark, sf).select("doc_id", "lang").hint("merge"), "doc_id").select("page_id", "doc_id", "lang")


@query("SELECT d.doc_id AS doc_id, quality, 'left' AS side FROM documents d LEFT JOIN labels l ON l.doc_id = d.doc_id AND quality = 1 UNION ALL SELECT l.doc_id, quality, 'right' FROM (SELECT * FROM documents WHERE lang = 'es') d RIGHT JOIN labels l ON l.doc_id = d.doc_id")
def o14_outer_joins(spark, sf):
    d, l = documents(spark, sf).select("doc_id", "lang"), table(spark, sf, "labels")
    left = d.join(l.filter("quality = 1"), "doc_id", "left").select("doc_id", "quality", F.lit("left").alias("side"))
    return left.unionByName(d.filter("lang = 'es'").join(l, "doc_id", "right").select("doc_id", "quality", F.lit("right").alias("side")))


@query(f"WITH {STATUS}, a AS (SELECT page_id, {O.HOST} AS host FROM pages WHERE page_id % 3 <> 0), b AS (SELECT page_id FROM alive) SELECT page_id, CASE WHEN a.host IS NULL THEN 'new' WHEN b.page_id IS NULL THEN 'gone' ELSE 'both' END AS state FROM a FULL JOIN b USING (page_id)")
def o15_full_join(spark, sf):
    """Two crawls: pages of both, gone ones and new ones."""
    a = pages(spark, sf).filter("page_id % 3 <> 0").select("page_id", T.host(F.col("url")).alias("host"))
    b = crawl.liveness(pages(spark, sf)).filter("status = 'alive'").select("page_id", F.lit(True).alias("now"))
    state = F.when(F.col("host").isNull(), "new").when(F.col("now").isNull(), "gone").otherwise("both")
    return a.join(b, "page_id", "full").select("page_id", state.alias("state"))


@query(f"WITH {DONE} SELECT doc_id FROM documents WHERE doc_id IN (SELECT doc_id FROM done)")
def o16_semi_join(spark, sf):
    return documents(spark, sf).select("doc_id").join(doc_sentences(spark, sf).select("doc_id"), "doc_id", "left_semi")


@query(f"WITH {O.EDGES} SELECT DISTINCT dst_id AS page_id FROM edges WHERE dst_id NOT IN (SELECT page_id FROM pages WHERE {O.HOST} LIKE '%.com')")
def o17_anti_join(spark, sf):
    p = pages(spark, sf)
    seen = p.filter(T.tld(F.col("url")) == "com").select("page_id")
    return crawl.derived_graph(p).select(F.col("dst_id").alias("page_id")).distinct().join(seen, "page_id", "left_anti")


@query(with_(O.model(), top_sql("fl", 5, "AND lang = 'es'"), select="SELECT a.word || ' ' || b.word AS pair FROM fl a CROSS JOIN fl b WHERE a.word < b.word"))
def o18_cross_join(spark, sf):
    """Pairs of a stated number of seed words."""
    a = B.top_words(models(spark, sf), 5).filter("lang = 'es'").select("word")
    return a.crossJoin(a.withColumnRenamed("word", "other")).filter("word < other").select(F.concat_ws(" ", "word", "other").alias("pair"))


PREFIXES = [("/de", 1), ("/fr/1", 2), ("/es", 3), ("/en/9", 4)]


@query("WITH r(prefix, rule) AS (VALUES " + ", ".join(f"('{a}', {b})" for a, b in PREFIXES) + ") SELECT page_id, rule FROM pages JOIN r ON starts_with(regexp_extract(url, '://[^/]*(/[^?#]*)', 1), prefix)")
def o19_theta_join(spark, sf):
    rules = spark.createDataFrame(PREFIXES, "prefix string, rule int")
    at = pages(spark, sf).select("page_id", F.regexp_extract("url", "://[^/]*(/[^?#]*)", 1).alias("path"))
    return at.join(F.broadcast(rules), F.col("path").startswith(F.col("prefix"))).select("page_id", "rule")


CLASSES = [(0, 299, "short"), (300, 1999, "middle"), (2000, 9999, "long"), (10_000, 1_000_000_000, "very long")]


@query("WITH c(lo, hi, class) AS (VALUES " + ", ".join(f"({a}, {b}, '{c}')" for a, b, c in CLASSES) + ") SELECT class, count(*) AS texts FROM documents JOIN c ON length(text) BETWEEN lo AND hi GROUP BY class")
def o20_range_join(spark, sf):
    classes = spark.createDataFrame(CLASSES, "lo bigint, hi bigint, class string")
    d = documents(spark, sf).select(F.length("text").alias("n"))
    return d.join(F.broadcast(classes), F.col("n").between(F.col("lo"), F.col("hi"))).groupBy("class").agg(F.count("*").alias("texts"))


_NEAR = "SELECT v.event_id AS event_id, a.event_id AS action_id FROM vt v JOIN vt a ON a.page_id = v.page_id AND a.kind <> 'vote' AND v.kind = 'vote' AND a.ts >= v.ts AND a.ts <= v.ts + INTERVAL 24 HOUR"


@query(f"WITH {VOTES} {_NEAR}")
def o21_interval_join(spark, sf):
    """Votes at most a day before an expert's action on their page."""
    log = vote_log(spark, sf)
    v = log.filter("kind = 'vote'").select("event_id", "page_id", "ts")
    a = log.filter("kind <> 'vote'").select(F.col("event_id").alias("action_id"), "page_id", F.col("ts").alias("done"))
    return v.join(a, "page_id").filter("done >= ts and done <= ts + interval 24 hours").select("event_id", "action_id")


@query(f"WITH {VOTES}, ch AS (SELECT page_id, ts, lang FROM act WHERE kind = 'change'), vo AS (SELECT event_id, page_id, ts FROM vt WHERE kind = 'vote') SELECT event_id, coalesce((SELECT arg_max(lang, ch.ts) FROM ch WHERE ch.page_id = vo.page_id AND ch.ts <= vo.ts), 'as published') AS lang FROM vo")
def o22_asof_join(spark, sf):
    """The language in force when a vote came: both logs in one order, the last change carried forward."""
    log = vote_log(spark, sf)
    changes = curation.actions(log, pages(spark, sf)).filter("kind = 'change'").select("page_id", "ts", F.lit(0).alias("late"), F.lit(None).cast("bigint").alias("event_id"), "lang")
    rows = changes.unionByName(log.filter("kind = 'vote'").select("page_id", "ts", F.lit(1).alias("late"), "event_id", F.lit(None).cast("string").alias("lang")))
    order = Window.partitionBy("page_id").orderBy("ts", "late").rowsBetween(Window.unboundedPreceding, 0)
    held = rows.withColumn("held", F.last("lang", ignorenulls=True).over(order)).filter("late = 1")
    return held.select("event_id", F.coalesce("held", F.lit("as published")).alias("lang"))


@query("SELECT a.doc_id AS doc_id, b.doc_id AS other FROM documents a JOIN documents b ON a.text = b.text AND a.doc_id < b.doc_id AND NOT EXISTS (SELECT 1 FROM documents c WHERE c.text = a.text AND c.doc_id < a.doc_id)")
def o23_self_join(spark, sf):
    """Every copy with the first of its group: a self join by digest whose left side is one row per group."""
    k = documents(spark, sf).select("doc_id", F.md5("text").alias("k")).filter("k is not null")
    first = k.groupBy("k").agg(F.min("doc_id").alias("doc_id"))
    return first.join(k.withColumnRenamed("doc_id", "other"), "k").filter("other > doc_id").select("doc_id", "other")


SALTS = 8


@query(f"WITH {CAND}, st AS (SELECT line, count(*) AS n FROM cand GROUP BY line) SELECT doc_id, line_no, n FROM cand JOIN st USING (line)")
def o24_salted_join(spark, sf):
    """Lines with how often they occur: the short side is repeated per salt, so that a very common line is many tasks' work."""
    rows = doc_lines(spark, sf).select("doc_id", "line_no", F.md5("line").alias("k"))
    stats = rows.groupBy("k").agg(F.count("*").alias("n"))
    salted = stats.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return rows.withColumn("salt", F.pmod(F.hash("doc_id", "line_no"), F.lit(SALTS))).join(salted, ["k", "salt"]).select("doc_id", "line_no", "n")


@query(f"SELECT conv_id, turn, x.i AS i, x.start AS start, x.w AS window FROM (SELECT conv_id, turn, unnest({O.windows()}) AS x FROM conversations)")
def o25_lateral(spark, sf):
    registered.register_python(spark)
    table(spark, sf, "conversations").createOrReplaceTempView("langcorpus_turns")
    return spark.sql("SELECT conv_id, turn, i, start, window FROM langcorpus_turns, LATERAL text_windows(text, 100, 50)")


@query("SELECT doc_id FROM documents d WHERE length(text) > (SELECT avg(length(text)) FROM documents e WHERE e.lang = d.lang) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.quality = 1)")
def o26_subqueries(spark, sf):
    documents(spark, sf).createOrReplaceTempView("langcorpus_documents")
    table(spark, sf, "labels").createOrReplaceTempView("langcorpus_labels")
    return spark.sql(
        "SELECT doc_id FROM langcorpus_documents d WHERE length(text) > (SELECT avg(length(text)) FROM langcorpus_documents e WHERE e.lang = d.lang)"
        " AND EXISTS (SELECT 1 FROM langcorpus_labels l WHERE l.doc_id = d.doc_id AND l.quality = 1)"
    )


# --- aggregates ----------------------------------------------------------------------------------------------------


@query("SELECT lang, source, count(*) AS texts, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY lang, source")
def o27_aggregate(spark, sf):
    return documents(spark, sf).groupBy("lang", "source").agg(F.count("*").alias("texts"), F.sum(F.length("text")).alias("chars"))


@query(f"SELECT count(DISTINCT {O.HOST}) AS hosts, count(DISTINCT {O.PATH_LANG}) AS langs FROM pages")
def o28_distinct(spark, sf):
    u = F.col("url")
    return pages(spark, sf).agg(F.count_distinct(T.host(u)).alias("hosts"), F.count_distinct(T.path_language(u)).alias("langs"))


@query(f"WITH {BOARD} SELECT host, count(*) FILTER (status = 'verified') AS verified, count(*) FILTER (net < 0) AS against FROM brd GROUP BY host")
def o29_conditional(spark, sf):
    return page_board(spark, sf).groupBy("host").agg(F.count_if(F.col("status") == "verified").alias("verified"), F.count_if(F.col("net") < 0).alias("against"))


@query("SELECT lang, true AS near FROM documents WHERE lang IS NOT NULL GROUP BY lang")
def o30_approximate(spark, sf):
    """Sketches are within a twentieth of the exact numbers."""
    words = documents(spark, sf).select("lang", F.explode(tokens(F.col("text"))).alias("word")).groupBy("lang")
    out = words.agg(F.approx_count_distinct("word", 0.01).alias("a"), F.count_distinct("word").alias("n"))
    return out.filter("lang is not null").select("lang", (F.abs(F.col("a") - F.col("n")) * 20 <= F.col("n")).alias("near"))


@query("WITH r AS (SELECT lang, length(text) AS n, row_number() OVER (PARTITION BY lang ORDER BY length(text), doc_id) AS k, count(*) OVER (PARTITION BY lang) AS c FROM documents), m AS (SELECT lang, source, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, source) AS k FROM documents GROUP BY lang, source) SELECT r.lang AS lang, n AS median, m.source AS commonest FROM r JOIN m ON m.lang = r.lang AND m.k = 1 WHERE r.k = (c + 1) // 2")
def o31_percentile(spark, sf):
    """Median length by rank (places without a window over a language) and the commonest source."""
    d = documents(spark, sf)
    placed = numbered(d.select("lang", F.length("text").alias("n"), "doc_id"), ["n", "doc_id"], "k", ["lang"])
    sizes = d.groupBy("lang").agg(F.count("*").alias("c"))
    median = placed.join(sizes, "lang").filter(F.col("k") + 1 == div(F.col("c") + 1, F.lit(2))).select("lang", F.col("n").cast("bigint").alias("median"))
    best = F.min(F.struct((-F.col("c")).alias("c"), "source"))["source"]
    mode = d.groupBy("lang", "source").agg(F.count("*").alias("c")).groupBy("lang").agg(best.alias("commonest"))
    return median.join(mode, "lang")


_TL = f"tl AS (SELECT regexp_extract({O.HOST}, '([a-z]+)$', 1) AS tld, {O.PATH_LANG} AS lang, {O.HOST} AS host, length(html) >= 2000 AS long FROM pages)"


def _tl(spark, sf) -> DataFrame:
    u = F.col("url")
    return pages(spark, sf).select(T.tld(u).alias("tld"), T.path_language(u).alias("lang"), T.host(u).alias("host"), (F.length("html") >= 2000).alias("long"))


@query(f"WITH {_TL} SELECT tld, lang, count(*) AS pages FROM tl GROUP BY GROUPING SETS ((tld), (lang), ())")
def o32_grouping_sets(spark, sf):
    return _tl(spark, sf).groupingSets([["tld"], ["lang"], []], "tld", "lang").agg(F.count("*").alias("pages"))


@query(f"WITH {_TL} SELECT tld, lang, long, count(*) AS pages FROM tl GROUP BY CUBE (tld, lang, long)")
def o33_cube(spark, sf):
    return _tl(spark, sf).cube("tld", "lang", "long").agg(F.count("*").alias("pages"))


@query(f"WITH {_TL} SELECT tld, host, count(*) AS pages FROM tl GROUP BY ROLLUP (tld, host)")
def o34_rollup(spark, sf):
    return _tl(spark, sf).rollup("tld", "host").agg(F.count("*").alias("pages"))


@query(with_(*PREDICTED, select=f"SELECT l AS truth, m AS said, (SELECT count(*) FROM pd WHERE truth = l AND said = m) AS n FROM (SELECT unnest({LANG_LIST}) AS l), (SELECT unnest({LANG_LIST}) AS m)"))
def o35_pivot(spark, sf):
    """The confusion matrix and back to rows."""
    wide = predicted(spark, sf).groupBy("truth").pivot("said", list(LANGUAGES)).count().na.fill(0)
    return wide.unpivot("truth", list(LANGUAGES), "said", "n")


@query("SELECT lang, arg_min(doc_id, {'n': length(text), 'd': doc_id}) AS shortest, arg_max(doc_id, {'n': length(text), 'd': doc_id}) AS longest, bool_or(source = 'src0') AS has_src0, array_to_string(list_sort(list_distinct(list(source))), ',') AS sources FROM documents GROUP BY lang")
def o36_by_aggregates(spark, sf):
    n = F.struct(F.length("text"), "doc_id")
    out = documents(spark, sf).groupBy("lang").agg(F.min_by("doc_id", n).alias("shortest"), F.max_by("doc_id", n).alias("longest"), F.bool_or(F.col("source") == "src0").alias("has_src0"), F.array_sort(F.collect_set("source")).alias("s"))
    return out.select("lang", "shortest", "longest", "has_src0", F.concat_ws(",", "s").alias("sources"))


# --- windows -------------------------------------------------------------------------------------------------------


@query(with_(O.model(), select="SELECT lang, feature AS gram, rank() OVER w AS rk, dense_rank() OVER w AS dense, row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, feature) AS rn, CAST(ntile(4) OVER (PARTITION BY lang ORDER BY cnt DESC, feature) AS INT) AS quarter, (rank() OVER w - 1) * 1000000 // greatest(count(*) OVER (PARTITION BY lang) - 1, 1) AS percent_ppm FROM model WHERE o = 1 WINDOW w AS (PARTITION BY lang ORDER BY cnt DESC)"))
def o37_ranks(spark, sf):
    """Ranks of single characters, a small table by nature."""
    by = Window.partitionBy("lang")
    w, full = by.orderBy(F.col("cnt").desc()), by.orderBy(F.col("cnt").desc(), "feature")
    ppm = div((F.rank().over(w) - 1).cast("bigint") * 1_000_000, F.greatest(F.count("*").over(by) - 1, F.lit(1)))
    return models(spark, sf).features.filter("order = 1").select(
        "lang", F.col("feature").alias("gram"), F.rank().over(w).cast("bigint").alias("rk"), F.dense_rank().over(w).cast("bigint").alias("dense"), F.row_number().over(full).cast("bigint").alias("rn"),
        F.ntile(4).over(full).alias("quarter"), ppm.alias("percent_ppm"),
    )


@query(with_(*WINDOWS, select="SELECT page_id, count(*) FILTER (lang <> prev) AS changes, count(*) FILTER (lang = next) AS stays FROM (SELECT page_id, lang, lag(lang) OVER w AS prev, lead(lang) OVER w AS next FROM ident WINDOW w AS (PARTITION BY page_id ORDER BY i)) GROUP BY page_id"))
def o38_lag_lead(spark, sf):
    w = Window.partitionBy("page_id").orderBy("i")
    rows = page_labels(spark, sf).select("page_id", "lang", F.lag("lang").over(w).alias("prev"), F.lead("lang").over(w).alias("next"))
    return rows.groupBy("page_id").agg(F.count_if(F.col("lang") != F.col("prev")).alias("changes"), F.count_if(F.col("lang") == F.col("next")).alias("stays"))


@query(with_(*WINDOWS, select="SELECT DISTINCT page_id, first_value(lang) OVER w AS first_lang, last_value(lang) OVER w AS last_lang, nth_value(lang, 2) OVER w AS second_lang FROM ident WINDOW w AS (PARTITION BY page_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"))
def o39_first_last(spark, sf):
    w = Window.partitionBy("page_id").orderBy("i").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return page_labels(spark, sf).select("page_id", F.first("lang").over(w).alias("first_lang"), F.last("lang").over(w).alias("last_lang"), F.nth_value("lang", 2).over(w).alias("second_lang")).distinct()


@query(f"WITH {VOTES}, d AS (SELECT epoch_us(date_trunc('day', ts)) AS day, CAST(sum(vote) AS BIGINT) AS net FROM vt WHERE kind = 'vote' GROUP BY 1) SELECT day, net, CAST(sum(net) OVER (ORDER BY day ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM d")
def o40_running(spark, sf):
    """Votes so far, over one row per day."""
    days = curation.windowed_votes(vote_log(spark, sf), "1 day").select(F.col("start").alias("day"), "net")
    return days.withColumn("running", F.sum("net").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, 0)))


@query(with_(*WINDOWS, select="SELECT page_id, i, count(*) FILTER (lang = 'en') OVER (PARTITION BY page_id ORDER BY i ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS dominant_near FROM ident"))
def o41_moving(spark, sf):
    w = Window.partitionBy("page_id").orderBy("i").rowsBetween(-2, 2)
    return page_labels(spark, sf).select("page_id", "i", F.count_if(F.col("lang") == "en").over(w).alias("dominant_near"))


@query(f"WITH {VOTES} SELECT event_id, CAST(sum(vote) OVER (PARTITION BY page_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS BIGINT) AS net_day FROM vt WHERE kind = 'vote'")
def o42_range_frame(spark, sf):
    w = Window.partitionBy("page_id").orderBy("us").rangeBetween(-86_400_000_000, 0)
    rows = vote_log(spark, sf).filter("kind = 'vote'").withColumn("us", F.unix_micros("ts"))
    return rows.select("event_id", F.sum("vote").over(w).cast("bigint").alias("net_day"))


@query("SELECT doc_id, length(text) AS n FROM documents ORDER BY n DESC, doc_id LIMIT 20 OFFSET 5")
def o43_sort_limit(spark, sf):
    """A report: the longest texts after the first five."""
    return documents(spark, sf).select("doc_id", F.length("text").cast("bigint").alias("n")).orderBy(F.desc("n"), "doc_id").offset(5).limit(20)


@query("SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY length(text) DESC, doc_id) AS k FROM documents) WHERE k <= 3")
def o44_top_of_group(spark, sf):
    w = Window.partitionBy("lang").orderBy(F.length("text").desc(), "doc_id")
    return documents(spark, sf).withColumn("k", F.row_number().over(w)).filter("k <= 3").select("lang", "doc_id")


# --- set operations ------------------------------------------------------------------------------------------------

_FOUND = f"a AS (SELECT {_DOC} AS doc_id FROM pages), b AS (SELECT doc_id FROM documents WHERE lang IN ('de', 'es', 'fr'))"


def _found(spark, sf) -> tuple[DataFrame, DataFrame]:
    a = pages(spark, sf).select(T.page_number(F.col("url")).alias("doc_id"))
    return a, documents(spark, sf).filter(F.col("lang").isin("de", "es", "fr")).select("doc_id")


@query(f"WITH {_FOUND} SELECT doc_id, 'all' AS kind FROM (SELECT * FROM a UNION ALL SELECT * FROM b) UNION ALL SELECT doc_id, 'set' FROM (SELECT * FROM a UNION SELECT * FROM b)")
def o45_union(spark, sf):
    a, b = _found(spark, sf)
    both = a.unionByName(b)
    return both.withColumn("kind", F.lit("all")).unionByName(both.distinct().withColumn("kind", F.lit("set")))


@query(f"WITH {_FOUND} SELECT doc_id, 'all' AS kind FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT doc_id, 'set' FROM (SELECT * FROM a INTERSECT SELECT * FROM b)")
def o46_intersect(spark, sf):
    a, b = _found(spark, sf)
    return a.intersectAll(b).withColumn("kind", F.lit("all")).unionByName(a.intersect(b).withColumn("kind", F.lit("set")))


@query(f"WITH {_FOUND} SELECT doc_id, 'all' AS kind FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a) UNION ALL SELECT doc_id, 'set' FROM (SELECT * FROM b EXCEPT SELECT * FROM a)")
def o47_except(spark, sf):
    a, b = _found(spark, sf)
    return b.exceptAll(a).withColumn("kind", F.lit("all")).unionByName(b.subtract(a).withColumn("kind", F.lit("set")))


# --- functions -----------------------------------------------------------------------------------------------------


@query("SELECT page_id, upper(h) AS up, reverse(h) AS back, instr(url, '://') AS at, replace(h, 'example', 'e') AS short, translate(h, 'abc', 'xyz') AS moved, md5(url) AS digest, sha256(url) AS long_digest, levenshtein(h, 'example.com') AS far, concat_ws('|', h, page_id) AS both, trim(' ' || h || ' ') AS bare FROM (SELECT *, lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]*)', 1)) AS h FROM pages)")
def o48_strings(spark, sf):
    h, u = F.col("h"), F.col("url")
    return pages(spark, sf).withColumn("h", T.host(u)).select(
        "page_id", F.upper(h).alias("up"), F.reverse(h).alias("back"), F.instr(u, "://").cast("bigint").alias("at"), F.replace(h, F.lit("example"), F.lit("e")).alias("short"), F.translate(h, "abc", "xyz").alias("moved"),
        F.md5(u).alias("digest"), F.sha2(u, 256).alias("long_digest"), F.levenshtein(h, F.lit("example.com")).cast("bigint").alias("far"), F.concat_ws("|", h, "page_id").alias("both"), F.trim(F.concat(F.lit(" "), h, F.lit(" "))).alias("bare"),
    )


@query("SELECT event_id, epoch_us(date_trunc('week', ts)) AS week, date_diff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS days, CAST(hour(ts) AS INT) AS h, epoch_us(ts + INTERVAL 36 HOUR) AS later, strftime(ts, '%Y-%m') AS ym FROM events")
def o49_dates(spark, sf):
    ts = F.col("ts").cast("timestamp")
    return table(spark, sf, "events").select(
        "event_id", F.unix_micros(F.date_trunc("week", ts)).alias("week"), F.datediff(F.to_date(ts), F.lit("2024-01-01").cast("date")).cast("bigint").alias("days"), F.hour(ts).alias("h"),
        F.unix_micros(ts + F.expr("INTERVAL 36 HOURS")).alias("later"), F.date_format(ts, "yyyy-MM").alias("ym"),
    )


@query("SELECT doc_id, CAST(round(log10(n_chars + 1) * 1000000) AS BIGINT) AS magnitude, n_chars // 7 AS sevenths, n_chars % 7 AS rest, CAST('0x' || substr(md5(CAST(doc_id AS VARCHAR)), 1, 6) AS BIGINT) AS slot, greatest(n_chars, 500) AS at_least, least(n_chars, 500) AS at_most, abs(n_chars - 1000) AS far, CAST(pow(n_chars % 10, 3) AS BIGINT) AS cube FROM documents")
def o50_math(spark, sf):
    n = F.col("n_chars")
    return documents(spark, sf).select(
        "doc_id", F.round(F.log10(n + 1) * 1_000_000).cast("bigint").alias("magnitude"), div(n, F.lit(7)).alias("sevenths"), F.pmod(n, F.lit(7)).cast("bigint").alias("rest"),
        F.conv(F.substring(F.md5(F.col("doc_id").cast("string")), 1, 6), 16, 10).cast("bigint").alias("slot"), F.greatest(n, F.lit(500)).cast("bigint").alias("at_least"), F.least(n, F.lit(500)).cast("bigint").alias("at_most"),
        F.abs(n - 1000).alias("far"), F.pow(n % 10, F.lit(3)).cast("bigint").alias("cube"),
    )


@query(with_(*ARRAYS, select="SELECT page_id, array_to_string(list_sort(list_intersect(list_distinct(labels), ['de', 'es', 'fr'])), ',') AS targets, array_to_string(list_sort(list_filter(list_distinct(labels), lambda x: x NOT IN ('de', 'es', 'fr'))), ',') AS others, len(labels) AS n, array_to_string(labels[1:3], ',') AS first3 FROM arr"))
def o51_arrays(spark, sf):
    arrays = langset.label_arrays(page_labels(spark, sf), ["page_id"])
    wanted = F.array(*[F.lit(x) for x in ("de", "es", "fr")])
    join = lambda x: F.concat_ws(",", F.array_sort(x))
    return arrays.select("page_id", join(F.array_intersect("labels", wanted)).alias("targets"), join(F.array_except("labels", wanted)).alias("others"), F.size("labels").cast("bigint").alias("n"), F.concat_ws(",", F.slice("labels", 1, 3)).alias("first3"))


@query(with_(*shares_sql(), select="SELECT page_id, string_agg(lang || '=' || ppm, ',' ORDER BY lang) AS shares FROM shares WHERE ppm >= 20000 GROUP BY page_id"))
def o52_maps(spark, sf):
    entries = F.map_from_entries(F.array_sort(F.collect_list(F.struct("lang", "ppm"))))
    kept = page_shares(spark, sf).groupBy("page_id").agg(entries.alias("m")).select("page_id", F.map_filter("m", lambda k, v: v >= 20_000).alias("m")).filter(F.size("m") > 0)
    shown = F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))
    return kept.select("page_id", F.concat_ws(",", F.array_sort(shown)).alias("shares"))


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT doc_id, lang, margin, lang || ':' || coalesce(runner_up, '') AS shown FROM ident"))
def o53_structs(spark, sf):
    found = I.identify(testing(spark, sf), ["doc_id"], models(spark, sf))
    answer = F.struct("lang", "runner_up", "margin").alias("answer")
    shown = F.concat_ws(":", F.col("answer.lang"), F.coalesce(F.col("answer.runner_up"), F.lit("")))
    wide = found.select("doc_id", answer).select("doc_id", F.col("answer").withField("shown", shown).alias("answer"))
    return wide.select("doc_id", "answer.lang", "answer.margin", "answer.shown")


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS INT) AS by_path, CAST(json_extract_string(props, '$.k') AS INT) AS by_schema, CAST(json_extract_string(props, '$.k') AS INT) AS by_variant FROM events")
def o54_json(spark, sf):
    p = F.col("props")
    return table(spark, sf, "events").select("event_id", F.get_json_object(p, "$.k").cast("int").alias("by_path"), F.from_json(p, "k int")["k"].alias("by_schema"), F.variant_get(F.parse_json(p), "$.k", "int").alias("by_variant"))


@query(with_(*sets_sql(), select="SELECT page_id, array_to_string(held, '') AS held FROM sets"))
def o55_fold(spark, sf):
    arrays = langset.label_arrays(page_labels(spark, sf), ["page_id"])
    return arrays.select("page_id", F.concat_ws("", langset.held_languages(F.col("labels"))).alias("held")).filter("held <> ''")


# --- streams -------------------------------------------------------------------------------------------------------


def _stream(spark, sf) -> DataFrame:
    return live.event_stream(spark, f"{sf}/events.parque[t]")


@query(f"WITH {VOTES} SELECT epoch_us(date_trunc('day', ts)) AS start, CAST(sum(vote) AS BIGINT) AS net, count(*) AS n FROM vt WHERE kind = 'vote' GROUP BY 1")
def o56_tumbling(spark, sf):
    folder = shared_folder(spark, "tumbling")
    live.log_windows(_stream(spark, sf), pages(spark, sf), folder, "1 day", late="1 hour")
    return live.live_windows(spark, folder)


@query(f"WITH {VOTES} SELECT (epoch_us(ts) // 3600000000 - k) * 3600000000 AS start, CAST(sum(vote) AS BIGINT) AS net, count(*) AS n FROM vt, (SELECT unnest(range(0, 6)) AS k) WHERE kind = 'vote' GROUP BY 1")
def o57_sliding(spark, sf):
    folder = shared_folder(spark, "sliding")
    live.log_windows(_stream(spark, sf), pages(spark, sf), folder, "6 hours", "1 hour")
    return live.live_windows(spark, folder)


@query(f"WITH {VOTES}, g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM vt WHERE kind = 'vote'), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS sessions, CAST(max(n) AS BIGINT) AS longest FROM (SELECT user_id, k, count(*) AS n FROM s GROUP BY user_id, k) GROUP BY user_id")
def o58_sessions(spark, sf):
    return curation.sessions(vote_log(spark, sf)).groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@query("SELECT count(*) FILTER (day(ts) >= 15) AS kept, count(*) FILTER (day(ts) < 15) AS dropped FROM events")
def o59_late_rows(spark, sf):
    return S.late_rows(spark, table(spark, sf, "events"))


@query("SELECT DISTINCT user_id, event_type FROM events")
def o60_stream_dedup(spark, sf):
    return S.deduplicated(_stream(spark, sf), shared_folder(spark, "dedup"))


@query(f"WITH {VOTES} SELECT event_id, page_id, host FROM vt JOIN sit USING (page_id)")
def o61_stream_static(spark, sf):
    directory = pages(spark, sf).select("page_id", T.host(F.col("url")).alias("host"))
    return S.with_directory(curation.votes(_stream(spark, sf), pages(spark, sf)), directory, shared_folder(spark, "static"))


@query(f"WITH {VOTES} {_NEAR}")
def o62_stream_stream(spark, sf):
    log = curation.votes(_stream(spark, sf), pages(spark, sf))
    return S.near_actions(log.filter("kind = 'vote'"), log.filter("kind <> 'vote'"), shared_folder(spark, "two-streams"))


@query(f"WITH {VOTES}, own AS (SELECT page_id, epoch_us(min(ts)) AS closed_at FROM vt WHERE kind <> 'vote' GROUP BY page_id) SELECT page_id, count(*) FILTER (kind = 'vote' AND (closed_at IS NULL OR epoch_us(ts) < closed_at)) AS counted, any_value(closed_at) AS closed_at FROM vt LEFT JOIN own USING (page_id) GROUP BY page_id")
def o63_state(spark, sf):
    return S.closing_votes(curation.votes(_stream(spark, sf), pages(spark, sf)), shared_folder(spark, "state"))


@query("SELECT event_type, count(*) AS n FROM events GROUP BY event_type")
def o64_upsert(spark, sf):
    return S.upserted(spark, table(spark, sf, "events"))


# --- user functions, SQL, vectors ----------------------------------------------------------------------------------


@query(with_(O.model(), "src AS (SELECT conv_id, turn, text FROM conversations)", O.identified("conv_id, turn"), select="SELECT conv_id, turn, lang FROM ident"))
def o65_arrow_function(spark, sf):
    m = models(spark, sf)
    identify_text = registered.identify_text(model_folder(spark, sf), m.languages, m.penalty)
    return table(spark, sf, "conversations").select("conv_id", "turn", identify_text("text").alias("lang"))


@query(with_(*WINDOWS, select="SELECT page_id, lang FROM (SELECT page_id, lang, row_number() OVER (PARTITION BY page_id ORDER BY count(*) DESC, lang) AS k FROM ident GROUP BY page_id, lang) WHERE k = 1"))
def o66_grouped_aggregate(spark, sf):
    return page_labels(spark, sf).groupBy("page_id").agg(registered.majority("lang").alias("lang"))


def _whole_set(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
    held, cur, miss = set(), None, 0
    for x in rows.sort_values("i").lang:
        if x == "und":
            continue
        if cur is None:
            cur = x
        elif x == cur:
            miss = 0
        else:
            miss += 1
            if miss > 2:
                cur, miss = x, 0
        held.add(cur)
    return pd.DataFrame({"page_id": [key[0]], "langs": [",".join(sorted(held))]}) if held else pd.DataFrame({"page_id": pd.Series(dtype="int64"), "langs": pd.Series(dtype="str")})


@query(with_(*sets_sql(), select="SELECT page_id, array_to_string(list_sort(list_distinct(held)), ',') AS langs FROM sets"))
def o67_grouped_map(spark, sf):
    """The automaton in a grouped map: a group is one page's window labels."""
    return page_labels(spark, sf).groupBy("page_id").applyInPandas(_whole_set, "page_id bigint, langs string")


@query(f"WITH {CAND}, s AS (SELECT doc_id, line_no, {O.split_sentences()} AS p FROM cand) SELECT doc_id, line_no, CAST(k - 1 AS INT) AS sent_no, p[k] AS sentence FROM s, LATERAL (SELECT unnest(range(1, len(p) + 1)) AS k)")
def o68_table_function(spark, sf):
    registered.register_python(spark)
    doc_lines(spark, sf).createOrReplaceTempView("langcorpus_lines")
    return spark.sql("SELECT doc_id, line_no, sent_no, sentence FROM langcorpus_lines, LATERAL split_sentences(line)")


@query(f"SELECT doc_id, {O.LETTERS} AS letters, {O.LETTERS_KEY} AS k FROM documents")
def o69_sql_function(spark, sf):
    registered.register_sql(spark)
    documents(spark, sf).createOrReplaceTempView("langcorpus_documents")
    return spark.sql("SELECT doc_id, letters_only(text) AS letters, letters_key(text) AS k FROM langcorpus_documents")


@query(f"WITH RECURSIVE {O.EDGES}, {O.SEEDS}, ue AS MATERIALIZED (SELECT DISTINCT src_id, dst_id FROM edges), bfs(page_id, depth) AS (SELECT page_id, 0 FROM seeds UNION SELECT dst_id, depth + 1 FROM bfs JOIN ue ON src_id = page_id WHERE depth < 3) SELECT page_id, CAST(min(depth) AS INT) AS depth FROM bfs GROUP BY page_id")
def o70_recursive(spark, sf):
    """Three levels by a recursive query; deep crawls use the loop, which drops visited pages."""
    p = pages(spark, sf)
    staged(crawl.derived_graph(p).distinct(), "edges").createOrReplaceTempView("langcorpus_edges")
    staged(crawl.choose_seeds(p).select("page_id"), "seeds").createOrReplaceTempView("langcorpus_seeds")
    return spark.sql(
        "WITH RECURSIVE bfs(page_id, depth) AS (SELECT page_id, 0 FROM langcorpus_seeds UNION ALL SELECT e.dst_id, b.depth + 1 FROM bfs b JOIN langcorpus_edges e ON e.src_id = b.page_id WHERE b.depth < 3)"
        " SELECT page_id, min(depth) AS depth FROM bfs GROUP BY page_id"
    )


@query("SELECT n_name, CAST(month(o_orderdate) AS INT) AS m, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY n_name, m")
def o71_star(spark, sf):
    l, o, c = table(spark, sf, "lineitem"), table(spark, sf, "orders"), table(spark, sf, "customer")
    n, r = table(spark, sf, "nation"), table(spark, sf, "region")
    rows = l.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(r, F.col("n_regionkey") == F.col("r_regionkey"))
    cents = F.round(F.col("l_extendedprice") * 100).cast("bigint")
    return rows.groupBy("n_name", F.month("o_orderdate").alias("m")).agg(F.sum(cents).alias("cents"))


@query("WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(trunc(x * 1000) AS BIGINT)) AS v FROM embeddings), p AS (SELECT q.vec_id AS vec_id, e.vec_id AS other, CAST(list_sum(list_transform(list_zip(q.v, e.v), lambda z: z[1] * z[2])) AS BIGINT) AS score FROM e q, e WHERE q.vec_id % 20 = 0 AND e.vec_id <> q.vec_id) SELECT vec_id, other, score FROM (SELECT *, row_number() OVER (PARTITION BY vec_id ORDER BY score DESC, other) AS k FROM p) WHERE k <= 5")
def o72_neighbours(spark, sf):
    """The five nearest of each query vector (ids divisible by 20) among all, by an integer dot product; the best five are
    kept per task before they meet."""
    v = F.transform("embedding", lambda x: (x * F.lit(1000).cast("float")).cast("bigint"))  # a product of floats, as in SQL
    e = table(spark, sf, "embeddings").select("vec_id", v.alias("v"))
    q = e.filter("vec_id % 20 = 0").select(F.col("vec_id").alias("q"), F.col("v").alias("w"))
    score = F.aggregate(F.zip_with("v", "w", lambda a, b: a * b), F.lit(0).cast("bigint"), lambda a, b: a + b)
    rows = e.join(F.broadcast(q), F.col("vec_id") != F.col("q")).select(F.col("q").alias("vec_id"), F.col("vec_id").alias("other"), score.alias("score"))
    best = Window.partitionBy("vec_id").orderBy(F.desc("score"), "other")
    return rows.withColumn("k", F.row_number().over(best)).filter("k <= 5").drop("k")
