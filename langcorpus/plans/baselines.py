"""Queries of the ways that the identifier is compared with, and the comparison itself."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import text as T
from ..functions.text import LANGUAGES, TARGETS, tokens
from ..operators import baselines as B, corpus, identify as I, langset
from ..sources.folders import staged
from . import oracle as O
from .catalog import DONE, KEY, PAGES, SENT_KEY, TEST, doc_sentences, documents, models, page_texts, pages, query, spread, testing, with_
from .web import CRAWL, PSET, crawl_by, crawl_sql, page_unit_sets

TOP = 20


def top_sql(name: str, top: int, extra: str = "") -> str:
    return f"{name} AS MATERIALIZED (SELECT lang, feature AS word, rk FROM (SELECT lang, feature, row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, feature) AS rk FROM model WHERE o = 0 {extra}) WHERE rk <= {top})"


def function_sql(name: str, src: str, key: str) -> str:
    return f"""{name}_h AS (SELECT {key}, fl.lang, count(*) AS hits FROM (SELECT {key}, unnest({O.tok()}) AS word FROM {src}) JOIN fl USING (word) GROUP BY ALL),
{name}_b AS (SELECT {key}, lang, hits FROM (SELECT *, row_number() OVER (PARTITION BY {key} ORDER BY hits DESC, lang) AS k FROM {name}_h) WHERE k = 1),
{name} AS (SELECT {key}, CASE WHEN coalesce(hits, 0) >= 3 THEN lang ELSE 'none' END AS lang, coalesce(hits, 0) AS hits FROM (SELECT {key} FROM {src}) LEFT JOIN {name}_b USING ({key}))"""


@query(with_(O.model(), TEST, top_sql("fl", TOP), function_sql("fw", "src", "doc_id"), select="SELECT doc_id, lang, hits FROM fw"))
def base_function_words(spark, sf):
    return B.by_function_words(testing(spark, sf), KEY, B.top_words(models(spark, sf), TOP))


_UT = "regexp_replace(url, '/[a-z]{2}/', '/', 'g')"
URL_BAYES = (
    f"ut AS MATERIALIZED (SELECT page_id, {O.PATH_LANG} AS lang, {_UT} AS text, substr(md5(url), 1, 1) < '8' AS train FROM pages)",
    f"ufc AS MATERIALIZED (SELECT lang, feature, count(*) AS cnt FROM (SELECT lang, unnest({O.tok()}) AS feature FROM ut WHERE train) GROUP BY ALL)",
    "uts AS (SELECT " + ", ".join(f"coalesce((SELECT sum(cnt) FROM ufc WHERE lang = '{x}'), 0) + (SELECT count(DISTINCT feature) FROM ufc) AS t{j}" for j, x in enumerate(LANGUAGES)) + ")",
    "ufw AS MATERIALIZED (SELECT feature, [" + ", ".join(f"CAST(round(-log10(CAST(coalesce(sum(cnt) FILTER (lang = '{x}'), 0) + 1 AS DOUBLE) / any_value(t{j})) * 1000000) AS BIGINT)" for j, x in enumerate(LANGUAGES)) + "] AS costs FROM ufc, uts GROUP BY feature)",
    "usu AS (SELECT page_id, " + ", ".join(f"sum(coalesce(costs[{j}], 7000000)) AS c{j}" for j in range(1, len(LANGUAGES) + 1)) + f" FROM (SELECT page_id, unnest({O.tok()}) AS feature FROM ut) LEFT JOIN ufw USING (feature) GROUP BY page_id)",
    "ulab AS MATERIALIZED (SELECT page_id, list_sort([" + ", ".join(f"{{'t': c{j}, 'l': '{x}'}}" for j, x in enumerate(LANGUAGES, 1)) + "])[1].l AS lang FROM usu)",
)


def url_words(spark, sf) -> DataFrame:
    """(page_id, lang): the words of the address, learnt from half of all addresses."""
    given = pages(spark, sf).select("page_id", T.path_language(F.col("url")).alias("lang"), B.url_text(F.col("url")).alias("text"), (F.substring(F.md5("url"), 1, 1) < "8").alias("train"))
    made = tokens(F.col("text"))
    counted = given.filter("train").select("lang", F.explode(made).alias("feature")).groupBy("lang", "feature").agg(F.count("*").alias("cnt"))
    return I.by_features(given, ["page_id"], made, I.smoothed_costs(counted, LANGUAGES), models(spark, sf)).select("page_id", "lang")


@query(with_(*URL_BAYES, select="SELECT page_id, lang FROM ulab"))
def base_url_words(spark, sf):
    return url_words(spark, sf)


PTEXT_LABEL = O.identified("page_id", name="plab", src="ptext")


@query(with_(O.model(), PAGES, PTEXT_LABEL, *URL_BAYES, select="SELECT page_id, ulab.lang AS url_lang, plab.lang AS text_lang, ulab.lang IN ('de', 'es', 'fr') AND plab.lang IN ('de', 'es', 'fr') AS accepted FROM ulab JOIN plab USING (page_id)"))
def base_url_and_text(spark, sf):
    text = I.identify(page_texts(spark, sf), ["page_id"], models(spark, sf)).select("page_id", F.col("lang").alias("text_lang"))
    both = url_words(spark, sf).withColumnRenamed("lang", "url_lang").join(text, "page_id")
    return both.withColumn("accepted", F.col("url_lang").isin(*TARGETS) & F.col("text_lang").isin(*TARGETS))


_CHARSET = "lower(regexp_extract(html, '(?i)<meta[^>]*charset=\"?([a-zA-Z0-9-]+)', 1))"
_MAPPED = f"CASE {_CHARSET} " + " ".join(f"WHEN '{c}' THEN '{x}'" for c, x in B.CHARSET_LANGUAGES) + " ELSE 'none' END"
_DECLARED = "lower(regexp_extract(html, '(?i)<html[^>]*lang=\"([a-z]+)\"', 1))"


@query(f"SELECT page_id, {_MAPPED} AS lang FROM pages")
def base_charset(spark, sf):
    return pages(spark, sf).select("page_id", B.by_charset(B.page_charset(F.col("html"))).alias("lang"))


@query(with_(O.model(), PAGES, f"mp AS (SELECT page_id, {_MAPPED} AS mapped FROM pages)", "cs AS (SELECT page_id, text FROM ptext WHERE page_id IN (SELECT page_id FROM mp WHERE mapped = 'none'))", O.identified("page_id", src="cs"), select="SELECT page_id, CASE WHEN mapped <> 'none' THEN mapped ELSE lang END AS lang FROM mp LEFT JOIN ident USING (page_id)"))
def base_charset_then_text(spark, sf):
    """Only pages whose charset says nothing are identified by text."""
    mapped = pages(spark, sf).select("page_id", B.by_charset(B.page_charset(F.col("html"))).alias("mapped"))
    rest = page_texts(spark, sf).join(mapped.filter(F.col("mapped") == B.NONE).select("page_id"), "page_id", "left_semi")
    found = I.identify(rest, ["page_id"], models(spark, sf)).select("page_id", "lang")
    return mapped.join(found, "page_id", "left").select("page_id", F.when(F.col("mapped") != B.NONE, F.col("mapped")).otherwise(F.col("lang")).alias("lang"))


@query(f"SELECT page_id, {_DECLARED} AS lang FROM pages")
def base_html_lang(spark, sf):
    return pages(spark, sf).select("page_id", B.declared_language(F.col("html")).alias("lang"))


@query(with_(O.model(), PAGES, f"dl AS (SELECT page_id, text FROM ptext WHERE page_id IN (SELECT page_id FROM pages WHERE {_DECLARED} IN ('de', 'es', 'fr')))", O.identified("page_id", src="dl"), select=f"SELECT page_id, lang FROM ident WHERE {O.TARGET}"))
def base_html_lang_then_text(spark, sf):
    """Declared pages only are crawled; their text is identified afterwards."""
    said = pages(spark, sf).filter(B.declared_language(F.col("html")).isin(*TARGETS)).select("page_id")
    found = I.identify(page_texts(spark, sf).join(said, "page_id", "left_semi"), ["page_id"], models(spark, sf))
    return found.filter(F.col("lang").isin(*TARGETS)).select("page_id", "lang")


@query(with_(O.model(), TEST, "lx AS (SELECT DISTINCT feature AS word FROM model WHERE o = 0 AND lang = 'de' AND cnt >= 2)", f"tk AS (SELECT doc_id, unnest({O.tok()}) AS word FROM src)", "kn AS (SELECT doc_id, count(*) AS words, CAST(count(lx.word) * 1000000 // count(*) AS BIGINT) AS known_ppm FROM tk LEFT JOIN lx USING (word) GROUP BY doc_id)", select='SELECT doc_id, words, known_ppm, known_ppm >= 500000 AS "pass" FROM kn'))
def base_lexicon(spark, sf):
    words = models(spark, sf).features.filter("order = 0 and lang = 'de' and cnt >= 2").select(F.col("feature").alias("word"))
    return B.by_lexicon(testing(spark, sf), KEY, words)


@query(with_(O.model(), DONE, "sx AS (SELECT suffix FROM (SELECT substr(feature, length(feature) - 2, 3) AS suffix, sum(cnt) AS n FROM model WHERE o = 0 AND lang = 'es' AND length(feature) > 3 GROUP BY 1) ORDER BY n DESC, suffix LIMIT 200)", f"sw AS (SELECT doc_id, line_no, sent_no, unnest({O.tok('sentence')}) AS word FROM done)", "sm AS (SELECT doc_id, line_no, sent_no, count(*) AS words, CAST(count(suffix) * 1000000 // count(*) AS BIGINT) AS analysed_ppm FROM (SELECT * FROM sw WHERE length(word) > 3) LEFT JOIN sx ON suffix = substr(word, length(word) - 2, 3) GROUP BY ALL)", select="SELECT doc_id, line_no, sent_no, words, analysed_ppm FROM sm WHERE analysed_ppm >= 600000"))
def base_suffix(spark, sf):
    """Sentences that a list of word endings recognises, in place of a morphological analyser."""
    return B.by_suffixes(doc_sentences(spark, sf), SENT_KEY, B.suffixes(models(spark, sf), "es"), "sentence")


@query(with_(O.model(), PAGES, top_sql("fl", TOP), f"art AS (SELECT page_id, {O.strip(scope='article')} AS article FROM pages)", f"sz AS (SELECT page_id, len({O.tok()}) AS words, length(text) AS n, length(article) AS a FROM ptext JOIN art USING (page_id))", f"ht AS (SELECT page_id, max(hits) AS hits FROM (SELECT page_id, lang, count(*) AS hits FROM (SELECT page_id, unnest({O.tok()}) AS word FROM ptext) JOIN fl USING (word) WHERE {O.TARGET} GROUP BY ALL) GROUP BY page_id)", select="SELECT page_id, coalesce(hits, 0) AS hits, words, a * 1000000 // greatest(n, 1) AS article_ppm, coalesce(hits, 0) * 1000000 // greatest(words, 1) + a * 1000000 // greatest(n, 1) AS score FROM sz LEFT JOIN ht USING (page_id)"))
def link_scores(spark, sf):
    return B.link_scores(spread(pages(spark, sf)), B.top_words(models(spark, sf), TOP))


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT doc_id, d.lang AS tag, ident.lang AS lang FROM ident JOIN documents d USING (doc_id) WHERE d.lang IN ('de', 'es', 'fr') AND ident.lang IN ('de', 'es', 'fr')"))
def archive_then_identify(spark, sf):
    """An archive's own tags first, then the identifier; the tag here is the ``lang`` column."""
    tagged = testing(spark, sf).filter(F.col("lang").isin(*TARGETS))
    found = I.identify(tagged, KEY, models(spark, sf)).filter(F.col("lang").isin(*TARGETS)).select("doc_id", "lang")
    return tagged.select("doc_id", F.col("lang").alias("tag")).join(found, "doc_id")


# --- search queries ------------------------------------------------------------------------------------------------

INDEX = f"ix AS MATERIALIZED (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest({O.tok()}) AS word FROM src) GROUP BY ALL)"


def _contrast_sql(rounds: int = 3) -> str:
    out = [O.model(), TEST, O.identified("doc_id"), INDEX.replace("GROUP BY ALL", "WHERE length(word) >= 3 GROUP BY ALL")]
    first = "SELECT doc_id FROM (SELECT doc_id FROM ident WHERE lang = '{}' ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id LIMIT 3)"
    out += [f"g0 AS MATERIALIZED ({first.format('es')})", f"b0 AS MATERIALIZED ({first.format('en')})"]
    for r in range(1, rounds + 1):
        g, b = f"g{r - 1}", f"b{r - 1}"
        out.append(f"c{r} AS MATERIALIZED (SELECT word, coalesce(sum(n) FILTER (doc_id IN (SELECT doc_id FROM {g})), 0) AS a, coalesce(sum(n) FILTER (doc_id IN (SELECT doc_id FROM {b})), 0) AS b FROM ix WHERE doc_id IN (SELECT doc_id FROM {g} UNION ALL SELECT doc_id FROM {b}) GROUP BY word)")
        out.append(f"p{r} AS MATERIALIZED (SELECT word, row_number() OVER (ORDER BY a DESC, word) AS k FROM c{r} WHERE b = 0 ORDER BY k LIMIT 2)")
        out.append(f"m{r} AS MATERIALIZED (SELECT word, row_number() OVER (ORDER BY b DESC, word) AS k FROM c{r} WHERE a = 0 ORDER BY k LIMIT 2)")
        out.append(f"h{r} AS MATERIALIZED (SELECT doc_id, sum(n) AS score FROM ix JOIN p{r} USING (word) WHERE doc_id NOT IN (SELECT doc_id FROM ix JOIN m{r} USING (word)) GROUP BY doc_id HAVING count(*) = (SELECT count(*) FROM p{r}))")
        out.append(f"n{r} AS MATERIALIZED (SELECT doc_id, lang FROM h{r} JOIN ident USING (doc_id) WHERE doc_id NOT IN (SELECT doc_id FROM {g} UNION ALL SELECT doc_id FROM {b}) ORDER BY score DESC, doc_id LIMIT 1)")
        out.append(f"g{r} AS MATERIALIZED (SELECT doc_id FROM {g} UNION ALL SELECT doc_id FROM n{r} WHERE lang = 'es')")
        out.append(f"b{r} AS MATERIALIZED (SELECT doc_id FROM {b} UNION ALL SELECT doc_id FROM n{r} WHERE lang <> 'es')")
    rows = " UNION ALL ".join(f"SELECT {r} AS round, (SELECT string_agg(word, ' ' ORDER BY k) FROM p{r}) AS plus, (SELECT string_agg(word, ' ' ORDER BY k) FROM m{r}) AS minus, (SELECT count(*) FROM h{r}) AS matches, (SELECT doc_id FROM n{r}) AS doc_id, (SELECT lang FROM n{r}) AS lang" for r in range(1, rounds + 1))
    return with_(*out, select=rows)


@query(_contrast_sql())
def contrast_query(spark, sf):
    given = testing(spark, sf)
    labels = staged(I.identify(given, KEY, models(spark, sf)).select("doc_id", "lang"), "labels")
    rows = B.contrast_queries(B.doc_words(given, 3), labels, "es", "en")
    return spark.createDataFrame(rows, "round int, plus string, minus string, matches bigint, doc_id bigint, lang string")


SEEDS = "sd AS MATERIALIZED (SELECT word FROM (SELECT feature AS word FROM model WHERE o = 0 AND lang = 'es' AND length(feature) >= 4 ORDER BY cnt DESC, feature LIMIT 6))"
TUPLES = f"{SEEDS}, tu AS MATERIALIZED (SELECT a.word || ' ' || b.word || ' ' || c.word AS terms, [a.word, b.word, c.word] AS ws FROM sd a, sd b, sd c WHERE a.word < b.word AND b.word < c.word ORDER BY md5(a.word || '|' || b.word || '|' || c.word), ws LIMIT 10), th AS MATERIALIZED (SELECT terms, doc_id, CAST(sum(n) AS BIGINT) AS score FROM (SELECT terms, unnest(ws) AS word FROM tu) JOIN ix USING (word) GROUP BY ALL HAVING count(*) = 3)"


def seed_words(spark, sf, n: int = 6, min_chars: int = 4, lang: str = "es") -> list[str]:
    """A stated number of seed words: the commonest of a language."""
    words = models(spark, sf).features.filter((F.col("order") == 0) & (F.col("lang") == lang) & (F.length("feature") >= min_chars))
    return [r.feature for r in words.orderBy(F.desc("cnt"), "feature").limit(n).collect()]


def tuple_matches(spark, sf) -> DataFrame:
    return B.tuple_hits(B.doc_words(testing(spark, sf)), B.seed_tuples(seed_words(spark, sf)))


@query(with_(O.model(), TEST, INDEX, TUPLES, select="SELECT terms, count(*) AS hits, count(*) FILTER (d.lang = 'es') AS wanted FROM th JOIN documents d USING (doc_id) GROUP BY terms"))
def term_tuples(spark, sf):
    hits = tuple_matches(spark, sf).join(documents(spark, sf).select("doc_id", "lang"), "doc_id")
    return hits.groupBy("terms").agg(F.count("*").alias("hits"), F.count_if(F.col("lang") == "es").alias("wanted"))


PAIRS = "fq AS (SELECT feature AS word, row_number() OVER (ORDER BY cnt DESC, feature) - 1 AS k FROM model WHERE o = 0 AND lang = 'es' QUALIFY k < 8), pr AS (SELECT a.word || ' ' || b.word AS terms, [a.word, b.word] AS ws FROM fq a JOIN fq b ON b.k = a.k + 1 WHERE a.k % 2 = 0), ph AS MATERIALIZED (SELECT terms, doc_id FROM (SELECT terms, unnest(ws) AS word FROM pr) JOIN ix USING (word) GROUP BY ALL HAVING count(*) = 2)"


@query(with_(O.model((3,)), TEST, INDEX, PAIRS, "phsrc AS (SELECT doc_id, text FROM src WHERE doc_id IN (SELECT doc_id FROM ph))", O.identified("doc_id", (3,), src="phsrc").replace("w.o = 0 AND", "w.o = -1 AND"), select="SELECT terms, count(*) AS hits, count(*) FILTER (lang = 'es') AS checked FROM ph JOIN ident USING (doc_id) GROUP BY terms"))
def frequency_queries(spark, sf):
    """Queries of neighbours on the frequency list; hits are checked by the trigram identifier."""
    words, given = seed_words(spark, sf, 8, 1), testing(spark, sf)
    hits = staged(B.tuple_hits(B.doc_words(given), list(zip(words[::2], words[1::2], strict=True))), "hits")
    found = given.join(hits.select("doc_id").distinct(), "doc_id", "left_semi")
    said = I.identify(found, KEY, models(spark, sf, (3,), with_words=False), (3,)).select("doc_id", "lang")
    return hits.join(said, "doc_id").groupBy("terms").agg(F.count("*").alias("hits"), F.count_if(F.col("lang") == "es").alias("checked"))


_BIAS = "qw AS (SELECT feature AS word FROM model WHERE o = 0 AND lang = 'es' AND length(feature) >= 5 ORDER BY cnt DESC, feature LIMIT 1), sz AS (SELECT doc_id, CAST(sum(n) AS BIGINT) AS size FROM ix GROUP BY doc_id), mt AS (SELECT doc_id, size, n * 1000000 // size AS score, row_number() OVER (ORDER BY n * 1000000 // size DESC, doc_id) AS k FROM ix JOIN qw USING (word) JOIN sz USING (doc_id))"


@query(with_(O.model(), TEST, INDEX, _BIAS, select="SELECT count(*) AS matches, CAST(sum(size) // count(*) AS BIGINT) AS mean_words, CAST(sum(size) FILTER (k <= 10) // count(*) FILTER (k <= 10) AS BIGINT) AS top_mean_words, count(*) FILTER (d.lang = 'es') * 1000000 // count(*) AS wanted_ppm, count(*) FILTER (k <= 10 AND d.lang = 'es') * 1000000 // count(*) FILTER (k <= 10) AS top_wanted_ppm FROM mt JOIN documents d USING (doc_id)"))
def rank_bias(spark, sf):
    """What a ranking shows of all matches: the first ten by density of the term against the whole match set."""
    index = B.doc_words(testing(spark, sf))
    word = seed_words(spark, sf, 1, 5)
    size = index.groupBy("doc_id").agg(F.sum("n").alias("size"))
    score = F.call_function("div", F.col("n") * 1_000_000, F.col("size"))
    match = index.filter(F.col("word").isin(*word)).join(size, "doc_id").withColumn("score", score)
    match = staged(match.join(documents(spark, sf).select("doc_id", "lang"), "doc_id"), "matches")
    top = match.orderBy(F.desc("score"), "doc_id").limit(10)  # the feature: a ranking's first page
    div = lambda a, b: F.call_function("div", a, b)
    of = lambda df, a, b: df.agg(F.count("*").alias("matches"), div(F.sum("size"), F.count("*")).alias(a), div(F.count_if(F.col("lang") == "es") * 1_000_000, F.count("*")).alias(b))
    return of(match, "mean_words", "wanted_ppm").crossJoin(of(top, "top_mean_words", "top_wanted_ppm").drop("matches"))  # one row each


# --- all ways side by side -----------------------------------------------------------------------------------------

_DOC = "regexp_extract(url, '://[^/]*/[a-z]{2}/([0-9]+)', 1)"
_PTRUTH = f"pt AS MATERIALIZED (SELECT page_id, d.lang IN ('de', 'es', 'fr') AS wanted, length(url) AS u, length(ptext.text) AS c FROM pages JOIN ptext USING (page_id) JOIN documents d ON d.doc_id = TRY_CAST({_DOC} AS BIGINT))"
_WAYS = {
    "address code": (f"SELECT page_id FROM pages WHERE {O.PATH_LANG} IN ('de', 'es', 'fr')", "u"),
    "address words": ("SELECT page_id FROM ulab WHERE lang IN ('de', 'es', 'fr')", "u"),
    "charset": (f"SELECT page_id FROM pages WHERE {_MAPPED} IN ('de', 'es', 'fr')", "0"),
    "declaration": (f"SELECT page_id FROM pages WHERE {_DECLARED} IN ('de', 'es', 'fr')", "0"),
    "declaration, a third damaged": (f"SELECT page_id FROM pages WHERE {_DECLARED} IN ('de', 'es', 'fr') AND substr(md5(url), 1, 1) >= '5'", "0"),
    "function words": (f"SELECT page_id FROM fwp WHERE {O.TARGET}", "c"),
    "whole text": (f"SELECT page_id FROM plab WHERE {O.TARGET}", "c"),
    "language set": (f"SELECT DISTINCT page_id FROM pset_sh WHERE {O.TARGET} AND ppm >= 20000", "c"),
}


@query(with_(*PSET, PTEXT_LABEL, *URL_BAYES, top_sql("fl", TOP), function_sql("fwp", "ptext", "page_id"), _PTRUTH, select=" UNION ALL ".join(f"SELECT '{w}' AS way, count(*) FILTER (s) AS said, count(*) FILTER (s AND wanted) AS hits, count(*) FILTER (s AND wanted) * 1000000 // greatest(count(*) FILTER (wanted), 1) AS recall_ppm, count(*) FILTER (s AND wanted) * 1000000 // greatest(count(*) FILTER (s), 1) AS precision_ppm, CAST(sum({c}) AS BIGINT) AS chars_read FROM (SELECT *, page_id IN ({q}) AS s FROM pt)" for w, (q, c) in _WAYS.items())))
def strategy_comparison(spark, sf):
    """Every way to check a page's language: recall, precision, and characters that it has to read."""
    p, m = pages(spark, sf), models(spark, sf)
    text = staged(page_texts(spark, sf), "page-texts")
    truth = p.select("page_id", F.length("url").alias("u"), T.page_number(F.col("url")).alias("doc_id")).join(documents(spark, sf).select("doc_id", F.col("lang").isin(*TARGETS).alias("wanted")), "doc_id")
    truth = staged(truth.join(text.select("page_id", F.length("text").alias("c")), "page_id").drop("doc_id"), "truth")
    url, html = F.col("url"), F.col("html")
    declared = p.filter(B.declared_language(html).isin(*TARGETS))
    lists = B.top_words(m, TOP)
    share = langset.shares(langset.unit_sets(text, ["page_id"], m, "text"), ["page_id"])
    hit = F.col("lang").isin(*TARGETS)
    ways = {
        "address code": (p.filter(T.path_language(url).isin(*TARGETS)), "u"),
        "address words": (url_words(spark, sf).filter(hit), "u"),
        "charset": (p.filter(B.by_charset(B.page_charset(html)).isin(*TARGETS)), None),
        "declaration": (declared, None),
        "declaration, a third damaged": (declared.filter(F.substring(F.md5(url), 1, 1) >= "5"), None),
        "function words": (B.by_function_words(text, ["page_id"], lists).filter(hit), "c"),
        "whole text": (I.identify(text, ["page_id"], m).filter(hit), "c"),
        "language set": (langset.accept_share(share, ["page_id"]), "c"),
    }
    out = None
    for way, (said, chars) in ways.items():
        rows = truth.join(said.select("page_id").distinct().withColumn("s", F.lit(True)), "page_id", "left").withColumn("s", F.coalesce("s", F.lit(False)))
        both = F.count_if(F.col("s") & F.col("wanted"))
        ppm = lambda a, b: F.call_function("div", a * 1_000_000, F.greatest(b, F.lit(1)))
        one = rows.agg(
            F.count_if("s").alias("said"), both.alias("hits"), ppm(both, F.count_if("wanted")).alias("recall_ppm"), ppm(both, F.count_if("s")).alias("precision_ppm"),
            F.sum(F.col(chars) if chars else F.lit(0)).cast("bigint").alias("chars_read"),
        ).select(F.lit(way).alias("way"), "*")
        out = one if out is None else out.unionByName(one)
    return out


_COVER = "cover AS (SELECT 'term tuples' AS way, doc_id FROM th UNION SELECT 'frequency pairs', doc_id FROM ph UNION SELECT 'focused crawl', TRY_CAST(" + _DOC + " AS BIGINT) FROM log JOIN pages USING (page_id) WHERE TRY_CAST(" + _DOC + " AS BIGINT) IN (SELECT doc_id FROM src))"


@query(with_(*CRAWL, crawl_sql("crawl_focused"), "tsrc AS (SELECT doc_id, text FROM src)".replace("tsrc", "unused"), TEST.replace("src AS", "dsrc AS", 1), INDEX.replace("FROM src", "FROM dsrc"), TUPLES, PAIRS, _COVER.replace("FROM src", "FROM dsrc"), select="SELECT way, count(*) AS fetched, count(*) FILTER (d.lang = 'es') AS wanted, count(*) FILTER (d.lang = 'es') * 1000000 // greatest((SELECT count(*) FROM documents JOIN dsrc USING (doc_id) WHERE lang = 'es'), 1) AS recall_ppm FROM cover JOIN documents d USING (doc_id) GROUP BY way").replace("unused AS (SELECT doc_id, text FROM src),\n", ""))
def query_vs_crawl(spark, sf):
    """Documents in one language that search queries find, and that a crawl of the pages finds."""
    given = testing(spark, sf)
    index, words = B.doc_words(given), seed_words(spark, sf, 8, 1)
    at = pages(spark, sf).select("page_id", T.page_number(F.col("url")).alias("doc_id"))
    ways = {
        "term tuples": B.tuple_hits(index, B.seed_tuples(seed_words(spark, sf))),
        "frequency pairs": B.tuple_hits(index, list(zip(words[::2], words[1::2], strict=True))),
        "focused crawl": crawl_by(spark, sf, "crawl_focused").join(at, "page_id").join(given.select("doc_id"), "doc_id", "left_semi"),
    }
    found = None
    for way, rows in ways.items():
        one = rows.select(F.lit(way).alias("way"), "doc_id").distinct()
        found = one if found is None else found.unionByName(one)
    rows = found.join(given.select("doc_id", "lang"), "doc_id")
    total = given.agg(F.count_if(F.col("lang") == "es").alias("all"))  # one row
    wanted = F.count_if(F.col("lang") == "es")
    out = rows.groupBy("way").agg(F.count("*").alias("fetched"), wanted.alias("wanted")).crossJoin(F.broadcast(total))
    return out.select("way", "fetched", "wanted", F.call_function("div", F.col("wanted") * 1_000_000, F.greatest("all", F.lit(1))).alias("recall_ppm"))
