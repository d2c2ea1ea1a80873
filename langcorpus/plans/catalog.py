"""Named queries over the given tables and the SQL that each is compared with."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.text import LANGUAGES, TARGETS, is_training, letters_key, strip_markup
from ..functions import text as T
from ..operators import corpus, crawl, curation, identify as I, langset
from ..sources.folders import shared_folder, staged
from ..streaming import votes as live
from . import oracle as O

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
KEY = ["doc_id"]
LANG_LIST = "[" + ", ".join(f"'{x}'" for x in LANGUAGES) + "]"


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return add


def documents(spark: SparkSession, sf: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/documents.parquet")


def pages(spark: SparkSession, sf: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/pages.parquet")


def spread(df: DataFrame) -> DataFrame:
    """A scan of fewer parts than the session has cores, dealt to all of them before its texts are expanded."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def page_texts(spark: SparkSession, sf: str) -> DataFrame:
    return spread(pages(spark, sf)).select("page_id", strip_markup(F.col("html")).alias("text"))


def training(spark: SparkSession, sf: str) -> DataFrame:
    return spread(documents(spark, sf)).filter(is_training(F.col("text"))).select("lang", "text")


def testing(spark: SparkSession, sf: str) -> DataFrame:
    """The other half; null texts are in neither, as they have nothing to train or test."""
    return spread(documents(spark, sf)).filter(~is_training(F.col("text"))).select("doc_id", "lang", "text")


_stored: dict[tuple, str] = {}


def model_folder(spark: SparkSession, sf: str, orders=(1, 2, 3), with_words: bool = True) -> str:
    """Where this application keeps the models trained on a folder's tables; trained at the first call."""
    key = (spark.sparkContext.applicationId, sf, orders, with_words)
    if key not in _stored:
        path = shared_folder(spark, "models")
        I.save_models(I.train_models(training(spark, sf), orders, with_words=with_words), path)
        _stored[key] = path
    return _stored[key]


def models(spark: SparkSession, sf: str, orders=(1, 2, 3), with_words: bool = True) -> I.Models:
    return I.load_models(spark, model_folder(spark, sf, orders, with_words))


def with_(*ctes: str, select: str) -> str:
    return "WITH " + ",\n".join(c.strip() for c in ctes) + "\n" + select


TEST = f"src AS (SELECT doc_id, text FROM documents WHERE NOT ({O.TRAIN}))"
PAGES = f"ptext AS (SELECT page_id, {O.strip()} AS text FROM pages)"
ANSWER = "lang, cost, runner_up, margin, units"


# --- models --------------------------------------------------------------------------------------------------------


@query(with_(O.model(), TEST, O.identified("doc_id"), select=f"SELECT doc_id, {ANSWER} FROM ident"))
def identify_docs(spark, sf):
    return I.identify(testing(spark, sf), KEY, models(spark, sf))


@query(with_(O.model(), select="SELECT feature AS word, lang, cnt, cost FROM model WHERE o = 0"))
def model_word_counts(spark, sf):
    return models(spark, sf).features.filter("order = 0").select(F.col("feature").alias("word"), "lang", "cnt", "cost")


@query(with_(O.model(), select='SELECT o AS "order", feature, lang, cnt, cost FROM model WHERE o > 0'))
def model_gram_counts(spark, sf):
    return models(spark, sf).features.filter("order > 0").select("order", "feature", "lang", "cnt", "cost")


@query(with_(O.model(), select='SELECT o AS "order", feature, lang, cnt FROM (SELECT *, row_number() OVER (PARTITION BY o, lang ORDER BY cnt DESC, feature) AS k FROM model WHERE cnt >= 2) WHERE k <= 200'))
def model_pruned(spark, sf):
    return I.prune_models(models(spark, sf), top=200, min_count=2).features.select("order", "feature", "lang", "cnt")


@query(with_(O.model(), select='SELECT o AS "order", lang, count(*) AS features, CAST(sum(cnt) AS BIGINT) AS occurrences, CAST(sum(strlen(feature) + 16) AS BIGINT) AS bytes FROM model GROUP BY ALL'))
def model_size(spark, sf):
    return I.model_size(models(spark, sf))


@query(f"SELECT l AS lang, l IN (SELECT DISTINCT lang FROM documents WHERE {O.TRAIN}) AS has_training FROM (SELECT unnest(['de', 'en', 'es', 'fr', 'se', 'yrk']) AS l)")
def coverage(spark, sf):
    listed = spark.createDataFrame([(x,) for x in (*LANGUAGES, "se", "yrk")], "lang string")
    return I.coverage(listed, models(spark, sf))


# --- identifier variants -------------------------------------------------------------------------------------------


@query(with_(O.model(), "src AS (SELECT conv_id, turn, text FROM conversations)", O.identified("conv_id, turn"), select=f"SELECT conv_id, turn, {ANSWER} FROM ident"))
def identify_short_turns(spark, sf):
    turns = spark.read.parquet(f"{sf}/conversations.parquet")
    return I.identify(turns, ["conv_id", "turn"], models(spark, sf))


@query(with_(O.model(), TEST.replace("doc_id, text", "doc_id, text, CASE WHEN lang = 'en' THEN ['en', 'fr'] ELSE ['de', 'es'] END AS may"), O.identified("doc_id", allowed="may"), select=f"SELECT doc_id, {ANSWER} FROM ident"))
def identify_restricted(spark, sf):
    may = F.when(F.col("lang") == "en", F.array(F.lit("en"), F.lit("fr"))).otherwise(F.array(F.lit("de"), F.lit("es")))
    return I.identify(testing(spark, sf).withColumn("may", may), KEY, models(spark, sf), allowed="may")


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT doc_id, list_sort(list_transform(r, lambda s: {'t': s.t - CASE WHEN s.l = 'en' THEN 0 ELSE 2000000 END * units, 'l': s.l}))[1].l AS lang FROM ident WHERE units > 0"))
def identify_recall_tilt(spark, sf):
    found = I.text_costs(testing(spark, sf), KEY, models(spark, sf))
    return I.answers(found, KEY, models(spark, sf), bonus={x: 2_000_000 for x in TARGETS}).select("doc_id", "lang")


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT doc_id, CASE WHEN margin < 500000 THEN 'und' WHEN cost > 5000000 THEN 'und' ELSE lang END AS lang FROM ident"))
def identify_reject(spark, sf):
    return I.identify(testing(spark, sf), KEY, models(spark, sf), reject_cost=5_000_000, min_margin=500_000).select("doc_id", "lang")


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT doc_id, k AS rank, r[k].l AS lang, CAST(r[k].t // units AS BIGINT) AS cost FROM ident, (VALUES (1), (2), (3)) t(k) WHERE units > 0"))
def identify_topk(spark, sf):
    m = models(spark, sf)
    return I.answers(I.text_costs(testing(spark, sf), KEY, m), KEY, m, top=3)


@query("SELECT doc_id, CASE WHEN (length(text) - length(translate(text, chr(10) || ' ', ''))) * 1000000 // length(text) >= 50000 THEN 'words' ELSE 'bayes_chars' END AS method FROM documents")
def script_method_choice(spark, sf):
    return I.choose_method(documents(spark, sf), KEY)


def _bayes(feature: str, prepared: str = "text") -> str:
    """``feature`` makes an array of the column ``t``, which holds ``prepared``."""
    n = len(LANGUAGES)
    cost = ", ".join(f"CAST(round(-log10(CAST(coalesce(sum(cnt) FILTER (lang = '{x}'), 0) + 1 AS DOUBLE) / any_value(t{j})) * 1000000) AS BIGINT)" for j, x in enumerate(LANGUAGES))
    total = ", ".join(f"sum(coalesce(costs[{j}], 7000000)) AS c{j}" for j in range(1, n + 1))
    named = ", ".join(f"{{'t': c{j}, 'l': '{x}'}}" for j, x in enumerate(LANGUAGES, 1))
    sums = ", ".join(f"(SELECT sum(cnt) FROM fc WHERE lang = '{x}') + (SELECT count(DISTINCT feature) FROM fc) AS t{j}" for j, x in enumerate(LANGUAGES))
    return with_(
        f"tr AS MATERIALIZED (SELECT lang, {prepared} AS t FROM documents WHERE {O.TRAIN})",
        f"fc AS MATERIALIZED (SELECT lang, feature, count(*) AS cnt FROM (SELECT lang, unnest({feature}) AS feature FROM tr) GROUP BY ALL)",
        f"ts AS (SELECT {sums})",
        f"fw AS MATERIALIZED (SELECT feature, [{cost}] AS costs FROM fc, ts GROUP BY feature)",
        f"te AS MATERIALIZED (SELECT doc_id, {prepared} AS t FROM documents WHERE NOT ({O.TRAIN}))",
        f"su AS (SELECT doc_id, {total} FROM (SELECT doc_id, unnest({feature}) AS feature FROM te) LEFT JOIN fw USING (feature) GROUP BY doc_id)",
        select=f"SELECT doc_id, list_sort([{named}])[1].l AS lang FROM su",
    )


def _counted(rows: DataFrame, feature) -> DataFrame:
    return rows.select("lang", F.explode(feature).alias("feature")).groupBy("lang", "feature").agg(F.count("*").alias("cnt"))


BIGRAMS = "list_transform(range(1, length(t)), lambda i: substr(t, CAST(i AS INT), 2))"


@query(_bayes(BIGRAMS, f"lower({O.LETTERS})"))
def identify_bayes_chars(spark, sf):
    made = I.char_grams(F.col("text"), 2)
    costs = I.smoothed_costs(staged(_counted(training(spark, sf), made), "counts"), LANGUAGES)  # read three times
    return I.by_features(testing(spark, sf), KEY, made, costs, I.Models(costs)).select("doc_id", "lang")  # no word model is trained


@query(_bayes(O.tok("t")))
def base_bayes_words(spark, sf):
    made = T.tokens(F.col("text"))
    costs = I.smoothed_costs(staged(_counted(training(spark, sf), made), "counts"), LANGUAGES)  # read three times
    return I.by_features(testing(spark, sf), KEY, made, costs, I.Models(costs)).select("doc_id", "lang")  # no word model is trained


@query(with_(O.model((3,)), "no_words AS (SELECT 1)", TEST, O.identified("doc_id", (3,)).replace("w.o = 0 AND", "w.o = -1 AND"), select=f"SELECT doc_id, {ANSWER} FROM ident"))
def base_trigram(spark, sf):
    return I.identify(testing(spark, sf), KEY, models(spark, sf, (3,), with_words=False), (3,))


# --- markup, excerpts, gates ---------------------------------------------------------------------------------------


@query(f"SELECT page_id, {O.strip()} AS text FROM pages")
def strip_pages(spark, sf):
    return page_texts(spark, sf)


@query(f"SELECT page_id, {O.strip(scope='article')} AS text FROM pages")
def article_scope(spark, sf):
    return pages(spark, sf).select("page_id", strip_markup(F.col("html"), "article").alias("text"))


@query("SELECT doc_id, length(text) AS n FROM documents WHERE length(text) >= 300")
def length_gate(spark, sf):
    return corpus.length_gate(documents(spark, sf)).select("doc_id", F.length("text").cast("bigint").alias("n"))


def _excerpt_query(placement):
    @query(f"SELECT doc_id, x.pos AS pos, x.start AS start, x.e AS excerpt FROM (SELECT doc_id, unnest({O.excerpts(placement)}) AS x FROM documents WHERE length(text) >= 300)")
    def f(spark, sf):
        return corpus.take_excerpts(corpus.length_gate(documents(spark, sf)), "doc_id", placement=placement)

    name = f"excerpts_{placement}"
    QUERIES[name], ORACLES[name] = QUERIES.pop("f"), ORACLES.pop("f")


for _p in ("even", "head", "hash"):
    _excerpt_query(_p)

EXCERPTS = f"src AS (SELECT page_id, x.pos AS pos, x.e AS text FROM (SELECT page_id, unnest({O.excerpts('even', key='page_id')}) AS x FROM ptext WHERE length(text) >= 300))"
LABELS = (O.model(), PAGES, EXCERPTS, O.identified("page_id, pos"))


@query(with_(*LABELS, select="SELECT page_id, pos, lang FROM ident"))
def excerpt_labels(spark, sf):
    return corpus.excerpt_labels(page_texts(spark, sf), "page_id", models(spark, sf))


_RULES = {"any": "count(*) FILTER (t) > 0", "all": "count(*) FILTER (t) = count(*)", "majority": "2 * count(*) FILTER (t) > count(*)", "first": "count(*) FILTER (t AND pos = 0) > 0"}


def _gate_query(rule):
    @query(with_(*LABELS, select=f"SELECT page_id FROM (SELECT page_id, pos, {O.TARGET} AS t FROM ident) GROUP BY page_id HAVING {_RULES[rule]}"))
    def f(spark, sf):
        return corpus.page_gate(corpus.excerpt_labels(page_texts(spark, sf), "page_id", models(spark, sf)), "page_id", rule)

    name = f"gate_{rule}"
    QUERIES[name], ORACLES[name] = QUERIES.pop("f"), ORACLES.pop("f")


for _r in corpus.GATE_RULES:
    _gate_query(_r)

WHOLE = (*LABELS, f"gate AS (SELECT page_id FROM ident WHERE {O.TARGET} GROUP BY page_id)", "wsrc AS (SELECT page_id, text FROM ptext WHERE page_id IN (SELECT page_id FROM gate))", O.identified("page_id", name="whole", src="wsrc"))


@query(with_(*WHOLE, select=f"SELECT page_id FROM whole WHERE {O.TARGET}"))
def gate_recheck(spark, sf):
    return corpus.gate_pages(page_texts(spark, sf), "page_id", models(spark, sf), recheck=True)


@query(with_(*WHOLE, select=f"SELECT page_id FROM gate WHERE page_id NOT IN (SELECT page_id FROM whole WHERE {O.TARGET})"))
def gate_difference(spark, sf):
    text, m = page_texts(spark, sf), models(spark, sf)
    loose = corpus.gate_pages(text, "page_id", m, recheck=False)
    return loose.join(corpus.gate_pages(text, "page_id", m, recheck=True), "page_id", "left_anti")


# --- language sets -------------------------------------------------------------------------------------------------

WINDOWS = (O.model(), PAGES, f"src AS (SELECT page_id, x.i AS i, x.w AS text FROM (SELECT page_id, unnest({O.windows()}) AS x FROM ptext))", O.identified("page_id, i"))
ARRAYS = (*WINDOWS, "arr AS (SELECT page_id, list(lang ORDER BY i) AS labels FROM ident GROUP BY page_id)")


def sets_sql(counting="consecutive", threshold=2):
    return (*ARRAYS, f"sets AS (SELECT page_id, {O.held('labels', threshold, counting)} AS held FROM arr WHERE len(list_filter(labels, lambda x: x <> 'und')) > 0)")


def page_labels(spark, sf):
    return langset.label_windows(page_texts(spark, sf), ["page_id"], models(spark, sf))


def page_sets(spark, sf, counting="consecutive", threshold=2):
    found = langset.language_set(langset.label_arrays(page_labels(spark, sf), ["page_id"]), ["page_id"], threshold, counting)
    return found.filter("n_windows > 0")


@query(f"SELECT doc_id, CAST(len({O.windows()}) AS BIGINT) AS n_windows FROM documents")
def window_counts(spark, sf):
    return documents(spark, sf).select("doc_id", F.size(T.char_windows(F.col("text"))).cast("bigint").alias("n_windows"))


@query(with_(*WINDOWS, select="SELECT page_id, i, lang FROM ident"))
def window_labels(spark, sf):
    return page_labels(spark, sf)


def _set_query(counting):
    @query(with_(*sets_sql(counting), select="SELECT page_id, array_to_string(list_sort(list_distinct(held)), ',') AS langs, CAST(len(held) AS BIGINT) AS n_windows FROM sets"))
    def f(spark, sf):
        return page_sets(spark, sf, counting).select("page_id", F.concat_ws(",", "langs").alias("langs"), "n_windows")

    name = f"set_{counting}"
    QUERIES[name], ORACLES[name] = QUERIES.pop("f"), ORACLES.pop("f")


for _c in langset.COUNTINGS:
    _set_query(_c)


@query(with_(*sets_sql("same_run"), select="SELECT page_id, held AS lang, count(*) AS n FROM (SELECT page_id, unnest(held) AS held FROM sets) GROUP BY ALL"))
def set_same_run_islands(spark, sf):
    found = langset.same_run_by_windows(page_labels(spark, sf), ["page_id"])
    return found.groupBy("page_id", F.col("held").alias("lang")).agg(F.count("*").alias("n"))


def shares_sql(column="held"):
    return (*sets_sql(), f"one AS (SELECT page_id, unnest({column}) AS lang FROM {'sets' if column == 'held' else 'arr'})", "shares AS (SELECT page_id, lang, count(*) AS n, CAST(count(*) * 1000000 // sum(count(*)) OVER (PARTITION BY page_id) AS BIGINT) AS ppm FROM one GROUP BY page_id, lang)")


def page_shares(spark, sf):
    return langset.shares(page_sets(spark, sf), ["page_id"])


@query(with_(*shares_sql(), select="SELECT page_id, lang, n, ppm FROM shares"))
def set_shares_held(spark, sf):
    return page_shares(spark, sf)


@query(with_(*shares_sql("labels"), select="SELECT page_id, lang, n, ppm FROM shares"))
def set_shares_raw(spark, sf):
    return langset.shares(langset.label_arrays(page_labels(spark, sf), ["page_id"]), ["page_id"], "labels")


@query(with_(*shares_sql(), select=f"SELECT DISTINCT page_id FROM shares WHERE {O.TARGET} AND ppm >= 20000"))
def accept_share(spark, sf):
    return langset.accept_share(page_shares(spark, sf), ["page_id"])


@query(with_(*sets_sql(threshold=0), select="SELECT page_id, len(list_distinct(held)) AS n_langs FROM sets WHERE len(list_distinct(held)) > 2"))
def reject_many(spark, sf):
    return langset.reject_many(page_sets(spark, sf, threshold=0), ["page_id"], 2)


@query(with_(*shares_sql(), select=f"SELECT page_id, lang, ppm FROM (SELECT *, row_number() OVER (PARTITION BY page_id ORDER BY ppm DESC, lang) AS k FROM shares WHERE {O.TARGET}) WHERE k = 1"))
def prominent_language(spark, sf):
    return langset.prominent_language(page_shares(spark, sf), ["page_id"])


@query(with_(*shares_sql(), select="SELECT page_id, lang, ppm FROM (SELECT *, row_number() OVER (PARTITION BY page_id ORDER BY ppm DESC, lang) AS k FROM shares) WHERE k = 1"))
def majority_language(spark, sf):
    return langset.prominent_language(page_shares(spark, sf), ["page_id"], None)


# --- lines, sentences, duplicates ----------------------------------------------------------------------------------

LINE = O.line_rows()
CAND = f"{LINE}, cand AS (SELECT * FROM ln WHERE {O.CANDIDATE})"


def sentence_sql(listed=None):
    return f"{CAND}, {O.sentence_rows('cand', 'doc_id', listed=listed)}"


DONE = f"{sentence_sql()}, done AS MATERIALIZED (SELECT * FROM sent WHERE {O.complete()})"
SENT_KEY = ["doc_id", "line_no", "sent_no"]
DOC_SETS = (O.model(), O.unit_sets("dset", "documents", "doc_id"))


def labelled_sql(others: bool = True):
    """CTEs up to ``lab(doc_id, line_no, sent_no, sentence, lang)``, ``lang`` by the set identifier under the text's set."""
    allowed = O.repertoire("langs", others)
    return (*DOC_SETS, DONE, f"ssrc AS (SELECT doc_id, line_no, sent_no, sentence AS text, {allowed} AS may FROM done JOIN dset_set USING (doc_id))", O.unit_sets("us", "ssrc", "doc_id, line_no, sent_no", "may"), "lab AS MATERIALIZED (SELECT done.*, us_top.lang FROM done JOIN us_top USING (doc_id, line_no, sent_no))")


LABELLED = ", ".join(x.strip() for x in labelled_sql())


def doc_lines(spark, sf):
    return corpus.candidate_lines(corpus.lines(spread(documents(spark, sf)), "doc_id"))


def doc_sentences(spark, sf):
    return corpus.complete_sentences(corpus.sentences(doc_lines(spark, sf), "doc_id"))


def doc_sets(spark, sf):
    """(doc_id, held, langs, lang): the language set of every document."""
    return langset.unit_sets(spread(documents(spark, sf)).select("doc_id", "text"), KEY, models(spark, sf), "text")


def labelled_sentences(spark, sf, others=True):
    """(doc_id, line_no, sent_no, sentence, lang) of complete sentences, ``lang`` by the set identifier restricted to the
    set of the whole text."""
    may = langset.repertoire(F.col("langs"), others=others).alias("may")
    held = models(spark, sf)
    if held.resident:  # the text rides along with its set, the sentence with its own: nothing is joined
        docs = langset.unit_sets(spread(documents(spark, sf)).select("doc_id", "text"), KEY, held, "text", keep=("text",))
        lines = docs.select("doc_id", may, F.posexplode(F.split("text", "\n")).alias("line_no", "line"))
        found = corpus.candidate_lines(lines).select("doc_id", "may", "line_no", F.posexplode(corpus.split_sentences(F.col("line"))).alias("sent_no", "sentence"))
        return langset.unit_sets(corpus.complete_sentences(found), SENT_KEY, held, "sentence", "may", keep=("sentence",)).select(*SENT_KEY, "sentence", "lang")
    rows = doc_sentences(spark, sf)
    given = rows.join(doc_sets(spark, sf).select("doc_id", may), "doc_id")
    found = langset.unit_sets(given, SENT_KEY, held, "sentence", "may")
    return rows.join(found.select(*SENT_KEY, "lang"), SENT_KEY)


@query(f"WITH {LINE} SELECT doc_id, line_no, line FROM ln")
def lines(spark, sf):
    return corpus.lines(documents(spark, sf), "doc_id")


@query(f"WITH {CAND} SELECT doc_id, line_no, line FROM cand")
def candidate_lines(spark, sf):
    return doc_lines(spark, sf)


@query(f"WITH {sentence_sql()} SELECT doc_id, line_no, sent_no, sentence FROM sent")
def sentences_plain(spark, sf):
    return corpus.sentences(doc_lines(spark, sf), "doc_id")


@query(f"WITH {sentence_sql('|'.join(x.replace('.', chr(92) + '.') for x in corpus.ABBREVIATIONS))} SELECT doc_id, line_no, sent_no, sentence FROM sent")
def sentences_abbrev_list(spark, sf):
    return corpus.sentences(doc_lines(spark, sf), "doc_id", corpus.ABBREVIATIONS)


GUESSED = "gs AS (SELECT list_sort(coalesce(list(token), [])) AS guessed FROM (SELECT token FROM (SELECT unnest(regexp_extract_all(line, '(?:^| )(\\p{L}{1,4})\\. \\p{Ll}', 1)) AS token FROM cand) GROUP BY token HAVING count(*) >= 3))"


@query(f"WITH {CAND}, {GUESSED}, cg AS (SELECT cand.*, guessed FROM cand, gs), {O.sentence_rows('cg', 'doc_id', pieces=O.merged(O.split_sentences(), 'guessed'))} SELECT doc_id, line_no, sent_no, sentence FROM sent")
def sentences_abbrev_guess(spark, sf):
    return corpus.sentences_guessed(doc_lines(spark, sf), "doc_id")


@query(f"WITH sp AS (SELECT doc_id, 0 AS line_no, regexp_replace(text, '\n+', ' ', 'g') AS line FROM documents), {O.sentence_rows('sp', 'doc_id')} SELECT doc_id, line_no, sent_no, sentence FROM sent")
def sentences_spanning(spark, sf):
    return corpus.sentences(corpus.spanning_lines(documents(spark, sf), "doc_id"), "doc_id")


def _ruled(key: str, src: str, name: str, extra: str = ", lang") -> str:
    cases = " ".join(f"WHEN lang = '{x}' THEN {O.split_sentences(listed='|'.join(a.replace('.', chr(92) + '.') for a in listed))}" for x, listed in corpus.LANGUAGE_RULES.items())
    return O.sentence_rows(src, key, name, extra, pieces=f"CASE {cases} ELSE {O.split_sentences()} END")


@query(with_(*DOC_SETS, f"{CAND}", "cl AS (SELECT cand.*, lang FROM cand JOIN dset_top USING (doc_id))", _ruled("doc_id", "cl", "rs"), select="SELECT doc_id, line_no, sent_no, lang, sentence FROM rs"))
def sentences_by_rules(spark, sf):
    rows = doc_lines(spark, sf).join(doc_sets(spark, sf).select("doc_id", "lang"), "doc_id")
    return corpus.retokenised(rows, "doc_id")


@query(f"WITH {DONE} SELECT doc_id, line_no, sent_no, sentence FROM done")
def complete_sentences(spark, sf):
    return doc_sentences(spark, sf)


@query(f"WITH {LABELLED} SELECT doc_id, line_no, sent_no, lang FROM lab")
def sentence_language(spark, sf):
    return labelled_sentences(spark, sf).select(*SENT_KEY, "lang")


@query(with_(*labelled_sql(False), select="SELECT doc_id, line_no, sent_no, lang FROM lab"))
def sentence_language_strict(spark, sf):
    return labelled_sentences(spark, sf, others=False).select(*SENT_KEY, "lang")


@query(f"WITH {DONE} SELECT doc_id, line_no, sent_no, sentence FROM (SELECT *, row_number() OVER (PARTITION BY sentence ORDER BY doc_id, line_no, sent_no) AS k FROM done) WHERE k = 1")
def dedup_sentences(spark, sf):
    return corpus.dedup_sentences(doc_sentences(spark, sf), SENT_KEY)


def unique_by_lang(spark, sf):
    return corpus.dedup_sentences(labelled_sentences(spark, sf), SENT_KEY, "lang")


@query(f"WITH {LABELLED} SELECT lang, min(doc_id) AS first_doc, sentence FROM lab GROUP BY lang, sentence")
def dedup_sentences_by_lang(spark, sf):
    return unique_by_lang(spark, sf).select("lang", F.col("doc_id").alias("first_doc"), "sentence")


@query(f"WITH {LABELLED} SELECT DISTINCT doc_id FROM lab WHERE {O.TARGET}")
def retain_texts(spark, sf):
    return corpus.retain_texts(labelled_sentences(spark, sf), "doc_id")


@query(f"WITH {LABELLED} SELECT doc_id, lang, n FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY n DESC, lang) AS k FROM (SELECT doc_id, lang, count(*) AS n FROM lab WHERE {O.TARGET} GROUP BY ALL)) WHERE k = 1")
def tag_texts(spark, sf):
    return corpus.tag_texts(labelled_sentences(spark, sf), "doc_id")


@query(f"WITH {LABELLED}, one AS (SELECT DISTINCT lang, sentence FROM lab) SELECT lang, row_number() OVER (PARTITION BY lang ORDER BY md5('42|' || sentence), sentence) AS place, sentence FROM one")
def shuffled_sentences(spark, sf):
    return corpus.shuffled(unique_by_lang(spark, sf).select("lang", "sentence"))


COLLECTED = "SELECT lang, count(*) AS sentences, count(DISTINCT sentence) AS uniques, count(DISTINCT doc_id) AS texts FROM lab GROUP BY lang"


@query(f"WITH {LABELLED} {COLLECTED}")
def collection_counts(spark, sf):
    return labelled_sentences(spark, sf).groupBy("lang").agg(F.count("*").alias("sentences"), F.count_distinct("sentence").alias("uniques"), F.count_distinct("doc_id").alias("texts"))


@query(f"WITH {LABELLED} SELECT lang, count(DISTINCT sentence) AS n, CAST(sum(length(sentence)) AS BIGINT) AS chars FROM (SELECT DISTINCT lang, sentence FROM lab) GROUP BY lang")
def collections_written(spark, sf):
    path = shared_folder(spark, "collections")
    corpus.write_collections(unique_by_lang(spark, sf).select("lang", "sentence"), path, shards=4)
    back = spark.read.schema("sentence string, lang string").parquet(path)
    return back.groupBy("lang").agg(F.count("*").alias("n"), F.sum(F.length("sentence")).alias("chars"))


@query(f"WITH {DONE} SELECT sentence, count(*) AS n FROM done GROUP BY sentence ORDER BY n DESC, sentence LIMIT 20")
def repeated_sentences(spark, sf):
    return doc_sentences(spark, sf).groupBy("sentence").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "sentence").limit(20)


@query("SELECT min(doc_id) AS doc_id, count(*) AS n FROM documents GROUP BY coalesce(md5(text), 'null|' || doc_id)")
def dedup_exact(spark, sf):
    return corpus.dedup(documents(spark, sf), "doc_id", corpus.exact_key(F.col("text")))


@query(f"SELECT min(doc_id) AS doc_id, count(*) AS n FROM documents GROUP BY {O.KEY}")
def dedup_letters(spark, sf):
    return corpus.dedup(documents(spark, sf), "doc_id", letters_key(F.col("text")))


@query(f"SELECT doc_id, keep_id FROM (SELECT doc_id, min(doc_id) OVER (PARTITION BY k) AS keep_id, count(*) OVER (PARTITION BY k) AS n FROM (SELECT doc_id, {O.KEY} AS k FROM documents)) WHERE n > 1")
def duplicate_groups(spark, sf):
    return corpus.duplicate_groups(documents(spark, sf), "doc_id")


ARTICLES = f"atext AS (SELECT page_id, url, {O.strip(scope='article')} AS text FROM pages)"
PAGE_GROUPS = f"{ARTICLES}, grp AS (SELECT page_id, url, keep_id FROM (SELECT page_id, url, min(page_id) OVER (PARTITION BY k) AS keep_id, count(*) OVER (PARTITION BY k) AS n FROM (SELECT page_id, url, {O.letters_key('page_id')} AS k FROM atext)) WHERE n > 1)"
STATUS = f"alive AS (SELECT page_id FROM pages WHERE NOT (CAST('0x' || substr(md5({O.HOST} || 'r'), 1, 2) AS INT) < 64 OR CAST('0x' || substr(md5(url || 'r'), 1, 2) AS INT) < 128))"


def article_groups(spark, sf):
    return corpus.duplicate_groups(pages(spark, sf).select("page_id", "url", strip_markup(F.col("html"), "article").alias("text")), "page_id", columns=("url",))


@query(f"WITH {PAGE_GROUPS} SELECT page_id, keep_id, url FROM grp")
def duplicate_pages(spark, sf):
    return article_groups(spark, sf)


@query(f"WITH {PAGE_GROUPS}, {STATUS} SELECT keep_id, min(page_id) AS page_id FROM grp WHERE page_id IN (SELECT page_id FROM alive) GROUP BY keep_id")
def first_working(spark, sf):
    return corpus.first_working(article_groups(spark, sf), crawl.liveness(pages(spark, sf)))


@query(f"SELECT kind, count(*) AS texts, count(DISTINCT k) AS kept, (count(*) - count(DISTINCT k)) * 1000000 // count(*) AS dropped_ppm FROM (SELECT 'exact' AS kind, coalesce(md5(text), 'null|' || doc_id) AS k FROM documents UNION ALL SELECT 'letters', {O.KEY} FROM documents) GROUP BY kind")
def duplicate_ratio(spark, sf):
    return corpus.duplicate_ratio(documents(spark, sf), "doc_id")


# --- crawl ---------------------------------------------------------------------------------------------------------


@query(f"WITH {O.LINKS} SELECT page_id, CAST(ordinal AS INT) AS ordinal, href FROM links")
def page_links(spark, sf):
    return crawl.page_links(pages(spark, sf)).select("page_id", "ordinal", "href")


@query(f"WITH {O.LINKS} SELECT page_id, CAST(ordinal AS INT) AS ordinal, href FROM links WHERE {O.TEXT_LINK}")
def text_links(spark, sf):
    return crawl.text_links(crawl.page_links(pages(spark, sf))).select("page_id", "ordinal", "href")


@query(f"SELECT page_id, {O.HOST} AS host, {O.PATH_LANG} AS lang FROM pages WHERE {O.HOST} LIKE '%.org'")
def scope(spark, sf):
    u = F.col("url")
    return pages(spark, sf).filter(T.tld(u) == "org").select("page_id", T.host(u).alias("host"), T.path_language(u).alias("lang"))


@query("SELECT page_id, regexp_replace(lower(regexp_extract(b, '^([a-zA-Z]+://[^/?]*)', 1)) || substr(b, length(regexp_extract(b, '^([a-zA-Z]+://[^/?]*)', 1)) + 1), '/+$', '') AS url FROM (SELECT page_id, regexp_replace(url, '#.*$', '') AS b FROM pages)")
def canonical_urls(spark, sf):
    return pages(spark, sf).select("page_id", T.canonical_url(F.col("url")).alias("url"))


@query(f"WITH {O.SEEDS} SELECT tld, host, page_id FROM seeds")
def seeds(spark, sf):
    return crawl.choose_seeds(pages(spark, sf))


@query(f"WITH {O.EDGES} SELECT src_id, dst_id, count(*) AS n FROM edges GROUP BY ALL")
def derived_links(spark, sf):
    return crawl.derived_graph(pages(spark, sf)).groupBy("src_id", "dst_id").agg(F.count("*").alias("n"))


@query(f"WITH RECURSIVE {O.EDGES}, {O.SEEDS}, ue AS MATERIALIZED (SELECT DISTINCT src_id, dst_id FROM edges), bfs(page_id, depth) AS (SELECT page_id, 0 FROM seeds UNION SELECT dst_id, depth + 1 FROM bfs JOIN ue ON src_id = page_id WHERE depth < 20) SELECT page_id, CAST(min(depth) AS INT) AS depth FROM bfs GROUP BY page_id")
def crawl_breadth(spark, sf):
    p = pages(spark, sf)
    return crawl.breadth_first(crawl.derived_graph(p), crawl.choose_seeds(p))


@query(f"WITH w AS (SELECT DISTINCT {O.HOST} AS host, CAST('0x' || substr(md5({O.HOST} || 'r'), 1, 2) AS INT) AS b, page_id, CAST('0x' || substr(md5(url || 'r'), 1, 2) AS INT) AS g FROM pages), s AS (SELECT host, count(*) AS n, count(*) FILTER (b < 64 OR g < 128) AS lost FROM w GROUP BY host) SELECT CAST(sum(n) AS BIGINT) AS links, CAST(sum(lost) AS BIGINT) AS links_lost, CAST(sum(lost) * 1000000 // sum(n) AS BIGINT) AS links_ppm, count(*) AS sites, count(*) FILTER (n = lost) AS sites_lost, count(*) FILTER (n = lost) * 1000000 // count(*) AS sites_ppm FROM s")
def link_rot(spark, sf):
    now = crawl.liveness(pages(spark, sf))
    return crawl.link_rot(now.withColumn("status", F.lit("alive")), now)


@query(f"WITH r AS (SELECT page_id, {O.HOST} AS host, regexp_extract(url, '://[^/]*(/[^?#]*)', 1) AS path, CAST('0x' || substr(md5({O.HOST}), 1, 2) AS INT) AS h FROM pages), a AS (SELECT *, CASE WHEN h < 13 THEN '/' WHEN h < 26 THEN '/de' ELSE '' END AS prefix FROM r) SELECT page_id, host, (row_number() OVER (PARTITION BY host ORDER BY page_id) - 1) * (500 + 10 * h) AS start_ms FROM a WHERE prefix = '' OR NOT starts_with(path, prefix)")
def politeness_slots(spark, sf):
    p = pages(spark, sf)
    return crawl.schedule(p, crawl.robots(p))


# --- curation ------------------------------------------------------------------------------------------------------

VOTES = f"""vplace AS (SELECT page_id, row_number() OVER (ORDER BY page_id) - 1 AS k FROM pages),
ev AS (SELECT event_id, ts, user_id, page_id, event_type, CAST(json_extract_string(props, '$.k') AS INT) AS slot FROM events JOIN vplace ON k = event_id % (SELECT count(*) FROM pages)),
vk AS (SELECT *, CASE WHEN user_id % 10 = 0 AND event_type = 'error' AND slot < 5 THEN 'change' WHEN event_type IN ('purchase', 'click', 'error') THEN 'vote' WHEN event_type = 'signup' AND user_id % 10 = 0 THEN 'verify' END AS kind FROM ev),
vt AS MATERIALIZED (SELECT event_id, ts, user_id, page_id, CASE WHEN kind = 'change' THEN 0 WHEN event_type IN ('purchase', 'click') THEN 1 WHEN event_type = 'error' THEN -1 ELSE 0 END AS vote, kind,
 CASE WHEN kind = 'change' THEN {LANG_LIST}[slot % 4 + 1] END AS lang, CASE WHEN kind <> 'vote' THEN CASE WHEN slot >= 95 THEN 'site' ELSE 'page' END END AS scope FROM vk WHERE kind IS NOT NULL),
sit AS (SELECT page_id, {O.HOST} AS host FROM pages),
act AS MATERIALIZED (SELECT page_id, ts, event_id, kind, lang, scope FROM vt WHERE scope = 'page' UNION ALL SELECT b.page_id, ts, event_id, kind, lang, scope FROM vt JOIN sit a USING (page_id) JOIN sit b ON a.host = b.host WHERE scope = 'site'),
closed AS (SELECT page_id, min(ts) AS closed_at FROM act GROUP BY page_id)"""
TALLY = f"""{VOTES}, lastv AS (SELECT page_id, user_id, arg_max(vote, {{'t': ts, 'e': event_id}}) AS vote FROM vt LEFT JOIN closed USING (page_id) WHERE kind = 'vote' AND (closed_at IS NULL OR ts < closed_at) GROUP BY ALL),
tal AS (SELECT page_id, CAST(sum(vote) AS BIGINT) AS net, count(*) AS n FROM lastv GROUP BY page_id)"""
BOARD = f"{TALLY}, brd AS MATERIALIZED (SELECT p.page_id, {O.HOST.replace('url', 'p.url')} AS host, coalesce(net, 0) AS net, coalesce(n, 0) AS n, CASE WHEN closed_at IS NOT NULL THEN 'verified' WHEN coalesce(n, 0) >= 3 AND coalesce(net, 0) <= -2 THEN 'rejected' ELSE 'open' END AS status FROM pages p LEFT JOIN tal USING (page_id) LEFT JOIN closed USING (page_id))"


def vote_log(spark, sf):
    return curation.votes(spark.read.parquet(f"{sf}/events.parquet"), pages(spark, sf))


def page_board(spark, sf):
    return curation.board(pages(spark, sf), vote_log(spark, sf))


@query(f"WITH {TALLY} SELECT page_id, net, n FROM tal")
def board_tally(spark, sf):
    log = vote_log(spark, sf)
    return curation.tally(log, curation.closings(curation.actions(log, pages(spark, sf))))


@query(f"WITH {BOARD} SELECT page_id, host, net, n, status FROM brd")
def board_decide(spark, sf):
    return page_board(spark, sf)


@query(f"WITH {BOARD} SELECT page_id, host, net, n, status FROM brd")
def stream_board(spark, sf):
    folder = shared_folder(spark, "votes")  # a pattern below, as a stream takes no single file by its plain path
    live.log_votes(live.event_stream(spark, f"{sf}/events.parque[t]"), pages(spark, sf), folder)
    return live.live_board(spark, pages(spark, sf), folder)


@query(f"WITH {BOARD} SELECT count(*) AS published, count(*) FILTER (status = 'verified') AS verified, count(*) FILTER (status = 'rejected') AS rejected, count(*) FILTER (status <> 'rejected') AS remaining, count(*) FILTER (status <> 'rejected') * 1000000 // count(*) AS remaining_ppm FROM brd")
def board_counts(spark, sf):
    return curation.board_counts(page_board(spark, sf))


@query(f"WITH {BOARD} SELECT host, count(*) AS inspected, count(*) FILTER (net < 0) AS bad FROM (SELECT *, row_number() OVER (PARTITION BY host ORDER BY md5(CAST(page_id AS VARCHAR))) AS k FROM brd) WHERE k <= 3 GROUP BY host HAVING count(*) FILTER (net < 0) >= 2")
def site_discard(spark, sf):
    return curation.discard_sites(page_board(spark, sf))


@query(f"WITH {VOTES} SELECT epoch_us(date_trunc('day', ts)) AS start, CAST(sum(vote) AS BIGINT) AS net, count(*) AS n FROM vt WHERE kind = 'vote' GROUP BY 1")
def votes_daily(spark, sf):
    return curation.windowed_votes(vote_log(spark, sf), "1 day")


@query(f"WITH {VOTES} SELECT (epoch_us(ts) // 3600000000 - k) * 3600000000 AS start, CAST(sum(vote) AS BIGINT) AS net, count(*) AS n FROM vt, (SELECT unnest(range(0, 6)) AS k) WHERE kind = 'vote' GROUP BY 1")
def votes_sliding(spark, sf):
    return curation.windowed_votes(vote_log(spark, sf), "6 hours", "1 hour")


@query(f"WITH {VOTES}, g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS fresh FROM vt WHERE kind = 'vote'), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, epoch_us(min(ts)) AS start, count(*) AS n FROM s GROUP BY user_id, k")
def votes_session(spark, sf):
    return curation.sessions(vote_log(spark, sf))


# --- baselines and measures ----------------------------------------------------------------------------------------


@query(f"SELECT page_id, {O.PATH_LANG} AS lang FROM pages")
def base_url_code(spark, sf):
    return pages(spark, sf).select("page_id", T.path_language(F.col("url")).alias("lang"))


@query("SELECT page_id, lower(regexp_extract(html, '(?i)<html[^>]*lang=\"([a-z]+)\"', 1)) AS lang, lower(regexp_extract(html, '(?i)<meta[^>]*charset=\"?([a-zA-Z0-9-]+)', 1)) AS charset FROM pages")
def base_page_metadata(spark, sf):
    h = F.col("html")
    lang, charset = F.regexp_extract(h, '(?i)<html[^>]*lang="([a-z]+)"', 1), F.regexp_extract(h, '(?i)<meta[^>]*charset="?([a-zA-Z0-9-]+)', 1)
    return pages(spark, sf).select("page_id", F.lower(lang).alias("lang"), F.lower(charset).alias("charset"))


_PROFILE = with_(
    O.model((1, 2, 3, 4, 5)), "gr AS (SELECT feature, lang, cnt FROM counts WHERE o > 0)",
    "pr AS (SELECT * FROM (SELECT lang, feature, row_number() OVER (PARTITION BY lang ORDER BY cnt DESC, feature) AS rk FROM gr) WHERE rk <= 300)",
    TEST, f"tw AS (SELECT doc_id, word, count(*) AS n FROM (SELECT doc_id, unnest({O.tok()}) AS word FROM src) GROUP BY ALL)",
    "tg AS (SELECT doc_id, n, unnest(list_transform(range(1, length(word) + 4 - k), lambda i: substr(' ' || word || ' ', CAST(i AS INT), k))) AS feature FROM tw, (VALUES (1), (2), (3), (4), (5)) t(k))",
    "ow AS (SELECT * FROM (SELECT doc_id, feature, row_number() OVER (PARTITION BY doc_id ORDER BY sum(n) DESC, feature) AS own FROM tg GROUP BY doc_id, feature) WHERE own <= 300)",
    "ds AS (SELECT ow.doc_id, l.lang, sum(coalesce(abs(pr.rk - ow.own), 300)) AS d FROM ow CROSS JOIN (SELECT DISTINCT lang FROM pr) l LEFT JOIN pr ON pr.lang = l.lang AND pr.feature = ow.feature GROUP BY ALL)",
    select="SELECT doc_id, lang, CAST(d AS BIGINT) AS distance FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY d, lang) AS k FROM ds) WHERE k = 1",
)


@query(_PROFILE)
def base_rank_profile(spark, sf):
    orders = (1, 2, 3, 4, 5)
    grams = I.feature_counts(training(spark, sf), orders, with_words=False)
    return I.by_rank_profile(testing(spark, sf), KEY, I.rank_profiles(grams), LANGUAGES, orders)


PREDICTED = (O.model(), TEST, O.identified("doc_id"), "pd AS (SELECT d.lang AS truth, i.lang AS said FROM ident i JOIN documents d USING (doc_id))")


def predicted(spark, sf):
    test = testing(spark, sf)
    found = I.identify(test, KEY, models(spark, sf)).select("doc_id", F.col("lang").alias("said"))
    return test.select("doc_id", F.col("lang").alias("truth")).join(found, "doc_id")


@query(with_(*PREDICTED, select="SELECT truth, said, count(*) AS n FROM pd GROUP BY ALL"))
def confusion(spark, sf):
    return predicted(spark, sf).groupBy("truth", "said").agg(F.count("*").alias("n"))


@query(with_(*PREDICTED, select=f"SELECT l AS lang, hit, hit * 1000000 // greatest(truths, 1) AS recall_ppm, hit * 1000000 // greatest(saids, 1) AS precision_ppm FROM (SELECT l, count(*) FILTER (truth = l AND said = l) AS hit, count(*) FILTER (truth = l) AS truths, count(*) FILTER (said = l) AS saids FROM pd, (SELECT unnest({LANG_LIST}) AS l) GROUP BY l)"))
def prf_by_language(spark, sf):
    rows = predicted(spark, sf)
    each = rows.select("truth", "said", F.explode(F.array(*[F.lit(x) for x in LANGUAGES])).alias("lang")).groupBy("lang")
    t, s = F.col("truth") == F.col("lang"), F.col("said") == F.col("lang")
    out = each.agg(F.count_if(t & s).alias("hit"), F.count_if(t).alias("t"), F.count_if(s).alias("s"))
    ppm = lambda d: F.call_function("div", F.col("hit") * 1_000_000, F.greatest(F.col(d), F.lit(1)))
    return out.select("lang", "hit", ppm("t").alias("recall_ppm"), ppm("s").alias("precision_ppm"))
