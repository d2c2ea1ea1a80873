"""Accuracy and cost measures, and the sweeps over the parameters that the methods leave open."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions import text as T
from ..functions.text import LANGUAGES, TARGETS
from ..operators import corpus, identify as I, langset
from ..sources.folders import shared_folder, staged
from . import oracle as O
from .catalog import BIGRAMS, KEY, LABELLED, LANG_LIST, PREDICTED, TEST, WINDOWS, ARRAYS, documents, labelled_sentences, models, page_labels, pages, predicted, query, sets_sql, shares_sql, page_shares, testing, training, with_, _bayes, _counted

_PRF = f"pr AS (SELECT l AS lang, count(*) FILTER (truth = l AND said = l) AS hit, count(*) FILTER (truth = l) AS t, count(*) FILTER (said = l) AS s FROM pd, (SELECT unnest({LANG_LIST}) AS l) GROUP BY l)"


@query(with_(*PREDICTED, _PRF, select="SELECT lang, 2 * hit * 1000000 // greatest(t + s, 1) AS f1_ppm FROM pr UNION ALL SELECT 'macro', CAST(sum(2 * hit * 1000000 // greatest(t + s, 1)) // count(*) AS BIGINT) FROM pr UNION ALL SELECT 'micro', CAST(2 * sum(hit) * 1000000 // greatest(sum(t) + sum(s), 1) AS BIGINT) FROM pr"))
def f1_summary(spark, sf):
    """F1 of each language, their mean, and F1 over all answers."""
    rows = predicted(spark, sf)
    each = rows.select("truth", "said", F.explode(F.array(*[F.lit(x) for x in LANGUAGES])).alias("lang")).groupBy("lang")
    t, s = F.col("truth") == F.col("lang"), F.col("said") == F.col("lang")
    out = each.agg(F.count_if(t & s).alias("hit"), F.count_if(t).alias("t"), F.count_if(s).alias("s"))
    f1 = lambda h, n: F.call_function("div", h * 2_000_000, F.greatest(n, F.lit(1)))
    by = out.select("lang", f1(F.col("hit"), F.col("t") + F.col("s")).alias("f1_ppm"))
    macro = by.agg(F.call_function("div", F.sum("f1_ppm"), F.count("*")).alias("f1_ppm")).select(F.lit("macro").alias("lang"), "f1_ppm")
    micro = out.agg(f1(F.sum("hit"), F.sum("t") + F.sum("s")).alias("f1_ppm")).select(F.lit("micro").alias("lang"), "f1_ppm")
    return by.unionByName(macro).unionByName(micro)


# --- mixtures of known composition ---------------------------------------------------------------------------------

#: Languages and percentages of the mixtures, in order.
MIXES = ((("es", 100),), (("en", 98), ("es", 2)), (("en", 95), ("es", 5)), (("en", 90), ("es", 10)), (("en", 80), ("fr", 20)), (("en", 50), ("de", 50)), (("en", 60), ("de", 20), ("es", 20)), (("en", 40), ("es", 30), ("fr", 20), ("de", 10)))
SIZE, POOL = 2000, 5


def _mix_sql() -> str:
    rows = []
    for k, mix in enumerate(MIXES):
        text = " || ' ' || ".join(f"substr(p{i}.text, 1, {SIZE * w // 100})" for i, (_, w) in enumerate(mix))
        tables = " ".join(f"{'FROM' if i == 0 else 'JOIN'} pool p{i}{'' if i == 0 else ' ON p0.k = p' + str(i) + '.k'}" for i in range(len(mix)))
        where = " AND ".join(f"p{i}.lang = '{x}'" for i, (x, _) in enumerate(mix))
        truth = ", ".join(f"'{x}'" for x, _ in sorted(mix))
        rows.append(f"SELECT {k} AS mix, p0.k AS k, {text} AS text, [{truth}] AS truth {tables} WHERE {where}")
    return " UNION ALL ".join(rows)


POOLED = f"pool AS MATERIALIZED (SELECT lang, text, k FROM (SELECT lang, text, row_number() OVER (PARTITION BY lang ORDER BY md5(CAST(doc_id AS VARCHAR)), doc_id) AS k FROM documents WHERE NOT ({O.TRAIN}) AND length(text) >= {SIZE}) WHERE k <= {POOL})"
MIXED = (O.model(), POOLED, f"mx AS MATERIALIZED ({_mix_sql()})")


def pool(spark, sf, size: int = SIZE, each: int = POOL) -> DataFrame:
    """(lang, text, k): a stated number of longer test texts of each language, first by digest."""
    first = Window.partitionBy("lang").orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id")
    return staged(testing(spark, sf).filter(F.length("text") >= size).withColumn("k", F.row_number().over(first)).filter(F.col("k") <= each).select("lang", "text", "k"), "pool")


def mixtures(spark, sf) -> DataFrame:
    """(mix, k, text, truth): texts put together from known languages in known shares."""
    texts, out = pool(spark, sf), None
    for number, mix in enumerate(MIXES):
        one = None
        for i, (lang, w) in enumerate(mix):
            part = texts.filter(F.col("lang") == lang).select("k", F.substring("text", 1, SIZE * w // 100).alias(f"t{i}"))
            one = part if one is None else one.join(part, "k")
        text = F.concat_ws(" ", *[f"t{i}" for i in range(len(mix))])
        one = one.select(F.lit(number).alias("mix"), "k", text.alias("text"), F.array(*[F.lit(x) for x, _ in sorted(mix)]).alias("truth"))
        out = one if out is None else out.unionByName(one)
    return staged(out, "mixtures")


@query(with_(*MIXED, O.unit_sets("ms", "mx", "mix, k", threshold=1), O.identified("mix, k", name="single", src="mx"), select="SELECT mix, count(*) AS texts, count(*) FILTER (langs = truth) AS exact, CAST(sum(len(list_intersect(langs, truth))) AS BIGINT) AS found, CAST(sum(len(langs)) AS BIGINT) AS said, CAST(sum(len(truth)) AS BIGINT) AS present, count(*) FILTER (lang = 'en') AS single_dominant, count(*) FILTER (NOT list_contains(truth, lang)) AS single_wrong FROM mx JOIN ms_set USING (mix, k) JOIN single USING (mix, k) GROUP BY mix"))
def set_quality(spark, sf):
    """Sets against known mixtures: exact sets, languages found, said and present; and what a single label says."""
    given, m = mixtures(spark, sf), models(spark, sf)
    sets = langset.unit_sets(given, ["mix", "k"], m, "text", threshold=1).select("mix", "k", "langs")
    single = I.identify(given, ["mix", "k"], m).select("mix", "k", "lang")
    rows = given.select("mix", "k", "truth").join(sets, ["mix", "k"]).join(single, ["mix", "k"])
    size = lambda c: F.sum(F.size(c)).cast("bigint")
    return rows.groupBy("mix").agg(
        F.count("*").alias("texts"), F.count_if(F.col("langs") == F.col("truth")).alias("exact"), size(F.array_intersect("langs", "truth")).alias("found"), size("langs").alias("said"),
        size("truth").alias("present"), F.count_if(F.col("lang") == "en").alias("single_dominant"), F.count_if(~F.expr("array_contains(truth, lang)")).alias("single_wrong"),
    )


# --- many languages ------------------------------------------------------------------------------------------------

SHIFTS = 4
ALPHABET = "abcdefghijklmnopqrstuvwxyz"
PSEUDO = tuple(f"{x}{s}" for x in LANGUAGES for s in range(SHIFTS))


def _turned(s: int) -> str:
    return ALPHABET[5 * s :] + ALPHABET[: 5 * s]


def _pseudo(text, s):
    """The lower-cased text with its letters moved along the alphabet: another language with the same statistics."""
    return F.translate(F.lower(text), ALPHABET, _turned(s))


_PDOCS = " UNION ALL ".join(f"SELECT lang || '{s}' AS lang, translate(lower(text), '{ALPHABET}', '{_turned(s)}') AS text FROM documents WHERE {O.TRAIN}" for s in range(SHIFTS))
_PSEG = " UNION ALL ".join(f"SELECT lang || '{s}' AS lang, k, translate(lower(substr(text, 1, 200)), '{ALPHABET}', '{_turned(s)}') AS seg FROM pool WHERE k <= 3" for s in range(SHIFTS))


@query(with_(POOLED, f"pdocs AS ({_PDOCS})", O.model((1, 2, 3), "true", PSEUDO, "pdocs"), f"seg AS ({_PSEG})", "sg AS (SELECT k, seg, row_number() OVER (PARTITION BY k ORDER BY lang) AS j FROM seg)", "junk AS MATERIALIZED (SELECT k, put, string_agg(seg, ' ' ORDER BY j) AS text FROM sg, (SELECT unnest(range(1, 17)) AS put) WHERE j <= put GROUP BY k, put HAVING count(*) = put)", O.unit_sets("jk", "junk", "k, put", threshold=0, languages=PSEUDO), select="SELECT k, put, len(langs) AS n_langs, len(langs) > 9 AS rejected FROM jk_set"))
def junk_rule_many(spark, sf):
    """The rule on more than nine languages, on texts of 1 to 16 made-up ones."""
    trained, segs = None, None
    texts = pool(spark, sf).filter("k <= 3")
    for s in range(SHIFTS):
        t = training(spark, sf).select(F.concat("lang", F.lit(str(s))).alias("lang"), _pseudo(F.col("text"), s).alias("text"))
        g = texts.select(F.concat("lang", F.lit(str(s))).alias("lang"), "k", _pseudo(F.substring("text", 1, 200), s).alias("seg"))
        trained, segs = (t, g) if trained is None else (trained.unionByName(t), segs.unionByName(g))
    path = shared_folder(spark, "pseudo-models")
    I.save_models(I.train_models(trained, languages=PSEUDO), path)
    ordered = segs.groupBy("k").agg(F.array_sort(F.collect_list(F.struct("lang", "seg"))).alias("all"))  # 16 segments at most
    texts = ordered.select("k", F.explode(F.sequence(F.lit(1), F.size("all"))).alias("put"), "all")
    texts = texts.select("k", F.col("put").cast("bigint").alias("put"), F.concat_ws(" ", F.transform(F.slice("all", 1, F.col("put")), lambda x: x["seg"])).alias("text"))
    sets = langset.unit_sets(texts, ["k", "put"], I.load_models(spark, path, PSEUDO), "text", threshold=0)
    n = F.size("langs")
    return sets.select("k", "put", n.cast("bigint").alias("n_langs"), (n > 9).alias("rejected"))


@query(with_(O.model(), TEST, O.identified("doc_id"), select="SELECT CAST(g AS INT) AS languages, count(*) AS texts, CAST(sum(units) AS BIGINT) AS tokens, CAST(sum(units) * g AS BIGINT) AS scored, count(*) FILTER (list_filter(r, lambda x: list_contains(['de', 'en', 'es', 'fr'][:g], x.l))[1].l = d.lang) AS right_answers FROM ident JOIN documents d USING (doc_id), (SELECT unnest(range(1, 5)) AS g) WHERE units > 0 GROUP BY g"))
def language_scaling(spark, sf):
    """Costs looked up for 1 to 4 languages: in proportion to their number."""
    given, m = testing(spark, sf), models(spark, sf)
    costs = staged(I.text_costs(given, KEY, m), "costs").join(given.select("doc_id", F.col("lang").alias("truth")), "doc_id")
    out = None
    for g in range(1, len(LANGUAGES) + 1):
        may = F.array(*[F.lit(x) for x in LANGUAGES[:g]])
        rows = I.answers(costs.withColumn("may", may), ["doc_id", "truth"], m, allowed="may")
        one = rows.agg(F.count("*").alias("texts"), F.sum("units").alias("tokens"), (F.sum("units") * g).alias("scored"), F.count_if(F.col("lang") == F.col("truth")).alias("right_answers")).select(F.lit(g).alias("languages"), "*")
        out = one if out is None else out.unionByName(one)
    return out


# --- sweeps over models --------------------------------------------------------------------------------------------

SHORT = f"src AS MATERIALIZED (SELECT doc_id, substr(text, 1, 50) AS text FROM documents WHERE NOT ({O.TRAIN}))"


def short_texts(spark, sf) -> DataFrame:
    """The first 50 characters of test texts, hard enough for models to differ (``truth`` is their language)."""
    return testing(spark, sf).select("doc_id", F.col("lang").alias("truth"), F.substring("text", 1, 50).alias("text"))


CUTS = (50, 200, 1000, 1_000_000)


def _prune_sql() -> str:
    out = [O.model(), SHORT]
    for c in CUTS:
        slots = "[" + ", ".join(f"coalesce(max(cost) FILTER (lang = '{x}'), 7000000)" for x in LANGUAGES) + "]"
        out.append(f"mp{c} AS MATERIALIZED (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY o, lang ORDER BY cnt DESC, feature) AS k FROM model) WHERE k <= {c})")
        out.append(f"wd{c} AS MATERIALIZED (SELECT o, feature, {slots} AS costs FROM mp{c} GROUP BY o, feature)")
        out.append(O.identified("doc_id", name=f"id{c}", wide=f"wd{c}"))
    return with_(*out, select=" UNION ALL ".join(f"SELECT {c} AS kept, (SELECT count(*) FROM mp{c}) AS features, count(*) AS texts, count(*) FILTER (i.lang = d.lang) AS right_answers FROM id{c} i JOIN documents d USING (doc_id)" for c in CUTS))


@query(_prune_sql())
def prune_sweep(spark, sf):
    """Smaller models: features left and short texts still answered right."""
    given, out = staged(short_texts(spark, sf), "short"), None
    for c in CUTS:
        m = I.prune_models(replace(models(spark, sf), stored=None, folder=None), top=c)
        path = shared_folder(spark, "pruned")
        I.save_models(m, path)
        m = I.load_models(spark, path)
        rows = I.identify(given, KEY, m).join(given.select("doc_id", "truth"), "doc_id")
        size = m.features.agg(F.count("*").alias("features"))  # one row
        one = rows.agg(F.count("*").alias("texts"), F.count_if(F.col("lang") == F.col("truth")).alias("right_answers")).crossJoin(F.broadcast(size))
        one = one.select(F.lit(c).alias("kept"), "features", "texts", "right_answers")
        out = one if out is None else out.unionByName(one)
    return out


_WEAK = "weak AS (SELECT * FROM documents WHERE lang <> 'en' OR source = 'src0')"


@query(with_(O.model(), _WEAK, O.model(docs="weak", p="k"), SHORT, O.identified("doc_id"), O.identified("doc_id", name="wk", wide="kwide"), select="SELECT d.lang AS lang, count(*) AS texts, count(*) FILTER (i.lang = d.lang) AS full_right, count(*) FILTER (wk.lang = d.lang) AS weak_right FROM ident i JOIN wk USING (doc_id) JOIN documents d USING (doc_id) GROUP BY d.lang"))
def weak_dominant(spark, sf):
    """A dominant-language model from one source only: what it does to every language's short texts."""
    given = staged(short_texts(spark, sf), "short")
    few = documents(spark, sf).filter(T.is_training(F.col("text")) & ((F.col("lang") != "en") | (F.col("source") == "src0"))).select("lang", "text")
    path = shared_folder(spark, "weak")
    I.save_models(I.train_models(few), path)
    full = I.identify(given, KEY, models(spark, sf)).select("doc_id", F.col("lang").alias("full"))
    weak = I.identify(given, KEY, I.load_models(spark, path)).select("doc_id", F.col("lang").alias("weak"))
    rows = given.select("doc_id", F.col("truth").alias("lang")).join(full, "doc_id").join(weak, "doc_id")
    return rows.groupBy("lang").agg(F.count("*").alias("texts"), F.count_if(F.col("full") == F.col("lang")).alias("full_right"), F.count_if(F.col("weak") == F.col("lang")).alias("weak_right"))


@query(with_(O.model(), f"src AS MATERIALIZED (SELECT doc_id, substr(text, 1, 30) AS text, ['es', 'fr'] AS may FROM documents WHERE NOT ({O.TRAIN}) AND lang IN ('es', 'fr'))", O.identified("doc_id", allowed="may"), select="SELECT d.lang AS truth, ident.lang AS said, count(*) AS n FROM ident JOIN documents d USING (doc_id) GROUP BY ALL"))
def close_languages(spark, sf):
    """The closest pair of languages here, on 30 characters."""
    given = testing(spark, sf).filter(F.col("lang").isin("es", "fr")).select("doc_id", F.col("lang").alias("truth"), F.substring("text", 1, 30).alias("text"), F.array(F.lit("es"), F.lit("fr")).alias("may"))
    said = I.identify(given, KEY, models(spark, sf), allowed="may").select("doc_id", F.col("lang").alias("said"))
    return given.select("doc_id", "truth").join(said, "doc_id").groupBy("truth", "said").agg(F.count("*").alias("n"))


@query(with_(O.model(), "src AS (SELECT item_id, text FROM benchmark)", O.identified("item_id"), select="SELECT item_id, lang, units FROM ident"))
def identify_benchmark(spark, sf):
    return I.identify(spark.read.parquet(f"{sf}/benchmark.parquet"), ["item_id"], models(spark, sf)).select("item_id", "lang", "units")


_BAYES_CTES = _bayes(BIGRAMS, f"lower({O.LETTERS})")


@query(with_(O.model(), f"src AS MATERIALIZED (SELECT doc_id, translate(text, ' ' || chr(10), '') AS text FROM documents WHERE NOT ({O.TRAIN}))", O.identified("doc_id"), f"bch AS ({_BAYES_CTES})", select="SELECT 'words' AS method, count(*) AS texts, count(*) FILTER (i.lang = d.lang) AS right_answers FROM ident i JOIN documents d USING (doc_id) UNION ALL SELECT 'characters', count(*), count(*) FILTER (bch.lang = d.lang) FROM bch JOIN documents d USING (doc_id)"))
def no_blanks(spark, sf):
    """Texts without blanks: the method by words against the one by characters."""
    given = testing(spark, sf).select("doc_id", F.col("lang").alias("truth"), F.translate("text", " \n", "").alias("text"))
    made = I.char_grams(F.col("text"), 2)
    m = models(spark, sf)
    ways = {"words": I.identify(given, KEY, m), "characters": I.by_features(given, KEY, made, I.smoothed_costs(staged(_counted(training(spark, sf), made), "counts"), LANGUAGES), m)}
    out = None
    for method, said in ways.items():
        rows = said.select("doc_id", "lang").join(given.select("doc_id", "truth"), "doc_id")
        one = rows.agg(F.count("*").alias("texts"), F.count_if(F.col("lang") == F.col("truth")).alias("right_answers")).select(F.lit(method).alias("method"), "*")
        out = one if out is None else out.unionByName(one)
    return out


# --- sweeps over set identification --------------------------------------------------------------------------------

SHARES = (0, 10_000, 20_000, 50_000, 100_000)


@query(with_(*shares_sql(), f"w AS (SELECT page_id, {O.PATH_LANG} IN ('de', 'es', 'fr') AS wanted FROM pages)", select=" UNION ALL ".join(f"SELECT {x} AS min_ppm, count(*) AS accepted, count(*) FILTER (wanted) AS wanted FROM (SELECT DISTINCT page_id FROM shares WHERE {O.TARGET} AND ppm >= {x}) JOIN w USING (page_id)" for x in SHARES)))
def share_sweep(spark, sf):
    """Pages accepted at several least shares of a target language."""
    share = staged(page_shares(spark, sf), "shares")
    wanted = pages(spark, sf).select("page_id", T.path_language(F.col("url")).isin(*TARGETS).alias("w"))
    out = None
    for x in SHARES:
        rows = langset.accept_share(share, ["page_id"], min_ppm=x).join(wanted, "page_id")
        one = rows.agg(F.count("*").alias("accepted"), F.count_if("w").alias("wanted")).select(F.lit(x).alias("min_ppm"), "*")
        out = one if out is None else out.unionByName(one)
    return out


THRESHOLDS = (0, 1, 2, 4)
_SETS = [(c, t) for c in langset.COUNTINGS for t in THRESHOLDS]


@query(with_(*ARRAYS, "kn AS (SELECT page_id, labels FROM arr WHERE len(list_filter(labels, lambda x: x <> 'und')) > 0)", *[f"s{i} AS (SELECT page_id, len(list_distinct({O.held('labels', t, c)})) AS n FROM kn)" for i, (c, t) in enumerate(_SETS)], select=" UNION ALL ".join(f"SELECT '{c}' AS counting, {t} AS threshold, count(*) AS pages, count(*) FILTER (n = 1) AS one_language, count(*) FILTER (n > 2) AS over_two, count(*) FILTER (n > 3) AS over_three, CAST(sum(n) AS BIGINT) AS languages FROM s{i}" for i, (c, t) in enumerate(_SETS))))
def threshold_sweep(spark, sf):
    """Set sizes under every way of counting and several thresholds."""
    arrays = staged(langset.label_arrays(page_labels(spark, sf), ["page_id"]), "label-arrays")
    out = None
    for c, t in _SETS:
        n = F.col("n_langs")
        one = langset.language_set(arrays, ["page_id"], t, c).filter("n_windows > 0").agg(
            F.count("*").alias("pages"), F.count_if(n == 1).alias("one_language"), F.count_if(n > 2).alias("over_two"), F.count_if(n > 3).alias("over_three"), F.sum(n).alias("languages")
        ).select(F.lit(c).alias("counting"), F.lit(t).alias("threshold"), "*")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {LABELLED} SELECT count(*) AS sentences, count(DISTINCT sentence) AS unique_overall, (SELECT count(*) FROM (SELECT DISTINCT lang, sentence FROM lab)) AS unique_by_language FROM lab")
def dedup_effect(spark, sf):
    """Sentences before and after removing repeated ones, in all and within a language."""
    rows = labelled_sentences(spark, sf).select("lang", F.md5("sentence").alias("s")).groupBy("s", "lang").agg(F.count("*").alias("n"))
    each = rows.groupBy("s").agg(F.sum("n").alias("n"), F.count("*").alias("langs"))
    return each.agg(F.sum("n").alias("sentences"), F.count("*").alias("unique_overall"), F.sum("langs").alias("unique_by_language"))
