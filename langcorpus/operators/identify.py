"""Language models and the word-first back-off identifier, with its variants and the other identifiers it is compared with.

Costs are fixed-point integers (micro-units of -log10), so sums do not depend on partitioning and compare exactly.
Every distinct word is scored once: texts are reduced to (word, count), words meet the model once, and the
languages' costs come back as one row per word with an array slot per language.

Two engines give the same answers.  A saved model within a checked size is resident in every worker and scoring is
narrow: nothing is shuffled.  A larger one is joined: distinct words meet it once, by word and by n-gram, and texts
meet the scored words; texts themselves are never shuffled.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import LANGUAGES, tokens
from ..sources.folders import shared_folder
from .resident import profile_distances, sum_costs

PENALTY = 7_000_000
#: Most costs (features times languages) that a worker holds, about 0.5 GB of memory; larger models are joined.
MOST_RESIDENT = 8_000_000
UNKNOWN = "und"


@dataclass(frozen=True)
class Models:
    """``features(order, feature, lang, cnt, cost)``; order 0 holds words."""

    features: DataFrame
    languages: tuple[str, ...] = LANGUAGES
    penalty: int = PENALTY
    stored: DataFrame | None = None  # the wide table, where it has been written
    folder: str | None = None  # where that is
    rows: int = 0
    engine: str = "auto"  # "shuffle", "resident", or by the size of the model

    @property
    def resident(self) -> bool:
        """Whether every worker holds the model: it is on disk and its size is within the bound."""
        fits = self.folder is not None and self.rows * len(self.languages) <= MOST_RESIDENT
        if self.engine == "resident" and not fits:
            raise ValueError(f"{self.rows} features are too many for every worker, or not saved; prune the models")
        return fits and self.engine != "shuffle"

    def wide(self) -> DataFrame:
        """(order, feature, costs): one array slot per language, the penalty where a language lacks the feature."""
        if self.stored is not None:
            return self.stored
        slots = [
            F.coalesce(F.max(F.when(F.col("lang") == x, F.col("cost"))), F.lit(self.penalty)).cast("bigint") for x in self.languages
        ]
        return self.features.groupBy("order", "feature").agg(F.array(*slots).alias("costs"))


def grams(word: Column, order: int) -> Column:
    """Character n-grams of a word padded by one blank on either side."""
    padded = F.concat(F.lit(" "), word, F.lit(" "))
    n = F.length(padded) - order
    return F.when(
        n >= 0, F.transform(F.sequence(F.lit(0), F.greatest(n, F.lit(0))), lambda i: F.substr(padded, i + 1, F.lit(order)))
    ).otherwise(F.array().cast("array<string>"))


def all_grams(word: Column, orders: tuple[int, ...]) -> Column:
    """Array of (order, feature) over all orders."""

    def of(k: int) -> Column:
        return F.transform(grams(word, k), lambda g: F.struct(F.lit(k).alias("order"), g.alias("feature")))

    return F.flatten(F.array(*[of(k) for k in orders]))


def word_counts(docs: DataFrame, key: list[str], text: str = "text") -> DataFrame:
    """(key..., word, n)"""
    return docs.select(*key, F.explode(tokens(F.col(text))).alias("word")).groupBy(*key, "word").agg(F.count("*").alias("n"))


def feature_counts(docs: DataFrame, orders: tuple[int, ...] = (1, 2, 3), lang: str = "lang", text: str = "text", with_words: bool = True) -> DataFrame:
    """(order, feature, lang, cnt) of labelled texts; words are counted first, n-grams from distinct words."""
    words = word_counts(docs.select(F.col(lang).alias("lang"), F.col(text).alias("text")), ["lang"])
    found = words.select("lang", "n", F.explode(all_grams(F.col("word"), orders)).alias("g"))
    cut = found.groupBy(F.col("g.order").alias("order"), F.col("g.feature").alias("feature"), "lang").agg(F.sum("n").alias("cnt"))
    if not with_words:
        return cut
    whole = words.select(F.lit(0).alias("order"), F.col("word").alias("feature"), "lang", F.col("n").alias("cnt"))
    return whole.unionByName(cut)


def with_costs(counts: DataFrame) -> DataFrame:
    """Costs from counts: -log10 of the relative frequency within the order and language, in micro-units."""
    totals = counts.groupBy("order", "lang").agg(F.sum("cnt").alias("total"))
    cost = F.round(-F.log10(F.col("cnt").cast("double") / F.col("total")) * 1_000_000).cast("bigint")
    return counts.join(totals, ["order", "lang"]).select("order", "feature", "lang", "cnt", cost.alias("cost"))


def train_models(docs: DataFrame, orders: tuple[int, ...] = (1, 2, 3), lang: str = "lang", text: str = "text", languages: tuple[str, ...] = LANGUAGES, penalty: int = PENALTY, with_words: bool = True) -> Models:
    return Models(with_costs(feature_counts(docs, orders, lang, text, with_words)), languages, penalty)


def prune_models(models: Models, top: int | None = None, min_count: int = 1) -> Models:
    """The most frequent ``top`` features of each order and language with at least ``min_count`` occurrences."""
    kept = models.features.filter(F.col("cnt") >= min_count)
    if top is not None:
        rank = F.row_number().over(Window.partitionBy("order", "lang").orderBy(F.col("cnt").desc(), "feature"))
        kept = kept.withColumn("k", rank).filter(F.col("k") <= top).drop("k")
    return Models(kept, models.languages, models.penalty)


def model_size(models: Models) -> DataFrame:
    """Features, occurrences and bytes of each order and language."""
    return models.features.groupBy("order", "lang").agg(
        F.count("*").alias("features"),
        F.sum("cnt").alias("occurrences"),
        F.sum(F.octet_length("feature") + 16).cast("bigint").alias("bytes"),
    )


def coverage(languages: DataFrame, models: Models) -> DataFrame:
    """(lang, has_training) of every language of the list."""
    known = models.features.select("lang").distinct().withColumn("has_training", F.lit(True))
    return languages.select("lang").join(known, "lang", "left").select("lang", F.coalesce("has_training", F.lit(False)).alias("has_training"))


def save_models(models: Models, path: str) -> None:
    """The long table and the wide one, each by order, so that words and n-grams are read apart."""
    models.features.write.mode("overwrite").partitionBy("order").parquet(f"{path}/features")
    saved = Models(models.features.sparkSession.read.parquet(f"{path}/features"), models.languages, models.penalty)
    saved.wide().write.mode("overwrite").partitionBy("order").parquet(f"{path}/wide")


def load_models(spark, path: str, languages: tuple[str, ...] = LANGUAGES, penalty: int = PENALTY) -> Models:
    features = spark.read.schema("order int, feature string, lang string, cnt bigint, cost bigint").parquet(f"{path}/features")
    wide = spark.read.schema("order int, feature string, costs array<bigint>").parquet(f"{path}/wide")
    wide = wide.select("order", "feature", "costs")
    return Models(features.select("order", "feature", "lang", "cnt", "cost"), languages, penalty, wide, path, wide.count())


def _sum_slots(column: str, n: int, weight: Column | None = None) -> list[Column]:
    out = []
    for j in range(n):
        slot = F.get(F.col(column), F.lit(j))
        out.append(F.sum(slot * weight if weight is not None else slot).cast("bigint").alias(f"s{j}"))
    return out


def score_words(words: DataFrame, models: Models, orders: tuple[int, ...]) -> DataFrame:
    """(word, costs) of distinct ``words(word)``: as a word where any language knows it, else the mean over the known
    n-grams of the longest order that has one; words without any known n-gram cost the penalty everywhere."""
    n, wide = len(models.languages), models.wide()
    known = words.join(wide.filter("order = 0").select(F.col("feature").alias("word"), "costs"), "word", "left")
    whole = known.filter("costs is not null")
    cut = known.filter("costs is null").select("word", F.explode(all_grams(F.col("word"), orders)).alias("g"))
    met = cut.select("word", "g.order", "g.feature").join(wide.filter("order > 0"), ["order", "feature"])
    by_order = met.groupBy("word", "order").agg(F.count("*").alias("units"), *_sum_slots("costs", n))
    mean = F.array(*[F.call_function("div", F.col(f"s{j}"), F.col("units")) for j in range(n)])
    best = by_order.groupBy("word").agg(F.max_by(mean, "order").alias("costs"))
    none = F.array(*[F.lit(models.penalty).cast("bigint")] * n)
    back = known.filter("costs is null").select("word").join(best, "word", "left").select("word", F.coalesce("costs", none).alias("costs"))
    return whole.unionByName(back)


def text_costs(docs: DataFrame, key: list[str], models: Models, orders: tuple[int, ...] = (1, 2, 3), text: str = "text") -> DataFrame:
    """(key..., units, costs): summed costs of every language; texts without tokens have no row."""
    if models.resident:
        return _resident_costs(docs, key, models, orders, text).filter("units > 0")
    return _joined_costs(docs, key, models, orders, text)


def _resident_costs(docs: DataFrame, key: list[str], models: Models, orders: tuple[int, ...], text: str) -> DataFrame:
    """A row per text, also without tokens; narrow."""
    given = docs.select(*key, tokens(F.coalesce(F.col(text), F.lit(""))).alias("words"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in given.select(*key).schema)
    score = sum_costs(f"{models.folder}/wide", len(models.languages), models.penalty, tuple(orders))
    return given.mapInArrow(score, f"{kinds}, units bigint, costs array<bigint>")


def _joined_costs(docs: DataFrame, key: list[str], models: Models, orders: tuple[int, ...], text: str) -> DataFrame:
    """Tokens are cut twice, once for the distinct words and once for the sums: cheaper than to shuffle them by text.

    The sums shuffle one row per text and task where the scored words are broadcast; else tokens are dealt by word
    once, and adaptive execution splits the words that a third of all tokens are.
    """
    n = len(models.languages)
    found = docs.select(*key, F.explode(tokens(F.col(text))).alias("word"))
    scored = score_words(found.select("word").distinct(), models, orders)
    sums = found.join(scored, "word").groupBy(*key).agg(F.count("*").alias("units"), *_sum_slots("costs", n))
    return sums.select(*key, "units", F.array(*[F.col(f"s{j}") for j in range(n)]).alias("costs"))


def answers(costs: DataFrame, key: list[str], models: Models, allowed: str | None = None, bonus: dict[str, int] | None = None, top: int | None = None) -> DataFrame:
    """(key..., lang, cost, runner_up, margin, units) by least cost, ties by language code.

    ``allowed`` names an array column of ``costs`` that restricts the answer; ``bonus`` is taken off a language's
    cost per token (a recall-tilted identifier); ``top`` returns that many ranked answers instead.
    """
    named = []
    for j, x in enumerate(models.languages):
        cost = F.get(F.col("costs"), F.lit(j)) - F.lit((bonus or {}).get(x, 0)) * F.col("units")
        named.append(F.struct(cost.alias("total"), F.lit(x).alias("lang")))
    ranked = F.array(*named)
    if allowed:
        ranked = F.filter(ranked, lambda s: F.array_contains(F.col(allowed), s["lang"]))
    ranked = costs.select(*key, "units", F.array_sort(ranked).alias("r"))
    per_unit = lambda s: F.call_function("div", s["total"], F.col("units"))
    if top:
        best = ranked.select(*key, "units", F.posexplode(F.slice("r", 1, top)).alias("rank", "s"))
        return best.select(*key, (F.col("rank") + 1).alias("rank"), F.col("s.lang").alias("lang"), per_unit(F.col("s")).alias("cost"))
    first, second = F.get("r", F.lit(0)), F.get("r", F.lit(1))
    return ranked.select(
        *key,
        first["lang"].alias("lang"),
        per_unit(first).alias("cost"),
        second["lang"].alias("runner_up"),
        F.call_function("div", second["total"] - first["total"], F.col("units")).alias("margin"),
        "units",
    )


def identify(docs: DataFrame, key: list[str], models: Models, orders: tuple[int, ...] = (1, 2, 3), text: str = "text", allowed: str | None = None, bonus: dict[str, int] | None = None, reject_cost: int | None = None, min_margin: int | None = None) -> DataFrame:
    """The word-first back-off identifier.  Texts without letters, and those beyond the limits, are ``und``."""
    keep = [*key, allowed] if allowed else key
    given = docs.select(*keep, F.col(text).alias("text"))
    if models.resident:  # the restriction rides along and no text is lost, so nothing has to be joined back
        found = _resident_costs(given, keep, models, orders, "text")
        out = answers(found.withColumn("units", F.nullif("units", F.lit(0))), key, models, allowed, bonus)
    else:
        found = _joined_costs(given, key, models, orders, "text")
        if allowed:
            found = found.join(given.select(*keep).distinct(), key)
        out = given.select(*key).join(answers(found, key, models, allowed, bonus), key, "left")
    lang = F.when(F.col("units").isNull(), UNKNOWN).otherwise(F.coalesce("lang", F.lit(UNKNOWN)))
    if reject_cost is not None:
        lang = F.when(F.col("cost") > reject_cost, UNKNOWN).otherwise(lang)
    if min_margin is not None:
        lang = F.when(F.col("margin") < min_margin, UNKNOWN).otherwise(lang)
    second = F.when(F.col("units").isNotNull(), F.col("runner_up")).alias("runner_up")
    return out.select(*key, lang.alias("lang"), "cost", second, "margin", F.coalesce("units", F.lit(0)).alias("units"))


def by_features(docs: DataFrame, key: list[str], features: Column, costs: DataFrame, models: Models) -> DataFrame:
    """Naive identifier: summed costs of the given feature array; ``costs(feature, costs)``; unknown features cost the penalty.

    The costs are written once.  Within the bound every worker holds them and nothing is shuffled, else they are joined.
    """
    n, folder = len(models.languages), shared_folder(docs.sparkSession, "costs")
    costs.select(F.lit(0).alias("order"), "feature", "costs").write.partitionBy("order").parquet(folder)
    costs = docs.sparkSession.read.schema("feature string, costs array<bigint>").parquet(folder)
    if models.engine != "shuffle" and costs.count() * n <= MOST_RESIDENT:
        kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*key).schema)
        sums = docs.select(*key, features.alias("words")).mapInArrow(sum_costs(folder, n, models.penalty, ()), f"{kinds}, units bigint, costs array<bigint>")
        return answers(sums.filter("units > 0"), key, models)
    counted = docs.select(*key, F.explode(features).alias("feature")).groupBy(*key, "feature").agg(F.count("*").alias("n"))
    none = F.array(*[F.lit(models.penalty).cast("bigint")] * n)
    met = counted.join(costs, "feature", "left").withColumn("costs", F.coalesce("costs", none))
    sums = met.groupBy(*key).agg(F.sum("n").alias("units"), *_sum_slots("costs", n, F.col("n")))
    return answers(sums.select(*key, "units", F.array(*[F.col(f"s{j}") for j in range(n)]).alias("costs")), key, models)


def smoothed_costs(counts: DataFrame, languages: tuple[str, ...], alpha: int = 1) -> DataFrame:
    """(feature, costs) with additive smoothing over the joint vocabulary of ``counts(feature, lang, cnt)``."""
    kinds = counts.agg(F.count_distinct("feature").alias("kinds"))
    totals = counts.groupBy("lang").agg(F.sum("cnt").alias("total")).crossJoin(F.broadcast(kinds))  # a row per language
    total = {x: F.max(F.when(F.col("lang") == x, F.col("total") + alpha * F.col("kinds"))) for x in languages}
    one = totals.agg(*[t.alias(f"t{j}") for j, t in enumerate(total.values())])
    wide = counts.groupBy("feature").agg(*[F.coalesce(F.sum(F.when(F.col("lang") == x, F.col("cnt"))), F.lit(0)).alias(f"c{j}") for j, x in enumerate(languages)])
    cost = [F.round(-F.log10((F.col(f"c{j}") + alpha).cast("double") / F.col(f"t{j}")) * 1_000_000).cast("bigint") for j in range(len(languages))]
    return wide.crossJoin(F.broadcast(one)).select("feature", F.array(*cost).alias("costs"))


def char_grams(text: Column, n: int) -> Column:
    """Character n-grams of the lower-cased letters, blanks and all else removed: for scripts without blanks.

    One pass over the text; a ``substr`` at every place would count from the start each time.
    """
    return F.regexp_extract_all(F.lower(F.regexp_replace(text, "[^\\p{L}]", "")), F.lit(f"(?s)(?=(.{{{n}}}))."), F.lit(1))


def choose_method(docs: DataFrame, key: list[str], text: str = "text", least_blanks_ppm: int = 50_000) -> DataFrame:
    """(key..., method): words where blanks separate them, else characters."""
    blanks = F.length(text) - F.length(F.translate(text, " \n", ""))
    ppm = F.when(F.length(text) > 0, F.call_function("div", blanks.cast("bigint") * 1_000_000, F.length(text))).otherwise(F.lit(0))
    return docs.select(*key, F.when(ppm >= least_blanks_ppm, "words").otherwise("bayes_chars").alias("method"))


def rank_profiles(counts: DataFrame, top: int = 300) -> DataFrame:
    """(lang, feature, rank) of the ``top`` commonest features of each language."""
    order = Window.partitionBy("lang").orderBy(F.col("cnt").desc(), "feature")
    return counts.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= top).select("lang", "feature", "rank")


def by_rank_profile(docs: DataFrame, key: list[str], profiles: DataFrame, languages: tuple[str, ...], orders: tuple[int, ...] = (1, 2, 3), top: int = 300) -> DataFrame:
    """(key..., lang, distance): least out-of-place distance between the text's own profile and each language's.

    The profiles, ``top`` rows a language, are in every worker; a text's own n-grams are counted in its row, as they are
    many times the text.
    """
    slot = {x: j for j, x in enumerate(languages)}
    ranks: dict[str, list[int | None]] = {}
    for r in profiles.collect():
        if r.lang in slot:
            ranks.setdefault(r.feature, [None] * len(languages))[slot[r.lang]] = r.rank
    given = docs.select(*key, tokens(F.coalesce(F.col("text"), F.lit(""))).alias("words"))
    kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in given.select(*key).schema)
    met = given.mapInArrow(profile_distances(ranks, len(languages), orders, top), f"{kinds}, distances array<bigint>")
    best = F.array_min(F.array(*[F.struct(F.get("distances", F.lit(j)).alias("distance"), F.lit(x).alias("lang")) for j, x in enumerate(languages)]))
    return met.select(*key, best["lang"].alias("lang"), best["distance"].alias("distance"))
