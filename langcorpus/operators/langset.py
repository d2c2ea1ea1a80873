"""Sliding-window language sets: windows, their labels, the current-language automaton, shares and the rules on them.

The automaton runs as a fold over a document's label array inside the row, so it is sequential within a document and
parallel over documents.  The ``same_run`` reading also has a form over window functions for very long documents.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import LANGUAGES, TARGETS, char_windows, tokens
from .identify import UNKNOWN, Models, identify
from .resident import window_labels

COUNTINGS = ("consecutive", "cumulative", "same_run")


def windows(docs: DataFrame, key: list[str], text: str = "text", size: int = 100, step: int = 50, tail: str = "drop") -> DataFrame:
    """(key..., i, start, window)"""
    return docs.select(*key, F.explode(char_windows(F.col(text), size, step, tail)).alias("w")).select(*key, "w.i", "w.start", "w.window")


def label_windows(docs: DataFrame, key: list[str], models: Models, size: int = 100, step: int = 50, orders: tuple[int, ...] = (1, 2, 3), text: str = "text", allowed: str | None = None, tail: str = "drop") -> DataFrame:
    """(key..., i, lang) of every window; ``allowed`` names an array column that restricts the answers."""
    keep = [*key, allowed] if allowed else key
    cut = windows(docs, keep, text, size, step, tail)
    return identify(cut, [*key, "i"], models, orders, "window", allowed=allowed).select(*key, "i", "lang")


def label_arrays(labels: DataFrame, key: list[str]) -> DataFrame:
    """(key..., labels): a document's window labels in order."""
    pairs = F.array_sort(F.collect_list(F.struct("i", "lang")))
    return labels.groupBy(*key).agg(F.transform(pairs, lambda p: p["lang"]).alias("labels"))


def held_languages(labels: Column, threshold: int = 2, counting: str = "consecutive", skip_unknown: bool = True) -> Column:
    """The language held at every window; it changes when deviating windows exceed the threshold.

    ``consecutive``: a match clears the count; ``cumulative``: it does not; ``same_run``: only a run of one and the
    same deviating label counts.
    """
    given = F.filter(labels, lambda x: x != UNKNOWN) if skip_unknown else labels
    none = F.lit(None).cast("string")
    start = F.struct(none.alias("cur"), F.lit(0).alias("miss"), none.alias("cand"), F.array().cast("array<string>").alias("held"))

    def step(s: Column, x: Column) -> Column:
        fresh, same = s["cur"].isNull(), s["cur"] == x
        if counting == "same_run":
            miss = F.when(s["cand"].eqNullSafe(x), s["miss"] + 1).otherwise(F.lit(1))
        else:
            miss = s["miss"] + 1
        switch = ~fresh & ~same & (miss > threshold)
        cur = F.when(fresh | switch, x).otherwise(s["cur"])
        after_match = s["miss"] if counting == "cumulative" else F.lit(0)
        left = F.when(fresh | switch, F.lit(0)).when(same, after_match).otherwise(miss)
        cand = F.when(fresh | switch | same, none).otherwise(x)
        return F.struct(cur.alias("cur"), left.alias("miss"), cand.alias("cand"), F.concat(s["held"], F.array(cur)).alias("held"))

    return F.aggregate(given, start, step, lambda s: s["held"])


def language_set(arrays: DataFrame, key: list[str], threshold: int = 2, counting: str = "consecutive", skip_unknown: bool = True) -> DataFrame:
    """(key..., held, langs, n_langs, n_windows) from (key..., labels)."""
    held = arrays.select(*key, held_languages(F.col("labels"), threshold, counting, skip_unknown).alias("held"))
    langs = F.array_sort(F.array_distinct("held"))
    return held.select(*key, "held", langs.alias("langs"), F.size(langs).cast("bigint").alias("n_langs"), F.size("held").cast("bigint").alias("n_windows"))


def same_run_by_windows(labels: DataFrame, key: list[str], threshold: int = 2) -> DataFrame:
    """(key..., i, held) of the ``same_run`` reading without a fold: a label takes over at the window where its run
    exceeds the threshold; until then the last one that did so holds (at first the first label)."""
    order = Window.partitionBy(*key).orderBy("i")
    known = labels.filter(F.col("lang") != UNKNOWN)
    change = (F.col("lang") != F.lag("lang").over(order)).cast("int")
    runs = known.withColumn("run", F.sum(F.coalesce(change, F.lit(0))).over(order))
    long = F.row_number().over(Window.partitionBy(*key, "run").orderBy("i")) > threshold
    first = F.row_number().over(order) == 1
    return runs.withColumn("take", F.when(long | first, F.col("lang"))).select(*key, "i", F.last("take", ignorenulls=True).over(order).alias("held"))


def shares(sets: DataFrame, key: list[str], column: str = "held") -> DataFrame:
    """(key..., lang, n, ppm): share of the windows that each language holds."""
    n = F.count("*").over(Window.partitionBy(*key, "lang"))
    total = F.count("*").over(Window.partitionBy(*key))
    rows = sets.select(*key, F.explode(column).alias("lang"))
    return rows.select(*key, "lang", n.alias("n"), total.alias("all")).distinct().select(
        *key, "lang", "n", F.call_function("div", F.col("n") * 1_000_000, F.col("all")).alias("ppm")
    )


def shares_by_chars(labels: DataFrame, key: list[str], size: int = 100, step: int = 50, threshold: int = 2, counting: str = "consecutive") -> DataFrame:
    """(key..., lang, n, ppm): characters that each held language's windows newly cover; the first covers ``size``."""
    pairs = F.array_sort(F.collect_list(F.struct("i", "lang")))
    known = labels.filter(F.col("lang") != UNKNOWN).groupBy(*key).agg(pairs.alias("p"))
    held = known.select(*key, "p", held_languages(F.transform("p", lambda x: x["lang"]), threshold, counting).alias("held"))
    chars = F.when(F.col("z.i") == 0, size).otherwise(step).cast("bigint")
    zipped = F.explode(F.arrays_zip(F.transform("p", lambda x: x["i"]).alias("i"), F.col("held")))
    each = held.select(*key, zipped.alias("z")).groupBy(*key, F.col("z.held").alias("lang")).agg(F.sum(chars).alias("n"))
    total = F.sum("n").over(Window.partitionBy(*key))
    return each.select(*key, "lang", "n", F.call_function("div", F.col("n") * 1_000_000, total).alias("ppm"))


def repertoire(langs: Column, targets: tuple[str, ...] = TARGETS, languages: tuple[str, ...] = LANGUAGES, others: bool = True) -> Column:
    """Languages that parts of a text with the set ``langs`` may be given: its targets and, with ``others``, all that
    are no targets.  A target that the whole text does not show is never indicated below it."""
    found = F.filter(langs, lambda x: x.isin(*targets))
    rest = F.array(*[F.lit(x) for x in languages if x not in targets])
    return F.concat(found, rest) if others else found


def most_held(held: Column) -> Column:
    """The language held most often, ties by code."""
    return F.array_min(F.transform(F.array_distinct(held), lambda x: F.struct((-F.size(F.filter(held, lambda y: y == x))).alias("n"), x.alias("lang"))))["lang"]


def unit_sets(units: DataFrame, key: list[str], models: Models, text: str, allowed: str | None = None, threshold: int = 2, counting: str = "consecutive", orders: tuple[int, ...] = (1, 2, 3), keep: tuple[str, ...] = ()) -> DataFrame:
    """(key..., keep..., held, langs, lang) of lines or sentences: their set and its most prominent language; units
    without a known window have none.

    With columns to ``keep``, ``key`` tells units apart, and resident models label a unit's windows in its row, without a
    shuffle; else labels are gathered by unit, and columns to ``keep`` are joined to them.
    """
    if models.resident and keep:
        cut = F.transform(char_windows(F.col(text)), lambda w: tokens(F.coalesce(w["window"], F.lit(""))))
        may = F.col(allowed) if allowed else F.lit(None).cast("array<string>")
        given = units.filter(" and ".join(f"`{c}` is not null" for c in key)).select(*key, *keep, may.alias("__may"), cut.alias("__windows"))
        kinds = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in given.select(*key, *keep).schema)
        label = window_labels(f"{models.folder}/wide", models.languages, models.penalty, tuple(orders), UNKNOWN)
        arrays = given.mapInArrow(label, f"{kinds}, labels array<string>")
        sets = language_set(arrays, [*key, *keep], threshold, counting).filter("n_windows > 0")
        return sets.select(*key, *keep, "held", "langs", most_held(F.col("held")).alias("lang"))
    labels = label_windows(units, key, models, orders=orders, text=text, allowed=allowed)
    sets = language_set(label_arrays(labels, key), key, threshold, counting).filter("n_windows > 0")
    out = sets.select(*key, "held", "langs", most_held(F.col("held")).alias("lang"))
    return units.select(*key, *keep).join(out, key).select(*key, *keep, "held", "langs", "lang") if keep else out


def accept_share(share: DataFrame, key: list[str], targets: tuple[str, ...] = TARGETS, min_ppm: int = 20_000) -> DataFrame:
    """Keys with a target language at or above the share."""
    return share.filter(F.col("lang").isin(*targets) & (F.col("ppm") >= min_ppm)).select(*key).distinct()


def reject_many(sets: DataFrame, key: list[str], max_languages: int = 9) -> DataFrame:
    return sets.filter(F.col("n_langs") > max_languages).select(*key, "n_langs")


def keep_texts(sets: DataFrame, key: list[str], max_languages: int = 9, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Texts with a reasonable set that holds a target, with the set as metadata."""
    wanted = F.array(*[F.lit(x) for x in targets])
    return sets.filter((F.col("n_langs") <= max_languages) & F.arrays_overlap("langs", wanted)).select(*key, "langs", "n_langs")


def prominent_language(share: DataFrame, key: list[str], targets: tuple[str, ...] | None = TARGETS) -> DataFrame:
    """(key..., lang, ppm): the (target) language with the largest share, ties by code."""
    rows = share.filter(F.col("lang").isin(*targets)) if targets else share
    best = F.min(F.struct((-F.col("ppm")).alias("ppm"), "lang"))
    return rows.groupBy(*key).agg(best.alias("b")).select(*key, F.col("b.lang").alias("lang"), (-F.col("b.ppm")).alias("ppm"))
