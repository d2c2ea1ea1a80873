"""Quality rules as one projection: a table of thresholds becomes a single boolean expression over counts.

Counts come from the whole text with built-in functions only.  Words are runs of anything but blank, tab, line
feed, vertical tab, form feed and carriage return.  Null and empty texts have no words and fail.  Ties, repeated
rows and extra columns change nothing: each row is judged alone.  An empty table gives an empty result.

Length alone rejects no text: there is no upper bound on words.  The stop-word rule can judge English, French, German and
Spanish only, the languages of :data:`STOP_WORDS`; clean prose in any other language mostly fails it.

At scale: a scan, a projection and no shuffle; nothing is collected or broadcast.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD_BREAK_CHARS, words

#: Frequent short words of the four languages of the tables.
STOP_WORDS = (
    "the and of to in is that for it was on are as with be by at this from or an have not "
    "le la les des de et un une est en que qui dans pour pas au du il elle sur "
    "der die das und ist von mit den ein eine nicht zu auf im dem sich auch es "
    "el los las y una por con para se del lo como su al"
).split()


@dataclass(frozen=True)
class Rule:
    """``low <= numerator / denominator <= high`` over the counts; an open side is None, no denominator is 1."""

    name: str
    numerator: str
    denominator: str | None = None
    low: float | None = None
    high: float | None = None


RULES = (
    Rule("words", "n_words", None, 50),
    Rule("repeated words", "n_repeat_words", "n_words", None, 0.5),
    Rule("mean word length", "word_chars", "n_words", 2, 15),
    Rule("symbols to words", "n_symbols", "n_words", None, 0.5),
    Rule("repeated lines", "n_dup_lines", "n_lines", None, 0.5),
    Rule("stop words", "n_stop_words", "n_words", 0.02, None),
)
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_stop_words")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once, however often the body names it and wherever a filter is moved."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _repeat_words(w: Column) -> Column:
    """Words covered by 3-word windows that occur twice or more.

    Hashes of the windows, each with its place, are sorted, so that equal windows are neighbours; each repeated one
    covers three places, less those that the one before it (by place) covers already.
    """
    n = F.size(w)
    hashed = F.transform(w, lambda x: F.xxhash64(x))
    windows = let(
        hashed,
        lambda h: F.transform(F.sequence(F.lit(0), n - 3), lambda i: F.xxhash64(F.get(h, i), F.get(h, i + 1), F.get(h, i + 2))),
    )

    def covered(g: Column) -> Column:
        placed = F.array_sort(F.transform(g, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))

        def again(p: Column) -> Column:
            marked = F.transform(p, lambda x, k: F.when((F.get(p, k - 1)["h"] == x["h"]) | (F.get(p, k + 1)["h"] == x["h"]), x["i"]))
            return F.array_sort(F.filter(marked, lambda x: x.isNotNull()))

        return F.aggregate(
            let(placed, again),
            F.struct(F.lit(0).alias("n"), F.lit(-3).alias("last")),
            lambda s, i: F.struct((s["n"] + F.least(F.lit(3), i - s["last"])).alias("n"), i.alias("last")),
            lambda s: s["n"],
        )

    found = let(windows, lambda g: F.when(F.size(F.array_distinct(g)) < F.size(g), covered(g)).otherwise(F.lit(0)))
    return F.when(n >= 3, found).otherwise(F.lit(0))


def counts(text: str | Column = "text") -> Column:
    """Struct of :data:`COUNTS` of a text, all BIGINT."""
    given = F.coalesce(F.col(text) if isinstance(text, str) else text, F.lit(""))
    stop = F.array(*[F.lit(x) for x in sorted(set(STOP_WORDS))])

    def of(t: Column) -> Column:
        split = F.filter(F.split(t, "\n"), lambda x: F.translate(x, WORD_BREAK_CHARS, "") != "")
        lines = let(split, lambda x: F.struct(F.size(x).alias("n"), (F.size(x) - F.size(F.array_distinct(x))).alias("dup")))
        parts = let(
            words(t),
            lambda w: F.struct(
                F.size(w).alias("n"),
                _repeat_words(w).alias("repeat"),
                F.size(F.filter(w, lambda x: F.array_contains(stop, F.lower(x)))).alias("stop"),
            ),
        )
        chars = F.length(F.translate(t, WORD_BREAK_CHARS, ""))
        symbols = F.length(t) - F.length(F.translate(t, "#*$%&|<>", ""))
        return let(
            F.struct(lines.alias("l"), parts.alias("w")),
            lambda x: F.struct(
                *[
                    v.cast("bigint").alias(k)
                    for k, v in zip(COUNTS, (x["w"]["n"], chars, symbols, x["l"]["dup"], x["w"]["repeat"], x["l"]["n"], x["w"]["stop"]), strict=True)
                ]
            ),
        )

    return let(given, of)


def verdict(c: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """The table of rules as one expression over a struct of counts; a ratio over nothing fails."""
    out = F.lit(True)
    for r in rules:
        value = c[r.numerator] / F.when(c[r.denominator] > 0, c[r.denominator]) if r.denominator else c[r.numerator]
        if r.low is not None:
            out &= F.coalesce(value >= r.low, F.lit(False))
        if r.high is not None:
            out &= F.coalesce(value <= r.high, F.lit(False))
    return out


def base_failed(c: Column) -> Column:
    return (c["n_words"] < 50) | (100 * c["n_repeat_words"] > 50 * c["n_words"])


def judge(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """doc_id, the counts, base_failed and kept for every row."""
    judged = let(counts(), lambda c: F.struct(*[c[k].alias(k) for k in COUNTS], base_failed(c).alias("base_failed"), (~base_failed(c) & verdict(c, rules)).alias("kept")))
    return docs.select("doc_id", judged.alias("__c")).select("doc_id", "__c.*")


def keep(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The rows that pass, with the columns they came with."""
    return docs.filter(let(counts(), lambda c: ~base_failed(c) & verdict(c, rules)))
