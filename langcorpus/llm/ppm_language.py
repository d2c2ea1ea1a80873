"""Language of a text by prediction by partial matching.

Each language has a tree of byte contexts of variable order.  Statistics are frozen after training; a byte after
a context costs -log2 of its count over count-plus-kinds there if it was seen, else the cost of the escape (kinds
over count-plus-kinds) plus its cost after the context one byte shorter; below order 0 all 256 bytes are equal.
Contexts do not cross word boundaries: a word is spelled from a leading blank to a closing blank, so its exact code
length in every language depends on the word alone and each distinct word is scored once per worker.  The text's
language has the least total code length; ``score`` is its posterior share under equal priors, with code lengths
averaged over the letters so that long texts do not all score 1.

Only words with a letter count (digits and symbols tell nothing).  Null texts and texts without letters give
``und`` with score 0.  Ties go to the first language by code point.  Rows with null lang or null text are not
trained on; without any training text every answer is ``und``.  Repeated rows are judged alike.  An empty table
gives an empty result; other columns are ignored.

Training is the one bounded sample here: per language at most ``TRAIN_DOCS`` documents and ``TRAIN_CHARS``
characters, first by a hash of doc_id; more than ``MOST_LANGUAGES`` languages raise an error.  What is coded are the
letters of a text, word by word; digits, marks and white space are not, as they are alike in all languages.  Scoring covers every
whole text in one scan without a shuffle; the model is shipped once per executor and its size is checked.
"""

from __future__ import annotations

import math
from collections import Counter, defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import text_slices

ORDER, TRAIN_DOCS, TRAIN_CHARS, MOST_LANGUAGES, MOST_MODEL_BYTES = 4, 400, 600_000, 1000, 512 << 20
UNKNOWN = "und"


@dataclass
class Model:
    """Code lengths in bits.  ``symbols[context + byte]`` and ``escapes[context]`` hold one value per language."""

    languages: list[str]
    symbols: dict[bytes, np.ndarray]
    escapes: dict[bytes, np.ndarray]
    order: int


def train(texts: dict[str, list[str]], order: int = ORDER) -> Model:
    """Context trees of each language's texts, turned into one table of code lengths."""
    languages = sorted(texts)
    counts: list[list[Counter]] = []  # by language and order: context + byte -> count
    for lang in languages:
        words: Counter = Counter()
        for t in texts[lang]:
            words.update(letter_words(t))
        by_order: list[Counter] = [Counter() for _ in range(order + 1)]
        for w, n in words.items():
            s = spelled(w)
            for i in range(1, len(s)):
                for k in range(min(i, order) + 1):
                    by_order[k][s[i - k : i + 1]] += n
        counts.append(by_order)
    nothing = np.full(len(languages), 8.0)  # log2 256
    symbols: dict[bytes, np.ndarray] = {}
    escapes: dict[bytes, np.ndarray] = {}
    for k in range(order + 1):
        totals: list[dict[bytes, list[int]]] = []
        for by_order in counts:
            seen: dict[bytes, list[int]] = defaultdict(lambda: [0, 0])
            for gram, n in by_order[k].items():
                at = seen[gram[:-1]]
                at[0] += n
                at[1] += 1
            totals.append(seen)
        for context in set().union(*totals):
            escapes[context] = np.array(
                [math.log2((t[context][0] + t[context][1]) / t[context][1]) if context in t else 0.0 for t in totals]
            )
        for gram in set().union(*[c[k] for c in counts]):
            below = symbols.get(gram[1:], nothing) if k else nothing
            cost = below + escapes[gram[:-1]]
            for j, by_order in enumerate(counts):
                if n := by_order[k].get(gram):
                    total, kinds = totals[j][gram[:-1]]
                    cost[j] = math.log2((total + kinds) / n)
            symbols[gram] = cost
    return Model(languages, symbols, escapes, order)


def spelled(word: str) -> bytes:
    return b" " + word.encode("utf-8", "replace") + b" "


def letter_words(text: str) -> list[str]:
    """The lower-cased runs of letters of a text."""
    return "".join([c if c.isalpha() else " " for c in text.lower()]).split() if not text.isascii() else _ascii_words(text)


_ASCII = "".join(chr(c).lower() if chr(c).isalpha() else " " for c in range(128))


def _ascii_words(text: str) -> list[str]:
    return text.translate(_ASCII_TABLE).split()


_ASCII_TABLE = {i: c for i, c in enumerate(_ASCII)}


def word_cost(model: Model, word: str) -> np.ndarray:
    """Exact code length of a word in bits, for every language."""
    s, out = spelled(word), np.zeros(len(model.languages))
    symbols, escapes = model.symbols, model.escapes
    for i in range(1, len(s)):
        for k in range(min(i, model.order), -1, -1):
            cost = symbols.get(s[i - k : i + 1])
            if cost is not None:
                out += cost
                break
            escape = escapes.get(s[i - k : i])
            if escape is not None:
                out += escape
        else:
            out += 8.0
    return out


class Scorer:
    def __init__(self, model: Model, keep: int = 300_000):
        self.model, self.keep = model, keep
        self.place: dict[str, int] = {}
        self.costs = np.zeros((1024, len(model.languages)))

    def score(self, texts: list[str | None]) -> list[tuple[str, float, float]]:
        """(language, score, bits per byte) of each text."""
        split = [letter_words(t) if t else [] for t in texts]
        if len(self.place) > self.keep:
            self.place = {}
        for w in set().union(*split) - set(self.place) if split else ():
            k = self.place[w] = len(self.place)
            if k == len(self.costs):
                self.costs = np.concatenate([self.costs, np.zeros_like(self.costs)])
            self.costs[k] = word_cost(self.model, w)
        out = []
        for words in split:
            if not words or not self.model.languages:
                out.append((UNKNOWN, 0.0, 0.0))
                continue
            total = self.costs[np.fromiter(map(self.place.__getitem__, words), np.int64, len(words))].sum(0)
            n = sum(map(len, words)) + len(words)
            best = int(total.argmin())
            odds = np.exp2(-np.minimum((total - total[best]) / n * 8, 60.0))
            out.append((self.model.languages[best], float(1.0 / odds.sum()), float(total[best]) / n))
        return out


def training_texts(docs: DataFrame, docs_each: int = TRAIN_DOCS, chars_each: int = TRAIN_CHARS) -> dict[str, list[str]]:
    """The bounded sample: whole texts per language, in the order of a hash of doc_id, while the bounds last."""
    may = docs.select("doc_id", "text", "lang").filter("lang is not null and text is not null and not (crc32(cast(doc_id as string)) % 4 <=> 2)")
    key = may.select("doc_id", "lang", F.length("text").alias("n"), F.xxhash64("doc_id").alias("h")).filter("n > 0")
    # Of a frequent language only rows whose hash is low enough are ranked, four times as many as are wanted.
    sizes = key.groupBy("lang").agg(F.count("*").alias("all"))
    if sizes.count() > MOST_LANGUAGES:
        raise ValueError(f"more than {MOST_LANGUAGES} languages; train models for fewer")
    low = F.pmod(F.col("h"), F.lit(1 << 32)) * F.col("all") < F.lit(float(1 << 32)) * 4 * docs_each
    key = key.join(F.broadcast(sizes), "lang").filter(low).drop("all")
    first = Window.partitionBy("lang").orderBy("h", "doc_id")
    chosen = key.withColumn("k", F.row_number().over(first)).filter(F.col("k") <= docs_each)
    ahead = first.rowsBetween(Window.unboundedPreceding, -1)
    chosen = chosen.withColumn("ahead", F.coalesce(F.sum("n").over(ahead), F.lit(0))).filter(F.col("ahead") < chars_each)
    cut = F.substring("text", 1, chars_each)  # one text alone may exceed the bound
    rows = may.join(F.broadcast(chosen.select("doc_id").distinct()), "doc_id", "left_semi").select("lang", "doc_id", cut.alias("text"))
    out: dict[str, list[str]] = defaultdict(list)
    for r in sorted(rows.collect(), key=lambda r: (r.lang, r.doc_id, r.text)):
        out[r.lang].append(r.text)
    return dict(out)


_scorers: dict[int, Scorer] = {}


def _predict(shipped):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if shipped.value[0] not in _scorers:
            _scorers.clear()
            _scorers[shipped.value[0]] = Scorer(shipped.value[1])
        scorer = _scorers[shipped.value[0]]
        for batch in batches:
            for lo, hi in text_slices(batch.column("__text")):
                part = batch.slice(lo, hi - lo)
                found = scorer.score(part.column("__text").to_pylist())
                columns = [c for n, c in zip(part.schema.names, part.columns, strict=True) if n != "__text"]
                names = [n for n in part.schema.names if n != "__text"]
                lang, score, bits = zip(*found, strict=True) if found else ((), (), ())
                yield pa.RecordBatch.from_arrays(
                    [*columns, pa.array(lang, pa.string()), pa.array(score, pa.float64()), pa.array(bits, pa.float64())],
                    [*names, "lang_pred", "score", "bits"],
                )

    return run


def predict(docs: DataFrame, model: Model, *columns: str) -> DataFrame:
    """The named columns of ``docs`` with lang_pred, score and bits (code length in bits per byte) of ``text``."""
    size = sum(len(k) + 8 * len(model.languages) + 150 for k in (*model.symbols, *model.escapes))
    if size > MOST_MODEL_BYTES:
        raise ValueError(f"the model takes about {size >> 20} MB; train with a lower order or fewer languages")
    import os

    shipped = docs.sparkSession.sparkContext.broadcast((os.urandom(8), model))
    given = docs.select(*columns, F.col("text").alias("__text"))
    schema = StructType([*docs.select(*columns).schema.fields]).add("lang_pred", "string").add("score", "double").add("bits", "double")
    return given.mapInArrow(_predict(shipped), schema)


def identify(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score and bits for every row, trained on the rows that are not held out."""
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 4 == 2, F.lit(False))
    found = predict(docs, train(training_texts(docs)), "doc_id")
    return found.select("doc_id", held.alias("held_out"), "lang_pred", "score", "bits")


def keep(docs: DataFrame, least_score: float = 0.3, most_bits: float = 7.5) -> DataFrame:
    """The documents whose language is known: not ``und``, not as good as noise in every language; all columns stay."""
    own = docs.select(F.struct(*[f"`{c}`" for c in docs.columns]).alias("row"), F.col("text"))
    found = predict(own, train(training_texts(docs)), "row")
    ok = (F.col("lang_pred") != UNKNOWN) & (F.col("score") >= least_score) & (F.col("bits") <= most_bits)
    return found.filter(ok).select("row.*")
