"""Functions that users call by name: SQL functions, Arrow functions and table functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
import regex
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType

SQL_FUNCTIONS = {
    "letters_only": "(t STRING) RETURNS STRING RETURN regexp_replace(t, '[^\\\\p{L}]', '')",
    "canonical_host": "(u STRING) RETURNS STRING RETURN lower(regexp_extract(u, '^[a-zA-Z]+://([^/?#]*)', 1))",
    "letters_key": "(t STRING) RETURNS STRING RETURN md5(CASE WHEN regexp_replace(t, '[^\\\\p{L}]', '') = '' THEN concat('#', t) ELSE regexp_replace(t, '[^\\\\p{L}]', '') END)",
}
_NOT_LETTERS = regex.compile(r"[^\p{L}]+")


def register_sql(spark: SparkSession) -> None:
    """Temporary functions that the optimizer inlines."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")


def identify_text(folder: str, languages: tuple[str, ...], penalty: int, orders: tuple[int, ...] = (1, 2, 3)):
    """A function of a text that names its language, with the models of ``folder`` loaded once per worker."""
    from ..operators import resident

    by_length = tuple(sorted(orders, reverse=True))

    @F.pandas_udf(StringType())
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        path = f"{folder}/wide"
        if path not in resident._resident:
            resident._resident[path] = resident.Resident(path, len(languages), penalty)
        model = resident._resident[path]
        for texts in batches:
            out = []
            for t in texts:
                words = [w for w in _NOT_LETTERS.sub(" ", t.lower()).split(" ") if w] if t else []
                out.append(languages[int(model.words(words, by_length).sum(0).argmin())] if words else "und")
            yield pd.Series(out)

    return run


@F.pandas_udf(StringType())
def majority(labels: pd.Series) -> str:
    """The commonest label of a group, ties by code."""
    counts = labels.value_counts()
    return min(counts.index, key=lambda x: (-counts[x], x))


@F.udtf(returnType="i int, start int, window string")
class text_windows:  # noqa: N801 - called by this name in SQL
    """Fixed-size windows of a text: ``LATERAL text_windows(text, size, step)``."""

    def eval(self, text: str, size: int, step: int):
        n = len(text)
        for i in range(1 if n <= size else (n - size) // step + 1):
            yield i, i * step + 1, text[i * step : i * step + size]


@F.udtf(returnType="sent_no int, sentence string")
class split_sentences:  # noqa: N801
    """Sentences of a line: ``LATERAL split_sentences(line)``."""

    def eval(self, line: str):
        pieces = [p.strip(" ") for p in regex.sub(r"([.!?]+)[ \t]+", "\\1\x01", line).split("\x01")]
        for k, p in enumerate([p for p in pieces if p]):
            yield k, p


def register_python(spark: SparkSession) -> None:
    spark.udtf.register("text_windows", text_windows)
    spark.udtf.register("split_sentences", split_sentences)
    spark.udf.register("majority", majority)
