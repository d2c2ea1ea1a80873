"""From texts to sentence collections: gates, lines, sentences, duplicates, tags and collections.

Everything is narrow but for duplicates and counts; there only a 16-byte key, ids and small labels are shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import TARGETS, excerpts, letters_key
from ..sources.folders import discard, shuffles_freed, staged
from .identify import Models, identify
from .order import numbered

GATE_RULES = ("any", "majority", "all", "first")
#: Texts in an Arrow batch where they are labelled and stored in one step: their windows hold every word twice, and two
#: Python workers of a task have a batch each.
BATCH_ROWS = 1000


# --- gate while crawling -------------------------------------------------------------------------------------------


def length_gate(docs: DataFrame, text: str = "text", min_chars: int = 300) -> DataFrame:
    return docs.filter(F.length(text) >= min_chars)


def take_excerpts(docs: DataFrame, key: str, text: str = "text", k: int = 3, m: int = 100, placement: str = "even") -> DataFrame:
    """(key, pos, start, excerpt)"""
    cut = docs.select(key, F.explode(excerpts(F.col(text), k, m, placement, F.col(key))).alias("e"))
    return cut.select(key, "e.pos", "e.start", "e.excerpt")


def excerpts_for_budget(chars: int, m: int) -> int:
    """How many excerpts of ``m`` characters a budget of characters per page pays for."""
    return max(1, chars // m)


def excerpt_labels(docs: DataFrame, key: str, models: Models, k: int = 3, m: int = 100, placement: str = "even", orders: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    cut = take_excerpts(length_gate(docs), key, "text", k, m, placement)
    return identify(cut, [key, "pos"], models, orders, "excerpt").select(key, "pos", "lang")


def page_gate(labels: DataFrame, key: str, rule: str = "any", targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Keys whose excerpts pass the rule."""
    hit = F.col("lang").isin(*targets)
    n = F.count_if(hit)
    test = {"any": n > 0, "all": n == F.count("*"), "majority": 2 * n > F.count("*"), "first": F.count_if(hit & (F.col("pos") == 0)) > 0}[rule]
    return labels.groupBy(key).agg(test.alias("pass")).filter("pass").select(key)


def gate_pages(docs: DataFrame, key: str, models: Models, recheck: bool, k: int = 3, m: int = 100, orders: tuple[int, ...] = (1, 2, 3), targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Keys that the crawl stores: one target excerpt is enough, unless whole texts are identified again."""
    passed = page_gate(excerpt_labels(docs, key, models, k, m, orders=orders), key, "any", targets)
    if not recheck:
        return passed
    whole = identify(docs.join(passed, key, "left_semi"), [key], models, orders)
    return whole.filter(F.col("lang").isin(*targets)).select(key)


# --- lines and sentences -------------------------------------------------------------------------------------------

#: Frequent abbreviations that do not end a sentence.
ABBREVIATIONS = ("No", "Nr", "Dr", "Mr", "Mrs", "St", "z.B", "etc", "Sr", "Sra", "M", "p", "art")


def lines(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(key, line_no, line)"""
    return docs.select(key, F.posexplode(F.split(F.col(text), "\n")).alias("line_no", "line"))


def candidate_lines(rows: DataFrame) -> DataFrame:
    """Lines in which a sentence can be found: a closing mark and some letters."""
    return rows.filter(F.col("line").rlike("[.!?]") & F.col("line").rlike("\\p{L}{2}"))


def split_sentences(line: Column, abbreviations: tuple[str, ...] = ()) -> Column:
    """Array of sentences of a line: boundaries after closing marks that blanks follow, none after an abbreviation."""
    marked = F.regexp_replace(line, "([.!?]+)[ \\t]+", "$1\u0001")
    if abbreviations:
        listed = "|".join(x.replace(".", "\\.") for x in abbreviations)
        marked = F.regexp_replace(marked, f"(^|[ \u0001])({listed})\\.\u0001", "$1$2. ")
    return F.filter(F.transform(F.split(marked, "\u0001"), lambda s: F.trim(s)), lambda s: s != "")


def sentences(rows: DataFrame, key: str, abbreviations: tuple[str, ...] = ()) -> DataFrame:
    """(key, line_no, sent_no, sentence)"""
    return rows.select(key, "line_no", F.posexplode(split_sentences(F.col("line"), abbreviations)).alias("sent_no", "sentence"))


def guess_abbreviations(rows: DataFrame, least: int = 3) -> DataFrame:
    """(token, n): short tokens with a full stop that a lower-case word follows, as often as ``least``."""
    found = rows.select(F.explode(F.regexp_extract_all("line", F.lit("(?:^| )(\\p{L}{1,4})\\. \\p{Ll}"), F.lit(1))).alias("token"))
    return found.groupBy("token").agg(F.count("*").alias("n")).filter(F.col("n") >= least)


def merge_pieces(pieces: Column, guessed: Column) -> Column:
    """Pieces joined again where their border ends no sentence: after a guessed token or a single letter, or before a
    lower-case letter."""
    token = lambda s: F.regexp_extract(s, "(?:^|[ (])(\\p{L}{1,4})\\.$", 1)

    def step(done: Column, piece: Column) -> Column:
        last = F.try_element_at(done, F.lit(-1))
        open_ = F.array_contains(guessed, token(last)) | (F.length(token(last)) == 1) | piece.rlike("^\\p{Ll}")
        joined = F.concat(F.slice(done, 1, F.greatest(F.size(done) - 1, F.lit(0))), F.array(F.concat(last, F.lit(" "), piece)))
        return F.when((F.size(done) > 0) & open_, joined).otherwise(F.concat(done, F.array(piece)))

    return F.aggregate(pieces, F.array().cast("array<string>"), step)


def sentences_guessed(rows: DataFrame, key: str, least: int = 3, most_tokens: int = 100_000) -> DataFrame:
    """(key, line_no, sent_no, sentence) with guessed abbreviations; these are one broadcast row whose size is checked."""
    guessed = guess_abbreviations(rows, least).agg(F.array_sort(F.collect_set("token")).alias("guessed"))
    size = F.size("guessed")
    guessed = guessed.select(F.when(size <= most_tokens, F.col("guessed")).otherwise(F.raise_error(F.lit("too many guessed abbreviations")).cast("array<string>")).alias("guessed"))
    found = rows.crossJoin(F.broadcast(guessed)).select(key, "line_no", F.posexplode(merge_pieces(split_sentences(F.col("line")), F.col("guessed"))).alias("sent_no", "sentence"))
    return found


def spanning_lines(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(key, line_no, line): all lines of a text as one, for a tokeniser that crosses line ends."""
    return docs.select(key, F.lit(0).alias("line_no"), F.regexp_replace(F.col(text), "\n+", " ").alias("line"))


#: Abbreviations of single languages, for tokenising again by language.
LANGUAGE_RULES = {"de": ("Nr", "Dr", "z.B", "bzw"), "en": ("Mr", "Mrs", "St", "Dr"), "es": ("Sr", "Sra", "art", "etc"), "fr": ("M", "art", "etc", "p")}


def retokenised(rows: DataFrame, key: str, rules: dict[str, tuple[str, ...]] = LANGUAGE_RULES) -> DataFrame:
    """(key, line_no, sent_no, sentence) of ``rows(key, line_no, line, lang)``, split by the rules of each row's language."""
    split = split_sentences(F.col("line"))
    for lang, listed in rules.items():
        split = F.when(F.col("lang") == lang, split_sentences(F.col("line"), listed)).otherwise(split)
    return rows.select(key, "line_no", "lang", F.posexplode(split).alias("sent_no", "sentence"))


def complete(sentence: Column, min_words: int = 3, min_letter_ppm: int = 600_000) -> Column:
    """Begins with a capital, a digit or a quote before one; ends with a closing mark; words and letters enough."""
    letters = F.length(F.regexp_replace(sentence, "[^\\p{L}]", "")).cast("bigint")
    n_words = F.size(F.filter(F.split(sentence, "[ \\t]+"), lambda x: x != ""))
    return (
        sentence.rlike('^["\'«(]?[\\p{Lu}0-9]')
        & sentence.rlike('[.!?]["\'»)]?$')
        & (n_words >= min_words)
        & (letters * 1_000_000 >= F.length(sentence).cast("bigint") * min_letter_ppm)
    )


def complete_sentences(rows: DataFrame, min_words: int = 3, min_letter_ppm: int = 600_000) -> DataFrame:
    return rows.filter(complete(F.col("sentence"), min_words, min_letter_ppm))


def dedup_sentences(rows: DataFrame, order: list[str], within: str | None = None) -> DataFrame:
    """(within, order..., sentence): the first of equal sentences in ``order``, in the whole collection or within a language.

    One aggregate by digest with a pre-aggregated minimum, so a sentence that a third of all rows repeat costs one row
    per task in the shuffle; the sentence itself rides along with its place.
    """
    names = [within] if within else []
    digest = F.unhex(F.md5("sentence")).alias("digest")
    first = rows.select(*names, digest, F.struct(*order, "sentence").alias("at")).groupBy(*names, "digest").agg(F.min("at").alias("at"))
    return first.select(*names, "at.*")


def retain_texts(rows: DataFrame, key: str, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """Keys of texts with at least one sentence in a target language."""
    return rows.filter(F.col("lang").isin(*targets)).select(key).distinct()


def tag_texts(rows: DataFrame, key: str, targets: tuple[str, ...] = TARGETS) -> DataFrame:
    """(key, lang, n): texts with a target sentence, tagged with the target of most sentences, ties by code."""
    counted = rows.filter(F.col("lang").isin(*targets)).groupBy(key, "lang").agg(F.count("*").alias("n"))
    best = F.min(F.struct((-F.col("n")).alias("n"), "lang"))
    return counted.groupBy(key).agg(best.alias("b")).select(key, F.col("b.lang").alias("lang"), (-F.col("b.n")).alias("n"))


def shuffled(rows: DataFrame, seed: str = "42") -> DataFrame:
    """(lang, place, sentence): each collection in the order of a seeded digest; no task sorts a whole language.

    The rows are stored first, so that what made them leaves no shuffle files beside those of the order."""
    token = F.unhex(F.md5(F.concat_ws("|", F.lit(seed), "sentence")))
    rows = staged(rows.select("lang", "sentence"), "to-shuffle", BATCH_ROWS)
    placed = numbered(rows.withColumn("token", token), ["token", "sentence"], "place", ["lang"], keep=["lang", "sentence"])
    discard(rows)
    return placed.select("lang", (F.col("place") + 1).alias("place"), "sentence")


def write_collections(rows: DataFrame, path: str, shards: int = 1) -> None:
    """One folder per language; a large collection is spread over shards by digest and sorted within each.

    The rows are stored first, so that what made them leaves no shuffle files beside those of the shards."""
    token = F.md5("sentence")
    rows = staged(rows.select("lang", "sentence"), "to-write", BATCH_ROWS)
    dealt = rows.withColumn("shard", F.pmod(F.crc32(F.col("sentence").cast("binary")), F.lit(shards)))
    dealt = dealt.repartition("lang", "shard").sortWithinPartitions("lang", token).drop("shard")
    with shuffles_freed(rows.sparkSession):
        dealt.write.option("compression", "zstd").mode("overwrite").partitionBy("lang").parquet(path)
    discard(rows)


# --- duplicates ----------------------------------------------------------------------------------------------------


def exact_key(text: Column) -> Column:
    return F.md5(text)


def _own_if_null(key: str, by: Column) -> Column:
    """Texts without a key (null texts) are no copies of each other."""
    return F.coalesce(by, F.concat(F.lit("null|"), F.col(key).cast("string")))


def dedup(docs: DataFrame, key: str, by: Column) -> DataFrame:
    """(key, n): the smallest id of every group of equal keys, with the group's size; null texts stay alone."""
    return docs.select(key, _own_if_null(key, by).alias("k")).groupBy("k").agg(F.min(key).alias(key), F.count("*").alias("n")).drop("k")


def duplicate_groups(docs: DataFrame, key: str, fold_case: bool = False, columns: tuple[str, ...] = ()) -> DataFrame:
    """(key, keep_id, columns...): every text that shares all its letters with another, and the first id of its group.

    A row per member, so no group is gathered anywhere; ``columns`` (an address, say) ride along.
    """
    k = docs.select(key, *columns, _own_if_null(key, letters_key(F.col("text"), fold_case)).alias("k"))
    lead = k.groupBy("k").agg(F.min(key).alias("keep_id"), F.count("*").alias("n")).filter("n > 1")
    return k.join(lead, "k").select(key, "keep_id", *columns)


def first_working(groups: DataFrame, liveness: DataFrame, key: str = "page_id") -> DataFrame:
    """(keep_id, key): the first member of each duplicate list whose address still works; lists without one go."""
    alive = liveness.filter("status = 'alive'").select(key)
    return groups.join(alive, key, "left_semi").groupBy("keep_id").agg(F.min(key).alias(key))


def duplicate_ratio(docs: DataFrame, key: str) -> DataFrame:
    """(kind, texts, kept, dropped_ppm) for exact and letters-only duplicates."""
    out = []
    for kind, by in (("exact", exact_key(F.col("text"))), ("letters", letters_key(F.col("text")))):
        kept = dedup(docs, key, by).agg(F.sum("n").alias("texts"), F.count("*").alias("kept"))
        gone = F.call_function("div", (F.col("texts") - F.col("kept")) * 1_000_000, F.col("texts"))
        out.append(kept.select(F.lit(kind).alias("kind"), "texts", "kept", gone.alias("dropped_ppm")))
    return out[0].unionByName(out[1])
