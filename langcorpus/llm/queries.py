"""The queries of the training-data operators and, where SQL can express them, the SQL they are compared with."""

from __future__ import annotations

from collections.abc import Callable
from pathlib import Path

from langcorpus import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from . import (
    edit_counts,
    jaccard_join,
    jpeg_media,
    pattern_packing,
    ppm_language,
    quality_rules,
    source_mix,
    token_store,
    url_filter,
    zip_warc,
)
from .common import table

BYTE_BPE = _tokenizer_assets.path("byte_bpe_50k.json")
#: The list of whole domains that the query blocks, one a line; a file as any other block list.
BLOCKED_HOSTS = (Path(__file__).parent / "lists" / "blocked_hosts.txt").read_text().split()
WORD_BPE = _tokenizer_assets.path("word_bpe_49k.json")


def op1_token_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    folder = token_store.write_store(table(spark, sf_dir, "documents"), BYTE_BPE, 2)
    return token_store.read_store(spark, folder)


def op2_edit_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_counts.count_edits(table(spark, sf_dir, "documents"), BYTE_BPE)


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join_components(table(spark, sf_dir, "documents"), n=4, num=85, den=100)


def op4_zip_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return zip_warc.read_packages(zip_warc.write_packages(table(spark, sf_dir, "pages")))


def op5_ppm_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ppm_language.identify(table(spark, sf_dir, "documents"))


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(table(spark, sf_dir, "documents"))


def op7_pattern_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = pattern_packing.cut_documents(table(spark, sf_dir, "documents"), WORD_BPE)
    return pattern_packing.pack(pieces)


def op8_jpeg_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jpeg_media.media_features(jpeg_media.to_media(table(spark, sf_dir, "documents")))


def op9_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"), hosts=BLOCKED_HOSTS)


def op10_source_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return source_mix.mix(table(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (
        op1_token_store, op2_edit_counts, op3_jaccard_join, op4_zip_warc, op5_ppm_language, op6_quality_rules,
        op7_pattern_packing, op8_jpeg_media, op9_url_filter, op10_source_mix, pipeline,
    )
}

WORDS = r"list_filter(string_split_regex(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '')"
_STOP = "[" + ", ".join(f"'{x}'" for x in sorted(set(quality_rules.STOP_WORDS))) + "]"


def _rules_sql() -> str:
    out = []
    for r in quality_rules.RULES:
        value = f"CAST({r.numerator} AS DOUBLE) / nullif({r.denominator}, 0)" if r.denominator else r.numerator
        out += [f"coalesce({value} >= {r.low}, false)"] if r.low is not None else []
        out += [f"coalesce({value} <= {r.high}, false)"] if r.high is not None else []
    return " AND ".join(out)


def _apportion_sql(name: str, src: str, group: str, party: str, weight: str, columns: str) -> str:
    """CTEs ``name``: ``src`` with ``quota``, seats dealt by highest quotients among the candidates near the cut."""
    by = f"PARTITION BY {group}" if group else ""
    return f"""{name}_k AS (SELECT *, CAST({weight} AS DOUBLE) AS w, sum(CAST({weight} AS DOUBLE)) OVER ({by}) AS t, count(*) OVER ({by}) AS n FROM {src}),
{name}_l AS (SELECT *, CASE WHEN t > 0 THEN seats * w / t ELSE 0.0 END AS share, CAST(n AS DOUBLE) / (2 * greatest(seats, 1)) AS slack FROM {name}_k),
{name}_r AS (SELECT *, CAST(greatest(0, floor(share * (1 - slack)) - 2) AS BIGINT) AS lo, CAST(ceil(share * (1 + slack)) + 2 AS BIGINT) AS hi FROM {name}_l),
{name}_o AS (SELECT *, seats - sum(lo) OVER ({by}) AS op FROM {name}_r),
{name}_t AS (SELECT *, unnest(range(lo, hi + 1)) AS k FROM {name}_o),
{name}_w AS (SELECT *, (row_number() OVER ({by} ORDER BY w / (2 * k + 1) DESC, {party}, k) <= op AND w > 0) AS won FROM {name}_t),
{name} AS MATERIALIZED (SELECT {columns}, CAST(min(lo) * max(CAST(w > 0 AS INT)) + count(*) FILTER (won) AS BIGINT) AS quota FROM {name}_w GROUP BY {columns})"""


#: The other operators are beyond SQL and are tested against brute force in tests/llm.
ORACLES: dict[str, str] = {
    "op4_zip_warc": """
WITH p AS (SELECT page_id, strlen(coalesce(html, '')) AS n, sha256(coalesce(html, '')) AS d FROM pages),
f AS (SELECT d, min(page_id) AS lead FROM p WHERE n >= 100 GROUP BY d)
SELECT page_id, n AS payload_bytes, d AS payload_digest, CASE WHEN lead <> page_id THEN 'revisit' ELSE 'response' END AS record_type, CASE WHEN lead <> page_id THEN lead END AS refers_to
FROM p LEFT JOIN f USING (d)""",
    "op6_quality_rules": f"""
WITH s AS (SELECT doc_id, coalesce(text, '') AS text, {WORDS} AS w FROM documents),
l AS (SELECT *, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) AS ls FROM s),
win AS (SELECT doc_id, i, w[i] || chr(31) || w[i + 1] || chr(31) || w[i + 2] AS g FROM s, LATERAL (SELECT unnest(range(1, len(w) - 1)) AS i)),
rep AS (SELECT doc_id, i FROM (SELECT *, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1),
cov AS (SELECT doc_id, count(*) AS n FROM (SELECT DISTINCT doc_id, i + j AS at FROM rep, (SELECT unnest([0, 1, 2]) AS j)) GROUP BY doc_id),
c AS (SELECT doc_id, len(w) AS n_words, CAST(list_sum(list_transform(w, lambda x: length(x))) AS BIGINT) AS chars, length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) AS n_symbols,
 len(ls) - len(list_distinct(ls)) AS n_dup_lines, coalesce(n, 0) AS n_repeat_words, len(ls) AS n_lines, len(list_filter(w, lambda x: list_contains({_STOP}, lower(x)))) AS n_stop_words FROM l LEFT JOIN cov USING (doc_id)),
d AS (SELECT * EXCLUDE (chars), coalesce(chars, 0) AS word_chars, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM c)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_lines, n_stop_words, base_failed, NOT base_failed AND {_rules_sql()} AS kept FROM d""",
    "op10_source_mix": f"""
WITH sz AS MATERIALIZED (SELECT doc_id, source, len({WORDS}) AS size, md5('{source_mix.SEED}|' || coalesce(CAST(doc_id AS VARCHAR), 'null')) AS token FROM documents),
so AS (SELECT source, sum(size) AS source_size, count(*) AS docs FROM sz GROUP BY source),
w0 AS (SELECT *, (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS weight, CAST(source_size * 3 AS DOUBLE) AS cap, CAST(sum(source_size) OVER () AS DOUBLE) AS total FROM so),
w1 AS (SELECT *, (total - coalesce(sum(cap) OVER q, 0.0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER q, 0.0)) AS level, row_number() OVER (ORDER BY cap / weight, source NULLS LAST) AS place FROM w0 WINDOW q AS (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
w2 AS (SELECT source, source_size, docs, least(cap, coalesce((SELECT arg_min(level, place) FROM w1 WHERE level * weight <= cap), CAST('inf' AS DOUBLE)) * weight) AS target FROM w1),
w3 AS (SELECT *, CAST(floor(sum(target) OVER () / 64 + 0.5) AS BIGINT) AS seats FROM w2),
{_apportion_sql("wq", "w3", "", "source NULLS LAST", "target", "source, source_size, docs, target")},
pl AS MATERIALIZED (SELECT sz.*, CAST('0x' || substr(token, 1, 8) AS BIGINT) % greatest(1, CAST(ceil(docs / 512.0) AS BIGINT)) AS shard FROM sz JOIN so ON sz.source IS NOT DISTINCT FROM so.source),
sh AS (SELECT p.source, shard, sum(size) AS shard_size, any_value(quota) AS seats FROM pl p JOIN wq ON p.source IS NOT DISTINCT FROM wq.source GROUP BY p.source, shard),
{_apportion_sql("sq", "sh", "source", "shard", "shard_size", "source, shard, shard_size")},
wd AS (SELECT *, least(quota * 64, shard_size * 3) AS words FROM sq),
bf AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source, shard ORDER BY token, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS before FROM pl)
SELECT doc_id, size, CAST(source_size AS BIGINT) AS source_size, b.source AS source, target,
 CAST(CASE WHEN shard_size > 0 THEN least(size * (words // shard_size) + least(greatest(words % shard_size - before, 0), size), size * 3) ELSE 0 END AS BIGINT) AS taken
FROM bf b JOIN wd ON b.source IS NOT DISTINCT FROM wd.source AND b.shard = wd.shard JOIN wq ON b.source IS NOT DISTINCT FROM wq.source""",
    "op9_url_filter": f"""
WITH u AS (SELECT page_id, CASE WHEN contains(url, '://') THEN substr(url, instr(url, '://') + 3) ELSE '' END AS rest FROM pages),
s AS (SELECT page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
 regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM u),
r(h, p, v) AS (VALUES {", ".join(f"('{h}', '{p}', '{('block', 'allow')[v]}')" for h, p, v in url_filter.RULES)}),
f AS (SELECT page_id, host, path, arg_max(h || p, length(h || p)) AS rule, arg_max(v, length(h || p)) AS v
 FROM s LEFT JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, p) GROUP BY ALL)
SELECT page_id, host, path, rule, coalesce(v, CASE WHEN regexp_matches(host, '(^|[.])({"|".join(x.replace(".", "[.]") for x in BLOCKED_HOSTS)})$') THEN 'block' ELSE 'allow' END) AS verdict FROM f""",
}
