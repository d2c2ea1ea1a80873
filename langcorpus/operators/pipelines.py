"""The two end-to-end pipelines, as they were run and as they are recommended, and the one over an archive.

Each returns its stages by name, every stage written to the shared folder before the next reads it, so that a lost
executor repeats one stage and a funnel counts stored rows.  Texts are shuffled nowhere: stages hand on page ids,
and the texts of the survivors are read again behind a semi join.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.text import TARGETS, letters_key
from ..sources.folders import staged
from . import corpus, crawl, curation, langset
from .identify import Models, identify

SENT_KEY = ["page_id", "line_no", "sent_no"]


@dataclass(frozen=True)
class Web:
    """What a pipeline works on: ``texts(page_id, url, text)`` of all pages, the link graph, seeds, the vote log and the
    liveness of a later crawl."""

    texts: DataFrame
    pages: DataFrame
    edges: DataFrame
    seeds: DataFrame
    log: DataFrame
    liveness: DataFrame
    models: Models
    budget: int
    rounds: int | None = None


def _texts_of(web: Web, ids: DataFrame) -> DataFrame:
    return web.texts.join(ids.select("page_id"), "page_id", "left_semi")


def _sentences(rows: DataFrame, sets: DataFrame, models: Models) -> DataFrame:
    """(page_id, line_no, sent_no, sentence, lang) under the set of each page."""
    may = langset.repertoire(F.col("langs")).alias("may")
    given = rows.join(sets.select("page_id", may), "page_id")
    found = langset.unit_sets(given, SENT_KEY, models, "sentence", "may")
    return rows.join(found.select(*SENT_KEY, "lang"), SENT_KEY)


def target_lines(texts: DataFrame, sets: DataFrame, models: Models) -> DataFrame:
    """(page_id, line_no, line) of candidate lines whose set holds a target, under the set of their page."""
    found = corpus.candidate_lines(corpus.lines(texts, "page_id"))
    given = found.join(sets.select("page_id", langset.repertoire(F.col("langs")).alias("may")), "page_id")
    units = langset.unit_sets(given, ["page_id", "line_no"], models, "line", "may")
    wanted = F.array(*[F.lit(x) for x in TARGETS])
    return found.join(units.filter(F.arrays_overlap("langs", wanted)).select("page_id", "line_no"), ["page_id", "line_no"], "left_semi")


def as_run(web: Web) -> dict[str, DataFrame]:
    """Focused crawl with the rechecked gate, set identification (2 %, at most 9 languages), exact duplicates out, people,
    re-crawl of what they left, then lines, sentences, their languages and unique sentences of the whole collection."""
    m, out = web.models, {}
    gate = staged(corpus.gate_pages(web.texts, "page_id", m, recheck=True), "gate")
    out["crawled"] = crawl.crawl(web.edges, web.seeds, gate, web.rounds, web.budget).select("page_id")
    out["gated"] = staged(out["crawled"].join(gate, "page_id", "left_semi"), "gated")
    sets = staged(langset.unit_sets(_texts_of(web, out["gated"]), ["page_id"], m, "text"), "sets")
    share = langset.shares(sets, ["page_id"])
    accepted = langset.accept_share(share, ["page_id"]).join(langset.reject_many(sets.withColumn("n_langs", F.size("langs")), ["page_id"]), "page_id", "left_anti")
    out["accepted"] = staged(accepted, "accepted")
    tags = langset.prominent_language(share, ["page_id"])
    out["published"] = staged(curation.publish(_texts_of(web, out["accepted"]), tags), "published")
    judged = curation.board(web.pages, web.log).filter("status <> 'rejected'").select("page_id")
    out["left by people"] = staged(out["published"].select("page_id").join(judged, "page_id", "left_semi"), "left")
    out["alive"] = staged(recrawled(out["left by people"], web.liveness), "alive")
    again = staged(langset.unit_sets(_texts_of(web, out["alive"]), ["page_id"], m, "text"), "sets-again")
    lines = staged(target_lines(_texts_of(web, out["alive"]), again, m), "lines")
    sentences = _sentences(corpus.sentences(lines, "page_id"), again, m).filter(F.col("lang").isin(*TARGETS))
    sentences = staged(sentences, "sentences")
    out["with sentences"] = sentences.select("page_id").distinct()
    out["sentences"] = sentences
    out["unique sentences"] = staged(corpus.dedup_sentences(sentences.select(*SENT_KEY, "sentence", "lang"), [*SENT_KEY, "lang"]), "unique")
    return out


def recommended(web: Web, max_depth: int = 20, retokenise: bool = True) -> dict[str, DataFrame]:
    """Breadth-first crawl with the loose gate, letters-only duplicates out, sets kept with their pages, complete
    sentences and their languages, texts with a target sentence, and only then people (a dead address falls back to a
    working copy); sentences again by the rules of their text's language, unique within a language, shuffled."""
    m, out = web.models, {}
    out["crawled"] = crawl.breadth_first(web.edges, web.seeds, max_depth).select("page_id")
    gate = corpus.gate_pages(_texts_of(web, out["crawled"]), "page_id", m, recheck=False)
    out["gated"] = staged(gate, "gated")
    groups = _texts_of(web, out["gated"]).select("page_id", letters_key(F.col("text")).alias("k"))
    lead = groups.groupBy("k").agg(F.min("page_id").alias("keep_id"))
    groups = staged(groups.join(lead, "k").select("page_id", "keep_id"), "groups")
    out["without copies"] = groups.select(F.col("keep_id").alias("page_id")).distinct()
    sets = langset.unit_sets(_texts_of(web, out["without copies"]), ["page_id"], m, "text")
    sets = sets.withColumn("n_langs", F.size("langs"))
    out["reasonable sets"] = staged(langset.keep_texts(sets, ["page_id"]).join(web.pages.select("page_id", "url"), "page_id"), "sets")
    kept = out["reasonable sets"]
    lines = staged(target_lines(_texts_of(web, kept), kept, m), "lines")
    rows = corpus.complete_sentences(corpus.sentences(lines, "page_id"))
    sentences = staged(_sentences(rows, kept, m), "sentences")
    out["with complete sentences"] = sentences.select("page_id").distinct()
    out["retained"] = staged(corpus.tag_texts(sentences, "page_id"), "retained")
    status = curation.board(web.pages, web.log).select("page_id", "status")
    left = out["retained"].join(status.filter("status <> 'rejected'"), "page_id", "left_semi")
    working = corpus.first_working(groups, web.liveness).select(F.col("keep_id").alias("page_id"), F.col("page_id").alias("address"))
    out["left by people"] = staged(left.join(working, "page_id"), "left")
    pages = out["left by people"]
    if retokenise:
        cut = corpus.candidate_lines(corpus.lines(_texts_of(web, pages), "page_id")).join(pages.select("page_id", "lang"), "page_id")
        again = corpus.complete_sentences(corpus.retokenised(cut, "page_id")).select(*SENT_KEY, "sentence")
        again = _sentences(again, kept, m)
    else:
        again = sentences.join(pages.select("page_id"), "page_id", "left_semi")
    out["sentences"] = staged(again.filter(F.col("lang").isin(*TARGETS)), "sentences-again")
    unique = corpus.dedup_sentences(out["sentences"], SENT_KEY, "lang")
    out["unique sentences"] = staged(unique, "unique")
    return out


def archive(docs: DataFrame, models: Models) -> dict[str, DataFrame]:
    """A downloaded archive ``docs(doc_id, text)``: single labels first, sets only of the hits, then the rules on sets."""
    out = {"archive": docs.select("doc_id")}
    label = identify(docs, ["doc_id"], models).filter(F.col("lang").isin(*TARGETS)).select("doc_id")
    hits = staged(docs.join(label, "doc_id", "left_semi"), "archive-hits")
    out["labelled"] = hits.select("doc_id")
    sets = staged(langset.unit_sets(hits, ["doc_id"], models, "text"), "archive-sets")
    kept = langset.accept_share(langset.shares(sets, ["doc_id"]), ["doc_id"]).join(
        langset.reject_many(sets.withColumn("n_langs", F.size("langs")), ["doc_id"]), "doc_id", "left_anti"
    )
    out["accepted"] = staged(kept, "archive-accepted")
    return out


def recrawled(pages: DataFrame, liveness: DataFrame) -> DataFrame:
    """The curated pages that a later crawl still gets."""
    return pages.join(liveness.filter("status = 'alive'").select("page_id"), "page_id", "left_semi").select("page_id")


def funnel(name: str, stages: dict[str, DataFrame], total: int) -> DataFrame:
    """(pipeline, stage, name, n_in, n_out, pass_ppm): one row per stage; ``total`` rows go into the first."""
    out = None
    for k, (stage, rows) in enumerate(stages.items(), 1):
        one = rows.agg(F.count("*").alias("n_out")).select(F.lit(name).alias("pipeline"), F.lit(k).alias("stage"), F.lit(stage).alias("name"), "n_out")
        out = one if out is None else out.unionByName(one)
    before = out.select((F.col("stage") + 1).alias("stage"), F.col("n_out").alias("before"))  # a row per stage
    out = out.join(before, "stage", "left").withColumn("n_in", F.coalesce("before", F.lit(total).cast("bigint")))
    return out.select("pipeline", "stage", "name", "n_in", "n_out", F.call_function("div", F.col("n_out") * 1_000_000, F.greatest("n_in", F.lit(1))).alias("pass_ppm"))
