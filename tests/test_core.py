"""Worked examples, every registered query against its SQL, and the shape of plans."""

import hashlib
import os
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from langcorpus.operators import corpus, crawl, identify, langset
from langcorpus.operators import curation
from langcorpus.operators.order import numbered
from langcorpus.plans import every as catalog
from langcorpus.plans import catalog as sentence_plans
from langcorpus.plans import web
from langcorpus.plans.catalog import pages as page_table

from .compare import compare

SF = "/root/testdata/sf0.001"
#: Not run here, as each takes half a minute and another query covers its code; ``tests/compare.py`` runs them.
LONG = {
    "crawl_focused_per_host", "crawl_unfocused", "crawl_tolerance", "crawl_declared_priority", "crawl_good_seeds", "crawl_comparison", "query_vs_crawl", "site_yields", "live_queues", "second_campaign",
    "pipeline_as_run", "corpus_counts", "pipeline_recommended", "corpus_counts_recommended", "pipeline_reused_sentences", "strategy_comparison", "tag_texts", "retain_texts", "collection_counts", "sentence_language_strict",
    "dedup_sentences_by_lang", "effort_saved", "excerpt_sweep",
}


@pytest.mark.parametrize("name", sorted(set(catalog.ORACLES) - LONG))
def test_query_equals_its_sql(spark, name):
    assert compare(spark, SF, name) is None


@pytest.mark.parametrize("name", sorted(set(catalog.QUERIES) - set(catalog.ORACLES)))
def test_other_queries_give_rows(spark, name):
    assert not entry.queries()[name](spark, SF).isEmpty()


def test_entry(spark):
    assert entry.entry(spark).count() > 0


def test_identifier_worked_example(spark):
    rows = [("x", "ab ab ab ac"), ("y", "ab ba ba ba")]
    models = identify.train_models(spark.createDataFrame(rows, "lang string, text string"), (1, 2), languages=("x", "y"))
    given = spark.createDataFrame([(1, "ab ba"), (2, "bac"), (3, "123"), (4, None)], "doc_id bigint, text string")
    got = {r.doc_id: (r.lang, r.cost, r.margin, r.units) for r in identify.identify(given, ["doc_id"], models, (1, 2)).collect()}
    assert got[1][:2] == ("y", 363_499) and abs(got[1][2] - 3_198_970) <= 1
    assert got[2][:2] == ("y", 3_801_030)
    assert got[3] == ("und", None, None, 0) and got[4] == ("und", None, None, 0)


@pytest.mark.parametrize(("counting", "want"), [("consecutive", "eeeefffsssss"), ("cumulative", "eeeefffssssf"), ("same_run", "eeeeffffffff")])
def test_automaton_worked_example(spark, counting, want):
    labels = list("eefffeesfsff")
    frame = spark.createDataFrame([(1, labels)], "doc_id bigint, labels array<string>")
    assert "".join(frame.select(langset.held_languages(F.col("labels"), 2, counting).alias("h")).first().h) == want
    if counting == "same_run":
        rows = spark.createDataFrame([(1, i, x) for i, x in enumerate(labels)], "doc_id bigint, i int, lang string")
        assert "".join(r.held for r in langset.same_run_by_windows(rows, ["doc_id"]).orderBy("i").collect()) == want


def test_duplicates_that_differ_in_stamps(spark):
    rows = [(1, "A text 12:01"), (2, "A text 12:02"), (3, "a text"), (4, "12"), (5, "12"), (6, "13"), (7, "A, text!")]
    frame = spark.createDataFrame(rows, "doc_id bigint, text string")
    rows = lambda **o: {(r.doc_id, r.keep_id) for r in corpus.duplicate_groups(frame, "doc_id", **o).collect()}
    assert rows() == {(1, 1), (2, 1), (7, 1), (4, 4), (5, 4)}
    assert rows(fold_case=True) == rows() | {(3, 1)}


def test_null_texts_are_no_copies(spark):
    frame = spark.createDataFrame([(1, None), (2, None), (3, "a"), (4, "a")], "doc_id bigint, text string")
    for by in (corpus.exact_key(F.col("text")), corpus.letters_key(F.col("text"))):
        assert {(r.doc_id, r.n) for r in corpus.dedup(frame, "doc_id", by).collect()} == {(1, 1), (2, 1), (3, 2)}
    assert {r.doc_id for r in corpus.duplicate_groups(frame, "doc_id").collect()} == {3, 4}


def test_long_sentences_and_joined_pieces(spark):
    long = "A " + "abcd efgh " * 10_000 + "end."
    given = spark.createDataFrame([(1, 0, long), (2, 0, "1 2 3 4 5."), (3, 0, "no capital here.")], "doc_id bigint, line_no int, line string")
    assert [r.doc_id for r in corpus.complete_sentences(corpus.sentences(given, "doc_id")).collect()] == [1]
    pieces = F.array(*[F.lit(x) for x in ("See No.", "5 of J.", "Smith.", "then go.", "New one.")])
    got = spark.range(1).select(corpus.merge_pieces(pieces, F.array(F.lit("No"))).alias("p")).first().p
    assert got == ["See No. 5 of J. Smith. then go.", "New one."]


def test_places_are_dense_in_every_group(spark):
    rows = [(i % 3, (i * 7919) % 1000) for i in range(300)]
    got = numbered(spark.createDataFrame(rows, "g int, v int").repartition(7), ["v"], "k", ["g"]).collect()
    for g in range(3):
        own = sorted((r.k, r.v) for r in got if r.g == g)
        assert [k for k, _ in own] == list(range(len(own))) and [v for _, v in own] == sorted(v for h, v in rows if h == g)


def test_experts_close_pages_and_sites(spark):
    pages = spark.createDataFrame([(1, "http://a/1"), (2, "http://a/2"), (3, "http://b/3")], "page_id bigint, url string")
    log = [
        (1, "2024-01-01 00:00:00", 7, 1, 1, "vote", None, None), (2, "2024-01-01 01:00:00", 7, 1, -1, "vote", None, None), (3, "2024-01-01 02:00:00", 10, 1, 0, "verify", None, "site"),
        (4, "2024-01-01 03:00:00", 8, 2, -1, "vote", None, None), (5, "2024-01-01 04:00:00", 10, 2, 0, "change", "fr", "page"),
        *[(6 + u, "2024-01-01 05:00:00", 20 + u, 3, -1, "vote", None, None) for u in range(3)],
    ]
    votes = spark.createDataFrame(log, "event_id int, at string, user_id int, page_id bigint, vote int, kind string, lang string, scope string").withColumn("ts", F.col("at").cast("timestamp"))
    board = {r.page_id: (r.net, r.n, r.status) for r in curation.board(pages, votes).collect()}
    assert board == {1: (-1, 1, "verified"), 2: (0, 0, "verified"), 3: (-3, 3, "rejected")}
    published = spark.createDataFrame([(1, "de"), (2, "es"), (3, "de")], "page_id bigint, lang string")
    history = curation.language_history(curation.actions(votes, pages), published)
    assert {(r.page_id, r.lang, r.changes) for r in curation.current_language(history).collect()} == {(1, "de", 0), (2, "fr", 1), (3, "de", 0)}


def test_crawl_policies(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (4, 5), (1, 6), (6, 7), (7, 1)], "src_id bigint, dst_id bigint")
    seeds, hits = spark.createDataFrame([(1,)], "page_id bigint"), spark.createDataFrame([(1,), (6,), (5,)], "page_id bigint")
    depth = {r.page_id: r.depth for r in crawl.breadth_first(edges, seeds).collect()}
    assert depth == {1: 0, 2: 1, 6: 1, 3: 2, 7: 2, 4: 3, 5: 4}
    strict = crawl.crawl(edges, seeds, hits, 9, 10, expand="relevant").collect()
    none = crawl.crawl(edges, seeds, hits, 9, 10, order="breadth", tolerance=0).collect()
    assert {r.page_id for r in strict} == {r.page_id for r in none} == {1, 2, 6, 7}
    assert {r.page_id for r in crawl.crawl(edges, seeds, hits, 9, 10, order="breadth", tolerance=3).collect()} == set(depth)


def _crawled(out, seeds, hits, budget, by_depth=False, strict=False, tolerance=None, site=None, per_host=None):
    waiting, log, number = {p: (0, 0, 0) for p in seeds}, {}, 0
    while waiting:
        number += 1
        taken, of_host = [], Counter()
        for page in sorted(waiting, key=lambda p: (0 if by_depth else waiting[p][0], waiting[p][1], hashlib.md5(str(p).encode()).hexdigest(), p)):
            of_host[site and site[page]] += 1
            if len(taken) < budget and (per_host is None or of_host[site[page]] <= per_host):
                taken.append(page)
        for page in taken:
            first, depth, misses = waiting.pop(page)
            log[page] = (number, depth, first, 0 if page in hits else misses + 1, page in hits)
        for page in taken:
            _, depth, _, misses, hit = log[page]
            if (strict and not hit) or (tolerance is not None and misses > tolerance):
                continue
            for x in out[page] - log.keys():
                waiting[x] = tuple(map(min, waiting.get(x, (9, 10**9, 10**9)), (1 - hit, depth + 1, misses)))
    return log


def test_registered_crawls_reach_all_that_brute_force_reaches(spark):
    sf = SF
    p = page_table(spark, sf)
    out = defaultdict(set)
    for r in crawl.derived_graph(p).collect():
        out[r.src_id].add(r.dst_id)
    seeds, hits = {r.page_id for r in crawl.choose_seeds(p).collect()}, {r.page_id for r in web.relevant_by_gate(spark, sf).collect()}
    site = {r.page_id: r.url.split("://")[1].split("/")[0].lower() for r in p.collect()}
    cases = {"crawl_focused_per_host": {"site": site, "per_host": 5}, "crawl_tolerance": {"by_depth": True, "tolerance": 1}}
    for name, options in cases.items():
        got = {r.page_id: (r.round, r.depth, r.precedence, r.misses, r.relevant) for r in catalog.QUERIES[name](spark, sf).collect()}
        assert got == _crawled(out, seeds, hits, 20, **options), name
    chain = spark.createDataFrame([(i, i + 1) for i in range(25)], "src_id bigint, dst_id bigint")
    assert crawl.breadth_first(chain, spark.createDataFrame([(0,)], "page_id bigint")).count() == 21


def _one_file(rows, folder, table):
    """A folder of the small tables, with ``rows`` in place of one."""
    import pyarrow.parquet as pq

    for x in os.listdir(SF):
        if x != f"{table}.parquet":
            os.symlink(f"{SF}/{x}", folder / x)
    pq.write_table(rows.toArrow(), folder / f"{table}.parquet")


def test_crawls_longer_than_their_sql_stop_with_it_and_whole_ones_go_on(spark, tmp_path):
    one = page_table(spark, SF).crossJoin(spark.range(3)).selectExpr("page_id + id * 1000 AS page_id", "regexp_replace(url, '://[^/]*/', '://one.example.org/') AS url", "html")
    _one_file(one, tmp_path, "pages")
    assert compare(spark, str(tmp_path), "crawl_focused_per_host") is None  # five pages of one host a round
    rounds = Counter(r.round for r in catalog.QUERIES["crawl_focused_per_host_whole"](spark, str(tmp_path)).collect())
    assert max(rounds) > web.ROUNDS and max(rounds.values()) == 5


def test_neighbours_multiply_floats_as_sql_does(spark, tmp_path):
    rows = [(20 * i, [(i * 20 + k) / 1000 for k in range(20)], 0) for i in range(50)]
    _one_file(spark.createDataFrame(rows, "vec_id bigint, embedding array<float>, label int"), tmp_path, "embeddings")  # 0.017 is 17 thousandths only as a float
    assert compare(spark, str(tmp_path), "o72_neighbours") is None


def test_scans_are_pruned(spark):
    plan = catalog.QUERIES["base_url_code"](spark, SF)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<page_id:bigint,url:string>" in plan


def test_bucketed_join_has_no_exchange(spark):
    plan = catalog.QUERIES["o06_buckets"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert "SortMergeJoin" in plan and "Exchange" not in plan.split("SortMergeJoin")[1]


def test_identification_by_resident_models_is_narrow(spark):
    plan = catalog.QUERIES["identify_docs"](spark, SF)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan


def test_characters_are_cut_in_one_pass_and_scored_without_a_shuffle(spark):
    rows = spark.createDataFrame([(0, "a, B\nc"), (1, "x"), (2, "\U00010400ab"), (3, None), (4, "no" * 150_000)], "doc_id bigint, text string")
    made = identify.char_grams(F.col("text"), 2)
    got = {r[0]: r[1] for r in rows.filter("doc_id < 4").select("doc_id", made).collect()}
    assert got == {0: ["ab", "bc"], 1: [], 2: ["\U00010428a", "ab"], 3: None}
    costs = spark.createDataFrame([("no", [1, 2, 3, 4]), ("ab", [9, 8, 7, 6])], "feature string, costs array<bigint>")
    models = identify.Models(rows, ("de", "en", "es", "fr"))
    found = identify.by_features(rows, ["doc_id"], made, costs, models)
    assert {r.doc_id: (r.lang, r.units) for r in found.collect()} == {0: ("fr", 2), 2: ("fr", 2), 4: ("de", 299_999)}
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan
    joined = identify.by_features(rows.filter("doc_id < 4"), ["doc_id"], made, costs, identify.Models(rows, models.languages, engine="shuffle"))
    assert set(joined.collect()) == {r for r in found.collect() if r.doc_id < 4}


def test_rank_profiles_are_compared_without_a_shuffle(spark):
    docs = spark.createDataFrame([(0, "Ab ab ba"), (1, "12 !"), (2, None), (3, "z")], "doc_id bigint, text string")
    profiles = spark.createDataFrame([("x", "a", 2), ("x", "b", 1), ("y", "b", 3)], "lang string, feature string, rank int")
    found = identify.by_rank_profile(docs, ["doc_id"], profiles, ("y", "x"), (1,), 3)  # own: " " 6 times, a and b 3 times
    assert {r.doc_id: (r.lang, r.distance) for r in found.collect()} == {0: ("x", 5), 3: ("x", 6)}
    plan = found._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan and "Aggregate" not in plan


def test_sentences_are_labelled_without_a_shuffle(spark):

    sf = "/root/testdata/sf0.001"
    plan = sentence_plans.labelled_sentences(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan and "hashpartitioning" not in plan
    held = sentence_plans.models(spark, sf)
    odd = [(1, "the of and that", ["de", "en"]), (2, "", ["en"]), (3, None, None), (4, "12 34 !", None), (5, "der die und. " * 30 + "the of and " * 30, ["de", "en"]), (6, "the of and", [])]
    units = spark.createDataFrame(odd, "k bigint, text string, may array<string>")
    for allowed in (None, "may"):
        rows = units.filter("k <> 3") if allowed else units
        narrow = langset.unit_sets(rows, ["k"], held, "text", allowed, keep=("text",)).drop("text")
        wide = langset.unit_sets(rows, ["k"], held, "text", allowed)
        assert sorted(map(tuple, narrow.collect())) == sorted(map(tuple, wide.collect()))


def _shuffle_files(spark):
    blocks = spark.sparkContext._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager().getAllBlocks()
    return {str(blocks.apply(i)) for i in range(blocks.size()) if str(blocks.apply(i)).startswith("shuffle_")}


@pytest.mark.parametrize("made", ["shuffled", "written"])
def test_collections_leave_no_shuffle_files(spark, tmp_path, made):
    import time

    rows = spark.range(0, 3000, 1, 4).select((F.col("id") % 3).cast("string").alias("lang"), F.concat(F.lit("Sentence "), (F.col("id") % 1000).cast("string")).alias("sentence"), F.col("id").alias("doc_id"))
    gc_before = _shuffle_files(spark)
    unique = corpus.dedup_sentences(rows, ["doc_id"], "lang").select("lang", "sentence")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        if made == "shuffled":
            got = corpus.shuffled(unique)
            plan = got._jdf.queryExecution().toString()
            assert "SortMergeJoin" not in plan and "token" not in plan  # nothing is moved again, nothing but the answer is stored
        else:
            corpus.write_collections(unique, str(tmp_path / "out"), shards=2)
            got = spark.read.schema("sentence string, lang string").parquet(str(tmp_path / "out"))
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    for _ in range(40):  # files go asynchronously
        if not _shuffle_files(spark) - gc_before:
            break
        time.sleep(0.25)
    assert not _shuffle_files(spark) - gc_before
    want = {(str(i % 3), f"Sentence {i % 1000}") for i in range(3000)}
    found = got.collect()
    assert len(found) == len(want) and {(r.lang, r.sentence) for r in found} == want
    if made == "shuffled":
        for lang in "012":
            own = sorted((r.place, hashlib.md5(f"42|{r.sentence}".encode()).hexdigest()) for r in found if r.lang == lang)
            assert [x[0] for x in own] == list(range(1, len(own) + 1)) and [x[1] for x in own] == sorted(x[1] for x in own)


def test_scored_words_take_little_memory(monkeypatch):
    import tracemalloc

    from langcorpus.operators import resident

    model = object.__new__(resident.Resident)
    model.n, model.penalty, model.memo = 4, 9, {}
    model.costs = np.arange(12).reshape(3, 4)
    model.place = {0: {"w1": 0}, 1: {"w": 1, "7": 2}}
    words = [f"w{i}" for i in range(20_000)]
    want = [model.word(w, (1,)).tolist() for w in words]
    tracemalloc.start()
    found = model.words(words, (1,)).tolist()
    del found[:]
    used = tracemalloc.get_traced_memory()[0]
    tracemalloc.stop()
    assert used < 220 * len(words)
    monkeypatch.setattr(resident, "MOST_MEMO", 100)
    for lo in (0, 50, 0, 19_000):
        part = words[lo : lo + 90] * 2
        assert model.words(part, (1,)).tolist() == [want[i] for i in [*range(lo, lo + 90)] * 2]
        assert len(model.memo[1,][0]) <= 190
    assert model.words([], (1,)).shape == (0, 4)
