"""Each operator against a brute-force version, an exact round trip or held-out accuracy, and its edge cases."""

import hashlib
import itertools
import re
import zipfile
import zlib
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from langcorpus.llm import (
    common,
    edit_counts,
    jaccard_join,
    jpeg_media,
    pattern_packing,
    ppm_language,
    quality_rules,
    queries,
    source_mix,
    token_store,
    url_filter,
    zip_warc,
)
from langcorpus.llm.graph import components
from langcorpus.llm.pieces import PieceEncoder
from langcorpus.llm.shingles import shingle_sets

SF = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = [
    None, "", " ", "\n\n", "a", "Hello  world", " lead", "trail ", "tab\there", "x\r\ny", "It's 's don't I'll", "ÉCOLE Straße œuvre",
    "日本語 text", "🙂 ok", "a" * 5000, "\u00a0nbsp\u2003em", "12 345,6", "foo.\nBar baz!? $$$", "nul\x00byte", "the the the the",
    "one two three four", "ONE two THREE four", "one two three",
]


@pytest.fixture(scope="module")
def odd_docs(spark):
    rows = [(i, t, None if i % 3 == 0 else "en", None if i % 4 == 0 else "s", "clash", 1) for i, t in enumerate(ODD)]
    rows += [(None, "text without id", "en", "s", "clash", 2), (5, "Hello  world", "en", "s", "clash", 3)]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, region string, n bigint")


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="module")
def texts(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}


def test_pieces_equal_whole_text_encoding(texts):
    for path, drops in ((queries.BYTE_BPE, False), (queries.WORD_BPE, True)):
        whole = Tokenizer.from_file(path)
        cached = PieceEncoder(path, drops, keep=50)
        given = [t or "" for t in [*ODD, *texts.values()]]
        for lo in range(0, len(given), 40):  # the small cache turns over
            part = given[lo : lo + 40]
            want = [whole.encode(t, add_special_tokens=False).ids for t in part]
            got = [np.frombuffer(b, cached.dtype).tolist() for b in cached.encode(part)]
            assert got == want


def _stored(rows, texts):
    whole, start = Tokenizer.from_file(queries.BYTE_BPE), 0
    for doc_id, text in texts:
        ids = whole.encode(text or "", add_special_tokens=False).ids + [2]
        crc = zlib.crc32(np.array(ids, "<u4").tobytes())
        assert (doc_id, start, len(ids), crc) in rows
        start += len(ids)


def test_token_store_round_trip(spark, docs, texts):
    got = queries.op1_token_store(spark, SF).collect()
    rows = {(r.doc_id, r.start, r.n_tokens, r.ids_crc32) for r in got}
    assert len(got) == len(texts)
    _stored(rows, sorted(texts.items()))


def test_token_store_edges(spark, odd_docs):
    folder = token_store.write_store(odd_docs, queries.BYTE_BPE, 2)
    got = token_store.read_store(spark, folder).collect()
    assert len(got) == odd_docs.count()
    assert sorted(r.start for r in got) == [0, *itertools.accumulate(r.n_tokens for r in sorted(got, key=lambda r: r.start))][:-1]
    assert min(got, key=lambda r: r.start).doc_id is None
    stored = spark.read.parquet(f"{folder}/sent").filter("kind = 1")
    assert stored.count() == stored.select("ids").distinct().count()
    empty = token_store.write_store(odd_docs.limit(0), queries.BYTE_BPE, 2)
    assert token_store.read_store(spark, empty).count() == 0


def test_chunks_survive_edits_and_damage_is_seen(spark, docs, tmp_path):
    rng = np.random.default_rng(3)
    ids = rng.integers(0, 50_000, 20_000).astype("<u2")

    def chunks(x):
        ends = token_store.cut_points(x)
        assert ends[-1] == len(x)
        return {x[a:b].tobytes() for a, b in zip([0, *ends], ends)}

    edited = np.concatenate([ids[:7000], [1, 2, 3], ids[7001:]]).astype("<u2")
    assert len(chunks(ids) & chunks(edited)) > 0.8 * len(chunks(ids))
    folder = token_store.write_store(docs, queries.BYTE_BPE, 2, f"file://{tmp_path}/store")
    assert token_store.store_meta(spark, folder).asDict() == {"dtype": "<u2", "end_id": 2, "tokenizer": "byte_bpe_50k.json"}
    whole = Tokenizer.from_file(queries.BYTE_BPE)
    for r in token_store.read_ids(spark, folder).join(docs.select("doc_id", "text"), "doc_id").limit(40).collect():
        assert r.ids == whole.encode(r.text or "", add_special_tokens=False).ids + [2]
    sent = spark.read.parquet(f"{folder}/sent")
    bad = sent.withColumn("ids", F.when((F.col("kind") == 1) & (F.col("key") == sent.filter("kind = 1").first().key), F.unhex(F.lit("0000"))).otherwise(F.col("ids")))
    bad.write.partitionBy("kind").parquet(f"{folder}/bad")
    (tmp_path / "store" / "sent").rename(tmp_path / "store" / "good")
    (tmp_path / "store" / "bad").rename(tmp_path / "store" / "sent")
    with pytest.raises(Exception, match="does not match its digest"):
        token_store.read_store(spark, folder).collect()
    with pytest.raises(ValueError, match="Merkle"):
        batch = pa.RecordBatch.from_pydict({"part": [0], "pos": [0], "root": [b"x"], "digests": [b"0" * 16], "lengths": [b"\1\0\0\0"]})
        list(token_store._open_recipes(iter([batch])))


def test_edit_counts_equal_recount(spark, docs, texts):
    encode = Tokenizer.from_file(queries.BYTE_BPE)

    def count(parts):
        return [len(encode.encode(p, add_special_tokens=False).ids) for p in parts]

    rng = np.random.default_rng(5)
    for text in [*[t for t in ODD if t], *list(texts.values())[:25]]:
        tree = edit_counts.CountTree(text, count, size=4)
        assert tree.total == count([text])[0]
        for _ in range(6):
            pos, removed = int(rng.integers(0, len(text) + 1)), int(rng.integers(0, 12))
            put = ["", " ", "word", "\n", " a b", "'s"][int(rng.integers(0, 6))]
            text = text[:pos] + put + text[pos + removed :]
            tree.edit(pos, removed, put)
            assert tree.text() == text and tree.total == count([text])[0]
            if tree.leaves:
                assert tree.prefix_tokens(len(tree.leaves) - 1) + tree.tokens[-1] == tree.total
    got = queries.op2_edit_counts(spark, SF)
    assert got.count() == len(texts)
    some = got.join(docs.select("doc_id", "text", edit_counts.made_edits().alias("e")), "doc_id").limit(30).collect()
    for r in some:
        text = r.text
        for e in r.e:
            pos = min(e.pos, len(text))
            text = text[:pos] + e.put + text[pos + e.removed :]
        assert (r.n_tokens, r.n_tokens_after, r.n_chars_after) == (count([r.text])[0], count([text])[0] if text else 0, len(text))


def test_edit_counts_edges(spark, odd_docs):
    log = spark.createDataFrame([(5, 1, 0, 3, "new "), (99, 1, 0, 0, "x")], "doc_id bigint, seq int, pos bigint, removed bigint, put string")
    got = edit_counts.count_edits(odd_docs, queries.BYTE_BPE, log)
    assert got.count() == odd_docs.count()
    assert got.filter("doc_id = 0").first().n_tokens == 0
    assert edit_counts.count_edits(odd_docs.limit(0), queries.BYTE_BPE).count() == 0


def _shingles(text, n):
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    w = WORD.findall((text or "").translate(low))
    return {tuple(w[i : i + n]) for i in range(len(w) - n + 1)} or ({tuple(w)} if w else set())


def _linked(texts, n, num, den):
    sets = {i: _shingles(t, n) for i, t in texts.items()}
    links = set()
    for a, b in itertools.combinations(sorted(sets), 2):
        x, y = sets[a], sets[b]
        common = len(x & y)
        if common and den * common >= num * len(x | y):
            links.add((a, b))
    group = {i: i for i in sets}
    for a, b in sorted(links):
        old, new = max(group[a], group[b]), min(group[a], group[b])
        group = {k: new if v == old else v for k, v in group.items()}
    return sets, links, group


def _families(seed, n_groups=12, copies=14):
    """Copies at all distances around the threshold, and a passage that many of them share."""
    rng = np.random.default_rng(seed)
    words = [f"w{i}" for i in range(4000)]
    shared = rng.choice(words, 40).tolist()
    out = {}
    for _ in range(n_groups):
        base = rng.choice(words, int(rng.integers(4, 150))).tolist()
        for _ in range(copies):
            w = list(base)
            for _ in range(int(rng.integers(0, 1 + len(w) // 12))):
                w[int(rng.integers(0, len(w)))] = str(rng.choice(words))
            out[len(out)] = " ".join(w + (shared if rng.random() < 0.3 else []))
    return out


@pytest.mark.parametrize(("n", "num", "leaf"), [(4, 85, 1024), (5, 80, 8), (4, 85, 3)])
def test_jaccard_components_equal_brute_force(spark, n, num, leaf):
    texts = _families(n + leaf)
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    sets, links, group = _linked(texts, n, num, 100)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in jaccard_join.join_components(docs, n, num, 100, leaf_docs=leaf).collect()}
    assert got == {i: (len(sets[i]), group[i]) for i in texts}


def test_jaccard_every_link(spark):
    texts = _families(9, 6, 10)
    docs = spark.createDataFrame(list(texts.items()), "doc_id bigint, text string")
    _, links, _ = _linked(texts, 4, 85, 100)
    rows, found = jaccard_join.self_join(docs, 4, 85, 100, every_link=True, leaf_docs=6)
    lead = {r.doc_id: r.set_id for r in rows.collect()}
    want = {tuple(sorted((lead[a], lead[b]))) for a, b in links if lead[a] != lead[b]}
    assert {tuple(sorted((r.a, r.b))) for r in found.distinct().collect()} == want


def test_jaccard_edges(spark, odd_docs):
    got = jaccard_join.join_components(odd_docs, 4, 85, 100).collect()
    assert len(got) == odd_docs.count()
    by = {r.doc_id: r for r in got}
    assert by[0].n_shingles == 0 and by[0].component_id == 0 and by[2].component_id == 2
    assert by[20].component_id == 20 and by[21].component_id == 20 and by[22].component_id == 22
    assert by[None].component_id in (None, by[None].set_id)
    kept = jaccard_join.keep_one(odd_docs, 4, 85, 100)
    assert kept.columns == odd_docs.columns
    assert {r.doc_id for r in kept.collect()} == {r.doc_id for r in odd_docs.collect()} - {21}
    assert jaccard_join.join_components(odd_docs.limit(0)).count() == 0
    named = odd_docs.limit(3).selectExpr("doc_id", "text", "lang", "map('k', n) as `a.map`", "lang as `x.y`")
    for keep in (jaccard_join.keep_one, ppm_language.keep):  # columns of any type and name
        assert keep(named).columns == named.columns and keep(named).count() <= 3


def test_linked_sets_share_a_cell():
    rng = np.random.default_rng(2)
    for size in [1, 2, 3, 5, 6, 7, 8, 12, 20, 40, 90, 300, 900]:
        for _ in range(30):
            a = np.unique(rng.integers(0, 2**63, size).astype(np.uint64))
            drop = int(rng.integers(0, len(a) // 8 + 1))
            b = np.unique(np.concatenate([a[drop:], rng.integers(0, 2**63, int(rng.integers(0, len(a) // 8 + 1))).astype(np.uint64)]))
            common = len(np.intersect1d(a, b))
            if 100 * common >= 85 * (len(a) + len(b) - common) and common:
                assert np.intersect1d(jaccard_join.cells(a, 85, 100), jaccard_join.cells(b, 85, 100)).size


def test_shingles_equal_brute_force(texts):
    given = [*ODD, *texts.values()]
    for n in (1, 4, 5):
        sets = shingle_sets(pa.array(given, pa.string()), n, most_bytes=10_000)
        names: dict = {}
        for t, s in zip(given, sets, strict=True):
            want = _shingles(t, n)
            assert len(s) == len(want)
            for x in s.tolist():
                names.setdefault(x, set()).add(1)
        assert len(names) == len(set().union(*[_shingles(t, n) for t in given]))


def test_components(spark):
    rng = np.random.default_rng(1)
    edges = [(int(a), int(b)) for a, b in rng.integers(0, 400, (260, 2))] + [(500 + i, 501 + i) for i in range(60)] + [(7, 7)]
    group: dict = {}
    for a, b in edges:
        x, y = group.setdefault(a, a), group.setdefault(b, b)
        group = {k: min(x, y) if v in (x, y) else v for k, v in group.items()}
    got = {r.node: r.component for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    alone = {a for a, b in edges if a == b} - {x for a, b in edges if a != b for x in (a, b)}
    assert got == {k: v for k, v in group.items() if k not in alone}


@pytest.mark.parametrize("zip64", [False, True])
def test_warc_packages(spark, tmp_path, zip64):
    rows = [(1, "http://a/1", "x" * 200), (2, "http://a/2", "x" * 200), (3, None, "short"), (4, "u\r\nv", "short"), (5, "http://e", None), (6, "", "é" * 60),
            (7, "http://a/7", "x" * 200), (7, "http://a/7", "x" * 200), (0, "http://z", "é" * 60), (None, "n", "x" * 200)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").selectExpr("*", "1 as digest")
    manifest = zip_warc.write_packages(pages, f"file://{tmp_path}/p", roll=500, zip64=zip64)
    got = zip_warc.read_packages(manifest)
    want = Counter()
    for page_id, _, html in rows:
        raw = (html or "").encode()
        lead = min(p for p, _, h in rows if (h or "").encode() == raw and p is not None)
        revisit = len(raw) >= 100 and page_id != lead
        want[(page_id, len(raw), hashlib.sha256(raw).hexdigest(), "revisit" if revisit else "response", lead if revisit else None)] += 1
    assert Counter(tuple(r) for r in got.collect()) == want
    assert zip_warc.check_revisits(got).count() == 0
    files = list((tmp_path / "p").glob("*.wacz"))
    assert files
    for f in files:  # another reader agrees
        with zipfile.ZipFile(f) as z:
            assert z.testzip() is None and z.namelist() == [zip_warc.DATA, zip_warc.INDEX]
    assert zip_warc.list_packages(spark, f"file://{tmp_path}/p").count() == len(files)
    assert zip_warc.read_packages(zip_warc.write_packages(pages.limit(0))).count() == 0


def test_warc_revisit_without_its_response_raises(spark, tmp_path):
    rows = [(1, "a", "x" * 200), (2, "b", "x" * 200), (3, "c", "y" * 200), (3, "c", "z" * 200), (4, "d", "z" * 200)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").coalesce(1)
    manifest = zip_warc.write_packages(pages, f"file://{tmp_path}/p", roll=1)  # a package per record
    assert zip_warc.read_packages(manifest).count() == 5  # page 3 has two payloads, one of them referred to
    lost = 0
    for m in manifest.collect():
        try:
            zip_warc.read_packages(manifest.filter(f"package <> '{m.package}'"))
        except ValueError as e:
            assert "no such response" in str(e)
            lost += 1
    assert lost == 2


def test_warc_of_given_pages(spark):
    pages = {r.page_id: r.html for r in spark.read.parquet(f"{SF}/pages.parquet").collect()}
    got = queries.op4_zip_warc(spark, SF).collect()
    assert {r.page_id: (r.payload_bytes, r.payload_digest) for r in got} == {
        k: (len(v.encode()), hashlib.sha256(v.encode()).hexdigest()) for k, v in pages.items()
    }


def test_ppm_code_lengths_and_accuracy(spark, docs):
    model = ppm_language.train({"a": ["aa ab"], "b": ["ba"]}, order=1)
    # after a blank, "a": 2 words of a begin with it (one kind): 2 / 3; in b only "b" does: escape 1 / 2, then order 0
    # " "/"a"/"b" of the spelled words: a has a 3, b 1, blank 2 (6, 3 kinds); b has b 1, a 1, blank 1 (3, 3 kinds)
    cost = ppm_language.word_cost(model, "a")
    a = -np.log2(2 / 3) - np.log2(1 / (3 + 3))  # then blank after "a": counts a 1, b 1, blank 1
    b = -np.log2(1 / 2) - np.log2(1 / (3 + 3)) - np.log2(1 / 2)  # blank after "a": count 1, one kind
    assert np.allclose(cost, [a, b])
    got = queries.op5_ppm_language(spark, SF).join(docs.select("doc_id", "lang"), "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert len(got) == docs.count() and held
    assert all((zlib.crc32(str(r.doc_id).encode()) % 4 == 2) == r.held_out for r in got)
    assert sum(r.lang == r.lang_pred for r in held) >= 0.97 * len(held)
    assert all(0 <= r.score <= 1 for r in got)


def test_ppm_edges(spark, odd_docs):
    got = ppm_language.identify(odd_docs).collect()
    assert len(got) == odd_docs.count()
    by = {r.doc_id: r for r in got}
    assert by[0].lang_pred == by[2].lang_pred == by[16].lang_pred == "und" and by[4].lang_pred == "en"
    assert ppm_language.keep(odd_docs).columns == odd_docs.columns
    assert ppm_language.identify(odd_docs.limit(0)).count() == 0
    unlabelled = odd_docs.selectExpr("doc_id", "text", "cast(null as string) as lang")
    assert {r.lang_pred for r in ppm_language.identify(unlabelled).collect()} == {"und"}


def _base(text):
    w = WORD.findall(text or "")
    c = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    covered = {j for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
    lines = [x for x in (text or "").split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(covered)


def test_quality_rules_equal_brute_force(spark, docs, odd_docs, texts):
    for frame, given in ((docs, list(texts.items())), (odd_docs, [(r.doc_id, r.text) for r in odd_docs.collect()])):
        got = Counter((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in quality_rules.judge(frame).collect())
        want = Counter((i, *b, b[0] < 50 or 100 * b[4] > 50 * b[0]) for i, t in given for b in [_base(t)])
        assert got == want
    assert quality_rules.keep(odd_docs).columns == odd_docs.columns and quality_rules.keep(odd_docs).count() == 0
    assert quality_rules.judge(odd_docs.limit(0)).count() == 0
    kept = {r.doc_id for r in quality_rules.keep(docs).collect()}
    assert kept == {r.doc_id for r in quality_rules.judge(docs).filter("kept").collect()}
    plan = quality_rules.judge(docs)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Exchange" not in plan


def test_quality_keeps_labelled_good(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    got = quality_rules.judge(docs).filter("not base_failed").join(labels, "doc_id").groupBy("quality").agg({"*": "count", "kept": "max"})
    judged = quality_rules.judge(docs).filter("not base_failed").join(labels, "doc_id").collect()
    assert got.count() == 2
    assert all(r.kept for r in judged if r.quality == 1)
    assert sum(not r.kept for r in judged if r.quality == 0) > 0.7 * sum(r.quality == 0 for r in judged)


def test_quality_keeps_long_clean_texts(spark):
    clean = "the w{0}a of w{0}b and w{0}c is in w{0}d to w{0}e\n"  # 11 words a line, no line twice
    text = "".join(clean.format(i) for i in range(9_100))
    given = spark.createDataFrame([(1, text), (2, clean.format(0))], "doc_id bigint, text string")
    got = {r.doc_id: (r.n_words, r.kept) for r in quality_rules.judge(given).collect()}
    assert got == {1: (100_100, True), 2: (11, False)}


def _packed(rows, texts, size=4096):
    whole = Tokenizer.from_file(queries.WORD_BPE)
    pieces = defaultdict(list)
    for r in rows:
        pieces[r.doc_id].append(r)
    for doc_id, text in texts.items():
        ids = whole.encode(text or "", add_special_tokens=False).ids + [1]
        own = sorted(pieces[doc_id], key=lambda r: r.piece)
        assert [r.piece for r in own] == list(range(len(own)))
        assert [r.start for r in own] == list(range(0, len(ids), size))
        for r in own:
            part = np.array(ids[r.start : r.start + r.length], "<u4").tobytes()
            assert r.length == min(size, len(ids) - r.start) and zlib.crc32(part) == r.ids_crc32
    by_sequence = defaultdict(list)
    for r in rows:
        by_sequence[r.sequence_id].append((r.offset, r.length))
    for parts in by_sequence.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= size
    return len(by_sequence)


def test_packing(spark, texts):
    rows = queries.op7_pattern_packing(spark, SF).collect()
    n = _packed(rows, texts)
    assert n <= -(-sum(r.length for r in rows) // 4096) + 1


def test_packing_edges(spark, odd_docs):
    small = odd_docs.filter("doc_id is not null").dropDuplicates(["doc_id"])
    pieces = pattern_packing.cut_documents(small, queries.WORD_BPE, size=64)
    assert _packed(pattern_packing.pack(pieces, 64).collect(), {r.doc_id: r.text for r in small.collect()}, 64)
    again = pattern_packing.cut_documents(odd_docs.union(odd_docs), queries.WORD_BPE)
    rows = pattern_packing.pack(again).collect()
    assert len(rows) >= 2 * odd_docs.count() and len({(r.sequence_id, r.offset) for r in rows}) == len(rows)
    assert pattern_packing.pack(pattern_packing.cut_documents(odd_docs.limit(0), queries.WORD_BPE)).count() == 0


def test_packing_plan_is_whole_and_near_the_bound():
    rng = np.random.default_rng(4)
    for n in (1, 7, 300, 20_000):
        lengths = np.minimum(4096, np.maximum(1, np.exp(rng.normal(6.4, 1, n)).astype(int)))
        histogram = Counter(lengths.tolist())
        planned = pattern_packing.plan(dict(histogram))
        back: Counter = Counter()
        for pattern, repeats in planned:
            assert sum(pattern) <= 4096 and repeats > 0
            for x in pattern:
                back[x] += repeats
        assert back == histogram
        assert sum(r for _, r in planned) <= max(-(-int(lengths.sum()) // 4096) * 1.02 + 1, 1)
    a = np.array([[1.0, 0, 1], [0, 1, 1]])
    assert np.allclose(a @ pattern_packing.non_negative_least_squares(a, np.array([3.0, 2.0])), [3, 2])


def test_patterns_place_most_of_what_four_pieces_can_fill(monkeypatch):
    rng, rest, best_fit = np.random.default_rng(5), [], pattern_packing.best_fit
    monkeypatch.setattr(pattern_packing, "best_fit", lambda h, size: rest.append(sum(h.values())) or best_fit(h, size))
    for n in (2_000, 20_000):
        lengths = np.minimum(4095, np.maximum(1, np.exp(rng.normal(6.9, 0.8, n)).astype(int)))
        planned = pattern_packing.plan(dict(Counter(lengths.tolist())))
        assert rest[-1] < 0.35 * n
        assert sum(r for _, r in planned) <= -(-int(lengths.sum()) // 4096) * 1.01 + 1
    assert pattern_packing.plan({2048: 7, 1000: 2, 48: 2})  # few pieces: the fit may round to nothing
    stock = {96: [100, 90], 32: [30]}
    assert pattern_packing.fullest((96, 96), stock, {100: 1, 90: 1, 30: 1}, 200) == (100, 90)  # one piece of 100, not two
    assert pattern_packing.fullest((96, 32), stock, {100: 1, 90: 1, 30: 1}, 125) == (90, 30)
    assert pattern_packing.fullest((96, 32), stock, {100: 1, 90: 1, 30: 1}, 110) is None


def test_jpeg_round_trip_and_other_images(spark, docs, odd_docs, texts):
    for frame in (docs, odd_docs):
        given = {r.doc_id: (r.text or "").encode() for r in frame.collect()}
        for r in jpeg_media.media_features(jpeg_media.to_media(frame)).collect():
            raw = given[r.doc_id]
            padded = raw + bytes(-len(raw) % 64 or (0 if raw else 64))
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256) == (len(raw), len(padded), hashlib.sha256(padded).hexdigest())
            assert r.tail_crc32 == zlib.crc32(padded[-64:])
    assert jpeg_media.to_media(odd_docs.limit(0)).count() == 0
    big = np.random.default_rng(0).integers(0, 256, 64 * 8300, dtype=np.uint8).tobytes()  # taller than the format allows
    assert jpeg_media.thumbnails([jpeg_media.store(big)])[0][2].tobytes() == big
    with pytest.raises(ValueError):
        jpeg_media.parse(b"\xff\xd8\xff\xc2\x00\x0b\x08\x00\x08\x00\x08\x01\x01\x11\x00")


def test_jpeg_with_ac_terms_and_two_components():
    """A hand-coded 16x8 image: AC terms to skip, chroma to ignore, no restart markers."""
    dc = jpeg_media.canonical(jpeg_media.DC_LENGTHS, jpeg_media.DC_SYMBOLS)
    ac_lengths, ac_symbols = (1, 1, 1) + (0,) * 13, (0x00, 0x01, 0xF0)
    ac = jpeg_media.canonical(ac_lengths, ac_symbols)
    bits = ""

    def put(code):
        nonlocal bits
        bits += format(code[0], f"0{code[1]}b")

    def block(diff, acs):
        nonlocal bits
        n = abs(diff).bit_length()
        put(dc[n])
        bits += format(diff if diff > 0 else diff + (1 << n) - 1, f"0{n}b") if n else ""
        for symbol in acs:
            put(ac[symbol])
            bits += "1" * (symbol & 15)
        put(ac[0])

    for luma in (20, -7):
        block(luma, [0x01, 0xF0, 0x01])
        block(3, [])
    bits += "1" * (-len(bits) % 8)
    coded = bytes(int(bits[i : i + 8], 2) for i in range(0, len(bits), 8)).replace(b"\xff", b"\xff\x00")
    seg = jpeg_media._segment
    image = b"".join([
        b"\xff\xd8", seg(0xDB, bytes([0] + [16] * 64)), seg(0xC0, bytes([8, 0, 8, 0, 16, 2, 1, 0x11, 0, 2, 0x11, 0])),
        seg(0xC4, bytes([0, *jpeg_media.DC_LENGTHS, *jpeg_media.DC_SYMBOLS])), seg(0xC4, bytes([0x10, *ac_lengths, *ac_symbols])),
        seg(0xDA, bytes([2, 1, 0, 2, 0, 0, 63, 0])), coded, b"\xff\xd9",
    ])
    width, height, thumb = jpeg_media.thumbnails([image])[0]
    assert (width, height, thumb.tolist()) == (16, 8, [[128 + 40, 128 + 26]])


def _judged(url):
    host = path = ""
    if url is not None and "://" in url:
        host, path = re.fullmatch(r"(?s)([^/?#]*)([^?#]*).*", url.split("://", 1)[1]).groups()
        host = host.translate(str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)}))
    fits = [(h, p, v) for h, p, v in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    if fits:
        h, p, v = max(fits, key=lambda x: (len(x[0] + x[1]), len(x[0])))
        return host, path, h + p, ("block", "allow")[v]
    spam = any(host == h or host.endswith("." + h) for h in queries.BLOCKED_HOSTS)
    return host, path, None, "block" if spam else "allow"


def test_url_filter_equals_brute_force(spark):
    urls = [None, "", "example.net/en/", "http://", "http://NET/", "http://net", "http://a.net?x", "http://xnet/", "HTTP://WWW.Example.NET/en/x?q#f",
            "http://example.net/en", "http://example.com/de/", "http://a.b.example.com/de/1", "http://a.org/fr/", "http://org/fr", "x://y://net/",
            "http://m.ads-track.example.com", "http://net:80/", "http://é.net/é", "http://u@net/", "http://.net/", "http://example.com./de/"]
    rows = [(i, u, "x") for i, u in enumerate(urls)] + [(None, "http://a.net/", "x"), (4, "http://NET/", "x")]
    given = spark.createDataFrame(rows, "page_id bigint, url string, host string")
    got = Counter(tuple(r) for r in url_filter.judge(given, hosts=queries.BLOCKED_HOSTS).collect())
    assert got == Counter((i, *_judged(u)) for i, u, _ in rows)
    pages = spark.read.parquet(f"{SF}/pages.parquet")
    want = {(r.page_id, *_judged(r.url)) for r in pages.collect()}
    assert {tuple(r) for r in queries.op9_url_filter(spark, SF).collect()} == want
    assert url_filter.judge(given.limit(0)).count() == 0
    assert url_filter.judge(given, []).filter("rule is not null or verdict <> 'allow'").count() == 0


def test_url_digest_collisions_are_confirmed(spark, monkeypatch):
    monkeypatch.setattr(url_filter.xxhash, "xxh64_intdigest", lambda b: len(b))
    listed = url_filter.DigestList(url_filter.write_list(spark, [("aa", "/", 0), ("bb", "/", 1)]))
    assert listed.find(["cc/", "bb/", "aa/", "a/"]).tolist()[0] == -1
    found = listed.find(["bb/", "aa/"])
    assert [listed.string(i) for i in found.tolist()] == [b"bb/", b"aa/"]


def test_url_lists_of_over_a_million_rules_decide(spark):
    many = [(f"h{i}.example.org", "/", url_filter.BLOCK) for i in range(1_000_001)]
    rules = url_filter.DigestList(url_filter.write_list(spark, [*many, ("h7.example.org", "/ok/", url_filter.ALLOW)]))
    hosts = url_filter.DigestList(url_filter.write_list(spark, [(h, "", url_filter.BLOCK) for h, _, _ in many]))
    urls = ["http://www.h1000000.example.org/x", "http://h7.example.org/ok/1", "http://other.example.org/", None]
    _, _, rule, verdict = url_filter.judge_urls(rules, urls)
    assert rule == ["h1000000.example.org/", "h7.example.org/ok/", None, None]
    assert verdict == ["block", "allow", "allow", "allow"]
    few = url_filter.DigestList(url_filter.write_list(spark, [("net", "/", url_filter.BLOCK)]))
    assert url_filter.judge_urls(few, urls, hosts)[3] == ["block", "block", "allow", "allow"]


def _targets(size, most=3):
    order = sorted([s for s in size if s is not None]) + ([None] if None in size else [])
    weight = {s: i % 3 + 1 for i, s in enumerate(order)}
    free, left, out = set(order), sum(size.values()), {}
    while free:
        total = sum(weight[s] for s in free)
        out.update({s: left * weight[s] / total for s in free})
        over = [s for s in free if out[s] > most * size[s] + 1e-9]
        if not over:
            break
        for s in over:
            out[s] = most * size[s]
            left -= out[s]
            free.discard(s)
    return out


def test_mix_targets_and_takings(spark, docs):
    rows = source_mix.mix(docs, shard_docs=16).collect()
    size = Counter()
    for r in rows:
        size[r.source] += r.size
    want, taken = _targets(size), Counter()
    for r in rows:
        assert r.source_size == size[r.source] and abs(r.target - want[r.source]) < 1e-6 and 0 <= r.taken <= 3 * r.size
        taken[r.source] += r.taken
    for s in size:
        assert abs(taken[s] - want[s]) <= 0.03 * want[s] + 200
    again = {(r.doc_id, r.taken) for r in source_mix.mix(docs.repartition(7), shard_docs=16).collect()}
    assert again == {(r.doc_id, r.taken) for r in rows}
    plan = source_mix.mix(docs)._jdf.queryExecution().toString()
    assert "Python" not in plan


def test_mix_edges(spark, odd_docs):
    rows = source_mix.mix(odd_docs).collect()
    assert len(rows) == odd_docs.count() and all(r.taken <= 3 * r.size for r in rows)
    assert {r.source for r in rows} == {None, "s"}
    assert source_mix.mixed(odd_docs).columns == odd_docs.columns
    assert source_mix.mix(odd_docs.limit(0)).count() == 0
    assert all(r.target == 0 and r.taken == 0 for r in source_mix.mix(odd_docs.filter("text is null or text = ''")).collect())
    capped = spark.createDataFrame([(i, "w " * n, s) for i, (s, n) in enumerate([("a", 1000), ("b", 10), ("c", 10)])], "doc_id bigint, text string, source string")
    assert {r.source: round(r.target, 6) for r in source_mix.mix(capped).collect()} == {"a": 960.0, "b": 30.0, "c": 30.0}


@pytest.mark.parametrize("seats", [0, 1, 7, 100, 12_345])
def test_apportionment_equals_highest_quotients(spark, seats):
    import heapq

    weights = [3.0, 0.0, 17.5, 17.5, 250.0, 1.0, 88.0, 0.2]
    frame = spark.createDataFrame(list(enumerate(weights)), "party int, w double").withColumn("seats", F.lit(seats))
    got = {r.party: r.quota for r in source_mix.apportion(frame, [], [F.col("party")], "w", "seats").collect()}
    want, queue = Counter(), [(-w, p) for p, w in enumerate(weights) if w]
    heapq.heapify(queue)
    for _ in range(seats):
        _, p = heapq.heappop(queue)
        want[p] += 1
        heapq.heappush(queue, (-weights[p] / (2 * want[p] + 1), p))
    assert got == {p: want[p] for p in range(len(weights))}


def test_pipeline_stages(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = [n for n, _ in corpus_pipeline.STAGES]
    assert len(names) == 5
    given = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, given, SF)
        assert out.columns == docs.columns, name
        before, after = given.collect(), out.collect()
        assert {r.doc_id for r in after} <= {r.doc_id for r in before}
        if name == "n-gram Jaccard join":
            _, _, group = _linked({r.doc_id: r.text for r in before}, 5, 80, 100)
            assert sorted(r.doc_id for r in after) == sorted(set(group.values()))
        given = spark.createDataFrame(after, docs.schema)
    rows = corpus_pipeline.run(spark, SF).collect()
    mixed = Counter(r.doc_id for r in given.collect())
    assert Counter(r.doc_id for r in rows if r.piece == 0) == mixed


@pytest.mark.parametrize("name", ["op4_zip_warc", "op6_quality_rules", "op9_url_filter", "op10_source_mix"])
def test_query_equals_its_sql(spark, name):
    from ..compare import compare

    assert compare(spark, SF, name) is None


def test_text_slices_are_bounded():
    texts = pa.array(["x" * 10, None, "y" * 100, "", "z" * 30, "w"])
    found = list(common.text_slices(texts, 2, 40))
    assert found[0][0] == 0 and found[-1][1] == 6 and all(a[1] == b[0] for a, b in zip(found, found[1:]))
    assert all(hi - lo == 1 or (hi - lo <= 2 and sum(len(t or "") for t in texts.slice(lo, hi - lo).to_pylist()) <= 40) for lo, hi in found)
    assert list(common.text_slices(texts.slice(0, 0))) == []


def test_jaccard_names_of_one_text_do_not_travel(tmp_path):
    import pyarrow.parquet as pq

    rng = np.random.default_rng(3)
    texts = [" ".join(f"w{i}" for i in rng.integers(0, 10**6, 60)) for _ in range(40)]
    texts += [texts[i] + " one more word here" for i in range(3)]
    batch = pa.RecordBatch.from_arrays([pa.array(range(len(texts)), pa.int64()), pa.array(texts)], ["doc_id", "text"])
    bits, map_bits = 6, 20
    # two tasks that count for themselves
    rows = [r for part in (batch.slice(0, 20), batch.slice(20)) for b in jaccard_join._count(4, bits, 500)(iter([part.select(["text"])])) for r in b.to_pylist()]
    rows.sort(key=lambda r: r["bucket"])
    packed = pa.Table.from_batches(jaccard_join._frequent(bits, map_bits)(iter([pa.RecordBatch.from_pylist(rows, pa.schema([("bucket", pa.int32()), ("once", pa.binary()), ("many", pa.binary())]))])))
    pq.write_table(packed, tmp_path / "part.parquet")
    times = Counter(x for s in jaccard_join.shingle_sets(batch.column(1), 4) for x in (s >> np.uint64(32 - bits)).tolist())
    found = {x: n for r in packed.to_pylist() for x, n in zip(r["names"], r["df"], strict=True)}
    assert found == {x: n for x, n in times.items() if n > 1} and len(found) == 3 * 57 + 1
    sent = pa.Table.from_batches(jaccard_join._explode(4, bits, map_bits, str(tmp_path))(iter([batch])))
    names = Counter(sent.column("shingle").to_pylist())
    assert all(names[x] == n for x, n in found.items())
    assert len(names) < len(found) + 0.05 * len(times)


@pytest.mark.parametrize("every_link", [True, False])
def test_jaccard_leaf_looks_at_sets_that_share_rare_shingles(every_link):
    texts = _families(21, 8, 12)
    _, links, group = _linked(texts, 4, 85, 100)
    sets = jaccard_join.shingle_sets(pa.array(list(texts.values())), 4)
    found = {tuple(sorted(x)) for x in jaccard_join.leaf_links(list(texts), sets, 85, 100, every_link)}
    assert found == links if every_link else found <= links
    codes = np.concatenate([np.arange(5), np.arange(5, 9), np.arange(5)])  # two equal sets and one apart
    listed, lists, at = jaccard_join._shared_rare(codes, np.array([0, 5, 9]), np.array([5, 4, 5]), 9, 85, 100)
    assert listed[1] == [] and listed[0] == listed[2] and [lists[at[c] : at[c + 1]].tolist() for c in listed[0]] == [[0, 2]]


def test_piece_encoder_keeps_no_long_words():
    from langcorpus import _tokenizer_assets

    enc = PieceEncoder(_tokenizer_assets.path("byte_bpe_50k.json"), keep=2)
    texts = ["a " + "x" * 65 + " then some words", "then other words " + "x" * 65]
    for _ in range(3):
        want = [e.ids for e in enc.tokenizer.encode_batch(texts, add_special_tokens=False)]
        assert [np.frombuffer(x, enc.dtype).tolist() for x in enc.encode(texts)] == want
        assert "x" * 65 not in enc.spaced and "x" * 65 not in enc.spaced.before


def test_jaccard_regions_are_sent_in_bounded_batches():
    text = " ".join(f"w{i}" for i in range(12_000))
    n_docs, n_pivots = 20, 10
    rows = [("r", 0, 0, i, text) for i in range(n_pivots)] + [("r", 0, 1, 100 + i, text) for i in range(n_docs)]
    names = ["region", "salt", "kind", "doc_id", "text"]
    batch = pa.RecordBatch.from_pylist([dict(zip(names, r, strict=True)) for r in rows])
    out = list(jaccard_join._divide(5, 80, 100)(iter([batch])))
    assert sum(b.num_rows for b in out) == n_docs * n_pivots
    assert max(b.nbytes for b in out) < (8 << 20) + 2 * n_pivots * len(text)


def test_jaccard_rows_of_frequent_names_are_bounded():
    own = np.arange(250_000, dtype=np.uint32)
    pairs = np.stack([own, np.full(len(own), 2, np.uint32)])
    given = pa.RecordBatch.from_pylist([{"bucket": 3, "once": b"", "many": pairs.tobytes()}], pa.schema([("bucket", pa.int32()), ("once", pa.binary()), ("many", pa.binary())]))
    rows = [r for b in jaccard_join._frequent(6, 27)(iter([given])) for r in b.to_pylist()]
    assert max(len(r["names"]) for r in rows) <= 100_000
    assert sorted(x for r in rows for x in r["names"]) == [int(x) | 3 << 32 for x in own]
    assert [r["map"] is not None for r in rows] == [True, False, False]


def test_jaccard_stages_send_small_batches(spark):
    def count(batches):
        for b in batches:
            yield pa.RecordBatch.from_arrays([pa.array([b.num_rows], pa.int64())], ["n"])

    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    sizes = [r.n for r in jaccard_join.staged(spark.range(0, 9000, 1, 1).mapInArrow(count, "n bigint"), "batches").collect()]
    assert sum(sizes) == 9000 and max(sizes) <= 2000 and spark.conf.get(key) == before
