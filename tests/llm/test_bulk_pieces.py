"""Ids and chunks of many texts at once are those of each text by itself."""

import numpy as np
import pyarrow.parquet as pq
import pytest

from langcorpus.llm import queries, token_store
from langcorpus.llm.bulk_pieces import BulkEncoder, bulk_encoder
from langcorpus.llm.pieces import PieceEncoder

from .test_ops import ODD, SF

MORE = [
    " ", "\n", " a", "\na", "a ", "a\n", "a\n\nb", "a \nb", "a\n b", "\nThe over,\nüber, Straße.\nÉcole 'll", "it's, don't. dogs' 's",
    "<|endoftext|>", "a<|endoftext|> b\n<|endoftext|>, c", "€, é́, é, x​, ﻿a, ɐ, ×, ª.", "\x00, a\x00b \x7f", "Ġ Ċ ĠĊa",
    "3.14, x1, 1x. -- a-b ''", "a\x1cb", "a\x85b", "a　b", "a\xa0 b", "x" * 70 + " " + "Zx" * 40 + ". y",
]


@pytest.fixture(scope="module")
def given():
    return [t or "" for t in [*ODD, *MORE, *pq.read_table(f"{SF}/documents.parquet")["text"].to_pylist()]]


def _letters(n, rng):
    return ["".join(w) for w in rng.choice(list("abcdefghij"), (n, 9))]


def test_bulk_ids_equal_whole_text_encoding(given):
    enc = BulkEncoder(queries.BYTE_BPE, keep=50)
    for lo in range(0, len(given), 40):  # the small cache turns over
        part = given[lo : lo + 40]
        assert enc.encode(part) == enc.words.whole(part)
    assert enc.encode([]) == []
    spaces = [c for c in map(chr, range(0x110000)) if c.isspace() and c not in " \n"]  # what ends a word ends it in both
    for texts in ([f"a{c}b {c} c{c},\n{c}d" for c in spaces], [f"ab{chr(c)}cd {chr(c)} x{chr(c)},\n{chr(c)}y" for c in range(1, 0x600)]):
        assert enc.encode(texts) == enc.words.whole(texts)


def test_store_gives_new_words_to_the_model_in_rows(monkeypatch):
    """A word of letters that no text had before took a call of its own, most of the seconds of the store."""
    enc = bulk_encoder(queries.BYTE_BPE)
    assert isinstance(enc, BulkEncoder)
    texts, rows, alone = [" ".join(_letters(1000, np.random.default_rng(i))) + "." for i in range(5)], [], []
    model, whole = enc.model, enc.words.whole

    class Model:
        def encode_batch_fast(self, texts, **options):
            rows.extend(texts)
            return model.encode_batch_fast(texts, **options)

    monkeypatch.setattr(enc, "model", Model())
    monkeypatch.setattr(enc.words, "whole", lambda texts: alone.extend(texts) or whole(texts))
    got = enc.encode(texts)
    assert 0 < len(rows) <= 60 and len(alone) <= 2  # 5,000 words; marks alone
    assert got == whole(texts)


def test_cache_is_bounded_and_forgets_what_is_old():
    enc = BulkEncoder(queries.BYTE_BPE, keep=200)
    rng = np.random.default_rng(1)
    for _ in range(20):
        texts = ["often used " + " ".join(_letters(60, rng)) + " " + "x" * 65]
        assert enc.encode(texts) == enc.words.whole(texts)
        assert len(enc.ids.at) <= 200 + 70 and len(enc.ids.flat) < 8_000
        assert "used" in enc.ids.at
    enc.ids.age()
    long = ["a " + "y" * 10_000]
    assert enc.encode(long) == enc.words.whole(long) and "y" * 10_000 in enc.ids.at
    enc.encode(["z"])  # characters are bounded too
    assert "y" * 10_000 not in enc.ids.at


def test_other_tokenizers_go_word_by_word():
    assert isinstance(bulk_encoder(queries.WORD_BPE), PieceEncoder)


@pytest.mark.parametrize("dtype", ["<u2", "<u4"])
def test_streams_cut_together_are_cut_as_each_by_itself(dtype):
    rng = np.random.default_rng(2)
    sizes = [0, 1, 64, 65, 70, *rng.integers(0, 3000, 40).tolist(), 9000]
    streams = [rng.integers(0, 50_000, n).astype(dtype) for n in sizes] + [np.zeros(5000, dtype)]
    bounds = [0, *np.cumsum([len(x) for x in streams]).tolist()]
    every = token_store.all_cut_points(np.concatenate(streams), bounds, block=4000)
    assert every == [token_store.cut_points(x) for x in streams]
    for x, ends in zip(streams, every, strict=True):
        parts = np.diff([0, *ends])
        assert sum(parts) == len(x) and (parts <= token_store.MOST).all() and (parts[:-1] >= token_store.LEAST).all()
        for e, n in zip(ends[:-1], parts.tolist()):  # the window's ids alone decide
            assert n == token_store.MOST or 15 in token_store._candidates(x[e - 16 : e])
