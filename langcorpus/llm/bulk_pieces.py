"""Whole-text token ids for many texts at once: what :mod:`pieces` does a word, this does a slice of texts.

The words of a slice are cut and told apart by Arrow, each distinct one is looked up once, and the ids of all texts are
gathered in one step.  Letters that no slice had before go to the tokenizer's model many words at a time: no merge
of its vocabulary crosses the blank or line feed that begins a word, so the ids of the row of words are those of the words.

A cut word stands for its text with the separator before it: ``w`` for a blank and w, ``\\nw`` for a line feed and w,
``\\rw`` for w at the start of a text.
"""

from __future__ import annotations

import json
import os
import string
from array import array
from collections.abc import Sequence
from itertools import repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .pieces import PieceEncoder, byte_letters, encoder

#: A text with other white space than single blanks and line feeds between words, and perhaps one before them all.
_ODD_TEXT = (
    r"[\x{09}\x{0b}-\x{0d}\x{1c}-\x{1f}\x{85}\x{a0}\x{1680}\x{2000}-\x{200a}\x{2028}\x{2029}\x{202f}\x{205f}\x{3000}]"
    r"|[ \n][ \n]|[ \n]\z"
)
_LATIN = ("AZ", "az", "ÀÖ", "Øö", "øɏ")
_LATIN_WORD = r"\A[\n\r]?[" + "".join(f"{a}-{z}" for a, z in _LATIN) + r"]+\z"
_LETTERS = byte_letters()
_BYTES = np.array([ord(c) for c in _LETTERS], "<u2")
_BLANK, _FEED = _LETTERS[32], _LETTERS[10]
_ROW = 100  # words that the model takes at once


def _joins_words(path: str) -> bool:
    """Whether ids of words may be taken from a row of words: byte-level BPE without merges across their starts."""
    with open(path, encoding="utf-8") as f:
        given = json.load(f)
    model, cut = given["model"], given.get("pre_tokenizer") or {}
    if model.get("type") != "BPE" or cut.get("type") != "ByteLevel" or given.get("normalizer"):
        return False
    if cut.get("add_prefix_space") or not cut.get("use_regex", True):
        return False
    if any(model.get(k) for k in ("dropout", "continuing_subword_prefix", "end_of_word_suffix", "ignore_merges")):
        return False
    if any(x not in model["vocab"] for x in _LETTERS):
        return False
    leads = {_BLANK, _FEED}
    ours = leads | {_LETTERS[b] for a, z in _LATIN for c in range(ord(a), ord(z) + 1) for b in chr(c).encode()}
    for merge in model["merges"]:
        left, right = merge.split(" ") if isinstance(merge, str) else merge
        if right[0] in leads and left[-1] not in leads or left[-1] == _FEED and right[0] not in leads:
            if ours.issuperset(left + right):
                return False
    return True


class _Ids:
    """Ids by word in one flat array; entry i is the i-th word of ``at``.  A length of -1 marks a word of another kind."""

    def __init__(self, dtype: str, keep: int):
        self.keep, self.at, self.chars, self.tick = keep, {}, 0, 0
        self.flat, self.used_flat = np.zeros(1024, dtype), 0
        self.starts, self.lengths, self.seen = (np.zeros(1024, t) for t in (np.int64, np.int64, np.int32))

    def find(self, words: np.ndarray) -> np.ndarray:
        """Entries of distinct words, -1 for unknown ones."""
        found = np.fromiter(map(self.at.get, words, repeat(-1)), np.int64, len(words))
        self.seen[found[found >= 0]] = self.tick
        return found

    def add(self, words: list[str], ids: np.ndarray, lengths: np.ndarray, skip: np.ndarray | int = 0) -> np.ndarray:
        """New entries of new words; ``ids`` holds theirs one after the other, of which the first ``skip`` are not theirs."""
        n, more = len(self.at), len(words)
        taken = np.maximum(lengths, 0)
        self.flat = _room(self.flat, self.used_flat, len(ids))
        self.flat[self.used_flat : self.used_flat + len(ids)] = ids
        self.starts, self.lengths, self.seen = (_room(x, n, more) for x in (self.starts, self.lengths, self.seen))
        self.starts[n : n + more] = self.used_flat + np.cumsum(taken) - taken + skip
        self.lengths[n : n + more] = lengths - skip
        self.seen[n : n + more] = self.tick
        self.used_flat += len(ids)
        self.chars += sum(map(len, words))
        self.at.update(zip(words, range(n, n + more), strict=True))
        return np.arange(n, n + more)

    def age(self) -> None:
        """Once full, forget all long words and the half of the others that was used least recently."""
        self.tick += 1
        n = len(self.at)
        if n <= self.keep and self.chars <= 32 * self.keep:
            return
        words, starts, lengths, seen, flat = list(self.at), self.starts[:n], self.lengths[:n], self.seen[:n], self.flat
        kept = np.flatnonzero((seen > np.median(seen)) & (np.fromiter(map(len, words), np.int64, n) <= 64))
        self.__init__(flat.dtype.str, self.keep)
        ids = gather(flat, starts[kept], np.maximum(lengths[kept], 0))
        self.add([words[i] for i in kept.tolist()], ids, lengths[kept])


def _room(x: np.ndarray, used: int, more: int) -> np.ndarray:
    if used + more <= len(x):
        return x
    out = np.zeros(max(used + more, len(x) * 3 // 2), x.dtype)
    out[:used] = x[:used]
    return out


def gather(flat: np.ndarray, starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """``flat[s : s + n]`` of all starts and lengths, one after the other."""
    ends = np.cumsum(lengths)
    return flat[np.repeat(starts - (ends - lengths), lengths) + np.arange(ends[-1] if len(ends) else 0)]


class BulkEncoder:
    """``encode(texts)`` gives each text's ids as little-endian bytes of ``self.dtype``, as :class:`PieceEncoder` does.

    ``keep`` bounds the number of words held from slice to slice, and 32 times it their characters.
    """

    def __init__(self, path: str, keep: int = 1_000_000):
        from tokenizers import Tokenizer

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        self.words = PieceEncoder(path)
        self.dtype, self.code = self.words.dtype, self.words.code
        self.model = Tokenizer(self.words.tokenizer.model)
        vocab = self.words.tokenizer.get_vocab(with_added_tokens=True)
        self.leads = np.zeros(max(vocab.values()) + 1, bool)
        self.leads[[i for t, i in vocab.items() if t[0] in (_BLANK, _FEED)]] = True
        self.ids = _Ids(self.dtype, keep)

    def _whole(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        raw = self.words.whole(texts)
        ids = np.frombuffer(b"".join(raw), self.dtype)
        return ids, np.fromiter(map(len, raw), np.int64, len(raw)) // ids.itemsize

    def _learn(self, words: list[str]) -> np.ndarray:
        """Entries of new words of Latin letters."""
        ids = array(self.code)
        rows = []
        for i in range(0, len(words), _ROW):
            row = (" " + " ".join(words[i : i + _ROW])).replace(" \n", "\n").replace(" \r", "\n")
            rows.append(_BYTES[np.frombuffer(row.encode(), np.uint8)].tobytes().decode("utf-16-le"))
        for i in range(0, len(rows), 16):
            for e in self.model.encode_batch_fast(rows[i : i + 16], add_special_tokens=False):
                ids.extend(e.ids)
        ids = np.frombuffer(ids, self.dtype)
        starts = np.flatnonzero(self.leads[ids])
        if len(starts) != len(words) or starts[0]:
            raise ValueError("the tokenizer's model joins words")
        return self.ids.add(words, ids, np.diff(starts, append=len(ids)), np.fromiter((w[0] == "\r" for w in words), np.int64, len(words)))

    def _entries(self, words: pa.Array) -> np.ndarray:
        """Entries of distinct words less their closing marks; those that are not of Latin letters have length -1."""
        listed = words.to_numpy(zero_copy_only=False)
        found = self.ids.find(listed)
        new = np.flatnonzero(found < 0)
        if len(new):
            latin = pc.match_substring_regex(words.take(pa.array(new)), _LATIN_WORD).to_numpy(zero_copy_only=False)
            if latin.any():
                found[new[latin]] = self._learn(listed[new[latin]].tolist())
            if not latin.all():
                others = listed[new[~latin]].tolist()
                found[new[~latin]] = self.ids.add(others, np.zeros(0, self.dtype), np.full(len(others), -1))
        return found

    def _others(self, keys: list[str]) -> np.ndarray:
        """Entries of texts for the whole tokenizer: a form feed and a word, or a vertical tab and marks."""
        found = self.ids.find(keys)
        new = [k for k, e in zip(keys, found.tolist(), strict=True) if e < 0]
        if new:
            # A word that begins a line gets its line feed as the first of its ids.
            feed = self.words.feed
            texts = [k[1:] if k[0] == "\v" else k[2:] if k[1:2] in ("\n", "\r") else " " + k[1:] for k in new]
            raw = [feed + x if k[1:2] == "\n" else x for k, x in zip(new, self.words.whole(texts), strict=True)]
            ids = np.frombuffer(b"".join(raw), self.dtype)
            found[found < 0] = self.ids.add(new, ids, np.fromiter(map(len, raw), np.int64, len(raw)) // ids.itemsize)
        return found

    def encode(self, texts: Sequence[str]) -> list[bytes]:
        self.ids.age()
        given = pa.array(texts, pa.large_string())
        odd = pc.match_substring_regex(given, _ODD_TEXT).to_numpy(zero_copy_only=False)
        out: list[bytes] = [b""] * len(texts)
        usual = np.flatnonzero(~odd).tolist()
        if usual:
            for k, ids in zip(usual, self._usual(given.take(pa.array(usual)) if odd.any() else given), strict=True):
                out[k] = ids
        rest = np.flatnonzero(odd).tolist()
        for i in range(0, len(rest), 64):
            for k, ids in zip(rest[i : i + 64], self.words.whole([texts[k] for k in rest[i : i + 64]]), strict=True):
                out[k] = ids
        return out

    def _usual(self, texts: pa.Array) -> list[bytes]:
        first, none = pa.scalar("\r", pa.large_string()), pa.scalar("", pa.large_string())
        marked = pc.replace_substring(pc.binary_join_element_wise(first, texts, none), "\n", " \n")
        cut = pc.split_pattern(marked, " ")
        bounds = cut.offsets.to_numpy().astype(np.int64)
        coded = cut.flatten().dictionary_encode()
        place, words = coded.indices.to_numpy(), coded.dictionary

        # Closing marks are pre-tokens of their own after Latin letters, and are looked up apart from them.
        bare = pc.ascii_rtrim(words, characters=string.punctuation)
        cores = bare.dictionary_encode()
        core = self._entries(cores.dictionary)[cores.indices.to_numpy()]
        begin, length = self.ids.starts[core], self.ids.lengths[core]
        at = np.frombuffer(words.buffers()[1], np.int64)[words.offset : words.offset + len(words) + 1]
        n_core = pc.binary_length(bare).to_numpy()
        closing = np.flatnonzero((np.diff(at) > n_core) & (length >= 0))
        whole = np.flatnonzero(length < 0)
        mark_begin, mark_length = np.zeros(len(words), np.int64), np.zeros(len(words), np.int64)
        if len(closing):
            sizes = np.diff(at)[closing] - n_core[closing]
            text = gather(np.frombuffer(words.buffers()[2], np.uint8), at[closing] + n_core[closing], sizes)
            ends = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
            marks = pa.LargeStringArray.from_buffers(len(closing), pa.py_buffer(ends), pa.py_buffer(text)).dictionary_encode()
            entry = self._others(["\v" + m for m in marks.dictionary.to_pylist()])[marks.indices.to_numpy()]
            mark_begin[closing], mark_length[closing] = self.ids.starts[entry], self.ids.lengths[entry]
        if len(whole):
            entry = self._others(["\f" + w for w in words.take(pa.array(whole)).to_numpy(zero_copy_only=False)])
            begin[whole], length[whole] = self.ids.starts[entry], self.ids.lengths[entry]

        starts = np.stack([begin, mark_begin], 1)[place].ravel()
        lengths = np.stack([length, mark_length], 1)[place].ravel()
        stream = gather(self.ids.flat, starts, lengths).tobytes()
        ends = (np.concatenate([[0], np.cumsum(lengths)])[2 * bounds] * self.ids.flat.itemsize).tolist()
        return [stream[a:b] for a, b in zip(ends, ends[1:])]


_bulk: dict[str, BulkEncoder | PieceEncoder] = {}


def bulk_encoder(path: str) -> BulkEncoder | PieceEncoder:
    """One encoder per Python worker and file: in bulk if the tokenizer allows it, else word by word."""
    if path not in _bulk:
        _bulk[path] = BulkEncoder(path) if _joins_words(path) else encoder(path)
    return _bulk[path]
