"""Whole-text token ids by a public tokenizer file, with each distinct word encoded once per worker.

Byte-level and word-level BPE never merge across the start of a pre-token, so a text may be cut wherever a
pre-token must start: at a single blank or line feed between two characters that are no white space.  The
ids of the parts, concatenated, are the ids of the text.  A text may also begin with one such blank or line
feed.  Texts with any other white space are encoded in one piece.  A part of Latin letters
with closing marks is one or two pre-tokens and goes to the tokenizer's model directly; any other part goes through
the whole tokenizer.
"""

from __future__ import annotations

import gc
import os
import re
import string
from array import array
from collections.abc import Sequence

#: Letters, then a run of marks: two pre-tokens, as nothing in the run is a letter, a number or white space.
_LATIN, _MARKS = re.compile(r"[A-Za-zÀ-ÖØ-öø-ɏ]+"), string.punctuation


def byte_letters() -> list[str]:
    """Byte-level BPE writes each byte as one printable character: itself if printable, else one from 256 on."""
    printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = iter(range(256, 512))
    return [chr(b) if b in printable else chr(next(rest)) for b in range(256)]


_LETTERS = byte_letters()


class _Words(dict):
    """Ids of words as they stand after ``blank``, learnt at the first look-up; a word with closing marks reuses its letters' ids."""

    def __init__(self, owner: PieceEncoder, blank: str, keep: int):
        super().__init__()
        self.whole, self.tokenize, self.code = owner.whole, owner.tokenize, owner.code
        self.marks, self.lowers = owner.marks, owner.drops_blanks
        self.blank, self.keep = blank, keep
        self.lead = _LETTERS[32] if blank else ""
        self.before: dict[str, bytes] = {}

    def __missing__(self, word: str) -> bytes:
        ids = self.before.get(word)
        if ids is not None:
            self[word] = ids
            return ids
        letters = word.rstrip(_MARKS)
        plain = letters.isascii()
        if not (letters.isalpha() if plain else _LATIN.fullmatch(letters)):
            ids = self.whole([self.blank + word])[0]
        elif letters != word:
            ids = self[letters] + self.marks[word[len(letters) :]]
        else:
            if self.lowers:
                letters = letters.lower()
            if not plain:
                letters = "".join([_LETTERS[b] for b in letters.encode()])
            ids = array(self.code, [t.id for t in self.tokenize(self.lead + letters)]).tobytes()
        if len(word) <= 64:  # longer ones are rare and would not bound the memory
            self[word] = ids
        return ids

    def age(self) -> None:
        """Begin a new generation once this one is full; words of the last one stay at hand."""
        if len(self) > self.keep:
            self.before = dict(self)
            self.clear()


class _Marks(dict):
    def __init__(self, owner: PieceEncoder):
        super().__init__()
        self.owner = owner

    def __missing__(self, marks: str) -> bytes:
        ids = self[marks] = self.owner.whole([marks])[0]
        return ids


class PieceEncoder:
    """``encode(texts)`` gives each text's ids as little-endian bytes of ``self.dtype``.

    ``drops_blanks``: the vocabulary's white space carries no ids and letters are lower-cased first.
    ``keep`` bounds the number of cached words (two generations, so at most twice as many are held).
    """

    def __init__(self, path: str, drops_blanks: bool = False, keep: int = 500_000):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenize = self.tokenizer.model.tokenize
        self.drops_blanks = drops_blanks
        wide = self.tokenizer.get_vocab_size(with_added_tokens=True) > 65_536
        self.code, self.dtype = ("I", "<u4") if wide else ("H", "<u2")
        self.feed = b"" if drops_blanks else self.whole(["\n"])[0]
        self.marks = _Marks(self)
        self.spaced = _Words(self, "" if drops_blanks else " ", keep)
        self.bare = _Words(self, "", keep // 4)  # words that begin a line

    def whole(self, texts: list[str]) -> list[bytes]:
        code = self.code
        return [array(code, e.ids).tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def encode(self, texts: Sequence[str]) -> list[bytes]:
        self.spaced.age()
        self.bare.age()
        if len(self.marks) > self.bare.keep:
            self.marks.clear()
        collecting = gc.isenabled()
        gc.disable()  # nothing here makes cycles, and a collection walks over all cached words
        try:
            return self._encode(texts)
        finally:
            if collecting:
                gc.enable()

    def _encode(self, texts: Sequence[str]) -> list[bytes]:
        out: list[bytes] = [b""] * len(texts)
        odd = []
        spaced, bare = self.spaced.__getitem__, self.bare.__getitem__
        for k, text in enumerate(texts):
            words = text.split()
            single = " ".join(words)
            flat = text.replace("\n", " ")
            if single == flat:
                before = ""
            elif words and not self.drops_blanks and len(flat) == len(single) + 1 and flat.endswith(single) and flat[0] == " ":
                before, text = text[0], text[1:]
            else:
                odd.append(k)
                continue
            if not words:
                continue
            if self.drops_blanks:
                out[k] = b"".join(map(spaced, words))
                continue
            parts, at = [], 0
            for line in text.split("\n"):
                end = at + line.count(" ") + 1
                parts.append(bare(words[at]) + b"".join(map(spaced, words[at + 1 : end])))
                at = end
            ids = self.feed.join(parts)
            if before == " ":
                ids = spaced(words[0]) + ids[len(bare(words[0])) :]
            elif before:
                ids = self.feed + ids
            out[k] = ids
        for i in range(0, len(odd), 64):
            for k, ids in zip(odd[i : i + 64], self.whole([texts[k] for k in odd[i : i + 64]]), strict=True):
                out[k] = ids
        return out


_encoders: dict[tuple, PieceEncoder] = {}


def encoder(path: str, drops_blanks: bool = False) -> PieceEncoder:
    """One encoder per Python worker and file."""
    key = (path, drops_blanks)
    if key not in _encoders:
        _encoders[key] = PieceEncoder(path, drops_blanks)
    return _encoders[key]
