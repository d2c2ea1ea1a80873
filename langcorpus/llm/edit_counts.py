"""Edit-aware token counts: a segment tree of pre-token runs per document, re-encoded only where an edit falls.

A document is cut into leaves, runs of pre-tokens of some length, at places where the tokenizer must start a new pre-token (a
single blank or line feed between two characters that are no white space), so the count of the text is the sum over
leaves.  The tree holds the characters and tokens of each subtree.  An edit (position, characters removed, text put
in) descends by characters to the leaves it touches, takes one more leaf on either side as context, cuts that
region anew and re-encodes it; leaves outside keep their counts.  A context leaf is enough: the borders that stay
are cuts between characters the edit did not touch.

Edits apply in order, positions count characters in the text as it then is; they are clipped to the text.  Null texts
are empty.  Repeated rows are documents of their own.  Documents without edits keep their counts, edits of unknown
documents are ignored.  An empty table gives an empty result; other columns are ignored.

At scale: text is read once; edits join by doc_id and are gathered per document (a document's own edits, not a group).
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_slices
from .pieces import encoder

LEAF = 192  # least characters in a leaf that others follow
_CUT = re.compile(r"(?<=\S)(?=[ \n]\S)")


def leaves_of(text: str, size: int = LEAF) -> list[str]:
    """The text in runs of pre-tokens, each run cut at the first place after ``size`` characters where a pre-token must start."""
    out, at, search = [], 0, _CUT.search
    while m := search(text, at + size):
        out.append(text[at : m.start()])
        at = m.start()
    if at < len(text):
        out.append(text[at:])
    return out


class CountTree:
    """Leaves with their character and token sums; ``edit`` re-encodes only what an edit can change."""

    def __init__(self, text: str | list[str], encode, size: int = LEAF, tokens: list[int] | None = None):
        """``text`` may be given as its leaves, with their ``tokens`` if these are counted already."""
        self.encode, self.size = encode, size  # encode: list of texts -> list of token counts
        self.leaves = leaves_of(text, size) if isinstance(text, str) else list(text)
        self.tokens = list(encode(self.leaves)) if tokens is None else list(tokens)
        self.encoded = 0  # leaves re-encoded since the first count
        self._build()

    def _build(self) -> None:
        """Sums of subtrees, bottom up; node 1 is the root and the leaves start at ``base``."""
        self.base = 1 << max(0, (len(self.leaves) - 1).bit_length())
        self.chars, self.sums = [0] * (2 * self.base), [0] * (2 * self.base)
        for i, leaf in enumerate(self.leaves):
            self.chars[self.base + i], self.sums[self.base + i] = len(leaf), self.tokens[i]
        for i in range(self.base - 1, 0, -1):
            self._pull(i)

    def _pull(self, i: int) -> None:
        self.chars[i] = self.chars[2 * i] + self.chars[2 * i + 1]
        self.sums[i] = self.sums[2 * i] + self.sums[2 * i + 1]

    @property
    def total(self) -> int:
        return self.sums[1]

    @property
    def length(self) -> int:
        return self.chars[1]

    def find(self, pos: int) -> tuple[int, int]:
        """(leaf, characters before it) of the leaf that holds position ``pos``."""
        node, before = 1, 0
        while node < self.base:
            node *= 2
            if pos >= before + self.chars[node] and self.chars[node + 1]:
                before += self.chars[node]
                node += 1
        return node - self.base, before

    def prefix_tokens(self, leaf: int) -> int:
        """Tokens of the leaves before ``leaf``."""
        node, out = leaf + self.base, 0
        while node > 1:
            if node & 1:
                out += self.sums[node - 1]
            node >>= 1
        return out

    def edit(self, pos: int, removed: int, put: str) -> None:
        pos = max(0, min(pos, self.length))
        removed = max(0, min(removed, self.length - pos))
        if not self.leaves:
            new, lo, hi = put, 0, 0
        else:
            first, _ = self.find(max(0, pos - 1))  # the character before must not be on a border that stays
            last, _ = self.find(min(self.length - 1, pos + removed))
            lo, hi = max(0, first - 1), min(len(self.leaves), last + 2)
            at = pos - self._chars_before(lo)
            old = "".join(self.leaves[lo:hi])
            new = old[:at] + put + old[at + removed :]
        fresh = leaves_of(new, self.size)
        counts = list(self.encode(fresh))
        self.encoded += len(fresh)
        same = len(fresh) == hi - lo
        self.leaves[lo:hi], self.tokens[lo:hi] = fresh, counts
        if not same:
            self._build()
            return
        touched = set()
        for k in range(lo, hi):
            node = self.base + k
            self.chars[node], self.sums[node] = len(self.leaves[k]), self.tokens[k]
            touched.add(node >> 1)
        while touched - {0}:
            for node in touched:
                self._pull(node)
            touched = {n >> 1 for n in touched if n > 1}

    def _chars_before(self, leaf: int) -> int:
        node, out = leaf + self.base, 0
        while node > 1:
            if node & 1:
                out += self.chars[node - 1]
            node >>= 1
        return out

    def text(self) -> str:
        return "".join(self.leaves)


def made_edits(text: str = "text", doc_id: str = "doc_id", n: int = 3) -> Column:
    """A reproducible edit log: ``n`` edits per document, places and sizes from a hash of doc_id and the edit's number."""
    length = F.length(F.coalesce(F.col(text), F.lit("")))

    def one(i: int) -> Column:
        h = F.crc32(F.concat_ws("|", F.coalesce(F.col(doc_id).cast("string"), F.lit("null")), F.lit(str(i))).cast("binary"))
        put = F.element_at(F.array(*[F.lit(x) for x in (" new words here", "x", "", "\nA line. ", " 2024 ")]), (h % 5 + 1).cast("int"))
        return F.struct(
            F.pmod(h, length + 1).cast("bigint").alias("pos"), (F.shiftright(h, 8) % 40).cast("bigint").alias("removed"), put.alias("put")
        )

    return F.array(*[one(i) for i in range(n)])


def _count(path: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = encoder(path)
        width = np.dtype(enc.dtype).itemsize

        def encode(texts: list[str]) -> list[int]:
            return [len(x) // width for x in enc.encode(texts)] if texts else []

        for batch in batches:
            for lo, hi in text_slices(batch.column(1)):
                doc_ids, texts, edits = (batch.column(i).slice(lo, hi - lo) for i in range(3))
                texts = [t or "" for t in texts.to_pylist()]
                cut = [leaves_of(t) for t in texts]
                ahead = iter(encode([x for leaves in cut for x in leaves]))  # one call for the whole batch
                out: list[list] = [[] for _ in range(5)]
                for leaves, log in zip(cut, edits.to_pylist(), strict=True):
                    tree = CountTree(leaves, encode, tokens=[next(ahead) for _ in leaves])
                    row = [tree.total, len(leaves)]
                    for e in log or []:
                        tree.edit(e["pos"], e["removed"], e["put"] or "")
                    for column, v in zip(out, (*row, tree.total, tree.encoded, tree.length), strict=True):
                        column.append(v)
                yield pa.RecordBatch.from_arrays([doc_ids, *[pa.array(x, pa.int64()) for x in out]], _COLUMNS)

    return run


_COLUMNS = ["doc_id", "n_tokens", "n_leaves", "n_tokens_after", "n_leaves_encoded", "n_chars_after"]


def count_edits(docs: DataFrame, tokenizer_path: str, edits: DataFrame | None = None) -> DataFrame:
    """doc_id, n_tokens, n_leaves, n_tokens_after, n_leaves_encoded, n_chars_after per row of ``docs(doc_id, text)``.

    ``edits(doc_id, seq, pos, removed, put)`` is the edit log; without it the reproducible one of :func:`made_edits`.
    """
    kind = docs.schema["doc_id"].dataType.simpleString()
    if edits is None:
        given = docs.select("doc_id", "text", made_edits().alias("edits"))
    else:
        log = edits.groupBy("doc_id").agg(F.array_sort(F.collect_list(F.struct("seq", "pos", "removed", "put"))).alias("edits"))
        given = docs.select("doc_id", "text").join(log, "doc_id", "left").select("doc_id", "text", "edits")
    return given.mapInArrow(_count(tokenizer_path), f"doc_id {kind}, " + ", ".join(f"{c} bigint" for c in _COLUMNS[1:]))
