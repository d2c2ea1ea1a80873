"""Packing by patterns: repeat counts of a few length patterns are fitted to the histogram of lengths.

Documents become token ids plus an end id; only those longer than a sequence are cut, into full pieces and a
rest.  The histogram of piece lengths (at most ``size`` bins, whatever the input) is all that the planner
sees.  It enumerates patterns of few pieces that fill a sequence, fits non-negative repeat counts to the
histogram by least squares, rounds them down, and fills each pattern with the real lengths of its bins that waste
least, combination by combination.  What no combination fills to 99.5% is fitted again, and packed by best fit with
decreasing lengths, again on counts, when a fit places no more than a hundredth of it: mostly pieces so short that a
pattern of few of them fills no sequence.  Pieces then find their place by their rank among pieces of the same length.

Nulls and empty texts are one piece of one token.  Repeated rows and repeated doc_ids are packed row by row.
An empty table gives an empty result; other columns are ignored.

At scale: text is read once; the shuffle carries one short row per piece.  A task ranks its own pieces of each length
while it cuts them, and ranks of tasks follow each other by their counts, so nothing is sorted and a length that a
third of all pieces share is no hot key.  The plan's
size depends on the number of distinct lengths, not on the number of documents.
"""

from __future__ import annotations

import itertools
import zlib
from bisect import bisect_left, insort
from collections import Counter, defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import staged, text_slices
from .pieces import encoder

_PIECES = "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint, block int, within bigint"


def _cut(path: str, end_id: int, size: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        enc = encoder(path, drops_blanks=True)
        end = np.array([end_id], enc.dtype).tobytes()
        block, seen = TaskContext.get().partitionId(), Counter()
        for batch in batches:
            doc_ids, texts = batch.column(0), batch.column(1)
            for lo, hi in text_slices(texts):
                out: list[list] = [[] for _ in range(7)]
                given = [x or "" for x in texts.slice(lo, hi - lo).to_pylist()]
                for doc_id, raw in zip(doc_ids.slice(lo, hi - lo).to_pylist(), enc.encode(given), strict=True):
                    ids = np.frombuffer(raw + end, enc.dtype).astype("<u4")
                    for k, at in enumerate(range(0, len(ids), size)):
                        part = ids[at : at + size].tobytes()
                        n = len(part) // 4
                        for column, v in zip(out, (doc_id, k, at, n, zlib.crc32(part), block, seen[n]), strict=True):
                            column.append(v)
                        seen[n] += 1
                types = [pa.int64(), pa.int32(), *[pa.int64()] * 3, pa.int32(), pa.int64()]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(v, t) for v, t in zip(out, types, strict=True)], [x.split()[0] for x in _PIECES.split(", ")]
                )

    return run


def cut_documents(docs: DataFrame, tokenizer_path: str, end_id: int = 1, size: int = 4096) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 of every piece, with its task and its rank there among equal lengths."""
    return docs.select("doc_id", "text").mapInArrow(_cut(tokenizer_path, end_id, size), _PIECES)


def enumerate_patterns(bins: list[int], size: int, most: int, limit: int) -> list[tuple[int, ...]]:
    """Patterns of at most ``most`` lengths out of ``bins`` that fill ``size`` to within the least length."""
    bins = sorted(bins, reverse=True)
    out: list[tuple[int, ...]] = []

    def grow(pattern: tuple[int, ...], left: int, first: int) -> None:
        if len(out) >= limit:
            return
        fits = [i for i in range(first, len(bins)) if bins[i] <= left]
        if pattern and (len(pattern) == most or not fits):
            if left < bins[-1] or left * 50 <= size:
                out.append(pattern)
            return
        for i in fits:
            grow((*pattern, bins[i]), left - bins[i], i)

    for i, b in enumerate(bins):  # each longest length has its own share of the limit
        out_before = len(out)
        share = out_before + max(1, limit // len(bins))
        if b <= size:
            limit, kept = min(limit, share), limit
            grow((b,), size - b, i)
            limit = kept
    return out


def non_negative_least_squares(a: np.ndarray, b: np.ndarray, steps: int = 300) -> np.ndarray:
    """Active-set solution of min ||a x - b|| with x >= 0."""
    n = a.shape[1]
    x, active = np.zeros(n), np.zeros(n, bool)
    scale = np.abs(a.T @ b).max() if n else 0.0
    for _ in range(steps):
        slope = a.T @ (b - a @ x)
        slope[active] = -np.inf
        j = int(slope.argmax()) if n else 0
        if not n or slope[j] <= 1e-9 * max(scale, 1.0):
            break
        active[j] = True
        while True:
            at = np.flatnonzero(active)
            z = np.linalg.lstsq(a[:, at], b, rcond=None)[0]
            if (z > 0).all():
                x[:] = 0
                x[at] = z
                break
            bad = z <= 0
            step = (x[at][bad] / np.maximum(x[at][bad] - z[bad], 1e-300)).min()
            x[at] += step * (z - x[at])
            active[at[x[at] <= 1e-12]] = False
            x[~active] = 0
            if not active.any():
                break
    return x


def fullest(pattern: tuple[int, ...], stock: dict[int, list[int]], left: dict[int, int], size: int) -> tuple[int, ...] | None:
    """Real lengths, one of each bin of the pattern, with the largest sum up to ``size``; None where nothing fits.

    The sums that the later bins can reach are bit sets, so that the search only walks along sums that exist; they do
    not see how often a length is left, which the search checks.
    """
    mask = (1 << (size + 1)) - 1
    sums = [1]  # of the last 0, 1, 2, ... bins
    for e in reversed(pattern):
        reached = 0
        for x in stock[e]:
            reached |= sums[-1] << x
        sums.append(reached & mask)
    sums.reverse()

    def walk(at: int, goal: int, taken: tuple[int, ...]) -> tuple[int, ...] | None:
        if at == len(pattern):
            return taken
        for x in stock[pattern[at]]:
            if x <= goal and sums[at + 1] >> (goal - x) & 1 and left[x] > taken.count(x) and (found := walk(at + 1, goal - x, (*taken, x))):
                return found
        return None

    goals = sums[0]
    while goals:
        goal = goals.bit_length() - 1
        if found := walk(0, goal, ()):
            return found
        goals ^= 1 << goal
    return None


def fit_patterns(left: dict[int, int], size: int, bins: int, most: int, limit: int) -> list[tuple[tuple[int, ...], int]]:
    """One fit of patterns to ``left`` and what of it real lengths can fill; takes the placed pieces off ``left``."""
    width = max(1, -(-size // bins))
    stock: dict[int, list[int]] = defaultdict(list)  # lengths by their bin's middle, as a pattern's lengths vary both ways
    for length in sorted(left, reverse=True):
        stock[max(1, min(size, -(-length // width) * width - width // 2))].append(length)
    middles = sorted(stock, reverse=True)
    patterns = [p for p in enumerate_patterns(middles, size + width // 2, most, limit) if len(p) > 1]
    out: list[tuple[tuple[int, ...], int]] = []
    if not patterns:
        return out
    row = {e: i for i, e in enumerate(middles)}
    a = np.zeros((len(middles), len(patterns)))
    for j, p in enumerate(patterns):
        for e in p:
            a[row[e], j] += 1
    want = np.array([sum(left[x] for x in stock[e]) for e in middles], float)
    weight = np.array(middles, float) / size  # longer pieces are the harder to place
    repeats = np.floor(non_negative_least_squares(a * weight[:, None], want * weight)).astype(np.int64)
    for j in np.argsort([-sum(p) for p in patterns], kind="stable").tolist():
        todo = int(repeats[j])
        while todo > 0:
            real = fullest(patterns[j], stock, left, size)
            if real is None or (size - sum(real)) * 200 > size:
                break  # no lengths left in these bins fill a sequence; the next fit sees what remains
            taken = Counter(real)
            n = min(todo, *(left[x] // c for x, c in taken.items()))
            for e, x in zip(patterns[j], real, strict=True):
                left[x] -= n
                if not left[x]:
                    stock[e].remove(x)
                    del left[x]
            out.append((tuple(sorted(real, reverse=True)), n))
            todo -= n
    return out


def plan(histogram: dict[int, int], size: int = 4096, bins: int = 64, most: int = 4, limit: int = 20_000) -> list[tuple[tuple[int, ...], int]]:
    """(pattern of piece lengths, repeats) that use up the histogram exactly; every pattern's sum is at most ``size``."""
    left = {k: v for k, v in histogram.items() if v}
    out: list[tuple[tuple[int, ...], int]] = []
    if full := left.pop(size, 0):
        out.append(((size,), full))
    while left:  # fitted again to what the fit before left over, while that places a share worth a fit
        before = sum(left.values())
        out += fit_patterns(left, size, bins, most, limit)
        if (before - sum(left.values())) * 100 <= before:
            break
    out += best_fit(left, size)
    return out


def best_fit(histogram: dict[int, int], size: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit with decreasing lengths, on counts: equal sequences are moved together."""
    rooms: list[int] = []  # sorted rooms that have open sequences
    open_: dict[int, list[list]] = defaultdict(list)  # room -> [[pattern, count], ...]

    def put(room: int, pattern: tuple[int, ...], n: int) -> None:
        if not open_[room]:
            insort(rooms, room)
        open_[room].append([pattern, n])

    for length in sorted(histogram, reverse=True):
        n = histogram[length]
        while n:
            k = bisect_left(rooms, length)
            if k == len(rooms):
                each = size // length  # of a new sequence: as many of this length as fit
                if n >= each:
                    put(size - each * length, (length,) * each, n // each)
                    n %= each
                else:
                    put(size - n * length, (length,) * n, 1)
                    n = 0
                continue
            room = rooms[k]
            group = open_[room][-1]
            each = min(room // length, n)
            moved = min(group[1], n // each)
            group[1] -= moved
            if not group[1]:
                open_[room].pop()
                if not open_[room]:
                    rooms.pop(k)
            put(room - each * length, group[0] + (length,) * each, moved)
            n -= moved * each
    return [(p, n) for groups in open_.values() for p, n in groups]


def slots(planned: list[tuple[tuple[int, ...], int]]) -> dict[int, list[tuple[int, int, int, int]]]:
    """By length: (first rank, first sequence, pieces of it in each sequence, offset of the first of them)."""
    used: dict[int, int] = defaultdict(int)
    out: dict[int, list[tuple[int, int, int, int]]] = defaultdict(list)
    first = 0
    for pattern, repeats in planned:
        offset = 0
        for length, group in itertools.groupby(pattern):
            each = len(list(group))
            out[length].append((used[length], first, each, offset))
            used[length] += each * repeats
            offset += each * length
        first += repeats
    return out


def _place(table: dict[int, tuple[np.ndarray, ...]]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            length, rank = b.column("length").to_numpy(), b.column("rank").to_numpy()
            seq, offset = np.zeros(len(rank), np.int64), np.zeros(len(rank), np.int64)
            order = np.argsort(length, kind="stable")
            for at in np.split(order, np.flatnonzero(np.diff(length[order])) + 1) if len(order) else []:
                n = int(length[at[0]])
                low, first, each, ahead = table[n]
                r = rank[at]
                k = np.searchsorted(low, r, side="right") - 1
                seq[at] = first[k] + (r - low[k]) // each[k]
                offset[at] = ahead[k] + (r - low[k]) % each[k] * n
            names = ["doc_id", "piece", "start", "length", "ids_crc32"]
            yield pa.RecordBatch.from_arrays([*[b.column(c) for c in names], pa.array(seq), pa.array(offset)], [*names, "sequence_id", "offset"])

    return run


def pack(pieces: DataFrame, size: int = 4096) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset for pieces from :func:`cut_documents`."""
    pieces = staged(pieces, "packing-pieces")
    counts = pieces.groupBy("length", "block").agg(F.count("*").alias("n"))
    by_length = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}  # at most `size` rows
    arrays = {k: tuple(np.array(x, np.int64) for x in zip(*v, strict=True)) for k, v in slots(plan(by_length, size)).items()}
    before = Window.partitionBy("length").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    ahead = counts.select("length", "block", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("ahead"))
    ranked = pieces.join(ahead, ["length", "block"]).select(
        "doc_id", "piece", "start", "length", "ids_crc32", (F.col("within") + F.col("ahead")).alias("rank")
    )
    return ranked.mapInArrow(
        _place(arrays),
        "doc_id bigint, piece int, start bigint, length bigint, ids_crc32 bigint, sequence_id bigint, offset bigint",
    )
