"""The word-first back-off identifier with its models resident in every Python worker: no shuffle, no hot words.

The JVM cuts the tokens (so both engines see the same ones) and ships them in Arrow batches; a worker looks every
distinct word up once, backs off to n-grams where no language knows it, and sums integer costs per text.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401

from ..sources.folders import open_fs

MOST_WORDS = 1_000_000
#: Scored words that a worker remembers; a task may have two workers, and an executor many tasks.
MOST_MEMO = 300_000
#: Words whose costs are summed at once; a text with more is one slice.
MOST_AT_ONCE = 500_000


def slices(batch: pa.RecordBatch) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Runs of rows with about ``MOST_AT_ONCE`` words in the last column, and the words of each row."""
    n = pa.compute.fill_null(pa.compute.list_value_length(batch.column(batch.num_columns - 1)), 0).to_numpy().astype(np.int64)
    run = (np.cumsum(n) - n) // MOST_AT_ONCE
    starts = [0, *(np.flatnonzero(np.diff(run)) + 1).tolist(), len(n)]
    for lo, hi in zip(starts, starts[1:]):
        yield batch.slice(lo, hi - lo), n[lo:hi]


class Resident:
    """The wide table of a model folder in memory: a row of costs per (order, feature), and a memo of scored words."""

    def __init__(self, path: str, n_languages: int, penalty: int):
        from pyarrow import dataset

        fs, inner = open_fs(path)
        rows = dataset.dataset(inner, filesystem=fs, format="parquet", partitioning=dataset.partitioning(pa.schema([("order", pa.int32())]), flavor="hive")).to_table(columns=["order", "feature", "costs"])
        self.n, self.penalty = n_languages, penalty
        self.costs = rows.column("costs").combine_chunks().flatten().to_numpy().reshape(-1, n_languages) if rows.num_rows else np.zeros((0, n_languages), np.int64)
        self.place: dict[int, dict[str, int]] = {}
        for k, (order, feature) in enumerate(zip(rows.column("order").to_pylist(), rows.column("feature").to_pylist(), strict=True)):
            self.place.setdefault(order, {})[feature] = k
        #: By orders: the row of each word scored so far, and the rows.
        self.memo: dict[tuple, tuple[dict[str, int], np.ndarray]] = {}

    def word(self, word: str, orders: tuple[int, ...]) -> np.ndarray:
        whole = self.place.get(0, {}).get(word)
        if whole is not None:
            return self.costs[whole]
        padded = f" {word} "
        for order in orders:
            known = self.place.get(order, {})
            met = [at for i in range(len(padded) - order + 1) if (at := known.get(padded[i : i + order])) is not None]
            if met:
                return self.costs[met].sum(0) // len(met)
        return np.full(self.n, self.penalty, np.int64)

    def words(self, words: list[str], orders: tuple[int, ...]) -> np.ndarray:
        known, costs = self.memo.get(orders, ({}, np.zeros((1024, self.n), np.int64)))
        if len(known) > MOST_MEMO:
            known = {}
        new = list(dict.fromkeys(w for w in words if w not in known))
        first, least = len(known), len(known) + len(new)
        if least > len(costs):
            costs = np.concatenate([costs[:first], np.zeros((max(len(costs), least) - first + len(new), self.n), np.int64)])
        for i, w in enumerate(new, first):
            known[w] = i
            costs[i] = self.word(w, orders)
        self.memo[orders] = known, costs
        return costs[np.fromiter((known[w] for w in words), np.int64, len(words))]


def profile_distances(ranks: dict[str, list[int | None]], n_languages: int, orders: tuple[int, ...], top: int):
    """Batches of (columns..., words) become (columns..., distances): of each text's ``top`` commonest n-grams, ties by
    n-gram, how far they are out of place in each language's profile; texts without a word have no row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names: list[str] = []
        place: dict[str, int] = {}
        memo: dict[str, np.ndarray] = {}

        def cut(word: str) -> np.ndarray:
            padded, out = f" {word} ", []
            for k in orders:
                for i in range(len(padded) - k + 1):
                    gram = padded[i : i + k]
                    if gram not in place:
                        place[gram] = len(names)
                        names.append(gram)
                    out.append(place[gram])
            return np.array(out, np.int64)

        for batch in (part for whole in batches for part, _ in slices(whole)):
            if len(memo) > MOST_WORDS or len(names) > MOST_WORDS:  # bounds memory; between batches, as places are kept within one
                memo.clear(), place.clear(), names.clear()
            keep, rows = [], []
            for row, words in enumerate(batch.column(batch.num_columns - 1).to_pylist()):
                if not words:
                    continue
                times = Counter(words)
                for w in times:
                    if w not in memo:
                        memo[w] = cut(w)
                each = [memo[w] for w in times]
                grams, at = np.unique(np.concatenate(each), return_inverse=True)
                n = np.bincount(at, np.repeat(list(times.values()), [len(x) for x in each])).astype(np.int64)
                if len(n) > top:  # only these can be among the first ``top``
                    likely = n >= np.partition(n, -top)[-top]
                    grams, n = grams[likely], n[likely]
                first = sorted(zip((-n).tolist(), [names[g] for g in grams.tolist()], strict=True))[:top]
                far = [0] * n_languages
                for own, (_, gram) in enumerate(first, 1):
                    for j, rank in enumerate(ranks.get(gram) or [None] * n_languages):
                        far[j] += top if rank is None else abs(rank - own)
                keep.append(row)
                rows.append(far)
            left = [c.take(pa.array(keep, pa.int64())) for c in batch.columns[:-1]]
            yield pa.RecordBatch.from_arrays([*left, pa.array(rows, pa.list_(pa.int64()))], [*batch.schema.names[:-1], "distances"])

    return run


_resident: dict[str, Resident] = {}


def sum_costs(path: str, n_languages: int, penalty: int, orders: tuple[int, ...]):
    """Batches of (columns..., words) become (columns..., units, costs)."""
    orders = tuple(sorted(orders, reverse=True))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if path not in _resident:
            if len(_resident) > 2:
                _resident.clear()
            _resident[path] = Resident(path, n_languages, penalty)
        model = _resident[path]
        for batch, n in (part for whole in batches for part in slices(whole)):
            words = batch.column(batch.num_columns - 1)
            coded = words.flatten().dictionary_encode()
            each = model.words(coded.dictionary.to_pylist(), orders)[coded.indices.to_numpy()] if len(coded) else np.zeros((0, n_languages), np.int64)
            sums = np.concatenate([np.zeros((1, n_languages), np.int64), np.cumsum(each, axis=0)])
            ends = np.cumsum(n)
            total = (sums[ends] - sums[ends - n]).ravel()
            costs = pa.ListArray.from_arrays(pa.array(np.arange(len(n) + 1, dtype=np.int32) * n_languages), pa.array(total))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(n), costs], [*batch.schema.names[:-1], "units", "costs"])

    return run


def window_labels(path: str, languages: tuple[str, ...], penalty: int, orders: tuple[int, ...], unknown: str):
    """Batches of (columns..., allowed, windows of words) become (columns..., labels): of each window the language of
    least cost, ties by code, among the allowed ones (null: all); ``unknown`` without a word or an allowed language."""
    score, by_code = sum_costs(path, len(languages), penalty, orders), np.argsort(np.array(languages))
    named = np.array([*[languages[j] for j in by_code], unknown], object)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            windows, allowed = batch.column(batch.num_columns - 1), batch.column(batch.num_columns - 2).to_pylist()
            n = pa.compute.fill_null(pa.compute.list_value_length(windows), 0).to_numpy()
            costs, units = np.zeros((0, len(languages)), np.int64), np.zeros(0, np.int64)
            if n.sum():
                parts = list(score(iter([pa.RecordBatch.from_arrays([windows.flatten()], ["words"])])))
                costs = np.concatenate([p.column("costs").flatten().to_numpy().reshape(-1, len(languages)) for p in parts])[:, by_code]
                units = np.concatenate([p.column("units").to_numpy() for p in parts])
            masks: dict[tuple | None, np.ndarray] = {}
            for a in {None if x is None else tuple(x) for x in allowed}:
                masks[a] = np.ones(len(languages), bool) if a is None else np.isin(named[:-1], list(a))
            may = np.array([masks[None if x is None else tuple(x)] for x in allowed]).reshape(-1, len(languages))
            may = np.repeat(may, n, axis=0)
            best = np.where(may, costs, np.iinfo(np.int64).max).argmin(1)
            best[(units == 0) | ~may.any(1)] = len(languages)
            ends = np.concatenate([[0], np.cumsum(n)]).astype(np.int32)
            labels = pa.ListArray.from_arrays(pa.array(ends), pa.array(named[best].tolist(), pa.string()))
            yield pa.RecordBatch.from_arrays([*batch.columns[:-2], labels], [*batch.schema.names[:-2], "labels"])

    return run
