"""Word-shingle sets of whole texts as sorted 64-bit hashes, computed over the bytes of a batch at once."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .common import mix64

_U = np.uint64
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[32, 9, 10, 11, 12, 13]] = True
with np.errstate(over="ignore"):
    _VALUE = mix64((np.arange(256, dtype=np.uint64) + _U(1)) * _U(0x9E3779B97F4A7C15)) | _U(1)
    _PLACE = mix64((np.arange(64, dtype=np.uint64) + _U(77)) * _U(0xD6E8FEB86659FD93)) | _U(1)
_B = 0xD1342543DE82EF95
_powers = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers_upto(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        for i, b in enumerate((_B, pow(_B, -1, 1 << 64))):
            _powers[i] = np.cumprod(np.concatenate([[_U(1)], np.full(max(n, 1 << 20), _U(b))]), dtype=np.uint64)
    return _powers


def _slices(texts: pa.Array, most_bytes: int):
    """(bytes, offsets) of runs of texts of about ``most_bytes`` together; nulls are empty."""
    texts = pc.fill_null(texts.cast(pa.large_string()), "")
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = np.frombuffer(texts.buffers()[2] or b"", np.uint8)
    at = 0
    while at < len(texts):
        to = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most_bytes, side="right")) - 1)
        yield data[offsets[at] : offsets[to]], offsets[at : to + 1] - offsets[at]
        at = to


def shingle_sets(texts: pa.Array, n: int, most_bytes: int = 1 << 20) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its shingles of ``n`` words, A-Z lower-cased.

    A text of fewer words has its whole word sequence as the one shingle; without words the set is empty.
    """
    out: list[np.ndarray] = []
    with np.errstate(over="ignore"):
        for data, offsets in _slices(texts, most_bytes):
            d = _LOWER[data]
            blank = _BLANK[d]
            cut = np.zeros(len(d) + 1, bool)
            cut[offsets] = True
            word = ~blank
            before, after = np.ones(len(d), bool), np.ones(len(d), bool)
            before[1:], after[:-1] = blank[:-1], blank[1:]
            starts = np.flatnonzero(word & (before | cut[:-1]))
            ends = np.flatnonzero(word & (after | cut[1:])) + 1
            up, down = _powers_upto(len(d) + 1)
            sums = np.zeros(len(d) + 1, np.uint64)
            np.cumsum(_VALUE[d] * down[: len(d)], out=sums[1:])
            hashes = mix64((sums[ends] - sums[starts]) * up[starts] + (ends - starts).astype(np.uint64) * _PLACE[63])
            first = np.searchsorted(starts, offsets)
            rolled = np.zeros(max(0, len(hashes) - n + 1), np.uint64)
            for k in range(n):
                rolled += hashes[k : k + len(rolled)] * _PLACE[k]
            rolled = mix64(rolled)
            for lo, hi in zip(first[:-1].tolist(), first[1:].tolist(), strict=True):
                if hi - lo >= n:
                    s = np.sort(rolled[lo : hi - n + 1])
                    keep = np.ones(len(s), bool)
                    np.not_equal(s[1:], s[:-1], out=keep[1:])
                    out.append(s[keep])
                elif hi > lo:
                    one = (hashes[lo:hi] * _PLACE[: hi - lo]).sum(dtype=np.uint64) + _U(hi - lo) * _PLACE[62]
                    out.append(mix64(np.array([one])))
                else:
                    out.append(np.empty(0, np.uint64))
    return out
