"""Baseline JPEG: bytes stored as the DC terms of grey blocks, and thumbnails read back from DC terms alone.

A grey block of one value v has the DC term 8 (v - 128) and no other; with a quantiser of 8 it is stored as v - 128
exactly.  So a payload becomes an image whose every 8x8 block is one byte: the payload is its own thumbnail at one
eighth of the size, and decoding it is lossless.  Images are 64 blocks wide with a restart marker after every row of
blocks, so rows decode independently; payloads beyond the format's height use wider images, and what exceeds one
image continues in a next one appended to it.

The reader takes any baseline JPEG (grey or colour, any sampling): it parses the markers, decodes the Huffman codes of
each scan - all restart intervals side by side in numpy - and keeps the DC terms of the first component, which is the
luminance at one eighth.  Progressive and arithmetic-coded files raise an error, as do damaged codes.

Null and empty texts are one row of zero bytes.  Equal texts give equal values.  Repeated rows are kept; an empty table
gives an empty result; other columns are ignored.

At scale: a scan and two projections without a shuffle; the stored form is a column, written by whoever keeps it.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import text_slices

ROW = 64  # blocks in a row of the narrowest image, and the unit that payloads are padded to
TALLEST = 65_535 // 8
WIDEST = TALLEST // ROW * ROW
#: Numbers of luminance DC codes of each length from 1 to 16 bits in the format's example tables, whose
#: symbols are 0 to 11 in order.  The AC table has the end of the block only, as a code of one bit.
DC_LENGTHS = (0, 1, 5, 1, 1, 1, 1, 1, 1, 0, 0, 0, 0, 0, 0, 0)
DC_SYMBOLS = tuple(range(12))
AC_LENGTHS, AC_SYMBOLS = (1,) + (0,) * 15, (0,)


def canonical(lengths, symbols) -> dict[int, tuple[int, int]]:
    """symbol -> (code, number of bits)."""
    out, code, k = {}, 0, 0
    for bits, n in enumerate(lengths, 1):
        for _ in range(n):
            out[symbols[k]] = (code, bits)
            code, k = code + 1, k + 1
        code <<= 1
    return out


_DC = canonical(DC_LENGTHS, DC_SYMBOLS)
_DC_CODE = np.array([_DC[i][0] for i in range(12)], np.uint64)
_DC_BITS = np.array([_DC[i][1] for i in range(12)], np.int64)
_AC_BITS = 1  # the code 0


def _segment(marker: int, body: bytes) -> bytes:
    return struct.pack(">BBH", 0xFF, marker, len(body) + 2) + body


def encode_rows(values: np.ndarray, per_row: int) -> bytes:
    """Entropy-coded scan of a (rows x per_row) grey image of DC terms, a restart interval per row."""
    rows = values.reshape(-1, per_row).astype(np.int64) - 128
    diff = np.diff(rows, axis=1, prepend=0)
    size = np.where(diff == 0, 0, np.floor(np.log2(np.maximum(np.abs(diff), 1))).astype(np.int64) + 1)
    extra = np.where(diff < 0, diff + (np.int64(1) << size) - 1, diff).astype(np.uint64)
    bits = _DC_BITS[size] + size + _AC_BITS
    code = ((_DC_CODE[size] << size.astype(np.uint64)) | extra) << np.uint64(_AC_BITS)
    used = bits.sum(1)
    n_bytes = (used + 7) // 8
    start = np.concatenate([[0], np.cumsum(n_bytes)])  # of each row, before stuffing
    at = (start[:-1, None] * 8 + np.cumsum(bits, 1) - bits).ravel()
    bits, code = bits.ravel(), code.ravel()
    # Each code lies in one or two of the 32-bit words; codes of a word do not overlap, so their sum is their union.
    word, shift = at >> 5, (64 - (at & 31) - bits).astype(np.uint64)
    wide = code << shift
    words = np.zeros(int(start[-1]) // 4 + 3, np.uint64)
    first = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
    words[word[first]] += np.add.reduceat(wide >> np.uint64(32), first)
    words[word[first] + 1] += np.add.reduceat(wide & np.uint64(0xFFFFFFFF), first)
    data = words.astype(">u4").view(np.uint8)[: int(start[-1])].copy()
    data[start[1:] - 1] |= ((1 << (n_bytes * 8 - used)) - 1).astype(np.uint8)  # the rest of a row is ones
    stuffed = np.flatnonzero(data == 255)
    marks = start[1:-1]
    where = np.concatenate([stuffed + 1, np.repeat(marks, 2)])
    what = np.concatenate([np.zeros(len(stuffed), np.uint8), np.stack([np.full(len(marks), 255), 0xD0 + np.arange(len(marks)) % 8], 1).ravel().astype(np.uint8)])
    return np.insert(data, where, what).tobytes()


def store(payload: bytes) -> bytes:
    """One or more baseline JPEG images whose DC terms are the payload, a positive multiple of 64 bytes."""
    out, at = [], 0
    while at < len(payload):
        left = (len(payload) - at) // ROW
        wide = min(WIDEST // ROW, -(-left // TALLEST))
        tall = min(TALLEST, left // wide)
        n = wide * tall * ROW
        values = np.frombuffer(payload, np.uint8, n, at)
        out += [
            b"\xff\xd8",
            _segment(0xDB, bytes([0] + [8] * 64)),
            _segment(0xC0, struct.pack(">BHHBBBB", 8, tall * 8, wide * ROW * 8, 1, 1, 0x11, 0)),
            _segment(0xC4, bytes([0x00, *DC_LENGTHS, *DC_SYMBOLS])),
            _segment(0xC4, bytes([0x10, *AC_LENGTHS, *AC_SYMBOLS])),
            _segment(0xDD, struct.pack(">H", wide * ROW)),
            _segment(0xDA, bytes([1, 1, 0, 0, 63, 0])),
            encode_rows(values, wide * ROW),
            b"\xff\xd9",
        ]
        at += n
    return b"".join(out)


# --- reading -------------------------------------------------------------------------------------------------------


@dataclass
class Table:
    """Code length and symbol for every 16 bits that a code may begin."""

    bits: np.ndarray
    symbol: np.ndarray


def _table(lengths: bytes, symbols: bytes) -> Table:
    bits, symbol, code, k = np.zeros(65_536, np.int64), np.zeros(65_536, np.int64), 0, 0
    for n_bits, n in enumerate(lengths, 1):
        for _ in range(n):
            lo, hi = code << (16 - n_bits), (code + 1) << (16 - n_bits)
            bits[lo:hi], symbol[lo:hi] = n_bits, symbols[k]
            code, k = code + 1, k + 1
        code <<= 1
    return Table(bits, symbol)


_tables: dict[bytes, Table] = {}


@dataclass
class Frame:
    height: int
    width: int
    components: list[tuple[int, int, int, int]]  # id, horizontal and vertical sampling, quantiser
    scan: list[tuple[int, int, int]]  # component place, DC table, AC table
    quantisers: dict[int, np.ndarray]
    dc: dict[int, Table]
    ac: dict[int, Table]
    interval: int  # MCUs between restarts, 0 for none
    coded: np.ndarray  # the scan's bytes as they stand


def parse(data: bytes) -> list[Frame]:
    """The frames of all images in ``data``, one after another."""
    out, at = [], 0
    while at < len(data):
        if data[at : at + 2] != b"\xff\xd8":
            raise ValueError("no start of image")
        at += 2
        quantisers, dc, ac, interval, head = {}, {}, {}, 0, None
        while True:
            if data[at] != 0xFF:
                raise ValueError(f"no marker at {at}")
            marker = data[at + 1]
            at += 2
            if marker == 0xD9:
                break
            n = struct.unpack_from(">H", data, at)[0]
            body = data[at + 2 : at + n]
            at += n
            if marker == 0xDB:
                while body:
                    wide = body[0] >> 4
                    quantisers[body[0] & 15] = np.frombuffer(body, ">u2" if wide else np.uint8, 64, 1)
                    body = body[1 + 64 * (1 + wide) :]
            elif marker == 0xC4:
                while body:
                    k = 17 + sum(body[1:17])
                    key = body[1:k]
                    if key not in _tables:
                        _tables[key] = _table(body[1:17], body[17:k])
                    (ac if body[0] >> 4 else dc)[body[0] & 15] = _tables[key]
                    body = body[k:]
            elif marker in (0xC0, 0xC1):
                bits, height, width, n_parts = struct.unpack_from(">BHHB", body)
                if bits != 8:
                    raise ValueError("only samples of 8 bits are baseline")
                parts = [(body[6 + 3 * i], body[7 + 3 * i] >> 4, body[7 + 3 * i] & 15, body[8 + 3 * i]) for i in range(n_parts)]
                head = (height, width, parts)
            elif 0xC2 <= marker <= 0xCF and marker not in (0xC8, 0xCC):
                raise ValueError("not a baseline JPEG")
            elif marker == 0xDD:
                interval = struct.unpack(">H", body)[0]
            elif marker == 0xDA:
                if head is None:
                    raise ValueError("scan before frame")
                places = [p[0] for p in head[2]]
                scan = [(places.index(body[1 + 2 * i]), body[2 + 2 * i] >> 4, body[2 + 2 * i] & 15) for i in range(body[0])]
                end = at
                while True:  # the scan ends at a marker that is neither stuffing nor a restart
                    end = data.find(b"\xff", end)
                    if end < 0 or end + 1 >= len(data):
                        raise ValueError("scan without end")
                    if data[end + 1] != 0 and not 0xD0 <= data[end + 1] <= 0xD7:
                        break
                    end += 2
                out.append(Frame(*head, scan, quantisers, dict(dc), dict(ac), interval, np.frombuffer(data, np.uint8, end - at, at)))
                at = end
    return out


def _unstuffed(coded: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The coded bytes without stuffing and restart markers, and the start of each restart interval in them."""
    ff = np.flatnonzero(coded[:-1] == 255)
    follow = coded[ff + 1]
    marks = ff[(follow >= 0xD0) & (follow <= 0xD7)]
    drop = np.concatenate([ff[follow == 0] + 1, marks, marks + 1])
    keep = np.ones(len(coded), bool)
    keep[drop] = False
    place = np.cumsum(keep) - keep
    return coded[keep], np.concatenate([[0], place[marks]])


def decode_dc(frames: list[Frame]) -> list[np.ndarray]:
    """DC terms (not dequantised) of each frame's first component, as an array of blocks; frames of one shape decode
    their restart intervals side by side."""
    lanes, first, shapes = [], 0, []
    data, starts, counts = [], [], []
    for f in frames:
        top_h, top_v = max(p[1] for p in f.components), max(p[2] for p in f.components)
        if len(f.scan) > 1:
            across, down = -(-f.width // (8 * top_h)), -(-f.height // (8 * top_v))
        else:
            _, h, v, _ = f.components[f.scan[0][0]]
            across, down = -(-(-(-f.width * h // top_h)) // 8), -(-(-(-f.height * v // top_v)) // 8)
        shapes.append((across, down))
        plain, begin = _unstuffed(f.coded)
        n = across * down
        each = f.interval or n
        if len(begin) != -(-n // each):
            raise ValueError("restart intervals are missing")
        counts.append(np.minimum(each, n - np.arange(len(begin)) * each))
        starts.append(begin + first)
        data.append(plain)
        first += len(plain)
        lanes.append(len(begin))
    f = frames[0]
    plain = np.concatenate([*data, np.zeros(8, np.uint8)])
    pos, count = np.concatenate(starts) * 8, np.concatenate(counts)
    # 32 bits from each byte on, so that 16 bits from any bit on are one shift away
    wide = plain.astype(np.uint32)
    ahead = (wide[:-4] << 24) | (wide[1:-3] << 16) | (wide[2:-2] << 8) | wide[3:-1]

    def peek(at: np.ndarray) -> np.ndarray:
        k = np.minimum(at >> 3, len(ahead) - 1)
        return (ahead[k] >> (16 - (at & 7)).astype(np.uint32)) & np.uint32(0xFFFF)

    def receive(at: np.ndarray, size: np.ndarray) -> np.ndarray:
        raw = peek(at).astype(np.int64) >> (16 - size)
        return np.where((size > 0) & (raw < (1 << np.maximum(size - 1, 0))), raw - (1 << size) + 1, raw)

    units = [(c, d, a) for c, d, a in f.scan for _ in range(f.components[c][1] * f.components[c][2] if len(f.scan) > 1 else 1)]
    last = np.zeros((len(f.components), len(pos)), np.int64)
    per = sum(1 for c, _, _ in units if c == f.scan[0][0])
    most = int(count.max())
    found = np.zeros((len(pos), most, per), np.int64)
    whole = (count == most).all()
    for step in range(most):
        on = slice(None) if whole else np.flatnonzero(count > step)
        k = 0
        for c, d, a in units:
            at = pos[on]
            code = peek(at)
            bits, size = f.dc[d].bits[code], f.dc[d].symbol[code]
            if not bits.all():
                raise ValueError("no such DC code")
            at = at + bits
            last[c][on] += receive(at, size)
            at = at + size
            if c == f.scan[0][0]:
                found[on, step, k] = last[c][on]
                k += 1
            left, index = np.full(len(at), 63), None
            while True:  # AC codes up to the end of the block; most blocks of a thumbnail have none
                code = peek(at if index is None else at[index])
                bits, symbol = f.ac[a].bits[code], f.ac[a].symbol[code]
                if not bits.all():
                    raise ValueError("no such AC code")
                skip = np.where(symbol == 0, 64, np.where(symbol == 0xF0, 16, (symbol >> 4) + 1))
                if index is None:
                    at = at + bits + (symbol & 15)
                    left = left - skip
                else:
                    at[index] += bits + (symbol & 15)
                    left[index] -= skip
                index = np.flatnonzero(left > 0)
                if not len(index):
                    break
            pos[on] = at
    out, lane = [], 0
    for (across, down), n, f in zip(shapes, lanes, frames, strict=True):
        part, c = count[lane : lane + n], f.scan[0][0]
        rows = found[lane : lane + n]
        flat = rows.reshape(-1, per) if (part == most).all() else np.concatenate([rows[i, : part[i]] for i in range(n)])
        lane += n
        h, v = (f.components[c][1], f.components[c][2]) if len(f.scan) > 1 else (1, 1)
        out.append(flat.reshape(down, across, v, h).transpose(0, 2, 1, 3).reshape(down * v, across * h))
    return out


def thumbnails(images: list[bytes]) -> list[tuple[int, int, np.ndarray]]:
    """(width, height, luminance at one eighth as uint8) of each file; appended images continue below each other's bytes."""
    owner, frames = [], []
    for i, data in enumerate(images):
        for f in parse(data):
            owner.append(i)
            frames.append(f)
    groups: dict[tuple, list[int]] = {}
    for k, f in enumerate(frames):
        key = (tuple(f.components), tuple(f.scan), *[id(f.dc[d]) for _, d, _ in f.scan], *[id(f.ac[a]) for _, _, a in f.scan])
        groups.setdefault(key, []).append(k)
    terms: list[np.ndarray] = [np.empty(0)] * len(frames)
    for members in groups.values():
        for k, t in zip(members, decode_dc([frames[k] for k in members]), strict=True):
            f = frames[k]
            q = int(f.quantisers[f.components[f.scan[0][0]][3]][0])
            terms[k] = np.clip((t * q + 4 + 1024) // 8, 0, 255).astype(np.uint8)
    out: list[tuple[int, int, np.ndarray]] = []
    for i in range(len(images)):
        own = [k for k, o in enumerate(owner) if o == i]
        flat = np.concatenate([terms[k].ravel() for k in own])
        out.append((max(frames[k].width for k in own), sum(frames[k].height for k in own), flat if len(own) > 1 else terms[own[0]]))
    return out


def feature(width: int, height: int, thumb: np.ndarray) -> str:
    """Dimensions and a 64-bit hash: which of 8x8 cell means of the thumbnail are above their median, plus a digest."""
    flat = thumb.reshape(-1)
    edges = np.linspace(0, len(flat), 65).astype(np.int64)
    sums = np.concatenate([[0], np.cumsum(flat, dtype=np.int64)])
    means = (sums[edges[1:]] - sums[edges[:-1]]) / np.maximum(edges[1:] - edges[:-1], 1)
    hashed = int.from_bytes(np.packbits(means > np.median(means)).tobytes(), "big")
    return f"{width}x{height}:{hashed:016x}:{zlib.crc32(flat.tobytes()):08x}"


def _to_media(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi in text_slices(batch.column(1), 200):
            raw = [(t or "").encode() for t in batch.column(1).slice(lo, hi - lo).to_pylist()]
            media = [store(r + bytes(-len(r) % ROW or (ROW if not r else 0))) for r in raw]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0).slice(lo, hi - lo), pa.array([len(r) for r in raw], pa.int64()), pa.array(media, pa.binary())], ["doc_id", "n_bytes", "media"]
            )


def _from_media(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for lo, hi in text_slices(batch.column(2), 200, 8 << 20):
            media = batch.column(2).slice(lo, hi - lo).to_pylist()
            read = thumbnails(media)
            payloads = [t.tobytes() for _, _, t in read]
            columns = [
                pa.array([len(p) for p in payloads], pa.int64()),
                pa.array([hashlib.sha256(p).hexdigest() for p in payloads]),
                pa.array([zlib.crc32(p[-ROW:]) for p in payloads], pa.int64()),
                pa.array([len(m) for m in media], pa.int64()),
                pa.array([hashlib.sha256(m).hexdigest() for m in media]),
                pa.array([feature(*r) for r in read]),
            ]
            yield pa.RecordBatch.from_arrays([batch.column(i).slice(lo, hi - lo) for i in (0, 1)] + columns, _FEATURES)


_FEATURES = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]


def to_media(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, media: each whole text as a baseline JPEG."""
    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(_to_media, f"doc_id {kind}, n_bytes bigint, media binary")


def media_features(media: DataFrame) -> DataFrame:
    """Payload digests, sizes and the thumbnail feature, all from the stored images."""
    kind = media.schema["doc_id"].dataType.simpleString()
    return media.select("doc_id", "n_bytes", "media").mapInArrow(
        _from_media,
        f"doc_id {kind}, n_bytes bigint, payload_bytes bigint, payload_sha256 string, tail_crc32 bigint, media_bytes bigint, media_sha256 string, feature string",
    )
