"""Content-addressed store of token ids.

A rolling hash over the ids cuts each document's id stream into chunks, so an edit moves only the cuts near
it.  Chunks are named by a digest of their bytes and stored once; a document is a recipe (the digests of its
chunks, in order) with a Merkle root over them.  Layout under one folder, all zstd Parquet:

* ``chunks/``  digest, ids as little-endian bytes - one row per distinct chunk,
* ``recipes/`` part, pos, doc_id, n_tokens, root, digests, lengths, before - in ascending doc_id order: files
  follow each other by ``part``, rows by ``pos``; ``before`` counts the ids ahead of a row in its part.

Nulls and empty texts give the end id alone.  A null doc_id sorts first.  Repeated rows and repeated doc_ids
are kept as rows of their own; ties of doc_id are ordered by root.  An empty table gives an empty result.
Other columns are ignored.

At scale: text is read once and never shuffled; ids cross the network once, after each task has dropped the
chunks it already sent (so a group of copies sends one copy per task); reading back moves only digests and
checksums, as a checksum of a document follows from those of its chunks.
"""

from __future__ import annotations

import bisect
import itertools
import zlib
from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bulk_pieces import bulk_encoder
from .common import mix64, new_folder, text_slices

WINDOW, LEAST, MOST, CUT_BITS = 16, 64, 1024, 8
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_SENT_SCHEMA = (
    "key binary, kind int, doc_id bigint, n_tokens bigint, root binary, digests binary, lengths binary, ids binary"
)
_RECIPE_SCHEMA = (
    "part int, pos bigint, doc_id bigint, n_tokens bigint, root binary, digests binary, lengths binary, before bigint"
)


with np.errstate(over="ignore"):
    _RANDOM = mix64(np.arange(1 << 16, dtype=np.uint64) + np.uint64(1))


class _Powers:
    up = np.ones(1, np.uint64)
    down = np.ones(1, np.uint64)

    @classmethod
    def upto(cls, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(cls.up) < n:
            size = max(n, 2 * len(cls.up))
            inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
            cls.up = np.cumprod(np.concatenate([[np.uint64(1)], np.full(size, _BASE)]), dtype=np.uint64)
            cls.down = np.cumprod(np.concatenate([[np.uint64(1)], np.full(size, inverse)]), dtype=np.uint64)
        return cls.up[:n], cls.down[:n]


def _candidates(ids: np.ndarray) -> np.ndarray:
    """Places where the rolling hash of the last ``WINDOW`` ids allows a cut after them."""
    up, down = _Powers.upto(len(ids))
    with np.errstate(over="ignore"):
        sums = np.cumsum(_RANDOM[ids] * down if ids.itemsize == 2 else mix64(ids.astype(np.uint64) + np.uint64(1)) * down, dtype=np.uint64)
        rolled = sums.copy()
        rolled[WINDOW:] -= sums[:-WINDOW]
        rolled *= up
    return np.flatnonzero(rolled < np.uint64(1 << (64 - CUT_BITS)))


def _ends(candidates: list[int], n: int) -> list[int]:
    ends, last = [], 0
    for c in candidates:
        while c + 1 - last > MOST:
            last += MOST
            ends.append(last)
        if c + 1 - last >= LEAST:
            last = c + 1
            ends.append(last)
    while n - last > MOST:
        last += MOST
        ends.append(last)
    if last < n:
        ends.append(n)
    return ends


def cut_points(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of an id stream, content-defined by a rolling hash of the last ``WINDOW`` ids."""
    return all_cut_points(ids, [0, len(ids)])[0]


def all_cut_points(ids: np.ndarray, bounds: list[int], block: int = 1 << 15) -> list[list[int]]:
    """:func:`cut_points` of each ``ids[a:b]`` between neighbouring bounds.

    Streams are hashed several at a time: no cut is made within ``LEAST`` ids of a stream's start, so the window of
    one that is made never reaches into the stream before.
    """
    out, k, n = [], 0, len(bounds) - 1
    while k < n:
        lo = bounds[k]
        to = max(k + 1, bisect.bisect_right(bounds, lo + block) - 1)
        found = _candidates(ids[lo : bounds[to]])
        at = np.searchsorted(found, np.array(bounds[k : to + 1]) - lo).tolist()
        found = found.tolist()
        for j in range(k, to):
            skip = bounds[j] - lo
            out.append(_ends([c - skip for c in found[at[j - k] : at[j - k + 1]]], bounds[j + 1] - bounds[j]))
        k = to
    return out


def digest(chunk: bytes) -> bytes:
    return blake2b(chunk, digest_size=16).digest()


def merkle_root(leaves: list[bytes]) -> bytes:
    """Root of the binary tree over the leaves; an odd node moves up unchanged."""
    level = leaves or [digest(b"")]
    while len(level) > 1:
        level = [
            digest(b"\1" + level[i] + level[i + 1]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)
        ]
    return level[0]


_SENT_TYPES = dict(
    key=pa.binary(), kind=pa.int32(), doc_id=pa.int64(), n_tokens=pa.int64(), root=pa.binary(), digests=pa.binary(), lengths=pa.binary(), ids=pa.binary()
)


def _sent_rows(n: int, kind: int, **given) -> pa.RecordBatch:
    given["kind"] = np.full(n, kind, np.int32)
    columns = [pa.array(given[c], t) if c in given else pa.nulls(n, t) for c, t in _SENT_TYPES.items()]
    return pa.RecordBatch.from_arrays(columns, list(_SENT_TYPES))


def _encode(path: str, end_id: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        enc = bulk_encoder(path)
        end = np.array([end_id], enc.dtype).tobytes()
        sent: set[bytes] = set()
        for batch in batches:
            for lo, hi in text_slices(batch.column(1)):
                doc_ids = batch.column(0).slice(lo, hi - lo)
                raws = enc.encode([x or "" for x in batch.column(1).slice(lo, hi - lo).to_pylist()])
                stream = end.join([*raws, b""])
                ids = np.frombuffer(stream, enc.dtype)
                bounds = [0, *itertools.accumulate(len(x) // ids.itemsize + 1 for x in raws)]
                cuts = all_cut_points(ids, bounds)
                chunks, sizes, keys, roots, digests, lengths = [], [], [], [], [], []
                at = 0
                for doc_id, first, ends in zip(doc_ids.to_pylist(), bounds, cuts):
                    leaves = []
                    for e in ends:
                        to = (first + e) * ids.itemsize
                        chunk = stream[at:to]
                        leaves.append(name := blake2b(chunk, digest_size=16).digest())
                        if name not in sent:
                            sent.add(name)
                            chunks.append((name, chunk))
                        at = to
                    if len(sent) > 500_000:  # bounds memory; a chunk sent twice is dropped later
                        sent.clear()
                    keys.append(digest(b"document" + repr(doc_id).encode()))
                    roots.append(merkle_root(leaves))
                    digests.append(b"".join(leaves))
                    sizes += [b - a for a, b in zip([0, *ends], ends)]
                    lengths.append(len(ends))
                sizes = np.array(sizes, "<u4").tobytes()
                till = [0, *itertools.accumulate(4 * n for n in lengths)]
                lengths = [sizes[a:b] for a, b in itertools.pairwise(till)]
                yield _sent_rows(len(raws), key=keys, kind=0, doc_id=doc_ids, n_tokens=np.diff(bounds), root=roots, digests=digests, lengths=lengths)
                if chunks:
                    names, parts = zip(*chunks)
                    yield _sent_rows(len(chunks), key=names, kind=1, ids=parts)

    return run


def _number(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Position and running count of ids within one sorted part."""
    from pyspark import TaskContext

    part, pos, before = TaskContext.get().partitionId(), 0, 0
    for b in batches:
        n = b.column("n_tokens").to_numpy()
        ahead = before + np.concatenate([[0], np.cumsum(n)[:-1]]).astype(np.int64) if len(n) else n
        yield pa.RecordBatch.from_arrays(
            [
                pa.array(np.full(len(n), part, np.int32)),
                pa.array(np.arange(pos, pos + len(n), dtype=np.int64)),
                *[b.column(c) for c in ("doc_id", "n_tokens", "root", "digests", "lengths")],
                pa.array(ahead),
            ],
            names=["part", "pos", "doc_id", "n_tokens", "root", "digests", "lengths", "before"],
        )
        pos, before = pos + len(n), before + int(n.sum())


def write_store(docs: DataFrame, tokenizer_path: str, end_id: int, folder: str | None = None) -> str:
    """Encode ``docs(doc_id, text)`` and write the store; returns its folder."""
    spark = docs.sparkSession
    folder = folder or new_folder(spark, "token-store")
    sent = docs.select("doc_id", "text").mapInArrow(_encode(tokenizer_path, end_id), _SENT_SCHEMA)
    first = Window.partitionBy("key", "kind").orderBy("doc_id")
    sent = sent.withColumn("copy", F.row_number().over(first)).filter("copy = 1 or kind = 0").drop("copy")
    sent = sent.withColumn("key", F.when(F.col("kind") == 1, F.col("key")))  # documents have no address of their own
    meta = [(bulk_encoder(tokenizer_path).dtype, end_id, tokenizer_path.rsplit("/", 1)[-1])]
    spark.createDataFrame(meta, "dtype string, end_id int, tokenizer string").coalesce(1).write.parquet(f"{folder}/meta")
    sent.write.option("compression", "zstd").partitionBy("kind").parquet(f"{folder}/sent")
    # The chunk half stays where it was written; recipes are small and are rewritten in doc_id order.
    recipes = _sent(spark, folder, 0).select("doc_id", "n_tokens", "root", "digests", "lengths")
    (
        recipes.repartitionByRange(F.col("doc_id").asc_nulls_first(), "root")
        .sortWithinPartitions(F.col("doc_id").asc_nulls_first(), "root")
        .mapInArrow(_number, _RECIPE_SCHEMA)
        .write.option("compression", "zstd")
        .parquet(f"{folder}/recipes")
    )
    return folder


def _sent(spark, folder: str, kind: int) -> DataFrame:
    return spark.read.schema(_SENT_SCHEMA).parquet(f"{folder}/sent").filter(F.col("kind") == kind)


def _check_chunks(dtype: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            raws = b.column(1).to_pylist()
            ids = [np.frombuffer(x, dtype) for x in raws]
            names = [digest(x) for x in raws]
            if names != b.column(0).to_pylist():
                raise ValueError("a stored chunk does not match its digest")
            yield pa.RecordBatch.from_arrays(
                [
                    pa.array(names, pa.binary()),
                    pa.array([len(x) for x in ids], pa.int64()),
                    pa.array([zlib.crc32(x.astype("<u4").tobytes()) for x in ids], pa.int64()),
                ],
                names=["digest", "n", "crc"],
            )

    return run


def _open_recipes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        part, pos, root, digests, lengths = (b.column(c).to_pylist() for c in ("part", "pos", "root", "digests", "lengths"))
        out: list[list] = [[] for _ in range(5)]
        for p, q, r, d, n in zip(part, pos, root, digests, lengths, strict=True):
            leaves = [d[i : i + 16] for i in range(0, len(d), 16)]
            if merkle_root(leaves) != r:
                raise ValueError(f"recipe {p}/{q} does not match its Merkle root")
            sizes = np.frombuffer(n, "<u4").astype(np.int64)
            after = (sizes.sum() - np.cumsum(sizes)).tolist()
            for column, values in zip(out, ([p] * len(leaves), [q] * len(leaves), leaves, sizes.tolist(), after), strict=True):
                column.extend(values)
        types = [pa.int32(), pa.int64(), pa.binary(), pa.int64(), pa.int64()]
        yield pa.RecordBatch.from_arrays(
            [pa.array(v, t) for v, t in zip(out, types, strict=True)], ["part", "pos", "digest", "size", "after"]
        )


_POLY = 0xEDB88320


def _times(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Product of polynomials over two elements modulo the checksum's polynomial, bit-reflected, elementwise."""
    out = np.zeros_like(a)
    for i in range(31, -1, -1):
        out ^= np.where((a >> np.uint64(i)) & np.uint64(1), b, np.uint64(0))
        b = (b >> np.uint64(1)) ^ np.where(b & np.uint64(1), np.uint64(_POLY), np.uint64(0))
    return out


def shift_crc(crc: np.ndarray, n_bytes: np.ndarray) -> np.ndarray:
    """What crc32 of some bytes adds to the crc32 of the same bytes with ``n_bytes`` more after them."""
    crc, power = crc.astype(np.uint64), np.uint64(1 << 30)  # x
    n = n_bytes.astype(np.uint64) * np.uint64(8)
    while n.any():
        on = (n & np.uint64(1)).astype(bool)
        if on.any():
            crc[on] = _times(crc[on], np.full(int(on.sum()), power))
        power = _times(np.array([power]), np.array([power]))[0]
        n >>= np.uint64(1)
    return crc


def store_meta(spark, folder: str):
    """The row (dtype, end_id, tokenizer) that says how the store's ids are written."""
    return spark.read.schema("dtype string, end_id int, tokenizer string").parquet(f"{folder}/meta").first()


def read_ids(spark, folder: str) -> DataFrame:
    """(part, pos, doc_id, ids): the ids of every document, put together from its chunks; a document is one row."""
    dtype = store_meta(spark, folder).dtype
    recipes = spark.read.schema(_RECIPE_SCHEMA).parquet(f"{folder}/recipes")
    used = recipes.select("part", "pos", "root", "digests", "lengths").mapInArrow(_open_recipes, "part int, pos bigint, digest binary, size bigint, after bigint")
    chunks = _sent(spark, folder, 1).select(F.col("key").alias("digest"), "ids")
    parts = F.array_sort(F.collect_list(F.struct((-F.col("after")).alias("at"), "ids")))
    whole = used.join(chunks, "digest").groupBy("part", "pos").agg(parts.alias("chunks"))

    @F.pandas_udf("array<bigint>")
    def joined(chunks):  # type: ignore[no-untyped-def]
        import pandas as pd

        return pd.Series([np.frombuffer(b"".join(c["ids"] for c in row), dtype).astype(np.int64) for row in chunks])

    return recipes.select("part", "pos", "doc_id").join(whole, ["part", "pos"]).select("part", "pos", "doc_id", joined("chunks").alias("ids"))


def read_store(spark, folder: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32, n_chunks, root of every document, all from the stored files.

    Every chunk's digest is computed from its stored bytes and compared with its address, every recipe's root from its
    digests; a chunk that is damaged, missing or of another length raises an error.
    """
    dtype = store_meta(spark, folder).dtype
    chunks = _sent(spark, folder, 1).select("key", "ids").mapInArrow(_check_chunks(dtype), "digest binary, n bigint, crc bigint")
    recipes = spark.read.schema(_RECIPE_SCHEMA).parquet(f"{folder}/recipes")

    @F.pandas_udf("bigint")
    def moved(crc, n):  # type: ignore[no-untyped-def]
        import pandas as pd

        return pd.Series(shift_crc(crc.to_numpy(), 4 * n.to_numpy()).astype(np.int64))

    used = recipes.select("part", "pos", "root", "digests", "lengths").mapInArrow(
        _open_recipes, "part int, pos bigint, digest binary, size bigint, after bigint"
    )
    sums = (
        used.join(chunks, "digest")
        .filter(F.col("n") == F.col("size"))
        .select("part", "pos", moved("crc", "after").alias("crc"))
        .groupBy("part", "pos")
        .agg(F.bit_xor("crc").alias("crc"), F.count("*").alias("found"))
    )
    parts = recipes.groupBy("part").agg(F.sum("n_tokens").alias("n"))
    ahead = F.coalesce(F.sum("n").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    parts = parts.select("part", ahead.alias("ahead"))
    n_chunks = (F.octet_length("lengths") / 4).cast("bigint")
    crc = F.when(F.col("found") == n_chunks, F.col("crc")).otherwise(
        F.raise_error(F.lit("a document's chunks are not all in the store")).cast("bigint")
    )
    return (
        recipes.join(sums, ["part", "pos"], "left")
        .join(parts, "part")
        .select(
            "doc_id",
            (F.col("before") + F.col("ahead")).alias("start"),
            "n_tokens",
            crc.alias("ids_crc32"),
            n_chunks.alias("n_chunks"),
            F.hex("root").alias("merkle_root"),
        )
    )
