"""Exact Jaccard join of documents as sets of word shingles, in a metric space.

Jaccard distance (1 - similarity) is a metric, so pivots and the triangle inequality can divide the join.
Two whole texts link when ``den * intersection >= num * union``.  Steps:

1. *Level 0, families.*  Nearly all documents are at distance 1 from any one document, so document pivots
   cannot divide a whole corpus: the window around every region's border would hold all of it.  The first
   division therefore uses virtual pivots.  Shingles are dealt by hash into more parts than two linked sets
   of these sizes can differ in elements; so linked sets agree in the whole of at least one part (a pigeonhole
   bound, no estimate).  Sets that agree in a part meet in its cell; cells hang together by their smallest
   document; the components of that are the families, and no link leaves a family.  In a family too large for one
   task many texts may share no more than a passage; there linked sets must also share one of the rarest shingles
   that make up more than the threshold distance of each, and families are the components of that.
2. *Voronoi regions.*  A family too large for one task gets pivots; each document goes to the region of its
   nearest pivot and to every region whose pivot is at most twice the threshold distance farther (the window
   that the triangle inequality demands).  Documents within the threshold of a pivot are linked with it.  A
   region whose documents all are is finished; where some are not, those so near the pivot that none of the
   others can reach them are settled and leave.  The rest is divided again, until regions are small.
3. *Leaves.*  A small region is joined exactly in one task, its first documents serving as pivots whose
   distances spare most comparisons.  A region that pivots do not divide (all within the window of each
   other) is joined in pairs of blocks.
4. Links and equal sets give components.

Nothing is sampled, capped or dropped.  Nulls, empty texts and texts without words have the empty set and link
with nothing.  Equal sets meet once, by their smallest doc_id.  Rows that share a doc_id are one document: what
links any of its texts links it; each row is returned.  Rows without doc_id are returned unlinked, with a null
component.  An empty table gives an empty result; other columns are ignored.

At scale: text is read once for cells and once for the members of families; what is shuffled per document
is 16 bytes for each cell, packed by the batch, and each batch sends a cell once.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import discard, mix64, open_fs, text_slices
from .common import staged as staged_whole
from .graph import components
from .shingles import shingle_sets

_U = np.uint64
_SENT = "bucket int, kind int, a bigint, b bigint, n bigint, data binary"
_NAMES = ["bucket", "kind", "a", "b", "n", "data"]
_TYPES = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary()]
LEAF_DOCS, LEAF_BYTES, MOST_PIVOTS, EPS = 2048, 32 << 20, 64, 1e-9
#: Texts in an Arrow batch; equal sets of a batch send their cells once.
BATCH_ROWS = 2000


def staged(df: DataFrame, name: str) -> DataFrame:
    return staged_whole(df, name, batch_rows=BATCH_ROWS)


def _parts(batches: Iterator[pa.RecordBatch], text: int, most_rows: int = 500, most_bytes: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """The batches in parts whose texts (column ``text``) are few and short together: their sets are larger than they are."""
    for batch in batches:
        for lo, hi in text_slices(batch.column(text), most_rows, most_bytes):
            yield batch.slice(lo, hi - lo)


@lru_cache(maxsize=8)
def ring_edges(num: int, den: int) -> np.ndarray:
    """Largest set size of each ring; sets that can link are in the same ring or in neighbouring ones."""
    edges = [1]
    while edges[-1] < 1 << 40:
        edges.append(max(edges[-1] + 1, edges[-1] * den // num))
    return np.array(edges, np.int64)


@lru_cache(maxsize=4096)
def parts_of(edge: int, num: int, den: int) -> tuple[int, int, tuple[tuple[int, ...], ...] | None]:
    """(most elements in which two linked sets of at most ``edge`` elements differ, number of parts, groups).

    With ``differ + t`` parts, linked sets agree in at least t of them, so any t parts may make a cell together.  Small
    sets have few parts and use t = 3 or 2: else a passage that many short texts share would fill whole parts.
    """
    differ = 2 * edge * (den - num) // (den + num)
    if differ == 0:
        return 0, 1, None
    t = 3 if differ <= 4 else 2 if differ <= 12 else 1
    if t == 1:
        return differ, differ + 3 + differ // 16, None
    return differ, differ + t, tuple(combinations(range(differ + t), t))


def cells(s: np.ndarray, num: int, den: int) -> np.ndarray:
    """Cell names of a sorted set, for its ring and the next: the contents of each part, or of each group of parts.

    Linked sets that both fill more than ``differ`` parts agree in one that is filled.  If one of them does, so does a
    part in which they agree; if neither does, both get the cells of their empty parts, too.
    """
    if not len(s):
        return np.empty(0, np.uint64)
    edges = ring_edges(num, den)
    ring = int(np.searchsorted(edges, len(s)))
    sums = np.zeros(len(s) + 1, np.uint64)
    out = []
    with np.errstate(over="ignore"):
        np.cumsum(mix64(s ^ _U(0xA5A5A5A5A5A5A5A5)), out=sums[1:])
        high = s >> _U(32)
        for j in (ring, ring + 1):
            differ, m, groups = parts_of(int(edges[j]), num, den)
            borders = np.searchsorted(high, (np.arange(1, m, dtype=np.uint64) << _U(32)) // _U(m) + _U(1) if m > 1 else np.empty(0, np.uint64))
            at = np.concatenate([[0], borders, [len(s)]])
            filled = at[1:] > at[:-1]
            total = sums[at[1:]] - sums[at[:-1]]
            every = filled.sum() <= differ
            if groups is not None:
                rows = np.array(groups)
                total, filled = total[rows].sum(1, dtype=np.uint64), filled[rows].any(1)
            part = np.arange(len(total)) if every else np.flatnonzero(filled)
            out.append(mix64(total[part] + mix64(part.astype(np.uint64) + _U(j) * _U(0x9E3779B97F4A7C15) + _U(1))))
    return np.concatenate(out)


def _arrow(columns) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(columns, _TYPES, strict=True)], _NAMES)


def _meet(keys: np.ndarray, docs: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of equal keys the first document stays; (its keys, its docs, others, the one that each meets)."""
    order = np.lexsort((docs, keys))
    keys, docs = keys[order], docs[order]
    first = np.ones(len(keys), bool)
    np.not_equal(keys[1:], keys[:-1], out=first[1:])
    lead = docs[first][np.cumsum(first) - 1] if len(keys) else docs
    rest = ~first & (docs != lead)
    pairs = np.unique(np.stack([docs[rest], lead[rest]]), axis=1) if rest.any() else np.empty((2, 0), np.int64)
    return keys[first], docs[first], pairs[0], pairs[1]


def _send(n: int, num: int, den: int, buckets: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _parts(batches, 1, BATCH_ROWS, 16 << 20):
            ids = part.column(0).to_pylist()
            sets = shingle_sets(part.column(1), n)
            names = [
                (np.array([s.sum(dtype=np.uint64), np.bitwise_xor.reduce(mix64(s + _U(1))), len(s)], np.uint64)).tobytes() if len(s) else None
                for s in sets
            ]
            spread = [hash(x) % buckets for x in ids]
            yield _arrow([spread, [0] * len(ids), ids, [None] * len(ids), [len(s) for s in sets], names])
            new: dict[bytes, int] = {}  # equal sets of a batch send their cells once
            for i, name in enumerate(names):
                if name is not None and ids[i] is not None and (name not in new or ids[i] < ids[new[name]]):
                    new[name] = i
            if not new:
                continue
            own = [cells(sets[i], num, den) for i in new.values()]
            docs = np.repeat(np.array([ids[i] for i in new.values()], np.int64), [len(x) for x in own])
            keys, docs, a, b = _meet(np.concatenate(own), docs)
            if len(a):
                yield _arrow([(a % buckets).tolist(), [1] * len(a), a, b, [None] * len(a), [None] * len(a)])
            bucket = (keys % _U(buckets)).astype(np.int64)
            order = np.argsort(bucket, kind="stable")
            keys, docs, bucket = keys[order], docs[order], bucket[order]
            at = np.concatenate([[0], np.flatnonzero(np.diff(bucket)) + 1, [len(bucket)]])
            data = [keys[x:y].tobytes() + docs[x:y].tobytes() for x, y in zip(at[:-1], at[1:], strict=True)]
            k = len(data)
            yield _arrow([bucket[at[:-1]], [2] * k, [None] * k, [None] * k, [None] * k, data])

    return run


def _meet_again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by bucket: documents and meetings pass, the cells of each bucket become meetings."""
    now, held = None, []

    def close() -> Iterator[pa.RecordBatch]:
        keys = np.concatenate([np.frombuffer(x, np.uint64, len(x) // 16) for x in held])
        docs = np.concatenate([np.frombuffer(x, np.int64, offset=len(x) // 2) for x in held])
        _, _, a, b = _meet(keys, docs)
        if len(a):
            yield _arrow([[0] * len(a), [1] * len(a), a, b, [None] * len(a), [None] * len(a)])

    for batch in batches:
        kinds = batch.column(1).to_numpy()
        passing = np.flatnonzero(kinds < 2)
        if len(passing):
            yield batch.take(pa.array(passing))
        for i in np.flatnonzero(kinds == 2).tolist():
            bucket = batch.column(0)[i].as_py()
            if held and bucket != now:
                yield from close()
                held = []
            now = bucket
            held.append(batch.column(5)[i].as_py())
    if held:
        yield from close()


def _shared_rare(codes: np.ndarray, starts: np.ndarray, sizes: np.ndarray, kinds: int, num: int, den: int) -> tuple[list[list[int]], np.ndarray, np.ndarray]:
    """(of each set its rarest codes that another has, sets listed by code, where each code's list begins).

    A set drops at most ``n - num * n / den`` codes in a linked one, so of that many and one more, the rarest first, it
    shares one; a code of no other set takes a place and is not listed.
    """
    times = np.bincount(codes, minlength=kinds).astype(np.int32)
    doc = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
    first = sizes - -(-sizes * num // den) + 1
    # set by set, as a sort of all codes would hold many times their size
    taken = [np.empty(0, np.int64)]
    for lo, n, most in zip(starts.tolist(), sizes.tolist(), first.tolist(), strict=True):
        own = codes[lo : lo + n]
        rarest = np.lexsort((own, times[own]))[:most]
        taken.append(rarest[times[own[rarest]] > 1] + lo)
    taken = np.concatenate(taken)
    by_doc = np.searchsorted(doc[taken], np.arange(len(sizes) + 1))
    listed = [codes[taken[a:b]].tolist() for a, b in zip(by_doc[:-1], by_doc[1:], strict=True)]
    by_code = taken[np.argsort(codes[taken], kind="stable")]
    return listed, doc[by_code], np.searchsorted(codes[by_code], np.arange(kinds + 1))


def leaf_links(ids: list[int], sets: list[np.ndarray], num: int, den: int, every_link: bool = False) -> list[tuple[int, int]]:
    """Links of a small region; without ``every_link`` only as many as its components need."""
    n = len(ids)
    if n < 2:
        return []
    sizes = np.array([len(s) for s in sets])
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    kinds, codes = np.unique(np.concatenate(sets), return_inverse=True)
    codes = codes.astype(np.int32)
    mark, group, index = np.zeros(len(kinds), bool), np.arange(n), np.arange(n)
    radius, pivots, out = 1 - num / den + EPS, [], []
    listed, lists, at = _shared_rare(codes, starts, sizes, len(kinds), num, den)
    for i in range(n):
        may = np.zeros(n, bool)
        for c in listed[i]:
            may[lists[at[c] : at[c + 1]]] = True
        may &= index > i
        if not every_link:
            may &= group != group[i]
        may &= (den * np.minimum(sizes, sizes[i]) >= num * np.maximum(sizes, sizes[i]))
        for d in pivots:
            may &= np.abs(d - d[i]) <= radius
        few = np.flatnonzero(may)
        if not len(few):
            continue
        own = codes[starts[i] : starts[i] + sizes[i]]
        mark[own] = True
        if len(pivots) < 8 or 2 * sizes[few].sum() > len(codes):
            common = np.add.reduceat(mark[codes], starts, dtype=np.int64)
        else:  # only the codes of those that may link are looked at
            common = np.zeros(n, np.int64)
            first = np.concatenate([[0], np.cumsum(sizes[few])[:-1]])
            picked = np.concatenate([codes[starts[j] : starts[j] + sizes[j]] for j in few.tolist()])
            common[few] = np.add.reduceat(mark[picked], first, dtype=np.int64)
        mark[own] = False
        union = sizes + sizes[i] - common
        if len(pivots) < 8:
            pivots.append(1 - common / union)
        near = np.flatnonzero(may & (den * common >= num * union))
        for j in near.tolist():
            if every_link or group[j] != group[i]:
                out.append((ids[j], ids[i]))
                group[group == group[j]] = group[i]
    return out


def _leaves(n: int, num: int, den: int, every_link: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, ids, sets = None, [], []

        def close():
            links = leaf_links(ids, sets, num, den, every_link)
            return pa.RecordBatch.from_arrays(
                [pa.array([x[0] for x in links], pa.int64()), pa.array([x[1] for x in links], pa.int64())], ["a", "b"]
            )

        for batch in _parts(batches, 2):
            own = shingle_sets(batch.column(2), n)
            for region, doc, s in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), own, strict=True):
                if region != now and ids:
                    yield close()
                    ids, sets = [], []
                now = region
                ids.append(doc)
                sets.append(s)
        if ids:
            yield close()

    return run


def _divide(n: int, num: int, den: int, most_bytes: int = 8 << 20):
    """Distances to a region's pivots: (region of the pivot, document, distance, text) inside the windows.

    Rows come sorted by region and part; in each the pivots come first, once, and then the documents.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, names, own, known = None, [], [], None

        def close():
            at = pa.array(out[4], pa.int64())
            return pa.RecordBatch.from_arrays(
                [pa.array(out[0], pa.string()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64()), pa.array(out[3], pa.int64()), text.take(at)],
                ["region", "doc_id", "d", "linked", "text"],
            )

        for batch in _parts(batches, 4):
            region, salt, kind, doc, text = (batch.column(i) for i in range(5))
            sets = shingle_sets(text, n)
            lengths = pc.fill_null(pc.binary_length(text), 0).to_pylist()
            out, size = [[] for _ in range(5)], 0
            for i, (r, part, k, x) in enumerate(zip(region.to_pylist(), salt.to_pylist(), kind.to_pylist(), doc.to_pylist(), strict=True)):
                if (r, part) != now:
                    now, names, own, known = (r, part), [], [], None
                if k == 0:
                    names.append(x)
                    own.append(sets[i])
                    continue
                if known is None:
                    kinds = np.unique(np.concatenate(own))
                    inside = np.zeros((len(own), len(kinds)), bool)
                    for at, s in enumerate(own):
                        inside[at, np.searchsorted(kinds, s)] = True
                    known = kinds, inside, inside.sum(1)
                kinds, inside, sizes = known
                s = sets[i]
                at = np.minimum(np.searchsorted(kinds, s), len(kinds) - 1)
                common = inside[:, at[kinds[at] == s]].sum(1)
                union = sizes + len(s) - common
                d = 1 - common / union
                for k in np.flatnonzero(d <= d.min() + 2 * (1 - num / den) + EPS).tolist():
                    for column, v in zip(out, (f"{r}/{names[k]}", x, float(d[k]), names[k] if den * common[k] >= num * union[k] else None, i), strict=True):
                        column.append(v)
                    size += lengths[i]
                if size > most_bytes:  # a text goes to as many regions as have it in their window
                    yield close()
                    out, size = [[] for _ in range(5)], 0
            yield close()

    return run


def _region_links(members: DataFrame, n: int, num: int, den: int, every_link: bool, leaf_docs: int) -> DataFrame:
    """Links inside each region of the stage ``members(region, doc_id, text)``, which is used up."""
    links, level, blocked = [], 0, None
    while True:
        sizes = members.groupBy("region").agg(F.count("*").alias("docs"), F.sum(F.octet_length("text")).alias("bytes"))
        sizes = staged(sizes.filter("docs > 1"), "regions")
        large = (F.col("docs") > leaf_docs) | ((F.col("bytes") > LEAF_BYTES) & (F.col("docs") > 2))
        small = members.join(sizes.filter(~large).select("region"), "region", "left_semi")
        links.append(_join_leaves(small, n, num, den, every_link))
        if sizes.filter(large).isEmpty():
            break
        level += 1
        rest = members.join(sizes.filter(large).drop("bytes"), "region")
        if level > 1:  # regions that pivots did not divide
            before = F.regexp_replace("region", "/[^/]*$", "")
            old = blocked.select(F.col("region").alias("up"), F.col("docs").alias("up_docs"))
            stuck = sizes.filter(large).join(old, before == F.col("up")).filter("docs * 10 > up_docs * 8").select("region")
            links.append(_blocks(rest.join(stuck, "region", "left_semi"), n, num, den, every_link, leaf_docs))
            rest = rest.join(stuck, "region", "left_anti")
        blocked = sizes
        count = F.least(F.lit(MOST_PIVOTS), (F.col("docs") / leaf_docs).cast("int") * 2 + 2)
        ranked = rest.select("region", "doc_id", "docs", F.xxhash64("doc_id", F.lit(level)).alias("h")).filter(
            F.pmod(F.col("h"), F.col("docs")) < 4 * count
        )
        first = Window.partitionBy("region").orderBy(F.pmod(F.col("h"), F.col("docs")), "h", "doc_id")
        chosen = ranked.withColumn("k", F.row_number().over(first)).filter(F.col("k") <= count).select("region", "doc_id")
        # A region is dealt in parts; its pivots (at most MOST_PIVOTS) go to each part once, not to each document.
        parts = (F.col("docs") / leaf_docs).cast("int") + 1
        given = rest.select("region", F.pmod(F.xxhash64("doc_id"), parts).cast("int").alias("salt"), F.lit(1).alias("kind"), "doc_id", "text")
        pivots = rest.join(chosen, ["region", "doc_id"], "left_semi").withColumn("salt", F.explode(F.sequence(F.lit(0), parts - 1)))
        given = given.union(pivots.select("region", "salt", F.lit(0).alias("kind"), "doc_id", "text"))
        given = given.repartition("region", "salt").sortWithinPartitions("region", "salt", "kind", "doc_id")
        divided = given.mapInArrow(_divide(n, num, den), "region string, doc_id bigint, d double, linked bigint, text string")
        divided = staged(divided, "divided")
        discard(members)
        links.append(staged(divided.filter("linked is not null and linked <> doc_id").select(F.col("doc_id").alias("a"), F.col("linked").alias("b")), "links"))
        if every_link:
            members = staged(divided.select("region", "doc_id", "text"), "members")
        else:
            outside = divided.filter("linked is null").groupBy("region").agg(F.min("d").alias("nearest"))
            members = divided.join(outside, "region").filter(F.col("d") >= F.col("nearest") - F.lit(1 - num / den + EPS))
            members = staged(members.select("region", "doc_id", "text"), "members")
        discard(divided)
    discard(members)
    out = links[0]
    for x in links[1:]:
        out = out.union(x)
    return out


def _prints(s: np.ndarray, bits: int) -> np.ndarray:
    """Shortened names of shingles: ``bits`` for the bucket, 32 within it.  Two shingles of one name count as one, which
    makes a name less rare and groups more, never fewer."""
    return s >> _U(32 - bits)


def _count(n: int, bits: int, most: int = 2_000_000):
    """Batches of texts become (bucket, names of one text, names of several with their counts): four bytes a name."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size = [], 0

        def close():
            names, times = np.unique(np.concatenate(held), return_counts=True)
            at = np.searchsorted(names >> _U(32), np.arange((1 << bits) + 1, dtype=np.uint64))
            short, once = names.astype(np.uint32), times == 1
            rows: list[list] = [[], [], []]
            for k, (lo, hi) in enumerate(zip(at[:-1].tolist(), at[1:].tolist(), strict=True)):
                if hi > lo:
                    own, many = short[lo:hi], ~once[lo:hi]
                    pairs = np.stack([own[many], times[lo:hi][many].astype(np.uint32)])
                    for column, v in zip(rows, (k, own[~many].tobytes(), pairs.tobytes()), strict=True):
                        column.append(v)
            return pa.RecordBatch.from_arrays([pa.array(rows[0], pa.int32()), pa.array(rows[1], pa.binary()), pa.array(rows[2], pa.binary())], ["bucket", "once", "many"])

        for part in _parts(batches, 0):
            for s in shingle_sets(part.column(0), n):
                held.append(np.unique(_prints(s, bits)))
                size += len(s)
            if size > most:
                yield close()
                held, size = [], 0
        if held:
            yield close()

    return run


def _frequent(bits: int, map_bits: int, most: int = 100_000):
    """Rows sorted by bucket become rows of at most ``most`` names each: a bucket's names in two texts or more, their
    counts, and in its first row a bit map of them all."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, names, times = None, [], []

        def close():
            every, at = np.unique(np.concatenate(names), return_inverse=True)
            n = np.bincount(at, np.concatenate(times)).astype(np.int64)
            every, n = every[n > 1].astype(np.uint64), n[n > 1]
            there = np.zeros(1 << map_bits - bits, bool)
            there[every >> _U(32 + bits - map_bits)] = True
            full = (every | _U(now) << _U(32)).view(np.int64)
            for lo in range(0, max(1, len(full)), most):
                own = [v[lo : lo + most] for v in (full, n)]
                lists = [pa.ListArray.from_arrays(pa.array([0, len(v)], pa.int32()), pa.array(v)) for v in own]
                packed = pa.array([None if lo else np.packbits(there).tobytes()], pa.binary())
                yield pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), *lists, packed], ["bucket", "names", "df", "map"])

        for batch in batches:
            for bucket, once, many in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
                if bucket != now and names:
                    yield from close()
                    names, times = [], []
                now = bucket
                pairs = np.frombuffer(many, np.uint32).reshape(2, -1)
                names += [np.frombuffer(once, np.uint32), pairs[0]]
                times += [np.ones(len(once) // 4, np.uint32), pairs[1]]
        if names:
            yield from close()

    return run


_maps: dict[str, np.ndarray] = {}


def _map_of(folder: str, bits: int, map_bits: int) -> np.ndarray:
    """The bit maps of all buckets in one, at most 64 MB; one folder's at a time in a worker."""
    if folder not in _maps:
        from pyarrow import dataset

        _maps.clear()
        fs, inner = open_fs(folder)
        size = 1 << map_bits - bits - 3
        out = np.zeros(size << bits, np.uint8)
        for batch in dataset.dataset(inner, filesystem=fs, format="parquet").to_batches(columns=["bucket", "map"], batch_size=16, batch_readahead=1, fragment_readahead=1):
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                if x is not None:
                    out[k * size : (k + 1) * size] = np.frombuffer(x, np.uint8)
        _maps[folder] = out
    return _maps[folder]


def _explode(n: int, bits: int, map_bits: int, folder: str):
    """(doc_id, size of its set, name) of all names that the bit map has: those of two texts or more, and a few others."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        there = _map_of(folder, bits, map_bits)
        for part in _parts(batches, 1):
            sets = shingle_sets(part.column(1), n)
            sizes = np.array([len(s) for s in sets])
            names, doc = _prints(np.concatenate(sets), bits), np.repeat(np.arange(len(sets)), sizes)
            at = names >> _U(32 + bits - map_bits)
            keep = there[at >> _U(3)] >> (_U(7) - (at & _U(7))).astype(np.uint8) & 1 == 1
            names, doc = names[keep], doc[keep]
            yield pa.RecordBatch.from_arrays(
                [part.column(0).take(pa.array(doc)), pa.array(sizes[doc]), pa.array(names.view(np.int64))], ["doc_id", "n", "shingle"]
            )

    return run


def _by_rare_shingles(members: DataFrame, n: int, num: int, den: int) -> DataFrame:
    """The members of each region, divided into the components of sharing a rare shingle; the others go, as they link
    with nothing.  Of its ``n`` shingles a set drops at most ``n - num * n / den`` in a linked one, so of that many and
    one more, the rarest first, it shares at least one; shingles of no other set come first and need not be listed.

    Shingles are cut again for the join rather than stored: as a table they are larger than the texts.  For the count
    they travel packed, and for the join only those travel that a bit map takes for shared ones."""
    size = members.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    bits = min(20, max(6, (size >> 24).bit_length()))
    map_bits = min(29, bits + 21)
    counted = members.select("text").mapInArrow(_count(n, bits), "bucket int, once binary, many binary")
    counted = counted.repartition("bucket").sortWithinPartitions("bucket")
    packed = staged(counted.mapInArrow(_frequent(bits, map_bits), "bucket int, names array<bigint>, df array<bigint>, map binary"), "often")
    often = packed.select(F.explode(F.arrays_zip("names", "df")).alias("x")).select(F.col("x.names").alias("shingle"), F.col("x.df").alias("df"))
    every = members.select("doc_id", "text").mapInArrow(_explode(n, bits, map_bits, packed._staged_at), "doc_id bigint, n bigint, shingle bigint")
    own = Window.partitionBy("doc_id", "n")
    # Names grow with the documents, so they are not broadcast, however few they are here.
    shared = every.join(often.hint("merge"), "shingle").withColumn("k", F.row_number().over(own.orderBy("df", "shingle"))).withColumn("s", F.count("*").over(own))
    first = F.col("n") - F.ceil(F.col("n") * num / den) + 1  # at least 1
    shared = staged(shared.filter(F.col("k") <= first - (F.col("n") - F.col("s"))).select("doc_id", "shingle"), "rare")
    discard(packed)
    lead = shared.groupBy("shingle").agg(F.min("doc_id").alias("b"))
    groups = components(shared.join(lead, "shingle").select(F.col("doc_id").alias("a"), "b"), "rare-groups")
    groups = groups.select(F.col("node").alias("doc_id"), F.col("component").cast("string").alias("group"))
    return members.join(groups, "doc_id").select(F.concat_ws(":", "region", "group").alias("region"), "doc_id", "text")


def _join_leaves(members: DataFrame, n: int, num: int, den: int, every_link: bool) -> DataFrame:
    dealt = members.select("region", "doc_id", "text").repartition("region").sortWithinPartitions("region", "doc_id")
    return staged(dealt.mapInArrow(_leaves(n, num, den, every_link), "a bigint, b bigint").distinct(), "links")


def _blocks(members: DataFrame, n: int, num: int, den: int, every_link: bool, leaf_docs: int) -> DataFrame:
    """Join of regions that pivots cannot divide: every pair of blocks is a leaf of its own."""
    count = F.ceil(F.col("docs") / F.lit(max(1, leaf_docs // 2))).cast("int")
    own = members.withColumn("blocks", count).withColumn("block", F.pmod(F.xxhash64("doc_id"), F.col("blocks")).cast("int"))
    pair = F.explode(F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda x: F.concat_ws("-", F.least(x, F.col("block")), F.greatest(x, F.col("block")))))
    own = own.select("region", "doc_id", "text", pair.alias("pair")).withColumn("region", F.concat_ws("#", "region", "pair"))
    return _join_leaves(own, n, num, den, every_link)


def self_join(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, every_link: bool = False, leaf_docs: int = LEAF_DOCS) -> tuple[DataFrame, DataFrame]:
    """(documents, links) of ``docs(doc_id, text)``.

    documents: doc_id, n_shingles, set_id (smallest doc_id with the same set, null for the empty set).
    links: (a, b) between documents that stand for their sets; all of them if ``every_link``, else enough to
    connect whatever is connected.
    """
    docs = docs.select(F.col("doc_id").cast("bigint"), F.col("text").cast("string"))
    size = docs.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    buckets = int(min(2**31 - 1, max(512, size // 3_000_000)))
    sent = docs.mapInArrow(_send(n, num, den, buckets), _SENT).repartition("bucket").sortWithinPartitions("bucket")
    met = staged(sent.mapInArrow(_meet_again, _SENT).drop("bucket"), "met")
    rows = met.filter("kind = 0").select(F.col("a").alias("doc_id"), F.col("n").alias("n_shingles"), F.col("data").alias("name"))
    lead = rows.filter("name is not null").groupBy("name").agg(F.min("doc_id").alias("set_id"))
    documents = staged(rows.join(lead, "name", "left").select("doc_id", "n_shingles", "set_id"), "sets")
    stands = documents.filter("set_id is not null and doc_id is not null").groupBy("doc_id").agg(F.min("set_id").alias("set_id"))
    pairs = met.filter("kind = 1").select("a", "b").distinct()
    pairs = pairs.join(stands.select(F.col("doc_id").alias("a"), F.col("set_id").alias("x")), "a")
    pairs = pairs.join(stands.select(F.col("doc_id").alias("b"), F.col("set_id").alias("y")), "b")
    families = components(pairs.select(F.col("x").alias("a"), F.col("y").alias("b")), "families")
    discard(met)
    members = families.select(F.col("node").alias("doc_id"), F.col("component").cast("string").alias("region"))
    # Members grow with the documents, so they are not broadcast, however few they are here.
    members = staged(docs.join(members.hint("merge"), "doc_id").select("region", "doc_id", "text"), "members")
    large = staged(members.groupBy("region").agg(F.count("*").alias("docs")).filter(F.col("docs") > leaf_docs).select("region"), "large")
    if not large.isEmpty():
        rest = _by_rare_shingles(members.join(large, "region", "left_semi"), n, num, den)
        fewer = staged(members.join(large, "region", "left_anti").unionByName(rest), "members")
        discard(members)
        members = fewer
    return documents, _region_links(members, n, num, den, every_link, leaf_docs)


def join_components(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100, leaf_docs: int = LEAF_DOCS) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id that links reach, itself included), set_id; a row per row."""
    documents, links = self_join(docs, n, num, den, leaf_docs=leaf_docs)
    groups = components(links, "linked").select(F.col("node").alias("set_id"), "component")
    return documents.join(groups, "set_id", "left").select(
        "doc_id", "n_shingles", F.coalesce("component", "set_id", "doc_id").alias("component_id"), "set_id"
    )


def keep_one(docs: DataFrame, n: int = 5, num: int = 80, den: int = 100) -> DataFrame:
    """The documents less all but the smallest doc_id of each group; all columns stay.

    Rows without doc_id stay, and so do documents without words.  Of rows that repeat a doc_id one stays, the first by
    its columns' text (columns of any type, under any name).
    """
    groups = join_components(docs, n, num, den)
    drop = groups.filter("component_id <> doc_id").select("doc_id").distinct().withColumn("__drop", F.lit(True))
    again = docs.groupBy("doc_id").agg(F.count("*").alias("__n")).filter("__n > 1 and doc_id is not null").drop("__n").withColumn("__again", F.lit(True))
    known = staged(drop.join(again, "doc_id", "full"), "to-drop")
    names = [f"`{c}`" for c in docs.columns]
    left = docs.join(known, "doc_id", "left").filter("__drop is null")
    once = left.filter("__again is null").select(*names)
    first = Window.partitionBy("doc_id").orderBy(F.to_json(F.struct(*names)))
    repeated = left.filter("__again").withColumn("__copy", F.row_number().over(first)).filter("__copy = 1").select(*names)
    return once.unionByName(repeated)
