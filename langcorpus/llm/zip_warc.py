"""WARC records in ZIP packages, read back by range without extraction.

Writing: each task packs its pages into ZIP files with two *stored* (uncompressed) members: ``archive/data.warc.gz``,
one gzip member per WARC record, and ``indexes/index.cdx``, a sorted line per record (address key, time, JSON with digest,
length and offset) in the form that other replay tools read.
Packages and members beyond 4 GB and more than 65,534 members get ZIP64 structures.  Of records with equal payloads
of at least ``least`` bytes the one with the smallest page_id is a response and the others are revisits that refer to
it and carry no payload; smaller payloads are always responses.

Reading: find the end-of-directory record from the tail (the ZIP64 locator if sizes are saturated), parse the central
directory, take the place of a stored member from its local header, read the index by range and then each record by
range.  A compressed member, a digest that does not match or a revisit without its response raises an error.

Null html is an empty payload.  A repeated page_id is a record of its own; among equal payloads all rows with the
smallest page_id are responses.  A null page_id sorts after all others as a candidate for the response.  An empty
table gives no package and an empty result; other columns are ignored.

At scale: packages are rolled at ``roll`` bytes and written whole under a name of the attempt, listed in a manifest
that only finished tasks reach, so a lost executor leaves no half package in it.  The payload moves once, keyed by
its digest; the choice of the response is a pre-aggregated minimum, and the join back can be split where one payload
is a third of all rows.
"""

from __future__ import annotations

import hashlib
import io
import json
import struct
import uuid
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import new_folder, open_fs, staged

DATA, INDEX = "archive/data.warc.gz", "indexes/index.cdx"
_LOCAL, _CENTRAL, _END, _END64, _LOCATOR = 0x04034B50, 0x02014B50, 0x06054B50, 0x06064B50, 0x07064B50
_MAX32, _MAX16 = 0xFFFFFFFF, 0xFFFF


# --- ZIP -----------------------------------------------------------------------------------------------------------


class ZipWriter:
    """Stored members only, to any stream; ``zip64`` forces the long structures (they are used where needed)."""

    def __init__(self, stream, zip64: bool = False):
        self.stream, self.at, self.members, self.zip64 = stream, 0, [], zip64

    def _write(self, data: bytes) -> None:
        self.stream.write(data)
        self.at += len(data)

    def add(self, name: str, data: bytes) -> None:
        crc, raw, long = zlib.crc32(data), name.encode(), self.zip64 or len(data) >= _MAX32
        extra = struct.pack("<HHQQ", 1, 16, len(data), len(data)) if long else b""
        size = _MAX32 if long else len(data)
        self.members.append((raw, crc, len(data), self.at))
        self._write(struct.pack("<IHHHHHIIIHH", _LOCAL, 45 if long else 20, 0, 0, 0, 33, crc, size, size, len(raw), len(extra)))
        self._write(raw + extra)
        self._write(data)

    def close(self) -> None:
        start = self.at
        for raw, crc, size, offset in self.members:
            long = self.zip64 or size >= _MAX32 or offset >= _MAX32
            extra = struct.pack("<HHQQQ", 1, 24, size, size, offset) if long else b""
            a, b = (_MAX32, _MAX32) if long else (size, offset)
            self._write(struct.pack("<IHHHHHHIIIHHHHHII", _CENTRAL, 45, 45 if long else 20, 0, 0, 0, 33, crc, a, a, len(raw), len(extra), 0, 0, 0, 0, b))
            self._write(raw + extra)
        n, size = len(self.members), self.at - start
        if self.zip64 or n >= _MAX16 or size >= _MAX32 or start >= _MAX32:
            end64 = self.at
            self._write(struct.pack("<IQHHIIQQQQ", _END64, 44, 45, 45, 0, 0, n, n, size, start))
            self._write(struct.pack("<IIQI", _LOCATOR, 0, end64, 1))
            n, size, start = min(n, _MAX16), _MAX32, _MAX32
        self._write(struct.pack("<IHHHHIIH", _END, 0, 0, n, n, size, start, 0))


@dataclass(frozen=True)
class Member:
    name: str
    method: int
    size: int
    stored_size: int
    header: int
    crc: int


class ZipReader:
    """Directory of a ZIP file and ranges of its stored members; ``read_at(offset, n)`` is all it needs."""

    def __init__(self, size: int, read_at):
        self.read_at = read_at
        tail = read_at(max(0, size - 65_557), min(size, 65_557))
        at = tail.rfind(struct.pack("<I", _END))
        if at < 0:
            raise ValueError("not a ZIP file: no end of central directory")
        n, length, start = struct.unpack_from("<HII", tail, at + 10)
        if _MAX32 in (length, start) or n == _MAX16:
            locator = at - 20
            if locator < 0 or struct.unpack_from("<I", tail, locator)[0] != _LOCATOR:
                raise ValueError("ZIP64 locator missing")
            end64 = read_at(struct.unpack_from("<Q", tail, locator + 8)[0], 56)
            if struct.unpack_from("<I", end64)[0] != _END64:
                raise ValueError("ZIP64 end of central directory missing")
            n, length, start = struct.unpack_from("<QQQ", end64, 32)
        directory, self.members, at = read_at(start, length), {}, 0
        for _ in range(n):
            sig, *_rest, method, _t, _d, crc, stored, full, n_name, n_extra, n_note, _disk, _i, _e, header = struct.unpack_from("<IHHHHHHIIIHHHHHII", directory, at)
            if sig != _CENTRAL:
                raise ValueError("central directory is damaged")
            name = directory[at + 46 : at + 46 + n_name].decode()
            extra, k = directory[at + 46 + n_name : at + 46 + n_name + n_extra], 0
            while k + 4 <= len(extra):
                kind, n_field = struct.unpack_from("<HH", extra, k)
                if kind == 1:  # only the saturated fields are there, in this order
                    at64 = k + 4
                    if full == _MAX32:
                        full, at64 = struct.unpack_from("<Q", extra, at64)[0], at64 + 8
                    if stored == _MAX32:
                        stored, at64 = struct.unpack_from("<Q", extra, at64)[0], at64 + 8
                    if header == _MAX32:
                        header = struct.unpack_from("<Q", extra, at64)[0]
                k += 4 + n_field
            self.members[name] = Member(name, method, full, stored, header, crc)
            at += 46 + n_name + n_extra + n_note

    def start(self, name: str) -> int:
        """Where a stored member's bytes begin."""
        m = self.members[name]
        if m.method != 0:
            raise ValueError(f"{name} is compressed; ranges need a stored member")
        head = self.read_at(m.header, 30)
        if struct.unpack_from("<I", head)[0] != _LOCAL:
            raise ValueError(f"{name} has no local header")
        return m.header + 30 + sum(struct.unpack_from("<HH", head, 26))

    def read(self, name: str, offset: int = 0, n: int | None = None) -> bytes:
        m = self.members[name]
        return self.read_at(self.start(name) + offset, m.size - offset if n is None else n)


# --- WARC ----------------------------------------------------------------------------------------------------------


def record_id(page_id, digest: str) -> str:
    return f"<urn:uuid:{uuid.UUID(hashlib.md5(f'{page_id}|{digest}'.encode()).hexdigest())}>"


def surt(url: str | None) -> str:
    """An address in the order that indexes are sorted by: the host's labels from the right, then the rest."""
    if not url or "://" not in url:
        return "-"
    host, slash, rest = url.split("://", 1)[1].partition("/")
    return (",".join(reversed(host.lower().split("."))) + ")" + slash + rest).replace(" ", "%20").replace("\r", "%0D").replace("\n", "%0A")


def warc_record(page_id, url: str | None, payload: bytes, digest: str, refers_to: int | None, revisit: bool) -> bytes:
    lines = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {record_id(page_id, digest)}",
        "WARC-Date: 2024-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Page-Id: {'' if page_id is None else page_id}",
        f"X-Payload-Length: {len(payload)}",
    ]
    if url is not None:
        lines.append("WARC-Target-URI: " + url.replace("\r", "%0D").replace("\n", "%0A"))
    if revisit:
        lines.append("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest")
        lines.append(f"WARC-Refers-To: {record_id(refers_to, digest)}")
        lines.append("WARC-Refers-To-Date: 2024-01-01T00:00:00Z")
        lines.append(f"X-Refers-To: {refers_to}")
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\n\r\n"
    block = http + (b"" if revisit else payload)
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode() + block + b"\r\n\r\n"


def parse_warc(record: bytes) -> tuple[dict[str, str], bytes]:
    """Headers and payload (what follows the HTTP header) of one record."""
    end = record.index(b"\r\n\r\n")
    first, *lines = record[:end].decode().split("\r\n")
    if not first.startswith("WARC/"):
        raise ValueError("not a WARC record")
    headers = {k: v for k, v in (x.split(": ", 1) if ": " in x else (x.rstrip(":"), "") for x in lines)}
    block = record[end + 4 : end + 4 + int(headers["Content-Length"])]
    return headers, block[block.index(b"\r\n\r\n") + 4 :]


def _gzip(data: bytes) -> bytes:
    c = zlib.compressobj(1, zlib.DEFLATED, 31)
    return c.compress(data) + c.flush()


def _pack(folder: str, roll: int, zip64: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        fs, base = open_fs(folder)
        fs.create_dir(base, recursive=True)
        data, index, n = io.BytesIO(), [], 0

        def close() -> pa.RecordBatch:
            name = f"pages-{uuid.uuid4().hex}.wacz"
            with fs.open_output_stream(f"{base}/{name}") as f:
                z = ZipWriter(f, zip64)
                z.add(DATA, data.getvalue())
                z.add(INDEX, "".join(sorted(index)).encode())
                z.close()
            return pa.RecordBatch.from_arrays([pa.array([f"{folder}/{name}"]), pa.array([n], pa.int64())], ["package", "records"])

        for batch in batches:
            for page_id, url, html, digest, lead in zip(*[batch.column(i).to_pylist() for i in range(5)], strict=True):
                payload = (html or "").encode()
                revisit = lead is not None and lead != page_id
                packed = _gzip(warc_record(page_id, url, payload, digest, lead, revisit))
                line = {"url": url, "mime": "warc/revisit" if revisit else "text/html", "status": "200", "digest": f"sha256:{digest}", "length": str(len(packed)), "offset": str(data.tell()), "filename": "data.warc.gz"}
                index.append(f"{surt(url)} 20240101000000 {json.dumps(line)}\n")
                data.write(packed)
                n += 1
                if data.tell() >= roll:
                    yield close()
                    data, index, n = io.BytesIO(), [], 0
        if n:
            yield close()

    return run


def write_packages(pages: DataFrame, folder: str | None = None, least: int = 100, roll: int = 32 << 20, zip64: bool = False) -> DataFrame:
    """Write ``pages(page_id, url, html)`` into packages; the manifest (package, records) is returned."""
    folder = folder or new_folder(pages.sparkSession, "packages")
    html = F.coalesce(F.col("html"), F.lit(""))
    p = pages.select(F.col("page_id").cast("bigint").alias("page_id"), "url", "html", F.sha2(html.cast("binary"), 256).alias("digest"), F.octet_length(html).alias("n"))
    lead = p.filter(F.col("n") >= least).groupBy("digest").agg(F.min("page_id").alias("lead"))
    p = p.join(lead, "digest", "left").select("page_id", "url", "html", "digest", "lead")
    return staged(p.mapInArrow(_pack(folder, roll, zip64), "package string, records bigint"), "packages-manifest")


def _unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for package, records in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            fs, path = open_fs(package)
            with fs.open_input_file(path) as f:
                z = ZipReader(f.size(), lambda offset, n, f=f: f.read_at(n, offset))
                lines = z.read(INDEX).decode().splitlines()
                if len(lines) != records:
                    raise ValueError(f"{package} has {len(lines)} records, the manifest {records}")
                start = z.start(DATA)
                for lo in range(0, len(lines), 500):
                    out: list[list] = [[] for _ in range(5)]
                    for line in lines[lo : lo + 500]:
                        entry = json.loads(line.split(" ", 2)[2])
                        digest, offset, n = entry["digest"].removeprefix("sha256:"), entry["offset"], entry["length"]
                        headers, payload = parse_warc(zlib.decompress(f.read_at(int(n), start + int(offset)), 31))
                        kind = headers["WARC-Type"]
                        if headers["WARC-Payload-Digest"] != f"sha256:{digest}" or kind == "response" and hashlib.sha256(payload).hexdigest() != digest:
                            raise ValueError(f"{package}: record at {offset} does not match its digest")
                        page_id = headers["X-Page-Id"]
                        size = len(payload) if kind == "response" else int(headers["X-Payload-Length"])
                        row = (int(page_id) if page_id else None, size, digest, kind, int(headers["X-Refers-To"]) if kind == "revisit" else None)
                        for column, v in zip(out, row, strict=True):
                            column.append(v)
                    types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()]
                    yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(out, types, strict=True)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])


def read_packages(manifest: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record, read by range; raises on a lost response."""
    n = manifest.count()  # one row per package
    dealt = manifest.select("package", "records").repartition(max(1, min(n, 10_000)))
    rows = dealt.mapInArrow(_unpack, "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint")
    rows = staged(rows, "packages-read")  # the records are read once, for the check and for the result
    key = ["refers_to", "payload_digest", "payload_bytes"]
    given = rows.filter("record_type = 'response'").select(F.col("page_id").alias("refers_to"), *key[1:])
    wanted = rows.filter("record_type = 'revisit'").select(*key).distinct()  # one row however many revisits a response has
    if lost := wanted.join(given, key, "left_anti").first():
        raise ValueError(f"revisits refer to page {lost.refers_to} with sha256:{lost.payload_digest}, {lost.payload_bytes} bytes: no such response in the packages")
    return rows


def check_revisits(rows: DataFrame) -> DataFrame:
    """Revisits whose response is not in the packages or differs from them in size: none if all is well."""
    first = rows.filter("record_type = 'response'").select(F.col("page_id").alias("refers_to"), F.col("payload_digest").alias("d"), F.col("payload_bytes").alias("b")).distinct()
    return rows.filter("record_type = 'revisit'").join(first, "refers_to", "left").filter("d is null or d <> payload_digest or b <> payload_bytes")


def list_packages(spark: SparkSession, uri: str) -> DataFrame:
    """A manifest of the packages under a folder that have no manifest of their own."""
    from pyarrow import fs as pafs

    fs, path = open_fs(uri)
    found = [x.path for x in fs.get_file_info(pafs.FileSelector(path, recursive=True)) if x.path.endswith((".wacz", ".zip"))]
    rows = []
    for p in found:
        with fs.open_input_file(p) as f:
            z = ZipReader(f.size(), lambda offset, n, f=f: f.read_at(n, offset))
            rows.append((uri.rstrip("/") + p[len(path.rstrip("/")) :], len(z.read(INDEX).splitlines())))
    return spark.createDataFrame(rows, "package string, records bigint")
