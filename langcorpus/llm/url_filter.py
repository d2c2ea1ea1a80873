"""URL filter: a sorted array of 64-bit digests, probed by vectorised binary search and confirmed by full strings.

A rule is a host and a path prefix.  It fits its host and all subdomains where the URL's path starts with the
prefix; of the rules that fit the longest (host and path together, then the longer host) decides.  The list is one
file: the numbers of rules, path lengths and host depths, the path lengths and depths that occur, the sorted digests,
the offsets of the rule strings, the strings and a verdict byte each.
Workers map the file into memory (file systems that cannot be mapped are read once per worker), probe the digest of
each candidate string of a URL, and compare the stored string with the candidate, so that equal digests of
different strings cannot decide.  Where no rule fits, a second such list, of whole domains that the user gives, blocks; the
rest is allowed.

Host: after the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; path: from there to ``?``, ``#`` or
the end.  A null URL or one without ``://`` has neither.  Repeated rows are judged alike; an empty table gives an
empty result; other columns are ignored.  Repeated rules count once, the last verdict holds.

At scale: one scan of the url column, no shuffle; the list is read through the page cache and shared by a
machine's workers, and a URL costs a binary search per host suffix and prefix length that the list uses.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession

from .common import new_folder, open_fs

BLOCK, ALLOW = 0, 1
_VERDICTS = np.array(["block", "allow"])
#: The rules of the query.
RULES = [("net", "/", BLOCK), ("example.net", "/en/", ALLOW), ("example.com", "/de/", BLOCK), ("org", "/fr/", ALLOW)]


def write_list(spark: SparkSession, rules: list[tuple[str, str, int]], uri: str | None = None) -> str:
    """Write the digest array of the rules; returns where."""
    uri = uri or new_folder(spark, "url-list")
    unique = {h.lower() + p: v for h, p, v in rules}
    named = sorted((xxhash.xxh64_intdigest(s.encode()), s, v, len(h)) for s, v, h in ((s, v, s.split("/", 1)[0]) for s, v in unique.items()))
    strings = [s.encode() for _, s, _, _ in named]
    cut = [s.split("/", 1) for s in unique]
    path_lengths = sorted({1 + len(c[1]) if len(c) > 1 else 0 for c in cut}, reverse=True)
    depths = sorted({c[0].count(".") + 1 for c in cut})
    parts = [
        np.array([len(named), len(path_lengths), len(depths), *path_lengths, *depths], "<u8"),
        np.array([k for k, *_ in named], "<u8"),
        np.concatenate([[0], np.cumsum([len(s) for s in strings])]).astype("<u8"),
        np.frombuffer(b"".join(strings), np.uint8),
        np.array([v for _, _, v, _ in named], np.uint8),
    ]
    fs, path = open_fs(uri)
    fs.create_dir(path, recursive=True)
    with fs.open_output_stream(f"{path}/digests.bin") as f:
        for p in parts:
            f.write(p.tobytes())
    return f"{uri}/digests.bin"


class DigestList:
    def __init__(self, uri: str):
        fs, path = open_fs(uri)
        if fs.type_name == "local":
            data = np.memmap(path, np.uint8, "r")
        else:
            with fs.open_input_file(path) as f:
                data = np.frombuffer(f.read(), np.uint8)
        n, n_paths, n_depths = data[:24].view("<u8").tolist()
        at = 24 + 8 * (n_paths + n_depths)
        #: Path lengths in characters and host depths that occur: all that a URL has to be probed with.
        self.path_lengths = data[24 : 24 + 8 * n_paths].view("<u8").tolist()
        self.depths = data[24 + 8 * n_paths : at].view("<u8").tolist()
        self.keys = data[at : at + 8 * n].view("<u8")
        self.offsets = data[at + 8 * n : at + 8 + 16 * n].view("<u8")
        end = at + 8 + 16 * n + int(self.offsets[-1])
        self.strings = data[at + 8 + 16 * n : end]
        self.verdicts = data[end : end + n]

    def string(self, i: int) -> bytes:
        return self.strings[int(self.offsets[i]) : int(self.offsets[i + 1])].tobytes()

    def find(self, wanted: list[str]) -> np.ndarray:
        """Place of each string in the list, -1 where it is not."""
        raw = [w.encode() for w in wanted]
        digests = np.array([xxhash.xxh64_intdigest(w) for w in raw], np.uint64)
        at = np.searchsorted(self.keys, digests)
        out = np.full(len(raw), -1)
        for i in np.flatnonzero(np.take(self.keys, np.minimum(at, len(self.keys) - 1)) == digests).tolist() if len(self.keys) else []:
            k = int(at[i])
            while k < len(self.keys) and self.keys[k] == digests[i]:  # equal digests stand together
                if self.string(k) == raw[i]:
                    out[i] = k
                    break
                k += 1
        return out


def split_url(url: str | None) -> tuple[str, str]:
    if url is None or "://" not in url:
        return "", ""
    rest = url.split("://", 1)[1]
    end = next((i for i, c in enumerate(rest) if c in "/?#"), len(rest))
    host, tail = rest[:end], rest[end:]
    host = "".join([chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in host])
    return host, tail[: next((i for i, c in enumerate(tail) if c in "?#"), len(tail))]


def judge_urls(rules: DigestList, urls: list[str | None], hosts: DigestList | None = None) -> tuple[list, ...]:
    """host, path, rule and verdict of each URL; ``hosts`` is asked where no rule fits."""
    split = [split_url(u) for u in urls]
    wanted, owner = [], []
    for k, (host, path) in enumerate(split):
        labels = host.split(".") if host else []
        for depth in rules.depths:
            if depth > len(labels):
                break
            suffix = ".".join(labels[len(labels) - depth :])
            for n in rules.path_lengths:
                if n <= len(path):
                    wanted.append(suffix + path[:n])
                    owner.append((k, len(suffix)))
    best: dict[int, tuple[int, int, int]] = {}
    found = rules.find(wanted) if wanted else np.empty(0, np.int64)
    for i in np.flatnonzero(found >= 0).tolist():
        k, n_host = owner[i]
        best[k] = max(best.get(k, (-1, -1, -1)), (len(wanted[i]), n_host, int(found[i])))
    rule = [rules.string(best[k][2]).decode() if k in best else None for k in range(len(urls))]
    verdict = [str(_VERDICTS[rules.verdicts[best[k][2]]]) if k in best else "allow" for k in range(len(urls))]
    open_ = [k for k in range(len(urls)) if k not in best] if hosts is not None else []
    for k, v in zip(open_, judge_urls(hosts, [urls[k] for k in open_])[3] if open_ else (), strict=True):
        verdict[k] = v
    return [h for h, _ in split], [p for _, p in split], rule, verdict


_lists: dict[str, DigestList] = {}


def judge(pages: DataFrame, rules: list[tuple[str, str, int]] = RULES, hosts: Iterable[str] = ()) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of ``pages(page_id, url)``.

    ``hosts`` are whole domains that are blocked where no rule fits, from whatever list the user keeps.
    """
    files = (write_list(pages.sparkSession, rules), write_list(pages.sparkSession, [(h, "", BLOCK) for h in hosts]))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for where in files:
            if where not in _lists:
                _lists[where] = DigestList(where)
        for batch in batches:
            urls = pc.dictionary_encode(batch.column(1))  # each distinct URL of a batch is judged once
            judged = judge_urls(_lists[files[0]], urls.dictionary.to_pylist() + [None], _lists[files[1]])
            at = pc.fill_null(urls.indices, len(urls.dictionary))
            columns = [pa.array(x, pa.string()).take(at) for x in judged]
            yield pa.RecordBatch.from_arrays([batch.column(0), *columns], ["page_id", "host", "path", "rule", "verdict"])

    kind = pages.schema["page_id"].dataType.simpleString()
    return pages.select("page_id", "url").mapInArrow(run, f"page_id {kind}, host string, path string, rule string, verdict string")
