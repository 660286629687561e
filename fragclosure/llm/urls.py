"""URL filters over a sorted digest array.

A list of sites is one file: 64-bit xxhash keys in order, offsets, and the full strings. Spark ships the file to
every executor, whose workers memory-map it, probe it by vectorised binary search and confirm each hit against
the stored string, so two strings with one digest are told apart. Entries are a host, or a host and the start of
a path (``example.net/en/``); a host's entry holds for its subdomains.

A null url, or one without ``://``, has an empty host and path, fits nothing and is allowed. Repeated rows are
judged each on its own; other columns, whatever their names, are ignored. Equal entries count once.
"""

from __future__ import annotations

import os
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


class DigestArray:
    """A memory-mapped set of byte strings: ``probe`` gives each key's place among the entries, or -1."""

    def __init__(self, path: str, digest=xxhash.xxh64_intdigest):
        raw = np.memmap(path, np.uint8, "r")
        self.n, self.digest = int(raw[:8].view(np.int64)[0]), digest
        cut = 8 + 8 * self.n
        self.keys, self.ends = raw[8:cut].view(np.uint64), raw[cut : cut + 8 * (self.n + 1)].view(np.int64)
        self.strings = raw[cut + 8 * (self.n + 1) :]

    @staticmethod
    def build(entries: Iterable[bytes], path: str, digest=xxhash.xxh64_intdigest) -> list[bytes]:
        """Write the array; returns the entries in its order."""
        order = sorted({(digest(e), e) for e in entries})
        with open(path, "wb") as f:
            f.write(np.int64(len(order)).tobytes())
            f.write(np.array([d for d, _ in order], np.uint64).tobytes())
            f.write(np.cumsum([0] + [len(e) for _, e in order], dtype=np.int64).tobytes())
            f.write(b"".join(e for _, e in order))
        return [e for _, e in order]

    def probe(self, keys: list[bytes]) -> np.ndarray:
        found = np.full(len(keys), -1, np.int64)
        if not self.n or not keys:
            return found
        h = np.fromiter(map(self.digest, keys), np.uint64, len(keys))
        at = np.searchsorted(self.keys, h)
        open_ = np.flatnonzero((at < self.n) & (self.keys[np.minimum(at, self.n - 1)] == h))
        for i in open_.tolist():
            p = int(at[i])
            while p < self.n and self.keys[p] == h[i]:  # entries that share a digest lie side by side
                if self.strings[self.ends[p] : self.ends[p + 1]].tobytes() == keys[i]:
                    found[i] = p
                    break
                p += 1
        return found


def split_entry(entry: str) -> tuple[str, str]:
    host, slash, path = entry.partition("/")
    return host.translate(str.maketrans(UPPER, LOWER)), slash + path


def ship(spark: SparkSession, entries: Iterable[str]) -> tuple[str, list[str], list[int]]:
    """Build the array and send it to the executors: its file name, its entries in order, their path lengths."""
    name = f"digests-{uuid.uuid4().hex}.bin"
    with tempfile.TemporaryDirectory() as d:
        order = DigestArray.build(("".join(split_entry(e)).encode() for e in entries), os.path.join(d, name))
        with open(os.path.join(d, name), "rb") as f:
            data = f.read()
    # Spark serves the driver's file to executors as they need it; it lives as long as the session's own folder
    at = os.path.join(tempfile.mkdtemp(), name)
    with open(at, "wb") as f:
        f.write(data)
    spark.sparkContext.addFile(at)
    own = [e.decode() for e in order]
    return name, own, sorted({len(split_entry(e)[1].encode()) for e in own})


_open: dict[str, DigestArray] = {}


def _array(name: str) -> DigestArray:
    from pyspark import SparkFiles

    if name not in _open:
        _open[name] = DigestArray(SparkFiles.get(name))
    return _open[name]


def longest_match(array: DigestArray, hosts: list[bytes], paths: list[bytes], lengths: list[int]) -> np.ndarray:
    """Place of the longest entry that fits each url, or -1."""
    keys, owner = [], []
    for i, (host, path) in enumerate(zip(hosts, paths, strict=True)):
        at = 0
        while host:
            for n in lengths:
                if n <= len(path):
                    keys.append(host[at:] + path[:n])
                    owner.append(i)
            at = host.find(b".", at) + 1
            if not at:
                break
    best, size = np.full(len(hosts), -1, np.int64), np.full(len(hosts), -1, np.int64)
    found = array.probe(keys)
    for j in np.flatnonzero(found >= 0).tolist():
        if len(keys[j]) > size[owner[j]]:
            best[owner[j]], size[owner[j]] = found[j], len(keys[j])
    return best


def url_parts(url) -> tuple:
    """(host, path) columns of a url column."""
    url = F.coalesce(url.cast("string"), F.lit(""))
    pattern = r"(?s)^.*?://([^/?#]*)([^?#]*)"
    return F.translate(F.regexp_extract(url, pattern, 1), UPPER, LOWER), F.regexp_extract(url, pattern, 2)


def judge(pages: DataFrame, rules: dict[str, str], blocked: Iterable[str], id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """(id, host, path, rule, verdict): the longest rule that fits decides, else the list of blocked sites."""
    spark = pages.sparkSession
    rule_file, rule_order, rule_lengths = ship(spark, rules)
    verdicts = {"".join(split_entry(k)): v for k, v in rules.items()}
    names = {"".join(split_entry(k)): k for k in rules}
    block_file, _, block_lengths = ship(spark, blocked)
    host, path = url_parts(F.col(url_col))
    rows = pages.select(F.col(id_col), host.alias("host"), path.alias("path"))
    out = {f.name: f.dataType.simpleString() for f in rows.schema}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            hosts, paths = ([x.encode() for x in b.column(i).to_pylist()] for i in (1, 2))
            rule = longest_match(_array(rule_file), hosts, paths, rule_lengths)
            listed = longest_match(_array(block_file), hosts, paths, block_lengths) >= 0
            fits = [rule_order[r] if r >= 0 else None for r in rule.tolist()]
            verdict = [verdicts[f] if f else "block" if x else "allow" for f, x in zip(fits, listed.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array([names.get(f) for f in fits], pa.string()), pa.array(verdict, pa.string())], [*b.schema.names, "rule", "verdict"])

    return rows.mapInArrow(run, ", ".join(f"`{k}` {v}" for k, v in out.items()) + ", rule string, verdict string")
