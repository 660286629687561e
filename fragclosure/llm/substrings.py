"""Substring dedup with suffix automata of reference shards.

A window is ``WINDOW`` consecutive words of a document. Its owner is the smallest document id that holds its word
sequence. Every word covered by a window that an earlier document owns is removed; windows are judged on the input.

1. Candidates. Every window's hash is dealt to a shard, in compressed blocks without a row for each window. A shard
   finds the hashes that several documents hold and who owns them, and answers to the documents' groups.
2. Spans. A document's owned windows that others repeat become reference spans; its windows that others own become
   query spans, kept once for each distinct content.
3. Matching. The reference is cut into shards by owner. A suffix automaton is built over each part of a shard, of at
   most ``PART_WORDS`` words, and every query span sent there is streamed through it. A word whose matching
   statistic reaches the window's length ends a repeated window; covered words are marked.
4. Removal. Marks go back to their documents.

Hashes only propose; what the automaton does not match stays. A window is in the reference of its owner alone, so
a match always means an earlier document. Every shard's size follows from the corpus, and a passage that a third of
all documents share has one reference span and one distinct query span, however many repeat it.

A block tells a shard only of the documents whose windows it sends there, so what is shuffled follows from the windows,
not from blocks times shards.

Words are runs of anything but ASCII white space, unchanged. Null texts have no words. Rows without an id give no
row. Rows that repeat an id count
as one document's several texts: no row removes from its twin, and each gets a result. Other columns are ignored.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WordHashes, fresh, gram_hashes, mix64, pack, shards_for, text_bytes, unpack, written

WINDOW = 13
SHARD_BYTES, GROUP_BYTES, ROUTE_BYTES = 12 << 20, 6 << 20, 3 << 20  # of text, for each shard or group
ROUTE_LOAD = 4 << 20  # compressed bytes of query spans
PART_WORDS, BLOCK_WORDS = 60_000, 600_000


def _route(owner: np.ndarray, routes: int) -> np.ndarray:
    return (mix64(owner) % np.uint64(routes)).astype(np.int64)


class SuffixAutomaton:
    """All substrings of the fed sequences. States are numbers; ``length`` and ``link`` as usual."""

    def __init__(self):
        self.next: list[dict] = [{}]
        self.link, self.length, self.last = [-1], [0], 0

    def feed(self, sequence) -> None:
        """Add a sequence of its own: no substring crosses into it."""
        self.last = 0
        for word in sequence:
            self._extend(word)

    def _extend(self, word) -> None:
        nxt, link, length, last = self.next, self.link, self.length, self.last
        q = nxt[last].get(word)
        if q is not None:  # already there, from an earlier sequence
            if length[q] == length[last] + 1:
                self.last = q
                return
            self.last = self._clone(last, word, q)
            return
        cur = len(nxt)
        nxt.append({})
        length.append(length[last] + 1)
        link.append(0)
        p = last
        while p != -1 and word not in nxt[p]:
            nxt[p][word] = cur
            p = link[p]
        if p != -1:
            q = nxt[p][word]
            link[cur] = q if length[q] == length[p] + 1 else self._clone(p, word, q)
        self.last = cur

    def _clone(self, p: int, word, q: int) -> int:
        nxt, link, length = self.next, self.link, self.length
        c = len(nxt)
        nxt.append(dict(nxt[q]))
        length.append(length[p] + 1)
        link.append(link[q])
        while p != -1 and nxt[p].get(word) == q:
            nxt[p][word] = c
            p = link[p]
        link[q] = c
        return c

    def matching_statistics(self, sequence) -> list[int]:
        """For each place, the length of the longest substring of the fed ones that ends there."""
        nxt, link, length = self.next, self.link, self.length
        state, n, out = 0, 0, []
        for word in sequence:
            step = nxt[state].get(word)
            while step is None and state:
                state = link[state]
                n = length[state]
                step = nxt[state].get(word)
            if step is None:
                n = 0
            else:
                state, n = step, n + 1
            out.append(n)
        return out


def covered(statistics, window: int = WINDOW) -> np.ndarray:
    """Which places lie in a match of at least ``window`` words."""
    s = np.asarray(statistics, np.int64)
    ends = np.flatnonzero(s >= window)
    marks = np.zeros(len(s) + 1, np.int64)
    np.add.at(marks, ends - window + 1, 1)
    np.add.at(marks, ends + 1, -1)
    return np.cumsum(marks)[:-1] > 0


def _split(h: np.ndarray, shards: int) -> tuple[np.ndarray, np.ndarray]:
    """Each hash's shard and all its other bits, so that both together tell apart what the hash does."""
    bits = 64 - (shards - 1).bit_length()
    if bits == 64:
        return np.zeros(len(h), np.int64), h
    return (h >> np.uint64(bits)).astype(np.int64), h & np.uint64((1 << bits) - 1)


def _window_blocks(shards: int, groups: int, window: int):
    """(shard, docs, nth, low): the distinct windows of a block's documents by shard, sorted by hash."""
    schema = pa.schema([("shard", pa.int32()), ("docs", pa.binary()), ("nth", pa.binary()), ("low", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, docs, hashes, held = WordHashes(), [], [], 0

        def close():
            h = np.concatenate(hashes)
            nth = np.repeat(np.arange(len(docs), dtype=np.int64), [len(x) for x in hashes])
            order = np.argsort(h, kind="stable")  # keeps documents in order within a hash
            h, nth = h[order], nth[order]
            new = np.ones(len(h), bool)
            new[1:] = (h[1:] != h[:-1]) | (nth[1:] != nth[:-1])
            h, nth = h[new], nth[new]
            shard, low = _split(h, shards)
            cuts, ids = np.searchsorted(shard, np.arange(shards + 1)), np.array(docs, np.int64)
            rows = []
            for s in np.flatnonzero(np.diff(cuts)).tolist():
                part = slice(cuts[s], cuts[s + 1])
                step = np.diff(low[part], prepend=np.uint64(0))  # sorted, so steps are small
                some, own = np.unique(nth[part], return_inverse=True)  # only documents that this shard hears of
                rows.append((s, pack(np.diff(ids[some], prepend=0)), pack(own.astype(np.uint32).view(np.uint8).reshape(-1, 4).T), pack(step.view(np.uint8).reshape(-1, 8).T)))
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

        for b in batches:
            for doc, text in zip(b.column(0).to_pylist(), b.column(1).cast(pa.binary()), strict=True):
                words = (text.as_py() or b"").split()
                if len(words) < window:
                    continue
                docs.append(doc)
                hashes.append(gram_hashes(known.of(words), window))
                held += len(words)
                if held >= BLOCK_WORDS:
                    yield close()
                    docs, hashes, held = [], [], 0
        if held:
            yield close()

    return run


def _planes(raw: bytes, kind=np.uint32) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(np.dtype(kind).itemsize, -1).T).view(kind).ravel()


def _owners(groups: int, routes: int):
    """A shard's windows that several documents hold, for each group of documents: (group, shard, docs, low, route).

    ``route`` is -1 where the document owns the window, else the owner's reference shard.
    """
    schema = pa.schema([("grp", pa.int32()), ("shard", pa.int32()), ("docs", pa.binary()), ("low", pa.binary()), ("route", pa.binary())])

    def run(table: pa.Table) -> pa.Table:
        docs, lows = [], []
        for d, n, low in zip(table.column("docs"), table.column("nth"), table.column("low"), strict=True):
            docs.append(np.cumsum(unpack(d.as_py(), np.int64))[_planes(unpack(n.as_py()))])
            lows.append(np.cumsum(_planes(unpack(low.as_py()), np.uint64), dtype=np.uint64))
        doc, low = np.concatenate(docs), np.concatenate(lows)
        order = np.lexsort((doc, low))
        doc, low = doc[order], low[order]
        first = np.flatnonzero(np.concatenate(([True], low[1:] != low[:-1])))
        last = np.append(first[1:], len(low)) - 1
        sizes = last - first + 1
        owner, shared = np.repeat(doc[first], sizes), np.repeat(doc[first] != doc[last], sizes)
        doc, low, owner = doc[shared], low[shared], owner[shared]
        route = np.where(doc == owner, -1, _route(owner, routes)).astype(np.int32)
        some, back = np.unique(doc, return_inverse=True)
        grp = np.fromiter((zlib.crc32(b"%d" % d) % groups for d in some.tolist()), np.int64, len(some))[back]
        order = np.lexsort((low, doc, grp))
        doc, low, route, grp = doc[order], low[order], route[order], grp[order]
        cuts = np.searchsorted(grp, np.arange(groups + 1))
        shard = table.column("shard")[0].as_py()
        rows = [(g, shard, pack(np.diff(doc[cuts[g] : cuts[g + 1]], prepend=0)), pack(low[cuts[g] : cuts[g + 1]]), pack(route[cuts[g] : cuts[g + 1]])) for g in np.flatnonzero(np.diff(cuts)).tolist()]
        return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 5, schema.types, strict=True)], schema=schema)

    return run


def _spans(shards: int, routes: int, window: int):
    """A group's documents with their shared windows: results that are final, texts that wait, and spans."""
    bits = np.uint64((64 - (shards - 1).bit_length()) % 64)  # a single shard is number 0
    names = ["kind", "doc", "row", "n_words", "sha", "text", "route", "content", "at"]
    schema = pa.schema(list(zip(names, [pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.binary(), pa.int32(), pa.binary(), pa.int64()], strict=True)))

    def run(texts: pa.Table, answers: pa.Table) -> pa.Table:
        docs, keys, to_routes = [], [], []
        for shard, d, low, route in zip(answers.column("shard").to_pylist(), *(answers.column(c) for c in ("docs", "low", "route")), strict=True):
            docs.append(np.cumsum(unpack(d.as_py(), np.int64)))
            keys.append((np.uint64(shard) << bits) | unpack(low.as_py(), np.uint64))
            to_routes.append(unpack(route.as_py(), np.int32))
        doc, key, route = (np.concatenate(x) if x else np.empty(0, t) for x, t in ((docs, np.int64), (keys, np.uint64), (to_routes, np.int32)))
        order = np.lexsort((key, doc))
        doc, key, route = doc[order], key[order], route[order]
        known, rows = WordHashes(), []
        for d, row, text in zip(texts.column("doc").to_pylist(), texts.column("row").to_pylist(), texts.column("t").cast(pa.binary()), strict=True):
            raw = text.as_py() or b""
            words = raw.split()
            a, z = np.searchsorted(doc, [d, d + 1])
            to = np.full(max(0, len(words) - window + 1), -2, np.int64)
            if z > a and len(to):
                own = gram_hashes(known.of(words), window)
                at = np.minimum(np.searchsorted(key[a:z], own), z - a - 1)
                to = np.where(key[a:z][at] == own, route[a:z][at], -2)
            joined = b" ".join(words)
            waits = bool((to >= 0).any())
            rows.append((1 if waits else 0, d, row, len(words), None if waits else hashlib.sha256(joined).hexdigest(), pack(joined) if waits else None, None, None, None))
            edges = np.flatnonzero(np.diff(to)) + 1 if len(to) else []
            for s, e in zip([0, *edges], [*edges, len(to)], strict=True):
                if e > s and to[s] != -2:
                    content = b" ".join(words[s : e + window - 1])
                    if to[s] == -1:
                        rows.append((2, d, row, None, None, None, int(_route(np.array([d]), routes)[0]), pack(content), None))
                    else:
                        rows.append((3, d, row, None, None, None, int(to[s]), pack(content), int(s)))
        return pa.table([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 9, schema.types, strict=True)], schema=schema)

    return run


def _match(window: int):
    """Stream a route's distinct query spans through the automata of its reference: (key, lo, hi) of covered runs."""
    schema = pa.schema([("key", pa.binary()), ("runs", pa.binary())])

    def run(reference: pa.Table, queries: pa.Table) -> pa.Table:
        keys = queries.column("key").to_pylist()
        spans = [unpack(c.as_py()).split() for c in queries.column("content")]
        hit = [np.zeros(len(s), bool) for s in spans]
        automaton, held = SuffixAutomaton(), 0

        def stream():
            for i, s in enumerate(spans):
                if not hit[i].all():
                    hit[i] |= covered(automaton.matching_statistics(s), window)

        for c in reference.column("content") if spans else []:
            words = unpack(c.as_py()).split()
            for at in range(0, max(1, len(words) - window + 1), PART_WORDS):  # parts overlap by a window less a word
                automaton.feed(words[at : at + PART_WORDS + window - 1])
                held += min(PART_WORDS, len(words) - at)
                if held >= PART_WORDS:
                    stream()
                    automaton, held = SuffixAutomaton(), 0
        if held:
            stream()
        runs = [pack(np.flatnonzero(np.diff(np.concatenate(([False], h, [False])).astype(np.int8)))) for h in hit]
        return pa.table([pa.array(keys, pa.binary()), pa.array(runs, pa.binary())], schema=schema)

    return run


def _remove(waiting: pa.Table, marks: pa.Table) -> pa.Table:
    """Kept words of a group's waiting documents."""
    by: dict[tuple[int, int], list[tuple[int, bytes]]] = {}
    for d, row, at, runs in zip(*(marks.column(c).to_pylist() for c in ("doc", "row", "at", "runs")), strict=True):
        by.setdefault((d, row), []).append((at, runs))
    out = []
    for d, row, n, text in zip(*(waiting.column(c).to_pylist() for c in ("doc", "row", "n_words", "text")), strict=True):
        gone = np.zeros(n, bool)
        for at, runs in by.get((d, row), []):
            for s, e in unpack(runs, np.int64).reshape(-1, 2).tolist():
                gone[at + s : at + e] = True
        words = unpack(text).split()
        kept = b" ".join([w for w, g in zip(words, gone.tolist(), strict=True) if not g])
        out.append((d, row, n, int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept.decode("utf-8", "replace")))
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string()]
    names = ["doc", "row", "n_words", "n_removed", "kept_sha256", "kept"]
    return pa.table([pa.array(c, t) for c, t in zip(zip(*out, strict=True) if out else [[]] * 6, types, strict=True)], names=names)


def dedup(docs: DataFrame, window: int = WINDOW, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """(id, n_words, n_removed, kept_sha256) of every row; ``with_text`` adds ``row`` and ``kept``.

    ``row`` tells rows with one id apart. ``kept`` is the kept words joined by one space, or null where nothing was
    removed.
    """
    base = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("doc"), F.xxhash64(F.col(text_col)).alias("row"), F.col(text_col).cast("string").alias("t"))
    total = text_bytes(base, "t")
    shards, groups, routes = shards_for(total, SHARD_BYTES, 64), shards_for(total, GROUP_BYTES, 64), shards_for(total, ROUTE_BYTES, 64)
    blocks = base.select("doc", "t").mapInArrow(_window_blocks(shards, groups, window), "shard int, docs binary, nth binary, low binary")
    answers = blocks.groupBy("shard").applyInArrow(_owners(groups, routes), "grp int, shard int, docs binary, low binary, route binary")
    grp = F.pmod(F.crc32(F.col("doc").cast("string").cast("binary")), F.lit(groups)).cast("int")  # as the shards' answers compute it
    spans = _spans(shards, routes, window)
    fields = "kind int, doc long, row long, n_words long, sha string, text binary, route int, content binary, at long"
    parts = written(base.withColumn("grp", grp).groupBy("grp").cogroup(answers.groupBy("grp")).applyInArrow(spans, fields), ("kind",))
    reference = parts.where("kind = 2").select("route", "content")
    queries = parts.where("kind = 3").select("doc", "row", "at", "route", "content", F.sha2("content", 256).alias("key"))
    distinct = queries.groupBy("route", "key").agg(F.first("content").alias("content")).select("route", F.unhex("key").alias("key"), "content")
    # a route that many different spans lead to is split: its reference goes with each share of them
    load = queries.groupBy("route").agg(F.ceil(F.sum(F.length("content")) / ROUTE_LOAD).cast("int").alias("shares"))
    distinct = distinct.join(fresh(load), "route").withColumn("share", F.pmod(F.hash("key"), F.col("shares")))
    reference = reference.join(fresh(load), "route").withColumn("share", F.explode(F.sequence(F.lit(0), F.col("shares") - 1)))
    found = fresh(reference).groupBy("route", "share").cogroup(fresh(distinct).groupBy("route", "share")).applyInArrow(_match(window), "key binary, runs binary")
    # no grouping by content before this join, so that Spark can split a content that very many documents hold; one
    # that went to several routes comes once for each, and every mark counts
    found = found.where(F.length("runs") > 8).select("key", "runs")
    marks = queries.select("doc", "row", "at", F.unhex("key").alias("key")).join(found, "key").select("doc", "row", "at", "runs")
    waiting = parts.where("kind = 1").select("doc", "row", "n_words", "text").withColumn("grp", grp)
    types = "doc long, row long, n_words long, n_removed long, kept_sha256 string, kept string"
    removed = fresh(waiting).groupBy("grp").cogroup(fresh(marks.withColumn("grp", grp)).groupBy("grp")).applyInArrow(_remove, types)
    final = parts.where("kind = 0").select("doc", "row", "n_words", F.lit(0).cast("long").alias("n_removed"), F.col("sha").alias("kept_sha256"), F.lit(None).cast("string").alias("kept"))
    out = final.unionByName(removed.withColumn("kept", F.when(F.col("n_removed") > 0, F.col("kept")))).withColumnRenamed("doc", id_col)
    return out if with_text else out.drop("row", "kept")
