"""Order MinHash fingerprints of documents.

A text's k-mers of characters are numbered by occurrence, so that repeats differ. For each of ``FUNCTIONS`` hash
functions the ``PICKED`` smallest numbered k-mers are taken, put back in their text order and hashed as a tuple.
The fingerprint lists the tuples' hashes; two fingerprints' likeness is the share of equal places. It falls with
edits and with changes of order, not only with changed content.

Null texts count as empty. A text shorter than a k-mer is one k-mer; the empty text has a fingerprint of its own.
Equal texts have equal fingerprints. Rows that repeat an id are ordered by text and fingerprinted each on its own.
Other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import mix64, text_bytes, written

KMER, FUNCTIONS, PICKED = 8, 32, 2
CHUNK = 2048
PART_BYTES, MOST_PARTS = 16 << 20, 20_000  # a range is streamed, so more text than that only makes it longer
_rng = np.random.default_rng(20240607)
MULTIPLIERS = (_rng.integers(0, 1 << 63, FUNCTIONS, dtype=np.uint64) << np.uint64(1)) | np.uint64(1)
_BASE = [np.uint64(pow(0x9E3779B97F4A7C15, j, 1 << 64)) for j in range(64)]


def numbered_kmers(points: np.ndarray, k: int = KMER) -> np.ndarray:
    """Hashes of all k-mers with their occurrence number, in text order."""
    k = min(k, len(points))
    n = len(points) - k + 1 if k else 1
    h = np.full(n, k, np.uint64)
    for j in range(k):
        h += (points[j : j + n] + np.uint64(1)) * _BASE[j + 1]
    h = mix64(h)
    # only k-mers that share a bucket of a table of about eight times their number can be repeats
    bits = max(8, int(n * 8).bit_length())
    bucket = (h >> np.uint64(64 - bits)).astype(np.int64)
    maybe = np.flatnonzero(np.bincount(bucket, minlength=1 << bits)[bucket] > 1)
    if len(maybe):
        order = maybe[np.argsort(h[maybe], kind="stable")]
        own = h[order]
        first = np.flatnonzero(np.concatenate(([True], own[1:] != own[:-1])))
        number = np.arange(len(own)) - np.repeat(first, np.diff(np.append(first, len(own))))
        again = number > 0
        h[order[again]] = mix64(own[again] + number[again].astype(np.uint64) * _BASE[1])
    return h


def sketch(text: str) -> np.ndarray:
    """The tuples' 32-bit hashes, one for each function."""
    points = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    x = numbered_kmers(points)
    rows, values, places = np.arange(FUNCTIONS), [], []
    for at in range(0, len(x), CHUNK):
        own = MULTIPLIERS[:, None] * x[None, at : at + CHUNK]
        for _ in range(min(PICKED, own.shape[1])):
            i = own.argmin(1)
            values.append(own[rows, i])
            places.append(i + at)
            own[rows, i] = np.uint64(0xFFFFFFFFFFFFFFFF)
    v, p = np.stack(values, 1), np.stack(places, 1)
    if v.shape[1] > PICKED:
        best = np.argpartition(v, PICKED - 1, axis=1)[:, :PICKED]
        p = np.take_along_axis(p, best, 1)
    p = np.sort(p, 1)
    h = np.zeros(FUNCTIONS, np.uint64)
    for j in range(p.shape[1]):
        h = mix64(h * _BASE[3] + x[p[:, j]])
    return (h >> np.uint64(32)).astype(np.uint32)


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    return float((a == b).mean())


def spelled(s: np.ndarray) -> str:
    return s.astype(">u4").tobytes().hex()


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_chars, fingerprint) of each row: the general form, without a shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            texts = [t or "" for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array([spelled(sketch(t)) for t in texts], pa.string())], [id_col, "n_chars", "fingerprint"])

    rows = docs.select(F.col(id_col), F.col(text_col).cast("string"))
    return rows.mapInArrow(run, f"`{id_col}` {rows.schema[0].dataType.simpleString()}, n_chars long, fingerprint string")


_RESULT = [("d", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())]
_RESULT_TYPE = "d long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def compared(doc: int, text: str, own: np.ndarray, following: str, next_sketch: np.ndarray) -> tuple:
    """One document's row: its fingerprint against that of its edited text and of the document after it."""
    cut = len(text) // 3
    edited = text[: len(text) - cut] + following[:cut]
    new = sketch(edited)
    return doc, len(text), hashlib.sha256(edited.encode()).hexdigest(), spelled(own), spelled(new), likeness(own, new), likeness(own, next_sketch)


def _walk(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (id, text) of a part in order: a row for each that has its next one here (edge 0), and the part's first
    (edge 1) and last (edge 2) texts for the parts before and after it."""
    from pyspark import TaskContext

    part, before, out = TaskContext.get().partitionId(), None, []
    schema = pa.schema([("part", pa.int32()), ("edge", pa.int32()), ("t", pa.string()), *_RESULT])

    def flush():
        done, out[:] = list(out), []
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*done, strict=True), schema.types, strict=True)], schema=schema)

    for b in batches:
        for doc, text in zip(b.column(0), b.column(1), strict=True):
            doc, text = doc.as_py(), text.as_py() or ""
            own = sketch(text)
            if before is None:
                out.append((part, 1, text, doc, *[None] * 6))
            else:
                out.append((part, 0, None, *compared(*before, text, own)))
            before = doc, text, own
            if len(out) >= 2000:
                yield flush()
    if before is not None:
        out.append((part, 2, before[1], before[0], *[None] * 6))
        yield flush()


def _meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (id, text, next text) at the parts' edges."""
    for b in batches:
        if b.num_rows:
            rows = [compared(d, t or "", sketch(t or ""), n or "", sketch(n or "")) for d, t, n in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, (_, t) in zip(zip(*rows, strict=True), _RESULT, strict=True)], [n for n, _ in _RESULT])


def edit_study(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited form, with likenesses to that form and to the next document.

    Documents go down by id, the first follows the last. Spark deals them to sorted ranges and each task walks its
    own; only the first and last text of a range go on to its neighbours, in a join of as many rows as ranges.
    Rows without an id have no place in the order and give no row.
    """
    rows = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("d"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("t"))
    spark = docs.sparkSession
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), min(MOST_PARTS, text_bytes(rows, "t") // PART_BYTES + 1))
    placed = rows.repartitionByRange(parts, F.col("d").desc()).sortWithinPartitions(F.col("d").desc(), "t")
    walked = written(placed.mapInArrow(_walk, f"part int, edge int, t string, {_RESULT_TYPE}"))
    done = walked.where("edge = 0").select(*[n for n, _ in _RESULT])
    held = sorted(r.part for r in walked.where("edge = 1").select("part").collect())  # as many rows as ranges
    after = spark.createDataFrame(list(zip(held, held[1:] + held[:1], strict=True)), "part int, after int")
    last = walked.where("edge = 2").select("part", "d", "t").join(F.broadcast(after), "part")
    first = walked.where("edge = 1").select(F.col("part").alias("after"), F.col("t").alias("n"))
    met = last.join(first, "after").select("d", "t", "n").mapInArrow(_meet, _RESULT_TYPE)
    return done.unionByName(met).withColumnRenamed("d", id_col)
