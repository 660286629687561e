"""Best-fit packing of token pieces into sequences of a fixed capacity.

Bulk-synchronous rounds over two tables. Documents are range-sorted by length and ranked, so that those of one length
are a run; sequences with the same gap are a run too. Round k takes the documents longer than ``capacity / 2^(k+1)``
that no earlier round has placed:

1. Sort. The round's documents and all gaps are dealt to ranges of sizes and sorted by size.
2. Sweep. Each range is swept by its own task, longest documents first: a run of documents takes the run of its
   successor, the smallest gap of the range that holds it; gaps that shrink are put back.
3. Conflicts. Documents that found no gap in their range are swept together with all gaps that are left. Of documents
   that want one run of gaps, ranks say which take which; later ranks go to the next successor. What fits nowhere
   opens new sequences.
4. Update. Gaps that are left are the next round's table.

Tables hold runs, a few for each of the ``capacity`` possible sizes, so a round's cost does not grow with the
corpus. Documents get their rank from the range-sorted table and their sequence from the interval of ranks it falls in.

Null texts count as empty and make one piece with the final id alone. Ties of length are broken by document id,
then piece. Only documents longer than the capacity are cut. Document ids should be unique; rows that repeat an id
are packed each on its own, rows without an id are left out. Other columns are ignored; an empty table gives an
empty result.
"""

from __future__ import annotations

import bisect
import zlib
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import encode_documents
from .common import written

RANGES = 16  # of a round's sizes, swept side by side


def token_pieces(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32): every document's ids and its end id, cut at the capacity."""
    schema = pa.schema([("doc_id", pa.int64()), ("piece", pa.int32()), ("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64())])
    tail = np.array([end_id], "<u4").tobytes()

    def finish(d, ends, ids):
        ids, rows = np.ascontiguousarray(ids, "<u4"), []
        for doc, s, e in zip(d.tolist(), ends[:-1].tolist(), ends[1:].tolist(), strict=True):
            raw, n = ids[s:e].tobytes() + tail, e - s + 1
            for piece, start in enumerate(range(0, n, capacity)):
                rows.append((doc, piece, start, min(capacity, n - start), zlib.crc32(raw[4 * start : 4 * (start + capacity)])))
        return pa.table([pa.array(c) for c in zip(*rows, strict=True)], names=schema.names).cast(schema)

    return encode_documents(docs, tokenizer_path, finish, "doc_id long, piece int, start long, length long, ids_crc32 long", schema, id_col, text_col)


class Gaps:
    """Runs of sequences by the gap they have left; the smallest that holds a length is its successor."""

    def __init__(self, runs):
        self.by: dict[int, list[tuple[int, int]]] = {}  # gap -> runs of (first sequence, sequences)
        self.sizes: list[int] = []
        for gap, first, n in runs:
            self.put(gap, first, n)

    def put(self, gap: int, first: int, n: int) -> None:
        if gap:
            if gap not in self.by:
                self.by[gap] = []
                bisect.insort(self.sizes, gap)
            self.by[gap].append((first, n))

    def successor(self, length: int) -> tuple[int, int, int] | None:
        at = bisect.bisect_left(self.sizes, length)
        if at == len(self.sizes):
            return None
        gap = self.sizes[at]
        first, n = self.by[gap].pop()
        if not self.by[gap]:
            del self.by[gap], self.sizes[at]
        return gap, first, n

    def runs(self) -> list[tuple[int, int, int]]:
        return [(gap, first, n) for gap in self.sizes for first, n in self.by[gap]]


def sweep(docs, gaps, capacity: int, opened: int | None) -> tuple[list, list, list, int | None]:
    """Runs of documents (length, first rank, documents) take runs of gaps (gap, first sequence, sequences).

    Returns moves (length, rank, documents, first sequence, offset), documents without a gap, the gaps left, and how
    many sequences are open. With ``opened=None`` none may be opened.
    """
    table, moves, over = Gaps(gaps), [], []
    for length, rank, left in sorted(docs, key=lambda r: (-r[0], r[1])):
        while left:
            got = table.successor(length)
            if got is None:
                if opened is None:
                    over.append((length, rank, left))
                    break
                got = capacity, opened, -(-left // (capacity // length))
                opened += got[2]
            gap, first, n = got
            each = gap // length
            full, rest = min(n, left // each), 0
            if full < n:
                rest = left - full * each
            used = full + (1 if rest else 0)
            for k in range(each):
                take = full + (1 if k < rest else 0)
                if take:
                    moves.append((length, rank, take, first, capacity - gap + k * length))
                    rank += take
            left -= full * each + rest
            if full:
                table.put(gap - each * length, first, full)
            if rest:
                table.put(gap - rest * length, first + full, 1)
            if used < n:
                table.put(gap, first + used, n - used)
    return moves, over, table.runs(), opened


DOCUMENTS, GAPS, MOVES, OPENED = range(4)
_RUNS = pa.schema([("kind", pa.int32()), ("size", pa.int64()), ("first", pa.int64()), ("n", pa.int64()), ("sequence", pa.int64()), ("offset", pa.int64())])


def _gathered(batches: Iterator[pa.RecordBatch]) -> pa.Table:
    held = [b for b in batches if b.num_rows]
    return pa.table(pa.Table.from_batches(held).columns, schema=_RUNS) if held else _RUNS.empty_table()


def _runs(table: pa.Table, kind: int) -> list[tuple[int, int, int]]:
    own = table.filter(pc.equal(table.column("kind"), kind))
    return sorted(zip(*(own.column(c).to_pylist() for c in ("size", "first", "n")), strict=True))


def _batch(moves, over, gaps, opened) -> pa.RecordBatch:
    rows = [(MOVES, *m) for m in moves] + [(DOCUMENTS, *d, None, None) for d in over] + [(GAPS, *g, None, None) for g in gaps] + ([] if opened is None else [(OPENED, 0, 0, opened, None, None)])
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True) if rows else [[]] * 6, _RUNS.types, strict=True)], schema=_RUNS)


def _sweep_ranges(capacity: int, high: int, ranges: int):
    """A task's ranges of sizes, each swept on its own; ``ranges`` of them up to ``high``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _gathered(batches)  # a few runs for each size
        at = pc.divide(pc.multiply(table.column("size"), ranges), high + 1)
        for r in pc.unique(at).to_pylist():
            own = table.filter(pc.equal(at, r))
            yield _batch(*sweep(_runs(own, DOCUMENTS), _runs(own, GAPS), capacity, None))
        opened = _runs(table, OPENED)
        if opened:
            yield _batch([], [], [], opened[0][2])

    return run


def _resolve(capacity: int):
    """What the ranges left: documents without a gap against all gaps, then new sequences."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = _gathered(batches)
        if table.num_rows:
            opened = _runs(table, OPENED)
            moves, over, gaps, opened = sweep(_runs(table, DOCUMENTS), _runs(table, GAPS), capacity, opened[0][2] if opened else 0)
            yield _batch(moves, over, gaps, opened)
            yield from table.filter(pc.equal(table.column("kind"), MOVES)).to_batches()

    return run


def rounds(documents: DataFrame, capacity: int, ranges: int = RANGES) -> DataFrame:
    """Moves (length, rank, documents, first sequence, offset) of all rounds, for ``documents(size, n)``."""
    spark = documents.sparkSession
    names = ["kind", "size", "first", "n", "sequence", "offset"]
    waiting = documents.select(F.lit(DOCUMENTS).alias("kind"), F.col("size").cast("long").alias("size"), F.lit(0).cast("long").alias("first"), F.col("n").cast("long").alias("n"), F.lit(None).cast("long").alias("sequence"), F.lit(None).cast("long").alias("offset"))
    kept = spark.createDataFrame([], waiting.schema)
    fields, moves, high = "kind int, size long, first long, n long, sequence long, offset long", [], capacity
    while high:
        low = high // 2
        both = waiting.where((F.col("size") > low) & (F.col("size") <= high)).unionByName(kept.where(F.col("kind") != MOVES))
        dealt = both.withColumn("range", F.expr(f"size * {ranges} div {high + 1}")).repartition(ranges, "range").drop("range")
        swept = dealt.mapInArrow(_sweep_ranges(capacity, high, ranges), fields)
        kept = written(swept.repartition(1).mapInArrow(_resolve(capacity), fields))
        moves.append(kept.where(F.col("kind") == MOVES))
        high = low
    return reduce(DataFrame.unionByName, moves).select(*names[1:])


def _rank(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    from pyspark import TaskContext

    part, last, seen = TaskContext.get().partitionId(), -1, 0
    for b in batches:
        n = b.column("length").to_numpy()
        if not len(n):
            continue
        first = np.flatnonzero(np.diff(n, prepend=-1))
        begun = np.repeat(first, np.diff(first, append=len(n)))
        rank = np.arange(len(n)) - begun
        if n[0] == last:
            rank[: len(n) if len(first) < 2 else first[1]] += seen
        last, seen = n[-1], int(rank[-1]) + 1
        yield pa.RecordBatch.from_arrays([*b.columns, pa.array(np.full(len(n), part, np.int32)), pa.array(rank.astype(np.int64))], [*b.schema.names, "part", "nth"])


def pack_pieces(pieces: DataFrame, capacity: int = 2048, keys: tuple[str, ...] = ("doc_id", "piece")) -> DataFrame:
    """Add ``sequence_id`` and ``offset`` to rows with a ``length`` from 1 to ``capacity``."""
    spark = pieces.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pieces.schema)
    ordered = pieces.repartitionByRange(n, F.col("length").desc(), *keys).sortWithinPartitions(F.col("length").desc(), *keys)
    ranked = written(ordered.mapInArrow(_rank, f"{schema}, part int, nth long"))
    # a range-sorted table has at most one run more a partition than there are lengths
    runs = ranked.groupBy("length", "part").agg((F.max("nth") + 1).alias("n")).orderBy(F.col("length").desc(), "part").collect()
    counts, base = {}, {}
    for length, part, size in runs:
        base[length, part] = counts.get(length, 0)
        counts[length] = counts.get(length, 0) + size
    sizes = written(ranked.groupBy(F.col("length").alias("size")).agg(F.count("*").alias("n")))
    found = rounds(sizes, capacity).collect()  # a few for each possible length
    moves = np.array(sorted(map(tuple, found)), np.int64).reshape(-1, 5)
    shared = spark.sparkContext.broadcast((moves, base))

    def place(batches):
        table, start = shared.value
        # one key that sorts by length, then rank
        key = table[:, 0] * (1 << 50) + table[:, 1]
        for b in batches:
            length, part, nth = (b.column(c).to_numpy() for c in ("length", "part", "nth"))
            pairs, back = np.unique(np.stack([length, part]), axis=1, return_inverse=True)
            rank = np.array([start[int(x), int(y)] for x, y in pairs.T], np.int64)[back.ravel()] + nth if len(nth) else nth
            at = np.searchsorted(key, length * (1 << 50) + rank, side="right") - 1
            m = table[at]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in names), pa.array(m[:, 3] + rank - m[:, 1]), pa.array(m[:, 4])], [*names, "sequence_id", "offset"])

    names = pieces.columns
    return ranked.mapInArrow(place, f"{schema}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Tokenise, cut and pack all documents; one row for each piece."""
    # written before it is range-sorted: finding the ranges would else tokenise once more
    return pack_pieces(written(token_pieces(docs, tokenizer_path, capacity, end_id, id_col, text_col)), capacity)
