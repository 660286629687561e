"""Helpers shared by the training-data operators."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

ZSTD = pa.Codec("zstd", compression_level=3)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where the session names none."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        at = os.path.join(tempfile.gettempdir(), f"fragclosure-{os.getpid()}")
        spark.conf.set("spark.checkpoint.dir", at)
    return at.rstrip("/")


def ship_package(spark: SparkSession) -> None:
    """Send this package to the executors once a session, so that workers import it wherever the driver runs."""
    import io
    import pathlib
    import zipfile

    top = pathlib.Path(__file__).resolve().parent.parent
    sc = spark.sparkContext
    if getattr(sc, "_fragclosure_shipped", False):
        return
    at = os.path.join(tempfile.mkdtemp(), "fragclosure.zip")
    data = io.BytesIO()
    with zipfile.ZipFile(data, "w") as z:
        for f in sorted(top.rglob("*.py")):
            z.write(f, f"{top.name}/{f.relative_to(top)}")
    with open(at, "wb") as f:
        f.write(data.getvalue())
    sc.addPyFile(at)
    sc._fragclosure_shipped = True


def written(df: DataFrame, parts: tuple[str, ...] = (), bucketed: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors.

    ``bucketed`` makes it a table of the shared warehouse, bucketed by that column, which later groupings by
    the column read without a shuffle.
    """
    spark = df.sparkSession
    name = f"fragclosure_{uuid.uuid4().hex}"
    _made(spark).append(name if bucketed else f"{shared_dir(spark)}/{name}")
    if bucketed:
        n = int(spark.conf.get("spark.sql.shuffle.partitions"))
        df.write.partitionBy(*parts).bucketBy(n, bucketed).option("compression", "zstd").saveAsTable(name)
        return spark.table(name)
    path = f"{shared_dir(spark)}/{name}"
    df.write.partitionBy(*parts).option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def _made(spark: SparkSession) -> list[str]:
    sc = spark.sparkContext
    if not hasattr(sc, "_fragclosure_written"):
        sc._fragclosure_written = []
    return sc._fragclosure_written


def clear(spark: SparkSession) -> int:
    """Drop the intermediate tables and folders that this session has written, once results no longer need them."""
    made, gone = _made(spark), 0
    while made:
        at = made.pop()
        gone += 1
        if "/" in at:
            path = spark._jvm.org.apache.hadoop.fs.Path(at)
            path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
        else:
            spark.sql(f"DROP TABLE IF EXISTS `{at}`")
    return gone


def unused(df: DataFrame, name: str) -> str:
    """``name``, with underscores behind it for as long as a column of ``df`` is called so, in any case."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def fresh(df: DataFrame) -> DataFrame:
    """The same columns under new identities, for a side of a join or co-group with a common ancestor."""
    return df.select(*[F.col(c).alias(c) for c in df.columns])


def text_bytes(docs: DataFrame, text: str = "text") -> int:
    """Bytes of text in the whole table, which sizes shards and buckets."""
    return docs.agg(F.sum(F.octet_length(text).cast("long"))).first()[0] or 0


def shards_for(total: int, each: int, least: int = 16) -> int:
    """A power of two of shards such that each gets about ``each`` units."""
    return 1 << max(least.bit_length() - 1, int(np.ceil(np.log2(max(1, total) / each))))


def pack(a: np.ndarray | bytes) -> bytes:
    """Array to compressed bytes, with its plain length in front."""
    raw = a if isinstance(a, bytes) else np.ascontiguousarray(a).tobytes()
    return len(raw).to_bytes(8, "little") + (ZSTD.compress(raw, asbytes=True) if raw else b"")


def unpack(blob: bytes, dtype=None):
    """The inverse of :func:`pack`: bytes, or an array of ``dtype``."""
    n = int.from_bytes(blob[:8], "little")
    raw = ZSTD.decompress(blob[8:], decompressed_size=n, asbytes=True) if n else b""
    return raw if dtype is None else np.frombuffer(raw, dtype)


def summed(rows: DataFrame, dtype: str, at_most: int = 16) -> np.ndarray | None:
    """The sum of a column of packed arrays of one length: by task, then by fewer tasks, and ``at_most`` of them here."""

    def add(batches):
        total = None
        for b in batches:
            for x in b.column(0):
                own = unpack(x.as_py(), dtype)
                total = own.copy() if total is None else np.add(total, own, out=total)
        if total is not None:
            yield pa.RecordBatch.from_arrays([pa.array([pack(total)], pa.binary())], ["packed"])

    out = rows.mapInArrow(add, "packed binary")
    for n in (max(at_most, int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))), at_most):
        out = out.repartition(n).mapInArrow(add, "packed binary")
    total = None
    for r in out.collect():
        own = unpack(r.packed, dtype)
        total = own.copy() if total is None else total + own
    return total


def dealt_join(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """An equality join of two tables that both grow with the input: sorted shuffles, never a broadcast.

    Spark sizes compressed files and what ``explode`` makes of them too low, and would gather such a table in the driver.
    """
    return left.join(right.hint("merge"), on, how)


def maybe_among(rows: DataFrame, keys: DataFrame, column: str, bits: int = 1 << 23) -> DataFrame:
    """The rows whose ``column`` is a key (the one column of ``keys``), and a few others: none that a join needs goes.

    Keys set bits of one bitmap, of one size whatever the input, that every task gets; rows are held against it where
    they are read, so that a join moves few others. With very many keys more rows pass, and the join still decides.
    """
    word = lambda c: f"cast(shiftright(pmod(xxhash64(cast(`{c}` as long)), {bits}L), 6) as int)"
    place = lambda c: f"cast(pmod(xxhash64(cast(`{c}` as long)), 64L) as int)"
    key = keys.columns[0]
    held = keys.where(F.col(key).isNotNull()).groupBy(F.expr(word(key)).alias("_w")).agg(F.expr(f"bit_or(shiftleft(1L, {place(key)}))").alias("_b"))
    every = rows.sparkSession.range(bits // 64).select(F.col("id").cast("int").alias("_w")).join(held, "_w", "left").select("_w", F.coalesce("_b", F.lit(0).cast("long")).alias("_b"))
    bitmap = written(every.agg(F.sort_array(F.collect_list(F.struct("_w", "_b"))).alias("_x")).select(F.col("_x._b").alias("_map")))
    return rows.join(F.broadcast(bitmap), F.expr(f"shiftright(_map[{word(column)}], {place(column)}) & 1L = 1L"), "left_semi")


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambling of unsigned 64-bit integers."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


class WordHashes(dict):
    """Word bytes to a 64-bit hash; forgets all words once it holds ``most``."""

    def __init__(self, most: int = 300_000):
        super().__init__()
        import xxhash

        self.most, self.hash = most, xxhash.xxh3_64_intdigest

    def __missing__(self, word: bytes) -> int:
        h = self[word] = self.hash(word)
        return h

    def of(self, words: list[bytes]) -> np.ndarray:
        if len(self) > self.most:
            self.clear()
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def gram_hashes(words: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all runs of ``k`` consecutive words, from the words' hashes; empty if there are fewer."""
    n = len(words) - k + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    h = np.zeros(n, np.uint64)
    for j in range(k):
        h *= np.uint64(0x9E3779B97F4A7C15)
        h += words[j : j + n]
    return mix64(h)


def ranges(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated ``arange(start, start + length)``."""
    ends = np.cumsum(lengths)
    if not len(ends):
        return np.empty(0, np.int64)
    return np.repeat(starts - (ends - lengths), lengths) + np.arange(ends[-1])


def union_find(n: int, pairs) -> np.ndarray:
    """Smallest index reachable from each of ``n`` items over ``pairs``."""
    root = list(range(n))

    def find(i: int) -> int:
        while root[i] != i:
            root[i] = root[root[i]]
            i = root[i]
        return i

    for a, b in pairs:
        a, b = find(a), find(b)
        if a != b:
            root[max(a, b)] = min(a, b)
    return np.fromiter((find(i) for i in range(n)), np.int64, n)


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``edges(a, b)``; the component is its smallest node.

    Alternates linking every larger neighbour, then every smaller one, to a node's minimum. Each round
    is two aggregations and two joins over edges, and is written to the shared folder. No node's
    neighbours are ever gathered: hubs go through ``min``, and their rows through a splittable join.
    """
    cur = written(edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b").distinct())
    nodes = cur.select(F.col("a").alias("node")).union(cur.select("b")).distinct()
    last = None
    for _ in range(max_rounds):
        both = cur.select("a", "b").union(cur.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = dealt_join(both, low, "a").where("b > a and b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        down = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        low = down.groupBy("a").agg(F.min("b").alias("m"))
        joined = dealt_join(down, low, "a")
        small = joined.select("a", F.col("m").alias("b")).union(joined.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")))
        cur = written(small.distinct())
        mark = cur.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if mark == last:
            break
        last = mark
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    return dealt_join(nodes, cur.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("component")), "node", "left").select("node", F.coalesce("component", "node").alias("component"))
