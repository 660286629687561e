"""N-gram Jaccard join by a MinHash LSH forest, with exact verification.

Texts are sets of ``SHINGLE``-word shingles. Texts with one set are a class, represented by its smallest document.

1. Forest. Each class has a signature of ``TREES * DEPTH`` minima. In each tree its part of the signature is a path of
   a prefix trie; classes below a node of the trie are those that share a prefix, and lie together in path order.
2. Descent from the leaves. Prefixes start at full depth. At each level the trie's nodes that join several branches
   are compared: within a node, in path order, signatures are compared in blocks and classes whose estimated likeness is
   near or above the threshold are linked, not pairwise, but each to one it was reached from. Then the recall is
   estimated from the links found: a pair of likeness s shares a prefix of d in some tree with probability
   q = 1 - (1 - s^d)^TREES, so each link found stands for 1/q of them. As long as the weakest links that are there
   (within ``WEAK`` of the threshold; all links if there is none) are estimated to be found at less than ``RECALL``,
   prefixes get one shorter. A corpus of close copies stops early; one with links near the threshold goes on.
3. Verification. Links are joined to components. A component's shingle sets meet once. Blocks of them are compared
   exactly, through an inverted index of their shingles; each class's links are counted there and only a spanning
   forest of links is put out.

A node or component beyond ``BLOCK`` classes is cut into blocks whose pairs are separate tasks, so no group is gathered
whole and no pair becomes a row. Texts without a group do not move: a bitmap of fixed size holds them back where they are
read, and the few that it lets through meet no group. Tables that grow with the input meet by sorted shuffles and are
never sent whole to the driver, however small Spark takes them for. Texts shorter than a shingle are one shingle of all their words. Texts without
words (null, empty, white space) link with nothing: each is its own class. Rows that repeat an id count as one text,
the first by its hash; rows without an id give no row. Words are runs of anything but ASCII white space, unchanged.
Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import AtomicType

from .common import WordHashes, connected_components, dealt_join, gram_hashes, maybe_among, unused, written

SHINGLE, THRESHOLD = 5, 0.8
TREES, DEPTH, RECALL, WEAK = 24, 7, 0.9998, 0.05
MARGIN = 0.15  # five standard errors of the estimate at the threshold
BLOCK = 1500
_rng = np.random.default_rng(77)
MULTIPLIERS = (_rng.integers(0, 1 << 63, TREES * DEPTH, dtype=np.uint64) << np.uint64(1)) | np.uint64(1)


def detection(likeness, depth: int, trees: int = TREES):
    """The probability that a pair shares a prefix of ``depth`` in some tree; of numbers or of a column."""
    return 1 - (1 - likeness**depth) ** trees


def estimated_recall(links: DataFrame, depth: int, threshold: float) -> float:
    """Share of the weakest links that prefixes of ``depth`` find, from the links (a, b, likeness) found so far."""
    q = detection(F.least(F.greatest("likeness", F.lit(threshold)), F.lit(1.0)), depth)
    weak = F.col("likeness") < threshold + WEAK
    fit = F.col("likeness") >= threshold
    r = links.where(fit).agg(F.count("*").alias("n"), F.sum(1 / q).alias("all"), F.count(F.when(weak, 1)).alias("wn"), F.sum(F.when(weak, 1 / q)).alias("wall")).first()
    return r.wn / r.wall if r.wn else r.n / r.all if r.n else 1.0


def shingles(words: np.ndarray, size: int = SHINGLE) -> np.ndarray:
    """The sorted set of a text's shingle hashes."""
    return np.unique(gram_hashes(words, min(size, max(1, len(words)))))


def signature(s: np.ndarray) -> np.ndarray:
    """``TREES * DEPTH`` minima of a non-empty set."""
    low = np.full(len(MULTIPLIERS), 0xFFFFFFFFFFFFFFFF, np.uint64)
    for at in range(0, len(s), 1024):
        np.minimum(low, (MULTIPLIERS[:, None] * s[None, at : at + 1024]).min(1), out=low)
    return low


def _describe(size: int):
    """(doc, th, set, sketch): identity of the set, and 16 bits of each minimum, tree by tree: the paths of all tries."""
    schema = pa.schema([("doc", pa.int64()), ("th", pa.int64()), ("set", pa.binary()), ("sketch", pa.binary())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = WordHashes()
        for b in batches:
            for at in range(0, b.num_rows, 500):
                part, rows = b.slice(at, 500), []
                for doc, th, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), part.column(2).cast(pa.binary()), strict=True):
                    words = (text.as_py() or b"").split()
                    if not words:
                        rows.append((doc, th, b"%d" % doc, b""))
                        continue
                    s = shingles(known.of(words), size)
                    rows.append((doc, th, blake2b(s.tobytes(), digest_size=16).digest(), (signature(s) >> np.uint64(48)).astype(">u2").tobytes()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)

    return run


def trie_level(heads: DataFrame, depth: int) -> DataFrame:
    """(key, doc, branch) of the classes below the tries' nodes at ``depth`` that join several branches.

    ``branch`` is the path one step further, at full depth the class itself: rows of one branch met a level before.
    """
    step = 2 * DEPTH
    paths = heads.where(F.length("sketch") > 0).select("doc", "sketch", F.explode(F.sequence(F.lit(0), F.lit(TREES - 1))).alias("tree"))
    own = F.expr(f"substring(sketch, tree * {step} + 1, {step})")
    rows = paths.select("doc", F.xxhash64("tree", F.substring(own, 1, 2 * depth)).alias("key"), (F.xxhash64(F.substring(own, 1, 2 * depth + 2)) if depth < DEPTH else F.col("doc")).alias("branch"))
    nodes = rows.groupBy("key").agg(F.count("*").alias("_size"), F.min("branch").alias("_a"), F.max("branch").alias("_b")).where("_a <> _b").select("key", "_size")
    return dealt_join(rows, nodes, "key")


def forest_links(heads: DataFrame, threshold: float, recall: float = RECALL) -> DataFrame:
    """(a, b, likeness): candidate links of classes (doc, sketch), and so of what hangs together with them."""
    n = int(heads.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    lookup, found, depth = heads.select("doc", "sketch"), [], DEPTH
    while True:
        dealt = block_pairs(trie_level(heads, depth), "key", "doc", BLOCK, ["doc"]).withColumn("task", F.xxhash64("task"))
        tasks = dealt_join(dealt, lookup, "doc").select("task", "doc", "sketch").repartition(n, "task").sortWithinPartitions("task", "sketch")
        found.append(written(tasks.mapInArrow(_stars(threshold - MARGIN), "a long, b long, likeness double")))
        links = reduce(DataFrame.unionByName, found)
        if depth == 1 or detection(threshold, depth) >= recall or estimated_recall(links, depth, threshold) >= recall:
            return links
        depth -= 1


def _stars(least: float):
    """Within a node's block (one or two sides), link each to one that it is like and that an earlier one reached."""
    schema = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("likeness", pa.float64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, ids, sketches = None, [], []

        def close():
            x = np.frombuffer(b"".join(sketches), np.uint16).reshape(len(ids), -1)
            free, rows = np.ones(len(ids), bool), []
            for start in range(len(ids)):  # each step only looks at what no earlier one has reached
                if not free[start]:
                    continue
                free[start], open_ = False, [start]
                while open_:
                    i, left = open_.pop(), np.flatnonzero(free)
                    if not len(left):
                        break
                    like = (x[left] == x[i]).mean(1)
                    near = left[like >= least]
                    free[near] = False
                    open_ += near.tolist()
                    rows += [(ids[i], ids[j], s) for j, s in zip(near.tolist(), like[like >= least].tolist(), strict=True)]
            return rows

        out = []
        for b in batches:
            for k, i, s in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
                if k != key:
                    out += close() if len(ids) > 1 else []
                    key, ids, sketches = k, [], []
                ids.append(i)
                sketches.append(s.as_py())
            if len(out) > 10_000:
                yield _batch(out, schema)
                out = []
        out += close() if len(ids) > 1 else []
        if out:
            yield _batch(out, schema)

    return run


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema.types, strict=True)], schema=schema)


def block_pairs(rows: DataFrame, group: str, member: str, block: int, keep: list[str]) -> DataFrame:
    """Deal groups to tasks that compare two blocks each: columns ``task`` (string), ``side`` (0 or 1), ``keep``.

    A group of up to ``block`` members is one task with one side. A larger one is cut by a hash of its members into
    n blocks; its tasks are the pairs of blocks, i with itself included, and a member goes to n of them.
    """
    if "_size" not in rows.columns:
        rows = dealt_join(rows, rows.groupBy(group).agg(F.count("*").alias("_size")).where("_size > 1"), group)
    own = rows.withColumn("_n", F.ceil(F.col("_size") / block).cast("int")).withColumn("_i", F.pmod(F.xxhash64(F.col(member), F.lit(5)), F.col("_n")).cast("int"))
    other = own.withColumn("_j", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))
    task = F.concat_ws("/", F.col(group).cast("string"), F.least("_i", "_j"), F.greatest("_i", "_j"))
    return other.select(task.alias("task"), F.when(F.col("_i") <= F.col("_j"), 0).otherwise(1).alias("side"), (F.col("_n") > 1).alias("cut"), *keep)


def _verify(threshold: float, grams: int):
    """Exact links of a task: (doc, other, weight), for each linked document the documents it is linked to, and one of
    its tree as ``other``."""
    schema = pa.schema([("doc", pa.int64()), ("other", pa.int64()), ("weight", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, rows, out, known = None, [], [], WordHashes()
        for b in batches:
            for t, side, doc, size, own, text in zip(*(b.column(c).to_pylist() for c in ("task", "side", "doc", "size", "set")), b.column("t").cast(pa.binary()), strict=True):
                if t != task:
                    out += _links(rows, threshold) if len(rows) > 1 else []
                    task, rows = t, []
                s = shingles(known.of(text.as_py().split()), grams)
                if (rows and rows[-1][:2] == (side, doc)) or blake2b(s.tobytes(), digest_size=16).digest() != own:
                    continue  # another row with this id
                rows.append((side, doc, size, s))
            if len(out) > 10_000:
                yield _batch(out, schema)
                out = []
        out += _links(rows, threshold) if len(rows) > 1 else []
        if out:
            yield _batch(out, schema)

    return run


def _links(rows: list[tuple], threshold: float) -> list[tuple]:
    """Compare sets through an inverted index: overlaps are counted only where shingles are shared."""
    two = any(r[0] for r in rows) and not all(r[0] for r in rows)
    sizes, docs, weights = np.array([len(r[3]) for r in rows]), [r[1] for r in rows], np.array([r[2] for r in rows])
    all_ = np.concatenate([r[3] for r in rows])
    owner = np.repeat(np.arange(len(rows)), sizes)
    order = np.argsort(all_, kind="stable")
    values, owner = all_[order], owner[order]
    first = np.flatnonzero(np.concatenate(([True], values[1:] != values[:-1])))
    number = np.empty(len(all_), np.int64)
    number[order] = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(values))))
    bounds, starts = np.append(first, len(values)), np.concatenate(([0], np.cumsum(sizes)))
    side = np.array([r[0] for r in rows])
    links, root = np.zeros(len(rows), np.int64), np.arange(len(rows))
    for i in range(len(rows)):
        own = number[starts[i] : starts[i + 1]]
        at, n = bounds[own], bounds[own + 1] - bounds[own]
        ends = np.cumsum(n)
        hits = owner[np.repeat(at - (ends - n), n) + np.arange(ends[-1])]
        both = np.bincount(hits, minlength=len(rows))
        fit = both >= threshold * (sizes[i] + sizes - both) - 1e-9
        fit[i] = False
        if two:
            fit &= side != side[i]
        near = np.flatnonzero(fit)
        links[i] = weights[near].sum()
        for label in set(root[near].tolist()) - {int(root[i])}:
            root[root == label] = root[i]
    return [(docs[i], docs[root[i]], int(links[i])) for i in range(len(rows)) if links[i]]


def join(docs: DataFrame, threshold: float = THRESHOLD, size: int = SHINGLE, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, class_id, component_id, n_links) for each document.

    ``class_id`` is the smallest document with the same shingle set, ``component_id`` the smallest reachable over
    links of at least ``threshold``, ``n_links`` the number of other documents linked directly, copies included.
    """
    spark = docs.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    base = docs.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("doc"), F.col(text_col).cast("string").alias("t"))
    table = written(base.select("doc", F.xxhash64("t").alias("th"), "t").mapInArrow(_describe(size), "doc long, th long, set binary, sketch binary"))
    ids = table.groupBy("doc").agg(F.min_by("set", "th").alias("set"))  # a repeated id counts once
    # written, so that the join below deals its own rows and Spark can split a set that very many documents share
    classes = written(ids.groupBy("set").agg(F.min("doc").alias("cls"), F.count("*").alias("size")))
    members = dealt_join(ids, classes, "set").select("doc", "cls", "size")
    heads = written(dealt_join(table.drop("th"), classes.select(F.col("cls").alias("doc"), "set", "size"), ["doc", "set"]).dropDuplicates(["doc"]))
    edges = forest_links(heads, threshold).select("a", "b").distinct()
    groups = written(connected_components(edges))
    # only now do texts move, and only those of a group meet
    grouped = dealt_join(block_pairs(groups.withColumnRenamed("node", "doc"), "component", "doc", BLOCK, ["doc"]), heads.select("doc", "set", "size"), "doc")
    work = dealt_join(grouped, maybe_among(base.where("t is not null"), groups.select("node"), "doc"), "doc")
    work = work.repartition(n, "task").sortWithinPartitions("task", "side", "doc")
    links = written(work.mapInArrow(_verify(threshold, size), "doc long, other long, weight long"))
    counted = links.groupBy("doc").agg(F.sum("weight").alias("links"))
    parts = connected_components(links.select(F.col("doc").alias("a"), F.col("other").alias("b"))).withColumnRenamed("node", "doc")
    # written, so that both sides of the last join are plain rows and Spark can split a class with very many members
    per_class = written(dealt_join(counted, parts, "doc", "left").withColumnRenamed("doc", "cls"))
    out = dealt_join(members, per_class, "cls", "left")
    return out.select(
        F.col("doc").alias(id_col),
        F.col("cls").alias("class_id"),
        F.coalesce("component", "cls").alias("component_id"),
        (F.col("size") - 1 + F.coalesce("links", F.lit(0))).cast("long").alias("n_links"),
    )


def keep_one(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` whose document is the smallest of its component, with the columns they had.

    Rows without an id stay. Of rows that repeat a kept id the one that was judged stays, the first by its text's hash,
    and of equal texts the first by the other columns.
    """
    kept = join(docs, threshold).where("doc_id = component_id").select("doc_id")
    held = docs.where("doc_id is not null")
    order = [F.col(f"`{f.name}`").cast("string") for f in docs.schema if f.name != "text" and isinstance(f.dataType, AtomicType)]
    rank = unused(docs, "_nth")
    first = held.withColumn(rank, F.row_number().over(Window.partitionBy("doc_id").orderBy(F.xxhash64(F.col("text").cast("string")), *order))).where(F.col(rank) == 1)
    return dealt_join(first, kept, "doc_id", "left_semi").select(*[F.col(f"`{c}`") for c in docs.columns]).unionByName(docs.where("doc_id is null"))
