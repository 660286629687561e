"""Exact cosine pairs of embeddings by dual traversal of cover trees.

On the unit sphere a cosine of at least ``c`` is a distance of at most ``sqrt(2 - 2c)``. A cover tree has nested levels
of centres: a node at radius ``r`` holds rows within ``r`` of its centre, its children's centres are its own centre and
rows more than ``r / 2`` apart from each other, and each row goes to a child within ``r / 2``. Radii halve from level to
level. Every node also knows its covering radius, the exact largest distance of its rows. Two nodes are looked into
unless their centres are further apart than both covering radii and the threshold allow, so no pair is missed.

The top of the tree is shaped by a bounded sample: a farthest-first walk is a net at every radius, and its prefixes at
halving radii are the nested levels. All rows go to their nearest centre of the finest level and from there up to its
ancestors; covering radii are maxima over all rows, so the sample only shapes the tree. The top is traversed on the
driver, by cells; below, a task grows the trees of the two cells that it compares and traverses them. A node whose rows
are all far apart (more than ``1 / SPREAD`` of them would be children) or few is a leaf and is compared as a block, in
double precision.

Equal vectors are one row with a weight. A cell beyond ``CELL`` rows is dealt to several tasks. A pair is never a
row: tasks count each vector's links and put out one tree of links.

Vectors that are null, zero, or hold null or non-finite components link with nothing. Vectors of different lengths have
no cosine; each length has a tree of its own. Labels are ignored. Rows that repeat an id count once, with the smallest
vector; rows without an id give no row.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import connected_components, written

THRESHOLD, CELL, CENTRES, SAMPLE, LEAF, SPREAD = 0.9, 4096, 2048, 8192, 64, 8
SLACK = 1e-7  # a distance near 0 comes from a difference of numbers near 1


def unit(vectors: np.ndarray) -> np.ndarray:
    v = np.asarray(vectors, np.float64)
    return v / np.sqrt((v * v).sum(1, keepdims=True))


def farthest_first(x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Rows of ``x`` in farthest-first order, and how far each was from those before it: a net at each such radius."""
    picked, near, away = [0], np.full(len(x), np.inf), [2.0]
    while len(picked) < min(n, len(x)):
        near = np.minimum(near, 2 - 2 * (x @ x[picked[-1]]))
        far = int(near.argmax())
        if near[far] <= 1e-12:
            break
        picked.append(far)
        away.append(float(np.sqrt(near[far])))
    return np.array(picked), np.array(away)


class Top:
    """Nested levels over a net: ``chain[c]`` are the ancestors of finest centre ``c``, coarsest first, itself last."""

    def __init__(self, x: np.ndarray, n: int):
        order, away = farthest_first(x, n)
        self.centres = x[order]
        sizes, radius = [1], 1.0
        while sizes[-1] < len(order):
            sizes.append(max(sizes[-1], int((away > radius).sum())))
            radius = radius / 2 if radius > 1e-3 else 0.0
        self.sizes = sizes  # of the prefixes that are levels
        chain = [np.arange(len(order))]
        for size in reversed(sizes[:-1]):  # a centre of the level above is its own parent, any other goes to the nearest
            below = chain[0]
            nearest = (self.centres @ self.centres[:size].T).argmax(1)
            chain.insert(0, np.where(below < size, below, nearest[below]))
        self.chain = np.stack(chain, 1)

    def cells_that_meet(self, radius: dict, reach: float) -> list[tuple[int, int]]:
        """Pairs of finest cells, each once, that the covering radii of (level, centre) do not keep apart."""
        depth = len(self.sizes)
        kids = [{} for _ in range(depth)]
        for c in range(len(self.centres)):
            if (depth - 1, c) in radius:
                for level in range(depth - 1):
                    kids[level].setdefault(int(self.chain[c, level]), set()).add(int(self.chain[c, level + 1]))
        todo, out = [(0, a, b) for a in sorted({int(a) for a in self.chain[:, 0]}) for b in sorted({int(b) for b in self.chain[:, 0]}) if a <= b], []
        while todo:
            level, a, b = todo.pop()
            if (level, a) not in radius or (level, b) not in radius:
                continue
            gap = float(np.sqrt(max(0.0, 2 - 2 * float(self.centres[a] @ self.centres[b])))) if a != b else 0.0
            if a != b and gap - radius[level, a] - radius[level, b] > reach:
                continue
            if level == depth - 1:
                out.append((a, b))
            elif a == b:
                own = sorted(kids[level][a])
                todo += [(level + 1, p, q) for p in own for q in own if p <= q]
            else:
                todo += [(level + 1, min(p, q), max(p, q)) for p in kids[level][a] for q in kids[level][b]]
        return out


class Node:
    """Rows, a centre that is one of them, the level's radius, and the covering radius; children when asked for."""

    __slots__ = ("rows", "centre", "level", "radius", "kids")

    def __init__(self, x: np.ndarray, rows: np.ndarray, centre: int, level: float):
        self.rows, self.centre, self.level, self.kids = rows, centre, level, None
        self.radius = float(np.sqrt(np.maximum(0, 2 - 2 * (x[rows] @ x[centre])).max()))

    def children(self, x: np.ndarray) -> list:
        """A net of the rows at half the radius, farthest first; empty for a leaf."""
        if self.kids is None:
            self.kids, n = [], len(self.rows)
            level = self.level / 2
            while level > self.radius > 0:  # levels with this node alone
                level /= 2
            if n > LEAF and self.radius > SLACK:
                own = x[self.rows]
                near, owner, centres = 2 - 2 * (own @ x[self.centre]), np.zeros(n, np.int64), [self.centre]
                while len(centres) <= max(2, n // SPREAD) and near.max() > level * level:
                    far = int(near.argmax())
                    gap = 2 - 2 * (own @ own[far])
                    closer = gap < near
                    owner[closer], near[closer] = len(centres), gap[closer]
                    centres.append(int(self.rows[far]))
                if len(centres) <= max(2, n // SPREAD):
                    self.kids = [Node(x, self.rows[owner == k], c, level) for k, c in enumerate(centres)]
        return self.kids


def tree(x: np.ndarray, rows: np.ndarray) -> Node:
    return Node(x, rows, int(rows[0]), 2.0)


def dual_traversal(x: np.ndarray, a: Node, b: Node, threshold: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Pairs (rows of a, rows of b) with a cosine of at least ``threshold``; for ``a is b`` both ways."""
    reach = np.sqrt(2 - 2 * threshold) + SLACK

    def near(one: list, other: list) -> Iterator[tuple[Node, Node]]:
        gap = np.sqrt(np.maximum(0, 2 - 2 * (x[[p.centre for p in one]] @ x[[q.centre for q in other]].T)))
        keep = gap - np.array([p.radius for p in one])[:, None] - np.array([q.radius for q in other])[None, :] <= reach
        return ((one[i], other[j]) for i, j in zip(*np.nonzero(keep), strict=True))

    todo = [(a, b)] if a is b else list(near([a], [b]))
    while todo:
        p, q = todo.pop()
        below = p.children(x), q.children(x)
        if below[0] and (p is q or not below[1] or p.radius >= q.radius):
            todo += near(below[0], below[0] if p is q else [q])
        elif below[1]:
            todo += near([p], below[1])
        else:
            for at in range(0, len(p.rows), 2048):
                i, j = np.nonzero(x[p.rows[at : at + 2048]] @ x[q.rows].T >= threshold)
                if len(i):
                    yield p.rows[i + at], q.rows[j]


def _links(ids: list[int], sides: np.ndarray, weights: np.ndarray, x: np.ndarray, threshold: float) -> list[tuple]:
    rows = [np.flatnonzero(sides == s) for s in (0, 1)]
    n, root = np.zeros(len(ids), np.int64), np.arange(len(ids))
    two = len(rows[1]) > 0
    if not len(rows[0]):
        return []
    first = tree(x, rows[0])
    for i, j in dual_traversal(x, first, tree(x, rows[1]) if two else first, threshold):
        if not two:
            off = i != j
            i, j = i[off], j[off]
        n += np.bincount(i, weights[j], len(ids)).astype(np.int64)
        if two:
            n += np.bincount(j, weights[i], len(ids)).astype(np.int64)
        order = np.argsort(i, kind="stable")
        i, j = i[order], j[order]
        cuts = np.flatnonzero(np.diff(i)) + 1
        for k, near in zip(i[np.concatenate(([0], cuts))] if len(i) else [], np.split(j, cuts), strict=False):
            for label in set(root[near].tolist()) - {int(root[k])}:
                root[root == label] = root[k]
    return [(ids[k], ids[root[k]], int(n[k])) for k in np.flatnonzero(n).tolist()]


def _compare(threshold: float):
    schema = pa.schema([("vec", pa.int64()), ("other", pa.int64()), ("weight", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, held = None, []

        def close():
            own = pa.Table.from_batches(held)
            x = unit(np.array(own.column("v").combine_chunks().flatten()).reshape(own.num_rows, -1))
            found = _links(own.column("vec").to_pylist(), own.column("side").to_numpy(), own.column("size").to_numpy(), x, threshold)
            if found:
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in zip(*found, strict=True)], schema=schema)

        for b in batches:
            names = b.column("task").to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(names[1:] != names[:-1]) + 1).tolist(), len(names)]
            for s, e in zip(cuts[:-1], cuts[1:], strict=True):
                if e > s:
                    if names[s] != task and held:
                        yield from close()
                        held = []
                    task = names[s]
                    held.append(b.slice(s, e - s))
        if held:
            yield from close()

    return run


def near_duplicates(vectors: DataFrame, threshold: float = THRESHOLD, id_col: str = "vec_id", vector_col: str = "embedding") -> DataFrame:
    """(id, n_links, component_id, kept) of every row with an id."""
    spark = vectors.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    rows = vectors.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("long").alias("vec"), F.col(vector_col).cast("array<double>").alias("v"))
    rows = rows.groupBy("vec").agg(F.min("v").alias("v"))
    finite = F.coalesce(F.forall("v", lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) < F.lit(float("inf")))), F.lit(False))
    sound = rows.where(finite & F.exists("v", lambda c: c != 0))
    if sound.isEmpty():
        return _finish(rows, None, id_col)
    classes = sound.withColumn("h", F.xxhash64("v")).groupBy("h", "v").agg(F.min("vec").alias("vec"), F.count("*").alias("size"))
    heads = written(classes.select("vec", "v", "size", "h"))
    total = heads.count()
    sample = [r.v for r in heads.orderBy(F.xxhash64("vec"), "vec").limit(SAMPLE).select("v").collect()]
    tops = {}
    for d in {len(v) for v in sample}:
        own = unit(np.array([v for v in sample if len(v) == d]))
        tops[d] = Top(own, max(1, min(CENTRES, -(-total * len(own) // (len(sample) * CELL)))))
    shared = spark.sparkContext.broadcast(tops)  # at most SAMPLE vectors

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            sizes = np.array(b.column("v").value_lengths())
            cell, chain = np.zeros(len(sizes), np.int32), [[(-1, 0, 2.0)] for _ in sizes]
            for d in np.unique(sizes).tolist():
                at = np.flatnonzero(sizes == d)
                top = shared.value.get(d)
                if top is None:  # a length that the sample does not hold is one cell, as wide as can be
                    continue
                u = unit(np.array(b.take(pa.array(at)).column("v").flatten()).reshape(len(at), d))
                cos = u @ top.centres.T
                cell[at] = cos.argmax(1)
                up = top.chain[cell[at]]
                away = np.sqrt(np.maximum(0, 2 - 2 * np.take_along_axis(cos, up, 1)))
                for i, row, far in zip(at.tolist(), up.tolist(), away.tolist(), strict=True):
                    chain[i] = list(zip(range(len(row)), row, far, strict=True))
            kind = pa.list_(pa.struct([("level", pa.int32()), ("node", pa.int32()), ("away", pa.float64())]))
            chains = pa.array([[{"level": x, "node": y, "away": z} for x, y, z in c] for c in chain], kind)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(sizes.astype(np.int32)), pa.array(cell), chains], [*b.schema.names, "d", "cell", "chain"])

    placed = written(heads.select("vec", "v", "size").mapInArrow(place, "vec long, v array<double>, size long, d int, cell int, chain array<struct<level:int,node:int,away:double>>"))
    # at most CENTRES a level and length
    nodes = placed.select("d", F.explode("chain").alias("c")).groupBy("d", "c.level", "c.node").agg(F.max("c.away").alias("radius")).collect()
    cells = placed.groupBy("d", "cell").agg(F.count("*").alias("rows")).collect()
    reach = float(np.sqrt(2 - 2 * threshold)) + SLACK
    parts = {(c.d, c.cell): -(-c.rows // CELL) for c in cells}
    meets = []
    for d in {c.d for c in cells}:
        radius = {(r.level, r.node): r.radius for r in nodes if r.d == d}
        meets += [(d, a, b) for a, b in (tops[d].cells_that_meet(radius, reach) if d in tops else [(0, 0)])]
    # a cell's rows with each partner: which side it is on, and how many parts the partner has
    partner = [(d, a, b, 0, parts[d, a], parts[d, b]) for d, a, b in meets] + [(d, b, a, 1, parts[d, b], parts[d, a]) for d, a, b in meets if a != b]
    table = spark.createDataFrame(partner, "d int, cell int, partner int, side int, own int, theirs int")
    dealt = placed.drop("chain").join(F.broadcast(table), ["d", "cell"]).withColumn("i", F.pmod(F.xxhash64("vec"), F.col("own")).cast("int")).withColumn("j", F.explode(F.sequence(F.lit(0), F.col("theirs") - 1)))
    same = F.col("cell") == F.col("partner")
    low = F.when(same, F.least("i", "j")).when(F.col("side") == 0, F.col("i")).otherwise(F.col("j"))
    high = F.when(same, F.greatest("i", "j")).when(F.col("side") == 0, F.col("j")).otherwise(F.col("i"))
    side = F.when(same, (F.col("i") > F.col("j")).cast("int")).otherwise(F.col("side"))
    task = F.concat_ws("/", "d", F.least("cell", "partner"), F.greatest("cell", "partner"), low, high)
    work = dealt.select(task.alias("task"), side.alias("side"), "vec", "size", "v").repartition(n, "task").sortWithinPartitions("task", "side")
    links = written(work.mapInArrow(_compare(threshold), "vec long, other long, weight long"))
    members = sound.withColumn("h", F.xxhash64("v")).join(heads.select("h", "v", F.col("vec").alias("cls"), "size"), ["h", "v"]).select("vec", "cls", "size")
    tree = connected_components(links.select(F.col("vec").alias("a"), F.col("other").alias("b")))
    found = links.groupBy(F.col("vec").alias("cls")).agg(F.sum("weight").alias("links")).join(tree.withColumnRenamed("node", "cls"), "cls", "left")
    return _finish(rows, members.join(found, "cls", "left"), id_col)


def _finish(rows: DataFrame, found: DataFrame | None, id_col: str) -> DataFrame:
    ids = rows.select("vec")
    if found is None:
        out = ids.select("vec", F.lit(0).cast("long").alias("n_links"), F.col("vec").alias("component_id"))
    else:
        links = (F.coalesce("size", F.lit(1)) - 1 + F.coalesce("links", F.lit(0))).cast("long")
        out = ids.join(found, "vec", "left").select("vec", links.alias("n_links"), F.coalesce("component", "cls", "vec").alias("component_id"))
    return out.withColumn("kept", F.col("vec") == F.col("component_id")).withColumnRenamed("vec", id_col)
