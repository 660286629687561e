"""Local closures of many small relations at once, one task each: the physical form for fragments that fit a task.

The loop in ``closure`` is the form for fragments of any size. Both give the same rows; ``choose`` picks by rows. Any
engine that closes a whole relation can also stand in, for all fragments or for some (``engine`` by ``q``).
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from decimal import Decimal
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.algebra import BOM, BOOLEAN, MINCOST, Algebra, CyclicGraphError
from ..store import stored
from .closure import ENGINES, ClosureIndex, closure

#: arcs of one fragment that a task may hold
TASK_ARCS = 1_000_000
#: ends of a relation that a task follows back to their starts side by side, one bit each
SIDE_BY_SIDE = 4096
#: arcs of one relation whose strong components a task finds to count pairs, and tasks that then count them
COUNTED_ARCS, LANES = 5_000_000, 16


def choose(arcs: DataFrame, tag: str = "q", most: int | None = None) -> str:
    """``task`` if every tag's arcs fit, else ``loop``; the check is one aggregation."""
    top = arcs.groupBy(tag).count().agg(F.max("count")).first()[0] or 0
    return "task" if top <= (TASK_ARCS if most is None else most) else "loop"


class Graph:
    """Arcs by their start: ``heads[first[i]:first[i + 1]]`` follow node number ``i``."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, val, ends: np.ndarray):
        self.nodes, number = np.unique(np.concatenate((src, dst, ends)), return_inverse=True)
        s, d = number[: len(src)], number[len(src) : 2 * len(src)]
        order = np.argsort(s, kind="stable")
        self.heads, self.labels = d[order], [val[i] for i in order.tolist()] if isinstance(val, list) else val[order]
        self.first = np.searchsorted(s[order], np.arange(len(self.nodes) + 1))
        self.mark = np.full(len(self.nodes), -1, np.int64)

    def number(self, nodes: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.nodes, nodes)

    def flags(self, nodes: np.ndarray) -> np.ndarray:
        out = np.zeros(len(self.nodes), bool)
        out[self.number(nodes)] = True
        return out

    def after(self, nodes: np.ndarray) -> np.ndarray:
        """All heads of arcs that leave ``nodes``."""
        n = self.first[nodes + 1] - self.first[nodes]
        ends = np.cumsum(n)
        return self.heads[np.repeat(self.first[nodes] - (ends - n), n) + np.arange(ends[-1] if len(ends) else 0)]


def _reach(g: Graph, start: int, halts: np.ndarray, leave: np.ndarray | None, left: int) -> np.ndarray:
    """Nodes reached, a whole front at a time, until all exits are."""
    front, first, found = np.array([start]), True, []
    while len(front):
        near = g.after(front if first else front[~halts[front]])
        front, first = np.unique(near[g.mark[near] != start]), False
        g.mark[front] = start
        found.append(front)
        if leave is not None:
            left -= int(leave[front].sum())
            if left <= 0:
                break
    return np.concatenate(found) if found else np.empty(0, np.int64)


def _cheapest(g: Graph, start: int, halts: np.ndarray, leave: np.ndarray | None, left: int, lists: tuple) -> tuple[np.ndarray, np.ndarray]:
    """Nodes and their least costs, nearest first, until all exits are settled."""
    heads, labels, first = lists
    best, heap, done = {}, [(0, start, True)], {}
    while heap:
        c, n, begin = heapq.heappop(heap)
        if not begin:
            if n in done:
                continue
            done[n] = c
            if leave is not None and leave[n]:
                left -= 1
                if left <= 0:
                    break
            if halts[n]:
                continue
        for k in range(first[n], first[n + 1]):
            m, w = heads[k], c + labels[k]
            if w < best.get(m, w + 1):
                best[m] = w
                heapq.heappush(heap, (w, m, False))
    return np.fromiter(done, np.int64, len(done)), np.fromiter(done.values(), np.int64, len(done))


def _order(g: Graph, seeds: list[int], halts: np.ndarray) -> list[int]:
    """What paths from the seeds go through, in topological order."""
    todo = [m for s in seeds for m in g.heads[g.first[s] : g.first[s + 1]].tolist()] + [s for s in seeds if not halts[s]]
    through, into = set(), defaultdict(int)
    while todo:
        n = todo.pop()
        if n not in through and not halts[n]:
            through.add(n)
            for m in g.heads[g.first[n] : g.first[n + 1]].tolist():
                into[m] += 1
                todo.append(m)
    ready, order = [n for n in through if not into[n]], []
    while ready:
        n = ready.pop()
        order.append(n)
        for m in g.heads[g.first[n] : g.first[n + 1]].tolist():
            into[m] -= 1
            if not into[m] and m in through:
                ready.append(m)
    if len(order) < len(through):
        raise CyclicGraphError("a sum over all paths needs a graph without cycles")
    return order


def _amounts(g: Graph, order: list[int], place: dict, start: int) -> dict[int, int]:
    total: dict[int, int] = defaultdict(int)
    for k in range(g.first[start], g.first[start + 1]):
        total[int(g.heads[k])] += g.labels[k]
    for n in order[place.get(start, -1) + 1 :]:
        if n in total:
            for k in range(g.first[n], g.first[n + 1]):
                total[int(g.heads[k])] += total[n] * g.labels[k]
    return total


def in_task(arcs: DataFrame, seeds: DataFrame, exits: DataFrame | None, algebra: Algebra, stop: DataFrame | None = None, identity: bool = False, include_cycles: bool = False) -> DataFrame:
    """(q, src, dst[, val]) for ``arcs(q, src, dst, val)``, ``seeds(q, node)``, ``exits(q, node)``, ``stop(q, node)``.

    Arcs and ends come as Arrow tables and become arrays; a search ends once every exit is settled.
    """
    ends = seeds.select("q", "node", F.lit(0).alias("kind"))
    if exits is not None:
        ends = ends.unionByName(exits.select("q", "node", F.lit(1).alias("kind")))
    if stop is not None:
        ends = ends.unionByName(stop.select("q", "node", F.lit(2).alias("kind")))
    name, free, sums = algebra.name, exits is None, algebra is BOM
    kind = pa.decimal128(38, 0) if sums else pa.int64()
    schema = pa.schema([("q", pa.int32()), ("src", pa.int64()), ("dst", pa.int64()), ("val", kind)])

    def run(a: pa.Table, e: pa.Table) -> pa.Table:
        if not e.num_rows or not (e.column("kind").to_numpy() == 0).any():
            return schema.empty_table()
        node, which = e.column("node").to_numpy(), e.column("kind").to_numpy()
        val = [int(v) for v in a.column("val").to_pylist()] if sums else a.column("val").to_numpy()
        g = Graph(a.column("src").to_numpy(), a.column("dst").to_numpy(), val, node)
        halts, leave = g.flags(node[which == 2]), None if free else g.flags(node[which == 1])
        starts = np.unique(g.number(node[which == 0])).tolist()
        order = _order(g, starts, halts) if sums else []
        place = {n: i for i, n in enumerate(order)}
        lists = (g.heads.tolist(), g.labels.tolist(), g.first.tolist()) if name == "min_cost" else None
        n_exits, out = 0 if free else int(leave.sum()), []
        for s in starts:
            own_exit = not free and bool(leave[s])
            if own_exit and not include_cycles:
                leave[s] = False  # coming back to the start settles nothing
            left = n_exits - int(own_exit and not include_cycles)
            if sums:
                got = _amounts(g, order, place, s)
                at, v = np.fromiter(got, np.int64, len(got)), np.array(list(got.values()), object)
            elif not free and left <= 0:
                at, v = np.empty(0, np.int64), np.empty(0, np.int64)
            elif name == "connection":
                at = _reach(g, s, halts, leave, left)
                v = np.ones(len(at), np.int64)
            else:
                at, v = _cheapest(g, s, halts, leave, left, lists)
            keep = (np.ones(len(at), bool) if free else leave[at]) & (include_cycles | (at != s))
            at, v = at[keep], v[keep]
            if own_exit:
                leave[s] = True
            if identity and (free or own_exit):
                at, v = np.append(at, s), np.append(v, 0 if name == "min_cost" else 1)
            if len(at):
                out.append((np.full(len(at), g.nodes[s]), g.nodes[at], v))
        if not out:
            return schema.empty_table()
        src, dst, v = (np.concatenate(x) for x in zip(*out, strict=True))
        labels = pa.array([Decimal(int(x)) for x in v], kind) if sums else pa.array(v.astype(np.int64))
        return pa.table([pa.array(np.full(len(src), e.column("q")[0].as_py(), np.int32)), pa.array(src), pa.array(dst), labels], schema=schema)

    label = F.lit(1).cast("long") if algebra is BOOLEAN else F.col("val").cast("decimal(38,0)" if sums else "long")
    own = arcs.select(F.col("q").cast("int").alias("q"), "src", "dst", label.alias("val"))
    both = own.groupBy("q").cogroup(ends.select(F.col("q").cast("int").alias("q"), "node", "kind").groupBy("q"))
    got = both.applyInArrow(run, f"q int, src long, dst long, val {'decimal(38,0)' if sums else 'long'}")
    if algebra is BOOLEAN:
        return got.select("q", "src", "dst")
    return got.select("q", "src", "dst", F.col("val").cast(algebra.type).alias("val"))


def _spread(g: Graph, ends: np.ndarray) -> tuple[int, np.ndarray]:
    """(hops, seen): which nodes reach the nodes numbered ``ends``, all at once, a bit an end.

    ``hops`` is the longest of the shortest ways between two nodes; a node reaches itself if a way leads back to it.
    """
    n, place = len(g.nodes), np.arange(len(ends))
    word, bit = place >> 6, np.left_shift(np.uint64(1), (place & 63).astype(np.uint64))
    front = np.zeros((n, (len(ends) + 63) >> 6), np.uint64)
    front[ends, word] = bit
    seen, out, hops = np.zeros_like(front), np.flatnonzero(np.diff(g.first)), 0
    some = np.append(np.arange(0, len(out), max(1, 4_000_000 // front.shape[1] * len(out) // max(1, len(g.heads)))), len(out))
    for level in range(1, n + 1):
        new = np.zeros_like(front)
        for a, b in zip(some[:-1], some[1:], strict=True):  # rows of some starts at a time
            at = g.first[out[a]]
            new[out[a:b]] = np.bitwise_or.reduceat(front[g.heads[at : g.first[out[b - 1] + 1]]], g.first[out[a:b]] - at, axis=0)
        new &= ~seen
        seen |= new
        new[ends, word] &= ~bit  # a way back to the start leads nowhere new
        if not new.any():
            break
        front, hops = new, level
    return hops, seen


def spread(arcs: DataFrame) -> DataFrame:
    """(q, hops, pairs) of ``arcs(q, src, dst)``: most hops of a shortest way, and how many pairs the closure has.

    Pairs are counted without being made. A task holds one relation and some of its ends.
    """
    schema = pa.schema([("q", pa.int32()), ("hops", pa.int64()), ("pairs", pa.int64())])
    each = SIDE_BY_SIDE

    def run(a: pa.Table) -> pa.Table:
        g = Graph(a.column("src").to_numpy(), a.column("dst").to_numpy(), np.zeros(a.num_rows, np.int8), np.empty(0, np.int64))
        low = a.column("part")[0].as_py() * each
        hops, seen = _spread(g, np.arange(low, min(low + each, len(g.nodes))))
        return pa.table([[a.column("q")[0].as_py()], [hops], [int(np.bitwise_count(seen).sum())]], schema=schema)

    own = arcs.select(F.col("q").cast("int").alias("q"), "src", "dst").distinct()
    size = own.select("q", F.explode(F.array("src", "dst")).alias("node")).distinct().groupBy("q").count()
    dealt = size.select("q", F.explode(F.sequence(F.lit(0), F.floor((F.col("count") - 1) / each))).alias("part"))
    parts = own.join(F.broadcast(dealt), "q").groupBy("q", "part").applyInArrow(run, "q int, hops long, pairs long")
    return parts.groupBy("q").agg(F.max("hops").alias("hops"), F.sum("pairs").alias("pairs"))


def reach_within(arcs: DataFrame, groups: DataFrame) -> DataFrame:
    """(q, src, dst): pairs of two nodes of a group of ``groups(q, node)`` that ``arcs(src, dst)`` connect.

    A task holds all arcs and some of a group's nodes as ends.
    """
    schema = pa.schema([("q", pa.int32()), ("src", pa.int64()), ("dst", pa.int64())])
    each = SIDE_BY_SIDE

    def run(a: pa.Table, b: pa.Table) -> pa.Table:
        if b.num_rows:
            own = np.unique(b.column("node").to_numpy())
            low = b.column("part")[0].as_py() * each
            g = Graph(a.column("src").to_numpy(), a.column("dst").to_numpy(), np.zeros(a.num_rows, np.int8), own)
            starts, ends = g.number(own), g.number(own[low : low + each])
            _, seen = _spread(g, ends)
            bits = np.unpackbits(seen[starts].view(np.uint8), axis=1, bitorder="little", count=len(ends)).astype(bool)
            bits &= own[:, None] != own[None, low : low + each]
            i, j = np.nonzero(bits)
            return pa.table([pa.array(np.full(len(i), b.column("q")[0].as_py(), np.int32)), pa.array(own[i]), pa.array(own[low + j])], schema=schema)
        return schema.empty_table()

    named = groups.select(F.col("q").cast("int").alias("q"), "node").distinct()
    parts = named.groupBy("q").count().select("q", F.explode(F.sequence(F.lit(0), F.floor((F.col("count") - 1) / each))).alias("part"))
    parts = stored(parts)
    dealt = arcs.select("src", "dst").distinct().crossJoin(F.broadcast(parts))
    ends = named.join(F.broadcast(parts), "q").select(*[F.col(c).alias(c) for c in ("q", "part", "node")])  # other identities
    return dealt.groupBy("q", "part").cogroup(ends.groupBy("q", "part")).applyInArrow(run, "q int, src long, dst long")


def _pairs_before(src: np.ndarray, dst: np.ndarray, nodes: np.ndarray, weight: np.ndarray, lane: int, lanes: int) -> int:
    """Weighted pairs that arcs without cycles connect, of every ``lanes``-th block of ends. A block's arcs are those that lead to it."""
    s, d = np.searchsorted(nodes, src), np.searchsorted(nodes, dst)
    none, ends, total = np.zeros(len(s), np.int8), np.unique(d), 0
    back = Graph(d, s, none, np.arange(len(nodes)))
    for at in range(lane * SIDE_BY_SIDE, len(ends), lanes * SIDE_BY_SIDE):
        own = ends[at : at + SIDE_BY_SIDE]
        use = _met(back, own)[d]
        g = Graph(s[use], d[use], none[use], own)
        _, seen = _spread(g, g.number(own))
        n = np.bitwise_count(seen).sum(1, dtype=np.int64)
        for j in np.flatnonzero(weight[own] > 1).tolist():
            n += ((seen[:, j >> 6] >> np.uint64(j & 63)) & np.uint64(1)).astype(np.int64) * (weight[own[j]] - 1)
        total += int((n * weight[g.nodes]).sum())
    return total


def pairs_by_components(arcs: DataFrame) -> DataFrame:
    """(q, pairs): the size of each relation's closure, from its strong components.

    A task finds a relation's components. What is between them goes to at most ``LANES`` tasks, however many nodes there
    are, which count connected components by the product of their sizes.
    """
    schema = pa.schema([("q", pa.int32()), ("pairs", pa.int64())])

    def run(a: pa.Table, c: pa.Table) -> pa.Table:
        if not a.num_rows:
            return schema.empty_table()
        nodes, weight = c.column("comp").to_numpy(), c.column("n").to_numpy()
        order = np.argsort(nodes)
        n = _pairs_before(a.column("a").to_numpy(), a.column("b").to_numpy(), nodes[order], weight[order], a.column("lane")[0].as_py(), LANES)
        return pa.table([[a.column("q")[0].as_py()], [n]], schema=schema)

    comp = stored(strong_components(arcs))
    sizes = stored(comp.groupBy("q", "comp").agg(F.count("*").alias("n"), F.first("cyclic").alias("cyclic")))
    at = lambda node, name: comp.select("q", F.col("node").alias(node), F.col("comp").alias(name))
    between = arcs.select(F.col("q").cast("int").alias("q"), "src", "dst").join(at("src", "a"), ["q", "src"]).join(at("dst", "b"), ["q", "dst"]).where("a <> b")
    between = stored(between.select("q", "a", "b").distinct())
    met = between.select("q", F.explode(F.array("a", "b")).alias("comp")).distinct()
    lane = F.explode(F.sequence(F.lit(0), F.lit(LANES - 1))).alias("lane")
    left, right = between.select("q", "a", "b", lane), sizes.join(met, ["q", "comp"], "left_semi").select("q", "comp", "n", lane)
    cross = left.groupBy("q", "lane").cogroup(right.groupBy("q", "lane")).applyInArrow(run, "q int, pairs long")
    inner = sizes.where("cyclic").select("q", (F.col("n") * F.col("n")).alias("pairs"))
    return inner.unionByName(cross).groupBy("q").agg(F.sum("pairs").alias("pairs"))


def count_pairs(arcs: DataFrame) -> DataFrame:
    """(q, pairs): the size of each relation's closure; made only where a relation's arcs do not fit a task that counts."""
    if choose(arcs, most=COUNTED_ARCS) == "task":
        return pairs_by_components(arcs)
    return closure(arcs, BOOLEAN, tags=("q",)).df.groupBy("q").agg(F.count("*").alias("pairs"))


def _strong(g: Graph) -> np.ndarray:
    """The strong component of each node, numbered so that arcs between components lead to smaller numbers."""
    n, heads, first = len(g.nodes), g.heads.tolist(), g.first.tolist()
    seen, low, comp, stack, count, made = [-1] * n, [0] * n, [-1] * n, [], 0, 0
    for root in range(n):
        if seen[root] >= 0:
            continue
        path = [(root, first[root])]
        seen[root] = low[root] = count
        count += 1
        stack.append(root)
        while path:
            v, k = path.pop()
            if k < first[v + 1]:
                path.append((v, k + 1))
                m = heads[k]
                if seen[m] < 0:
                    seen[m] = low[m] = count
                    count += 1
                    stack.append(m)
                    path.append((m, first[m]))
                elif comp[m] < 0:
                    low[v] = min(low[v], seen[m])
                continue
            if path:
                low[path[-1][0]] = min(low[path[-1][0]], low[v])
            if low[v] == seen[v]:
                while True:
                    m = stack.pop()
                    comp[m] = made
                    if m == v:
                        break
                made += 1
    return np.array(comp, np.int64)


def _met(g: Graph, start: np.ndarray) -> np.ndarray:
    """Which nodes the nodes numbered ``start`` are or reach, a whole front at a time."""
    seen, front = np.zeros(len(g.nodes), bool), np.unique(start)
    while len(front):
        seen[front] = True
        near = np.zeros(len(g.nodes), bool)
        near[g.after(front)] = True
        front = np.flatnonzero(near & ~seen)
    return seen


def on_the_way(arcs: DataFrame, seeds: DataFrame, exits: DataFrame | None) -> DataFrame:
    """(q, src, dst): the arcs on some way from a node of ``seeds(q, node)``, to one of ``exits(q, node)`` if there are any.

    Every way between two nodes that are left is left too, so strong components and connections among them stay. A
    task holds a relation and follows nodes, not pairs.
    """
    ends = seeds.select("q", "node", F.lit(0).alias("kind"))
    if exits is not None:
        ends = ends.unionByName(exits.select("q", "node", F.lit(1).alias("kind")))
    schema, free = pa.schema([("q", pa.int32()), ("src", pa.int64()), ("dst", pa.int64())]), exits is None

    def run(a: pa.Table, e: pa.Table) -> pa.Table:
        if not a.num_rows or not e.num_rows:
            return schema.empty_table()
        src, dst, node, which = a.column("src").to_numpy(), a.column("dst").to_numpy(), e.column("node").to_numpy(), e.column("kind").to_numpy()
        none = np.zeros(len(src), np.int8)
        g = Graph(src, dst, none, node)
        keep = _met(g, g.number(node[which == 0]))[g.number(src)]
        if not free:
            g = Graph(dst, src, none, node)
            keep &= _met(g, g.number(node[which == 1]))[g.number(dst)]
        return a.select(["q", "src", "dst"]).filter(pa.array(keep)).cast(schema)

    own = arcs.select(F.col("q").cast("int").alias("q"), "src", "dst")
    both = own.groupBy("q").cogroup(ends.select(F.col("q").cast("int").alias("q"), "node", "kind").groupBy("q"))
    return both.applyInArrow(run, "q int, src long, dst long")


def strong_components(arcs: DataFrame) -> DataFrame:
    """(q, node, comp, cyclic): each node's strong component, and whether its nodes reach themselves.

    A task holds a relation. Numbers of components differ between relations.
    """
    schema = pa.schema([("q", pa.int32()), ("node", pa.int64()), ("comp", pa.int64()), ("cyclic", pa.bool_())])

    def run(a: pa.Table) -> pa.Table:
        q, src, dst = a.column("q")[0].as_py(), a.column("src").to_numpy(), a.column("dst").to_numpy()
        g = Graph(src, dst, np.zeros(len(src), np.int8), np.empty(0, np.int64))
        comp = _strong(g)
        cyclic = np.bincount(comp) > 1
        cyclic[comp[g.number(src[src == dst])]] = True
        return pa.table([pa.array(np.full(len(comp), q, np.int32)), pa.array(g.nodes), pa.array(comp + (q << 40)), pa.array(cyclic[comp])], schema=schema)

    return arcs.select(F.col("q").cast("int").alias("q"), "src", "dst").groupBy("q").applyInArrow(run, "q int, node long, comp long, cyclic boolean")


def _closed(relation: DataFrame, engine: str) -> DataFrame:
    return ClosureIndex(relation).pairs if engine == "stored" else ENGINES[engine](relation).df


def _whole(arcs: DataFrame, seeds: DataFrame, exits: DataFrame | None, algebra: Algebra, stop, identity: bool, include_cycles: bool, engine: str) -> DataFrame:
    """Each relation closed whole by a named engine (or as a stored closure), then starts and ends are looked up.

    Where relations fit a task, arcs on no way from a start to an end are dropped first, as no asked pair goes over them.
    Then strong components are contracted and the engine closes what is left of all relations at once: nodes of one
    component reach the same, so their pairs need not be made to be looked up.
    """
    if algebra is not BOOLEAN or stop is not None:
        raise ValueError(f"{engine} closes connections of whole relations: use task or loop for labels and stops")
    named = seeds.select(F.col("q").cast("int").alias("q"), F.col("node").alias("src")).distinct()
    leave = exits.select(F.col("q").cast("int").alias("q"), F.col("node").alias("dst")).distinct() if exits is not None else None
    if choose(arcs) == "task":
        arcs = stored(on_the_way(arcs, seeds, exits))
        comp = stored(strong_components(arcs))
        at = lambda node, name: comp.select("q", F.col("node").alias(node), F.col("comp").alias(name))
        between = arcs.select(F.col("q").cast("int").alias("q"), "src", "dst").join(at("src", "a"), ["q", "src"]).join(at("dst", "b"), ["q", "dst"]).where("a <> b")
        pairs = _closed(stored(between.select(F.col("a").alias("src"), F.col("b").alias("dst")).distinct()), engine)
        to = pairs.select(F.col("src").alias("a"), F.col("dst").alias("b")).union(comp.where("cyclic").select("comp", F.col("comp").alias("b")).distinct())
        ends = at("dst", "b") if leave is None else at("dst", "b").join(leave, ["q", "dst"], "left_semi")
        df = named.join(at("src", "a"), ["q", "src"]).join(to, "a").join(ends, ["q", "b"]).select("q", "src", "dst")
    else:
        out = []
        for q in sorted(r.q for r in seeds.select("q").distinct().collect()):
            pairs = _closed(arcs.where(F.col("q") == q).select("src", "dst"), engine)
            out.append(pairs.select(F.lit(q).cast("int").alias("q"), "src", "dst"))
        if not out:
            return arcs.select("q", "src", "dst").limit(0)
        df = reduce(DataFrame.unionByName, out).join(named, ["q", "src"], "left_semi")
        if leave is not None:
            df = df.join(leave, ["q", "dst"], "left_semi")
    if not include_cycles:
        df = df.where("src <> dst")
    if identity:
        same = seeds.select("q", "node").distinct() if exits is None else seeds.select("q", "node").intersect(exits.select("q", "node"))
        df = df.where("src <> dst").select("q", "src", "dst").unionByName(same.select("q", F.col("node").alias("src"), F.col("node").alias("dst")))
    return df.select("q", "src", "dst")


def local(arcs: DataFrame, seeds: DataFrame, exits: DataFrame | None, algebra: Algebra, stop: DataFrame | None = None, identity: bool = False, engine: str | dict = "auto", include_cycles: bool = False) -> DataFrame:
    """A closure for each ``q``, by one task each, by one loop for all, or by a named engine for whole relations.

    ``engine`` is ``auto``, ``task``, ``loop``, ``stored``, a name of ``closure.ENGINES``, or a choice for each ``q``.
    """
    if isinstance(engine, dict):
        own = lambda df, qs: None if df is None else df.where(F.col("q").isin(qs))
        by: dict[str, list[int]] = {}
        for q, e in engine.items():
            by.setdefault(e, []).append(q)
        parts = [local(own(arcs, qs), own(seeds, qs), own(exits, qs), algebra, own(stop, qs), identity, e, include_cycles) for e, qs in sorted(by.items())]
        return reduce(DataFrame.unionByName, parts)
    if engine == "auto":
        engine = choose(arcs) if algebra in (BOOLEAN, MINCOST, BOM) else "loop"
    if engine == "task":
        return in_task(arcs, seeds, exits, algebra, stop, identity, include_cycles)
    if engine != "loop":
        return _whole(arcs, seeds, exits, algebra, stop, identity, include_cycles, engine)
    edges = arcs.withColumnRenamed("val", "w")
    own = exits if exits is not None else arcs.select("q", F.col("src").alias("node")).union(arcs.select("q", "dst")).distinct()
    out = closure(edges, algebra, seeds.select("q", "node"), own if identity or exits is not None else None, ("q",), stop, include_cycles, identity=identity).df
    return out.select("q", "src", "dst") if algebra is BOOLEAN else out.select("q", "src", "dst", "val")
