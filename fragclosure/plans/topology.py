"""The fragmentation graph and routes on it: driver-side, as its size follows the number of fragments."""

from __future__ import annotations

from collections import deque
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass
class Topology:
    """Fragments and the pairs that share border nodes."""

    fragments: list[int]
    links: list[tuple[int, int]]
    near: dict[int, list[int]] = field(init=False)

    def __post_init__(self):
        self.near = {f: [] for f in self.fragments}
        for a, b in sorted(self.links):
            self.near[a].append(b)
            self.near[b].append(a)

    def components(self) -> dict[int, int]:
        """Smallest fragment reachable from each."""
        out: dict[int, int] = {}
        for start in sorted(self.fragments):
            if start in out:
                continue
            out[start], todo = start, [start]
            while todo:
                for g in self.near[todo.pop()]:
                    if g not in out:
                        out[g] = start
                        todo.append(g)
        return out

    def is_acyclic(self) -> bool:
        return len(self.links) == len(self.fragments) - len(set(self.components().values()))

    def route(self, a: int, b: int) -> list[int] | None:
        """The shortest list of fragments from ``a`` to ``b``; the only one without a cycle."""
        before: dict[int, int | None] = {a: None}
        todo = deque([a])
        while todo:
            f = todo.popleft()
            if f == b:
                out = [b]
                while before[out[-1]] is not None:
                    out.append(before[out[-1]])
                return out[::-1]
            for g in self.near[f]:
                if g not in before:
                    before[g] = f
                    todo.append(g)
        return None

    def routes(self, a: int, b: int, limit: int = 1000) -> list[list[int]]:
        """All simple routes, shortest first; more than ``limit`` is an error, as leaving one out could lose an answer."""
        out: list[list[int]] = []

        def walk(path: list[int]) -> None:
            if path[-1] == b:
                out.append(list(path))
                if len(out) > limit:
                    raise ValueError(f"more than {limit} routes between fragments {a} and {b}: merge fragments first")
                return
            for g in self.near[path[-1]]:
                if g not in path:
                    walk([*path, g])

        walk([a])
        return sorted(out, key=lambda p: (len(p), p))

    def levels(self) -> list[tuple[int, int, int]]:
        """(depth, child, parent) of every link of an acyclic graph, with the smallest fragment as root."""
        out, seen = [], set()
        for root in sorted(set(self.components().values())):
            todo = deque([(root, 0)])
            seen.add(root)
            while todo:
                f, d = todo.popleft()
                for g in self.near[f]:
                    if g not in seen:
                        seen.add(g)
                        out.append((d + 1, g, f))
                        todo.append((g, d + 1))
        return out

    def merged_cycles(self) -> dict[int, int]:
        """Fragment to its new fragment once those on a common cycle are one: the links left over are bridges."""
        index: dict[int, int] = {}
        low: dict[int, int] = {}
        parent = {f: f for f in self.fragments}

        def find(x: int) -> int:
            while parent[x] != x:
                x = parent[x]
            return x

        def visit(root: int) -> None:
            stack = [(root, None, iter(self.near[root]))]
            index[root] = low[root] = len(index)
            while stack:
                f, up, rest = stack[-1]
                for g in rest:
                    if g == up:
                        continue
                    if g in index:
                        low[f] = min(low[f], index[g])
                    else:
                        index[g] = low[g] = len(index)
                        stack.append((g, f, iter(self.near[g])))
                        break
                else:
                    stack.pop()
                    if up is not None:
                        low[up] = min(low[up], low[f])
                        if low[f] <= index[up]:  # not a bridge
                            a, b = find(f), find(up)
                            parent[max(a, b)] = min(a, b)

        for f in sorted(self.fragments):
            if f not in index:
                visit(f)
        return {f: find(f) for f in self.fragments}


def topology(frag_edges: DataFrame, border: DataFrame) -> Topology:
    """Collected from distinct fragments and distinct border pairs only."""
    frags = [r.frag for r in frag_edges.select("frag").distinct().collect()]
    links = [(r.fi, r.fj) for r in border.select("fi", "fj").distinct().collect()]
    return Topology(sorted(set(frags) | {f for x in links for f in x}), sorted(links))


def fragmentation_graph(border: DataFrame) -> DataFrame:
    """(fi, fj, nodes): a row for each border between two fragments."""
    return border.groupBy("fi", "fj").agg(F.count("*").alias("nodes"))
