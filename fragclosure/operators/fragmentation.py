"""Fragments of a relation and the borders they share."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.algebra import Algebra
from ..plans.topology import Topology, topology
from ..store import stored
from .closure import closure


@dataclass
class FragmentedGraph:
    """``edges(frag, src, dst, w)``: each arc in one fragment; ``border(fi, fj, node)`` with fi < fj."""

    edges: DataFrame
    border: DataFrame
    topology: Topology
    complements: dict = field(default_factory=dict)
    scope: str = "same_ds"
    held: DataFrame | None = None  # (frag, node), sorted by node

    @property
    def spark(self):
        return self.edges.sparkSession

    def nodes(self) -> DataFrame:
        """(frag, node): what each fragment holds."""
        return endpoints(self.edges) if self.held is None else self.held

    def narrow(self) -> None:
        """Complementary pairs of one border say too little where fragments form a cycle: tell whole borders instead."""
        if not self.topology.is_acyclic():
            self.scope = "fragment_border"

    def complement(self, algebra: Algebra) -> DataFrame:
        from .complement import complement

        key = (algebra.name, self.scope)
        if key not in self.complements:
            self.complements[key] = stored(complement(self, algebra, self.scope))
        return self.complements[key]


def endpoints(frag_edges: DataFrame) -> DataFrame:
    return frag_edges.select("frag", F.explode(F.array("src", "dst")).alias("node")).distinct()


def disconnection_sets(frag_edges: DataFrame, held: DataFrame | None = None) -> DataFrame:
    """(fi, fj, node): nodes that two fragments hold. Only nodes in several fragments meet themselves."""
    held = endpoints(frag_edges) if held is None else held
    many = held.groupBy("node").agg(F.sort_array(F.collect_set("frag")).alias("f")).where(F.size("f") > 1)
    pairs = many.select("node", F.posexplode("f").alias("i", "fi"), "f").select("fi", F.explode(F.expr("slice(f, i + 2, size(f))")).alias("fj"), "node")
    return pairs.select("fi", "fj", "node")


def fragmented(frag_edges: DataFrame, scope: str | None = None) -> FragmentedGraph:
    """Wrap edges that already carry their fragment.

    Edges lie in a folder for each fragment, so that a question reads those on its route. Nodes are sorted, so that
    finding a few of them reads a few row groups. Without a ``scope``, complementary pairs are those of one border if
    the fragmentation graph has no cycle, where they are exact, else those of all of a fragment's borders.
    """
    edges = stored(frag_edges.select(F.col("frag").cast("int").alias("frag"), "src", "dst", "w"), ("frag",))
    held = stored(endpoints(edges).repartitionByRange("node").sortWithinPartitions("node"))
    border = stored(disconnection_sets(edges, held))
    fg = FragmentedGraph(edges, border, topology(edges, border), scope=scope or "same_ds", held=held)
    if scope is None:
        fg.narrow()
    return fg


def fragment(edges: DataFrame, homes: DataFrame, scope: str | None = None) -> FragmentedGraph:
    """Deal arcs by their ends' homes(node, home): inside a home to it, across to the lower one.

    Across, the end at home elsewhere becomes a border node. Two joins with the homes and no other shuffle.
    """
    h = homes.select("node", "home")
    placed = edges.join(h.withColumnRenamed("node", "src").withColumnRenamed("home", "hs"), "src").join(h.withColumnRenamed("node", "dst").withColumnRenamed("home", "hd"), "dst")
    return fragmented(placed.select(F.least("hs", "hd").alias("frag"), "src", "dst", "w"), scope)


def fragment_binary(edges: DataFrame, assign) -> FragmentedGraph:
    """Two fragments by a condition on arcs; they must share a node."""
    out = fragmented(edges.withColumn("frag", F.when(assign, 1).otherwise(2)))
    if out.border.isEmpty():
        raise ValueError("the two fragments share no node")
    return out


def validate(fg: FragmentedGraph, max_ratio: float = 0.1) -> DataFrame:
    """(fi, fj, nodes, smaller, ratio, shared_elsewhere, fits): is each border small and apart from the others?"""
    sizes = fg.nodes().groupBy("frag").agg(F.count("*").alias("n"))
    several = fg.border.groupBy("node").agg(F.count("*").alias("c")).where("c > 1").select("node", F.lit(1).alias("multi"))
    rows = fg.border.join(several, "node", "left").groupBy("fi", "fj").agg(F.count("*").alias("nodes"), F.coalesce(F.sum("multi"), F.lit(0)).alias("shared_elsewhere"))
    for end in ("fi", "fj"):
        rows = rows.join(sizes.withColumnRenamed("frag", end).withColumnRenamed("n", f"n_{end}"), end)
    ratio = F.col("nodes") / F.least("n_fi", "n_fj")
    return rows.select("fi", "fj", "nodes", F.least("n_fi", "n_fj").alias("smaller"), ratio.alias("ratio"), "shared_elsewhere", ((ratio <= max_ratio) & (F.col("shared_elsewhere") == 0)).alias("fits"))


def fragment_stats(fg: FragmentedGraph, seeds: int | None = 0) -> DataFrame:
    """(frag, arcs, nodes, average, balance[, diameter]): sizes, connection average and share of the mean size.

    ``diameter`` is the most hops of a shortest path inside a fragment with ``seeds=None``; with a number, a lower
    bound: the most hops from the ``seeds`` smallest nodes of each fragment. Ways are only counted where fragments fit
    a task.
    """
    arcs = fg.edges.groupBy("frag").agg(F.count("*").alias("arcs"))
    nodes = fg.nodes().groupBy("frag").agg(F.count("*").alias("nodes"))
    mean = arcs.agg(F.avg("arcs")).first()[0] or 1.0
    out = arcs.join(nodes, "frag").select("frag", "arcs", "nodes", (F.col("arcs") / F.col("nodes")).alias("average"), (F.col("arcs") / F.lit(mean)).alias("balance"))
    if seeds == 0:
        return out
    first = fg.nodes()
    if seeds is None:
        from .local import choose, spread

        arcs_ = fg.edges.select(F.col("frag").alias("q"), "src", "dst")
        if choose(arcs_) == "task":
            return out.join(spread(arcs_).where("hops > 0").select(F.col("q").alias("frag"), F.col("hops").alias("diameter")), "frag", "left")
    if seeds:
        first = first.withColumn("r", F.row_number().over(Window.partitionBy("frag").orderBy("node"))).where(F.col("r") <= seeds).select("frag", "node")
    from ..functions.algebra import MINCOST

    hops = closure(fg.edges.withColumn("w", F.lit(1).cast("long")), MINCOST, sources=first, tags=("frag",), include_cycles=False).df
    return out.join(hops.groupBy("frag").agg(F.max("val").alias("diameter")), "frag", "left")


def is_separator(fg: FragmentedGraph, fi: int, fj: int) -> bool:
    """Does taking the border's nodes away leave no path between what is left of the two sides?

    Sides are the fragments on either side of the link, which only an acyclic fragmentation graph has.
    """
    links = [x for x in fg.topology.links if x != (min(fi, fj), max(fi, fj))]
    parts = Topology(fg.topology.fragments, links).components()
    if parts[fi] == parts[fj]:
        return False
    gone = fg.border.where((F.col("fi") == min(fi, fj)) & (F.col("fj") == max(fi, fj))).select("node")
    sides = fg.spark.createDataFrame([(f, parts[f]) for f in fg.topology.fragments], "frag int, side int")
    left = fg.edges.join(gone.withColumnRenamed("node", "src"), "src", "left_anti").join(gone.withColumnRenamed("node", "dst"), "dst", "left_anti")
    held = left.join(F.broadcast(sides), "frag").select("side", F.explode(F.array("src", "dst")).alias("node")).distinct().where(F.col("side").isin(parts[fi], parts[fj]))
    return held.groupBy("node").count().where("count > 1").isEmpty()


def design_from_column(edges: DataFrame, homes: DataFrame, scope: str | None = None) -> FragmentedGraph:
    """Fragments from domain knowledge, with fragments on a common cycle merged until none is left."""
    fg = fragment(edges, homes, scope)
    return fg if fg.topology.is_acyclic() else merge_cycles(fg)


def merge_cycles(fg: FragmentedGraph) -> FragmentedGraph:
    """Contract fragments that lie on a common cycle of the fragmentation graph."""
    new = fg.topology.merged_cycles()
    table = fg.spark.createDataFrame(list(new.items()), "frag int, into int")
    return fragmented(fg.edges.join(F.broadcast(table), "frag").select(F.col("into").alias("frag"), "src", "dst", "w"))


def cap_border(fg: FragmentedGraph, most: int) -> FragmentedGraph:
    """Merge fragments whose shared border is larger than ``most`` nodes."""
    large = [(r.fi, r.fj) for r in fg.border.groupBy("fi", "fj").count().where(F.col("count") > most).collect()]
    if not large:
        return fg
    into = Topology(fg.topology.fragments, large).components()
    table = fg.spark.createDataFrame(list(into.items()), "frag int, into int")
    return cap_border(fragmented(fg.edges.join(F.broadcast(table), "frag").select(F.col("into").alias("frag"), "src", "dst", "w")), most)


def check_locality(fg: FragmentedGraph, algebra: Algebra, samples: int | None = None) -> DataFrame:
    """Border pairs whose label over the whole graph the narrow scope would miss: none if paths are local.

    Compares what a fragment and its borders' pairs say with what all pairs of its border nodes say, for all border
    nodes or up to ``samples`` of each fragment. On an acyclic fragmentation graph the two agree.
    """
    from .complement import border_nodes, by_fragment, complement, labelled
    from .local import local

    own = border_nodes(fg)
    if samples:
        own = own.withColumn("r", F.row_number().over(Window.partitionBy("frag").orderBy(F.xxhash64("node")))).where(F.col("r") <= samples)
    ends = own.select(F.col("frag").alias("q"), "node")
    narrow = FragmentedGraph(fg.edges, fg.border, fg.topology, scope="same_ds")
    arcs = labelled(fg, algebra).unionByName(by_fragment(narrow, algebra)).groupBy("q", "src", "dst").agg(algebra.combine(F.col("val")).alias("val"))
    label = lambda d: d if "val" in d.columns else d.withColumn("val", F.lit(True))
    said = label(local(stored(arcs), ends, ends, algebra)).withColumnRenamed("val", "narrow")
    wide = label(complement(fg, algebra, "fragment_border")).where("src <> dst").select(F.col("fi").alias("q"), "src", "dst", F.col("val").alias("whole"))
    both = wide.join(ends.select("q", F.col("node").alias("src")), ["q", "src"], "left_semi").join(ends.select("q", F.col("node").alias("dst")), ["q", "dst"], "left_semi")
    return both.join(said, ["q", "src", "dst"], "left").where("narrow is null or narrow <> whole").select(F.col("q").alias("frag"), "src", "dst", "narrow", "whole")
