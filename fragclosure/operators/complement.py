"""Complementary information: what the whole graph says about the nodes of a border.

The whole graph is never closed. A path between border nodes is a sequence of segments, each inside one fragment
and with border nodes only at its ends; segments of all fragments are found side by side, and the small graph they
form is closed instead.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.algebra import BOM, BOOLEAN, Algebra
from ..store import Rounds, stored
from .closure import closure, leading_to
from .local import choose, local, reach_within


def border_nodes(fg) -> DataFrame:
    """(frag, node): each fragment's nodes in any border."""
    return fg.border.select(F.col("fi").alias("frag"), "node").union(fg.border.select("fj", "node")).distinct()


def labelled(fg, algebra: Algebra) -> DataFrame:
    """(q, src, dst, val) arcs by fragment."""
    return fg.edges.groupBy(F.col("frag").alias("q"), "src", "dst").agg(algebra.combine(algebra.label(F.col("w"))).alias("val"))


def segments(fg, algebra: Algebra, engine: str = "auto", frags: list[int] | None = None) -> DataFrame:
    """(frag, src, dst[, val]): border to border inside a fragment, without a border node between."""
    arcs, ends = labelled(fg, algebra), border_nodes(fg).withColumnRenamed("frag", "q")
    if frags is not None:
        arcs, ends = arcs.where(F.col("q").isin(frags)), ends.where(F.col("q").isin(frags))
    return local(arcs, ends, ends, algebra, stop=ends, engine=engine).withColumnRenamed("q", "frag")


def border_closure(segs: DataFrame, algebra: Algebra, sources: DataFrame | None = None) -> DataFrame:
    """(src, dst[, val]) over all border nodes, or from ``sources(node)`` among them, by sequences of segments."""
    w = segs if "val" in segs.columns else segs.withColumn("val", F.lit(1))
    return closure(w.select("src", "dst", F.col("val").alias("w")), algebra, sources, include_cycles=False).df


def project(fg, pairs: DataFrame, algebra: Algebra, scope: str) -> DataFrame:
    """(fi, fj, src, dst[, val]): the pairs that a fragment is told, and each border node to itself.

    ``same_ds`` keeps pairs of one border; ``fragment_border`` all pairs of a fragment's border nodes, with fi = fj.
    """
    if scope == "same_ds":
        a = fg.border.select("fi", "fj", F.col("node").alias("src"))
        b = fg.border.select("fi", "fj", F.col("node").alias("dst"))
        on = ["fi", "fj"]
    else:
        own = border_nodes(fg)
        a = own.select(F.col("frag").alias("fi"), F.col("frag").alias("fj"), F.col("node").alias("src"))
        b = own.select(F.col("frag").alias("fi"), F.col("frag").alias("fj"), F.col("node").alias("dst"))
        on = ["fi", "fj"]
    found = pairs.join(a, "src").join(b, [*on, "dst"])
    cols = ["fi", "fj", "src", "dst"] + ([] if algebra is BOOLEAN else ["val"])
    same = a.withColumn("dst", F.col("src"))
    if algebra is not BOOLEAN:
        same = same.withColumn("val", algebra.unit())
    return found.select(*cols).unionByName(same.select(*cols))


def told(fg, segs: DataFrame, algebra: Algebra, scope: str) -> DataFrame:
    """What ``segs(src, dst[, val])`` say about border nodes, in a scope.

    Connections are followed inside tasks where the segments fit one, for each group of nodes that is told its pairs,
    so that pairs beyond the scope are not made.
    """
    if algebra is not BOOLEAN or choose(segs.select(F.lit(0).alias("q"))) != "task":
        return project(fg, border_closure(segs, algebra), algebra, scope)
    if scope == "same_ds":
        own = fg.border.select("fi", "fj", "node")
    else:
        own = border_nodes(fg).select(F.col("frag").alias("fi"), F.col("frag").alias("fj"), "node")
    names = [(i, r.fi, r.fj) for i, r in enumerate(own.select("fi", "fj").distinct().orderBy("fi", "fj").collect())]
    book = F.broadcast(fg.spark.createDataFrame(names, "q int, fi int, fj int"))
    pairs = reach_within(segs, own.join(book, ["fi", "fj"]).select("q", "node")).join(book, "q").select("fi", "fj", "src", "dst")
    return pairs.unionByName(own.distinct().select("fi", "fj", F.col("node").alias("src"), F.col("node").alias("dst")))


def complement(fg, algebra: Algebra, scope: str | None = None, engine: str = "auto") -> DataFrame:
    """Connected border pairs, or their labels over the complete graph; in the graph's own scope if none is given."""
    if not algebra.idempotent:
        raise ValueError("sums over all paths are kept as excursions instead")
    return told(fg, stored(segments(fg, algebra, engine)), algebra, scope or fg.scope)


def complement_bruteforce(fg, algebra: Algebra, scope: str | None = None) -> DataFrame:
    """The same by definition: a closure of the whole graph from every border node.

    Arcs that lead to no border node are dropped first, as no asked pair goes over them.
    """
    nodes = fg.border.select("node").distinct()
    e = stored(leading_to(fg.edges.select("src", "dst", "w"), nodes))
    arcs = e.groupBy(F.lit(0).alias("q"), "src", "dst").agg(algebra.combine(algebra.label(F.col("w"))).alias("val"))
    ends = nodes.select(F.lit(0).alias("q"), "node")
    pairs = local(stored(arcs), ends, ends, algebra).drop("q")
    return project(fg, pairs, algebra, scope or fg.scope)


def by_fragment(fg, algebra: Algebra) -> DataFrame:
    """(q, src, dst, val): complementary pairs as extra arcs of every fragment that knows them."""
    comp = fg.complement(algebra).where("src <> dst")
    if algebra is BOOLEAN:
        comp = comp.withColumn("val", F.lit(True))
    both = comp.select(F.col("fi").alias("q"), "src", "dst", "val").union(comp.select(F.col("fj").alias("q"), "src", "dst", "val"))
    return both.groupBy("q", "src", "dst").agg(algebra.combine(F.col("val")).alias("val"))


def complement_size(fg, algebra: Algebra = BOOLEAN) -> DataFrame:
    """(fi, fj, pairs, arcs): rows kept for a border against arcs of its two fragments."""
    comp = fg.complement(algebra).groupBy("fi", "fj").agg(F.count("*").alias("pairs"))
    arcs = fg.edges.groupBy("frag").agg(F.count("*").alias("n"))
    out = comp.join(arcs.select(F.col("frag").alias("fi"), F.col("n").alias("a")), "fi", "left").join(arcs.select(F.col("frag").alias("fj"), F.col("n").alias("b")), "fj", "left")
    return out.select("fi", "fj", "pairs", (F.coalesce("a", F.lit(0)) + F.when(F.col("fi") == F.col("fj"), 0).otherwise(F.coalesce("b", F.lit(0)))).alias("arcs"))


def excursions(fg, algebra: Algebra = BOM, engine: str = "auto") -> DataFrame:
    """(frag, via, src, dst, val): over paths between border nodes of ``frag`` whose inside lies outside it.

    On an acyclic fragmentation graph what lies behind a border is reached through it alone. A message from j to i
    sums the returns between nodes of their border through fragment j and all behind it; it needs j's arcs and the
    messages of j's other neighbours. Messages go up the tree level by level, then down, each level in one closure.
    """
    if not fg.topology.is_acyclic():
        raise ValueError("excursions need a fragmentation graph without cycles: merge cycles first")
    spark, tree = fg.spark, fg.topology.levels()
    depth = {g: d for d, g, _ in tree}
    parent = {g: p for _, g, p in tree}
    rounds = [[(g, p) for d, g, p in tree if d == level] for level in range(max(depth.values(), default=0), 0, -1)]
    rounds += [[(p, g) for d, g, p in tree if d == level] for level in range(1, max(depth.values(), default=0) + 1)]
    arcs, state = stored(labelled(fg, algebra)), Rounds(spark)
    both = fg.border.select("fi", "fj", "node").union(fg.border.select(F.col("fj").alias("fi"), F.col("fi").alias("fj"), "node"))
    schema = f"frag int, via int, src long, dst long, val {algebra.type}"
    state.add("msg", spark.createDataFrame([], schema))
    for step in rounds:
        ids = {(j, i): k for k, (j, i) in enumerate(step)}
        table = spark.createDataFrame([(k, j, i) for (j, i), k in ids.items()], "q int, j int, i int")
        own = arcs.withColumnRenamed("q", "j").join(F.broadcast(table), "j").select("q", "src", "dst", "val")
        known = state.all("msg").withColumnRenamed("frag", "j").join(F.broadcast(table), "j").where("via <> i").select("q", "src", "dst", "val")
        ends = both.withColumnRenamed("fi", "i").withColumnRenamed("fj", "j").join(F.broadcast(table), ["i", "j"]).select("q", "node")
        joined = own.unionByName(known).groupBy("q", "src", "dst").agg(algebra.combine(F.col("val")).alias("val"))
        got = local(stored(joined), ends, ends, algebra, stop=ends, engine=engine)
        state.add("msg", got.join(F.broadcast(table), "q").select(F.col("i").alias("frag"), F.col("j").alias("via"), "src", "dst", F.col("val").cast(algebra.type).alias("val")))
    assert set(parent) == set(depth)
    return state.all("msg")


def excursions_bruteforce(fg, algebra: Algebra = BOM) -> DataFrame:
    """The same by definition: for each fragment, the rest of the graph from its border nodes to its border nodes."""
    out = []
    for f in fg.topology.fragments:
        inside = fg.nodes().where(F.col("frag") == f).select("node")
        ends = border_nodes(fg).where(F.col("frag") == f).select("node")
        rest = fg.edges.where(F.col("frag") != f).select("src", "dst", "w")
        out.append(closure(rest, algebra, ends, ends, stop=inside).df.select(F.lit(f).alias("frag"), "src", "dst", "val"))
    return reduce(DataFrame.unionByName, out)
