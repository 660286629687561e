"""Closure engines over whole relations, and over fragments side by side.

All are driver loops whose rounds are DataFrame plans; a round's new rows are written to the shared folder and
counted from their footers. Extra key columns (``tag``) keep many closures apart in one loop, which is how all
fragments of a route are closed at once: rows never leave their tag.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.algebra import BOM, BOOLEAN, MINCOST, Algebra, CyclicGraphError
from ..store import Rounds

MAX_ROUNDS = 100_000


class Closure:
    """Rows of a closure and what its loop did.

    Derived, duplicate and moved rows are counted only by engines run with ``count_work``, as counting runs each
    round's join once more; rounds and new rows always are.
    """

    def __init__(self, df: DataFrame, engine: str, rounds: list[dict]):
        self.df, self.engine, self.rounds = df, engine, rounds

    def metrics(self) -> dict:
        total = lambda k: sum(r.get(k, 0) for r in self.rounds)
        return {"engine": self.engine, "rounds": len(self.rounds), "derived": total("derived"), "new": total("new"), "duplicates": max(0, total("derived") - total("new")), "transferred": total("transferred")}


def _arcs(edges: DataFrame, algebra: Algebra, tags: tuple[str, ...]) -> DataFrame:
    """One labelled row for each arc, with its label column ``val``."""
    w = F.col("w") if "w" in edges.columns else F.lit(1)
    return edges.groupBy(*tags, "src", "dst").agg(algebra.combine(algebra.label(w)).alias("val"))


def closure(
    edges: DataFrame,
    algebra: Algebra = BOOLEAN,
    sources: DataFrame | None = None,
    targets: DataFrame | None = None,
    tags: tuple[str, ...] = (),
    stop: DataFrame | None = None,
    include_cycles: bool = True,
    max_hops: int | None = None,
    identity: bool = False,
    max_rounds: int = MAX_ROUNDS,
    count_work: bool = False,
) -> Closure:
    """Semi-naive generalised closure, extended only from the newest rows.

    ``sources(tag.., node)`` selects starts before the loop and ``targets(tag.., node)`` ends after it. Paths do not
    go on from a node of ``stop(tag.., node)``. Without ``include_cycles`` no path returns to its own start. With
    ``identity`` each source that is also a target answers itself with the neutral label. Sums need a DAG.
    """
    spark = edges.sparkSession
    include_cycles = include_cycles or not algebra.idempotent  # a sum may not pass over a cycle in silence
    keys = [*tags, "src", "dst"]
    arcs = Rounds(spark)
    arcs.put("arcs", _arcs(edges, algebra, tags))
    hop = lambda: arcs.all("arcs").select(*tags, F.col("src").alias("dst"), F.col("dst").alias("_to"), F.col("val").alias("_w"))
    first = arcs.all("arcs")
    if sources is not None:
        first = first.join(sources.select(*tags, F.col("node").alias("src")).distinct(), [*tags, "src"], "left_semi").select(*keys, "val")
    if not include_cycles:
        first = first.where("src <> dst")
    state, rounds = Rounds(spark), []
    n = state.add("new", first)
    rounds.append({"derived": n, "new": n})
    halts = stop.select(*tags, F.col("node").alias("dst")).distinct() if stop is not None else None
    limit = min(max_hops or max_rounds, max_rounds)
    nodes = None
    while n and len(rounds) < limit:
        if algebra is BOM and max_hops is None:
            if nodes is None:
                nodes = arcs.all("arcs").select("src").union(arcs.all("arcs").select("dst")).distinct().count()
            if len(rounds) > nodes:
                raise CyclicGraphError("a path is longer than the graph has nodes")
        front = state.last("new")
        if halts is not None:
            front = front.join(halts, [*tags, "dst"], "left_anti").select(*keys, "val")
        made = front.join(hop(), [*tags, "dst"]).select(*tags, "src", F.col("_to").alias("dst"), algebra.extend(F.col("val"), F.col("_w")).alias("val"))
        if not include_cycles:
            made = made.where("src <> dst")
        counted = made.groupBy(*keys).agg(algebra.combine(F.col("val")).alias("val"))
        if algebra.idempotent:
            known = state.all("new").select(*keys, F.col("val").alias("_old"))
            if algebra.better is None:
                counted = counted.join(known, keys, "left_anti")
            else:
                known = known.groupBy(*keys).agg(algebra.combine(F.col("_old")).alias("_old"))
                counted = counted.join(known, keys, "left").where(F.col("_old").isNull() | algebra.better(F.col("val"), F.col("_old")))
        derived = made.count() if count_work else 0
        n = state.add("new", counted.select(*keys, "val"))
        rounds.append({"derived": derived, "new": n})
    if n and max_hops is None:
        raise RuntimeError(f"no end after {limit} rounds")
    out = state.all("new")
    if algebra.better is not None or not algebra.idempotent:
        out = out.groupBy(*keys).agg(algebra.combine(F.col("val")).alias("val"))
    if identity and sources is not None and targets is not None:
        both = sources.select(*tags, "node").intersect(targets.select(*tags, "node"))
        own = both.select(*tags, F.col("node").alias("src"), F.col("node").alias("dst"), algebra.unit().alias("val"))
        out = out.where("src <> dst").unionByName(own) if algebra.idempotent else out.unionByName(own)
    if targets is not None:
        out = out.join(targets.select(*tags, F.col("node").alias("dst")).distinct(), [*tags, "dst"], "left_semi").select(*keys, "val")
    return Closure(out.drop("val") if algebra is BOOLEAN else out, "seminaive", rounds)


def connection(edges: DataFrame, sources: DataFrame, targets: DataFrame | None = None, include_cycles: bool = False, tags: tuple[str, ...] = ()) -> DataFrame:
    """Pairs (start, end) with starts selected before and ends after the loop."""
    return closure(edges, BOOLEAN, sources, targets, tags, include_cycles=include_cycles).df


def min_cost(edges: DataFrame, sources: DataFrame | None = None, targets: DataFrame | None = None, with_path: bool = False, include_cycles: bool = False) -> DataFrame:
    """(src, dst, val): the cheapest path between each connected pair; ``path`` lists its nodes on request."""
    if not with_path:
        return closure(edges, MINCOST, sources, targets, include_cycles=include_cycles).df
    return _paths(edges, sources, targets)


def _paths(edges: DataFrame, sources: DataFrame | None, targets: DataFrame | None, tags: tuple[str, ...] = ()) -> DataFrame:
    """Cheapest paths with a witness: the label is (cost, path), whose minimum is the cheapest, then the smallest path."""
    spark = edges.sparkSession
    arcs, keys = Rounds(spark), [*tags, "src", "dst"]
    arcs.put("arcs", edges.groupBy(*keys).agg(F.min("w").alias("w")))
    first = arcs.all("arcs").where("src <> dst").select(*keys, F.col("w").alias("val"), F.array("src", "dst").alias("path"))
    if sources is not None:
        first = first.join(sources.select(*tags, F.col("node").alias("src")).distinct(), [*tags, "src"], "left_semi").select(*keys, "val", "path")
    state = Rounds(spark)
    n = state.add("new", first)
    best = F.min(F.struct("val", "path")).alias("b")
    while n:
        made = state.last("new").join(arcs.all("arcs").select(*tags, F.col("src").alias("dst"), F.col("dst").alias("_to"), "w"), [*tags, "dst"]).where("src <> _to")
        made = made.select(*tags, "src", F.col("_to").alias("dst"), (F.col("val") + F.col("w")).alias("val"), F.concat("path", F.array("_to")).alias("path"))
        old = state.all("new").groupBy(*keys).agg(F.min(F.struct("val", "path")).alias("o"))
        n = state.add("new", made.groupBy(*keys).agg(best).join(old, keys, "left").where("o is null or b < o").select(*keys, "b.val", "b.path"))
    out = state.all("new").groupBy(*keys).agg(best).select(*keys, "b.val", "b.path")
    return out.join(targets.select(*tags, F.col("node").alias("dst")).distinct(), [*tags, "dst"], "left_semi").select(*keys, "val", "path") if targets is not None else out


def bill_of_material(edges: DataFrame, roots: DataFrame | None = None, targets: DataFrame | None = None) -> DataFrame:
    """(src, dst, val): over all paths, the sum of the products of quantities."""
    return closure(edges, BOM, roots, targets).df


def leading_to(edges: DataFrame, targets: DataFrame) -> DataFrame:
    """The arcs that are on a way to some node of ``targets(node)``: nodes are followed back, not pairs."""
    state = Rounds(edges.sparkSession)
    state.put("arcs", edges.select("src", "dst").distinct())
    n = state.add("node", targets.select("node").distinct())
    while n:
        back = state.all("arcs").join(state.last("node").withColumnRenamed("node", "dst"), "dst", "left_semi").select(F.col("src").alias("node")).distinct()
        n = state.add("node", back.join(state.all("node"), "node", "left_anti"))
    return edges.join(state.all("node").withColumnRenamed("node", "dst"), "dst", "left_semi").select(*edges.columns)


def path_labels(edges: DataFrame, algebra: Algebra, max_hops: int) -> DataFrame:
    """A row for each path of up to ``max_hops`` arcs: the multiset before combining."""
    w = F.col("w") if "w" in edges.columns else F.lit(1)
    arcs = edges.select("src", "dst", algebra.label(w).alias("val"))
    step, out = arcs, arcs
    for _ in range(max_hops - 1):
        hop = arcs.select(F.col("src").alias("dst"), F.col("dst").alias("_to"), F.col("val").alias("_w"))
        step = step.join(hop, "dst").select("src", F.col("_to").alias("dst"), algebra.extend(F.col("val"), F.col("_w")).alias("val"))
        out = out.unionByName(step)
    return out


def _compose(left: DataFrame, right: DataFrame, tags: tuple[str, ...] = ()) -> DataFrame:
    r = right.select(*[t for t in tags if t in right.columns], F.col("src").alias("dst"), F.col("dst").alias("_to"))
    on = [*[t for t in tags if t in right.columns], "dst"]
    return left.join(r, on).select(*tags, "src", F.col("_to").alias("dst"))


def power(edges: DataFrame, i: int) -> DataFrame:
    """Pairs joined by a path of exactly ``i`` arcs, by repeated squaring."""
    base, out = edges.select("src", "dst").distinct(), None
    while i:
        if i & 1:
            out = base if out is None else _compose(out, base).distinct()
        i >>= 1
        if i:
            base = _compose(base, base).distinct()
    return out


def closure_upto(edges: DataFrame, k: int) -> DataFrame:
    """Pairs joined by a path of 1 to ``k`` arcs."""
    return closure(edges, BOOLEAN, max_hops=k).df


def closure_sql(spark, view: str, k: int) -> DataFrame:
    """The bounded closure as one recursive statement over a registered view."""
    return spark.sql(f"WITH RECURSIVE reach(src, dst, hops) AS (SELECT src, dst, 1 FROM {view} UNION ALL SELECT r.src, e.dst, hops + 1 FROM reach r JOIN {view} e ON r.dst = e.src WHERE hops < {int(k)}) SELECT DISTINCT src, dst FROM reach")


def naive_closure(edges: DataFrame, count_work: bool = False) -> Closure:
    """Join all that is known with the arcs again until nothing is new."""
    arcs, state, rounds = edges.select("src", "dst").distinct(), Rounds(edges.sparkSession), []
    n = state.put("all", arcs)
    while True:
        made = _compose(state.all("all"), arcs)
        derived = made.count() if count_work else 0
        now = state.put("all", state.all("all").union(made).distinct())
        rounds.append({"derived": derived, "new": now - n})
        if now == n:
            return Closure(state.all("all"), "naive", rounds)
        n = now


def seminaive_closure(edges: DataFrame, include_cycles: bool = True, count_work: bool = False) -> Closure:
    return closure(edges, BOOLEAN, include_cycles=include_cycles, count_work=count_work)


def smart_closure(edges: DataFrame, count_work: bool = False) -> Closure:
    """Square everything known each round: few rounds, many repeats."""
    state, rounds = Rounds(edges.sparkSession), []
    n = state.put("all", edges.select("src", "dst").distinct())
    while True:
        made = _compose(state.all("all"), state.all("all"))
        derived = made.count() if count_work else 0
        now = state.put("all", state.all("all").union(made).distinct())
        rounds.append({"derived": derived, "new": now - n})
        if now == n:
            return Closure(state.all("all"), "smart", rounds)
        n = now


def smart_delta_closure(edges: DataFrame, count_work: bool = False) -> Closure:
    """Squaring that only squares what is new.

    ``near`` holds pairs at a distance below 2^k and ``far`` those at exactly 2^k. Pairs below 2^(k+1) are near, far,
    or a near pair after a far one; those at exactly 2^(k+1) are two far ones that nothing shorter joins.
    """
    spark = edges.sparkSession
    state, rounds = Rounds(spark), []
    n = state.put("far", edges.select("src", "dst").distinct())
    total = 0
    while n:
        far = state.all("far")
        longer = _compose(state.all("near"), far) if total else None
        near = state.all("near").union(far) if total else far
        if longer is not None:
            near = near.union(longer)
        derived = longer.count() if count_work and longer is not None else 0
        total_was, total = total, state.put("next", near.distinct())
        squared = _compose(far, far)
        derived += squared.count() if count_work else 0
        state.parts["near"], state.schema["near"] = state.parts["next"], state.schema["next"]
        n = state.put("far", squared.distinct().join(state.all("near"), ["src", "dst"], "left_anti"))
        rounds.append({"derived": derived, "new": total - total_was})
    if not total:
        return Closure(edges.select("src", "dst").distinct(), "smart_delta", rounds)
    return Closure(state.all("near"), "smart_delta", rounds)


def power_splitting(edges: DataFrame, lanes: int = 2, delta: bool = False, count_work: bool = False) -> Closure:
    """Lane j starts from the j-th power and goes on by the ``lanes``-th; lanes meet only in the final union."""
    spark = edges.sparkSession
    arcs = edges.select("src", "dst").distinct()
    state, rounds = Rounds(spark), []
    step, seeds = arcs, [arcs.withColumn("lane", F.lit(1))]
    powers = Rounds(spark)
    powers.put("p1", arcs)
    for j in range(2, lanes + 1):
        powers.put(f"p{j}", _compose(powers.all(f"p{j - 1}"), arcs).distinct())
        seeds.append(powers.all(f"p{j}").withColumn("lane", F.lit(j)))
    step = powers.all(f"p{lanes}")
    n = state.put("all", reduce(DataFrame.unionByName, seeds))
    state.put("front", state.all("all"))
    rounds.append({"derived": n, "new": n, "transferred": n})
    while True:
        made = _compose(state.all("front") if delta else state.all("all"), step, ("lane",))
        derived = made.count() if count_work else 0
        if delta:
            fresh = made.distinct().join(state.all("all"), ["lane", "src", "dst"], "left_anti")
            new = state.put("front", fresh.select("src", "dst", "lane"))
            now = n + new
            state.add("all", state.all("front"))
        else:
            now = state.put("all", state.all("all").unionByName(made).distinct())
        rounds.append({"derived": derived, "new": now - n})
        if now == n:
            break
        n = now
    final = state.all("all").select("src", "dst").distinct()
    rounds.append({"derived": n, "new": 0, "transferred": n})
    return Closure(final, f"power_splitting_{lanes}", rounds)


def filtered_powers(edges: DataFrame, holders: int = 4, filters: int = 3, count_work: bool = False) -> Closure:
    """Holder lanes own powers by their number, filter lanes own pairs by their hash.

    A round composes the survivors of the last one, ships them to the filters, drops what a filter has seen, and
    ships survivors on. Every row moves twice a round, which is what the comparison is to show.
    """
    spark = edges.sparkSession
    arcs, state, rounds = edges.select("src", "dst").distinct(), Rounds(spark), []
    lane = F.pmod(F.xxhash64("src", "dst"), F.lit(filters))
    n = state.add("seen", arcs.withColumn("filter", lane).repartition(filters, "filter"))
    rounds.append({"derived": n, "new": n, "transferred": 2 * n, "holder": 1 % holders})
    power_ = 1
    while n:
        power_ += 1
        made = _compose(state.last("seen").select("src", "dst"), arcs).withColumn("filter", lane).repartition(filters, "filter")
        sent = made.count() if count_work else 0
        n = state.add("seen", made.dropDuplicates(["src", "dst"]).join(state.all("seen").select("src", "dst"), ["src", "dst"], "left_anti").select("src", "dst", "filter"))
        rounds.append({"derived": sent, "new": n, "transferred": sent + n, "holder": power_ % holders})
    return Closure(state.all("seen").select("src", "dst"), f"filtered_powers_{holders + filters}", rounds)


def warshall_blocks(edges: DataFrame, block: int = 16, count_work: bool = False) -> Closure:
    """Blocked pivots: close each block of nodes, then let all paths through it connect. For small node sets."""
    spark = edges.sparkSession
    state, rounds = Rounds(spark), []
    n = state.put("all", edges.select("src", "dst").distinct())
    nodes = [r.b for r in edges.select(F.floor(F.col("src") / block).alias("b")).union(edges.select(F.floor(F.col("dst") / block))).distinct().orderBy("b").collect()]
    for b in nodes:
        within = (F.floor(F.col("src") / block) == b) & (F.floor(F.col("dst") / block) == b)
        core = state.all("all").where(within)
        inner = closure(core, BOOLEAN).df if not core.isEmpty() else core
        into = state.all("all").where(F.floor(F.col("dst") / block) == b)
        out = state.all("all").where(F.floor(F.col("src") / block) == b)
        through = into.union(_compose(into, inner)).distinct()
        made = _compose(through, out).union(through)
        derived = made.count() if count_work else 0
        now = state.put("all", state.all("all").union(made).union(inner).distinct())
        rounds.append({"derived": derived, "new": now - n})
        n = now
    return Closure(state.all("all"), "warshall_blocks", rounds)


def tree_closure(edges: DataFrame, cut_level: int = 1) -> DataFrame:
    """Closure of a forest: close each subtree below the cut alone, then attach what lies above.

    A node has one parent, so pairs are unique by construction and no difference is ever taken.
    """
    spark = edges.sparkSession
    arcs = Rounds(spark)
    arcs.put("arcs", edges.select("src", "dst").distinct())
    many = arcs.all("arcs").groupBy("dst").count().where("count > 1")
    if not many.isEmpty():
        raise ValueError("a node has two parents: not a forest")
    # levels from the roots; a cycle has no root and would never get one
    state = Rounds(spark)
    roots = arcs.all("arcs").select(F.col("src").alias("node")).distinct().join(arcs.all("arcs").select(F.col("dst").alias("node")), "node", "left_anti")
    n = state.add("level", roots.select("node", F.lit(0).alias("level"), F.col("node").alias("top")))
    level = 0
    while n:
        level += 1
        child = state.last("level").select(F.col("node").alias("src"), "top").join(arcs.all("arcs"), "src")
        top = F.col("dst") if level == cut_level else F.col("top")
        n = state.add("level", child.select(F.col("dst").alias("node"), F.lit(level).alias("level"), top.alias("top")))
    placed = state.all("level")
    low = arcs.all("arcs").join(placed.where(F.col("level") >= cut_level).select(F.col("node").alias("src"), F.col("top").alias("tag")), "src").select("tag", "src", "dst")
    high = arcs.all("arcs").join(placed.where(F.col("level") < cut_level).select(F.col("node").alias("src")), "src").select("src", "dst")
    below = closure(low, BOOLEAN, tags=("tag",)).df.select("src", "dst")
    above = closure(high, BOOLEAN).df
    return above.union(below).union(_compose(above, below))


# --- stored closures ------------------------------------------------------------------------------------------


def materialize_closure(edges: DataFrame, path: str, buckets: int = 16) -> None:
    """Store all pairs, dealt by their start, as a lookup table."""
    df = closure(edges, BOOLEAN).df
    df.withColumn("part", F.pmod(F.hash("src"), F.lit(buckets))).repartition("part").sortWithinPartitions("src", "dst").write.mode("overwrite").partitionBy("part").parquet(path)


def lookup(spark, path: str, a: int, b: int, buckets: int = 16) -> bool:
    part = F.pmod(F.hash(F.lit(a).cast("long")), F.lit(buckets))
    df = spark.read.parquet(path)
    return not df.where((F.col("part") == part) & (F.col("src") == a) & (F.col("dst") == b)).isEmpty()


class ClosureIndex:
    """A stored closure kept up to date arc by arc."""

    def __init__(self, edges: DataFrame):
        self.state = Rounds(edges.sparkSession)
        self.state.put("arcs", edges.select("src", "dst").distinct())
        self.state.put("pairs", closure(edges, BOOLEAN).df)

    @property
    def pairs(self) -> DataFrame:
        return self.state.all("pairs")

    def insert(self, a: int, b: int) -> None:
        """All that reach ``a`` now reach all that ``b`` reaches."""
        spark = self.pairs.sparkSession
        one = spark.createDataFrame([(a, b)], "src long, dst long")
        self.state.put("arcs", self.state.all("arcs").union(one).distinct())
        into = self.pairs.where(F.col("dst") == a).select("src").union(one.select("src")).distinct()
        out = self.pairs.where(F.col("src") == b).select("dst").union(one.select("dst")).distinct()
        self.state.put("pairs", self.pairs.union(into.crossJoin(out)).distinct())

    def delete(self, a: int, b: int) -> None:
        """Only starts that reached ``a`` can lose pairs: those are closed again."""
        one = (F.col("src") == a) & (F.col("dst") == b)
        affected = self.pairs.where(F.col("dst") == a).select(F.col("src").alias("node")).union(self.state.all("arcs").where(one).select("src")).distinct()
        self.state.put("affected", affected)
        self.state.put("arcs", self.state.all("arcs").where(~one))
        again = closure(self.state.all("arcs"), BOOLEAN, sources=self.state.all("affected")).df
        stay = self.pairs.join(self.state.all("affected").select(F.col("node").alias("src")), "src", "left_anti").select("src", "dst")
        self.state.put("pairs", stay.union(again))


def reach_summary(edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Interval labels of a spanning forest, and the arcs outside it.

    (node, low, high): a node reaches another inside the forest if its interval contains the other's. The forest
    takes each node's smallest parent on the level above, so cycles stay outside.
    """
    spark = edges.sparkSession
    state = Rounds(spark)
    arcs = edges.select("src", "dst").where("src <> dst").distinct()
    roots = arcs.select(F.col("src").alias("node")).distinct().join(arcs.select(F.col("dst").alias("node")), "node", "left_anti")
    # the interval of a path of child ranks: strings sort like a depth-first walk
    rank = lambda: F.lpad(F.conv(F.col("node").cast("string"), 10, 36), 13, "0")
    n = state.add("tree", roots.select("node", F.lit(None).cast("long").alias("parent"), rank().alias("low")))
    while n:
        made = state.last("tree").select(F.col("node").alias("src"), F.col("low").alias("up")).join(arcs, "src").groupBy(F.col("dst").alias("node")).agg(F.min(F.struct("src", "up")).alias("p"))
        fresh = made.join(state.all("tree").select("node"), "node", "left_anti")
        n = state.add("tree", fresh.select("node", F.col("p.src").alias("parent"), F.concat(F.col("p.up"), F.lit("."), rank()).alias("low")))
    labels = state.all("tree").select("node", "parent", "low", F.concat("low", F.lit(".~")).alias("high"))
    rest = arcs.join(labels.select(F.col("parent").alias("src"), F.col("node").alias("dst")).where("src is not null"), ["src", "dst"], "left_anti")
    return labels, rest


def _prefixes(label: str) -> Column:
    """The labels of a node's ancestors, its own last."""
    parts = F.split(label, r"\.")
    return F.transform(F.sequence(F.lit(1), F.size(parts)), lambda k: F.concat_ws(".", F.slice(parts, F.lit(1), k)))


def reach_by_summary(labels: DataFrame, rest: DataFrame, sources: DataFrame, targets: DataFrame | None = None) -> DataFrame:
    """(src, dst): what the sources reach by one or more arcs, from a reach summary instead of the arcs.

    Going down the forest is a match of a label's prefixes. What is left are the arcs outside it: from the places that
    are reached so far, an arc whose start lies below one of them leads to a new place, until there is none.
    """
    spark = labels.sparkSession
    state = Rounds(spark)
    # nodes that no root leads to have no label: they are places of their own
    named = labels.select("node", "low").unionByName(rest.select(F.explode(F.array("src", "dst")).alias("node")).distinct().join(labels.select("node"), "node", "left_anti").withColumn("low", F.concat(F.lit("~"), F.col("node").cast("string"))))
    state.put("named", named)
    named = state.all("named")
    state.put("below", named.select("node", F.explode(_prefixes("low")).alias("up"), "low"))
    state.put("jump", rest.join(state.all("below").select(F.col("node").alias("src"), "up"), "src").join(named.select(F.col("node").alias("dst"), F.col("low").alias("to")), "dst").select("up", "to").distinct())
    first = sources.select("node").distinct().join(named, "node").select(F.col("node").alias("src"), F.col("low").alias("at"))
    state.put("starts", first)
    n = state.add("place", state.all("starts").join(state.all("jump"), F.col("at") == F.col("up")).select("src", F.col("to").alias("at")).distinct())
    while n:
        more = state.last("place").join(state.all("jump"), F.col("at") == F.col("up")).select("src", F.col("to").alias("at")).distinct()
        n = state.add("place", more.join(state.all("place"), ["src", "at"], "left_anti"))
    down = state.all("starts").join(state.all("below"), F.col("at") == F.col("up")).where(F.col("low") != F.col("at")).select("src", F.col("node").alias("dst"))
    out = down.union(state.all("place").join(state.all("below"), F.col("at") == F.col("up")).select("src", F.col("node").alias("dst"))).distinct()
    return out if targets is None else out.join(targets.select(F.col("node").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")


ENGINES = {
    "naive": naive_closure,
    "seminaive": seminaive_closure,
    "smart": smart_closure,
    "smart_delta": smart_delta_closure,
    "power_split_2": lambda e, **k: power_splitting(e, 2, **k),
    "power_split_4": lambda e, **k: power_splitting(e, 4, **k),
    "power_split_delta": lambda e, **k: power_splitting(e, 2, delta=True, **k),
    "filtered_powers_7": filtered_powers,
    "warshall": warshall_blocks,
}


def in_nodes(spark, nodes) -> DataFrame:
    """A node table of given numbers."""
    return spark.createDataFrame([(int(x),) for x in nodes], "node long")


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node connected to each, arcs taken both ways.

    Labels fall round by round and jump to their label's label; hubs only take part in aggregates.
    """
    state = Rounds(edges.sparkSession)
    both = edges.select("src", "dst").union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    state.put("arcs", both.distinct())
    n = state.put("label", state.all("arcs").select(F.col("src").alias("node")).distinct().withColumn("component", F.col("node")))
    while n:
        came = state.all("arcs").join(state.all("label").withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.min("component").alias("new"))
        low = state.all("label").join(came, "node", "left").select("node", F.least("component", "new").alias("component"))
        far = state.all("label").select(F.col("node").alias("component"), F.col("component").alias("far"))
        state.put("next", low.join(far, "component", "left").select("node", F.least("component", "far").alias("component")))
        n = state.all("next").join(state.all("label").withColumnRenamed("component", "old"), "node").where("component < old").count()
        state.parts["label"] = state.parts["next"]
    return state.all("label")
