"""Queries over fragments: independent local closures along a route, then a chain of small joins.

Nodes that a question names are kept as a table. Nodes that lie in the same fragments are planned alike, so routes are
planned for sets of fragments: the driver sees as many sets as the question's nodes lie in, never the nodes.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.algebra import BOM, BOOLEAN, MINCOST, Algebra
from ..store import stored
from .complement import border_closure, border_nodes, by_fragment, excursions, labelled, segments
from .local import local

#: asked nodes that go to the scan as a list
LISTED = 1000


@dataclass
class Asked:
    """``table(node, sid)``: asked nodes that the graph holds, and ``sets[sid]``: the fragments they lie in."""

    table: DataFrame
    sets: dict[int, tuple[int, ...]]


@dataclass
class Plan:
    """Subqueries, each asked once however many routes use it, and the routes: (start sets, end sets, fragments, steps)."""

    asked: dict = field(default_factory=dict)
    routes: list = field(default_factory=list)

    def ask(self, frag: int, entry: tuple, leave: tuple) -> int:
        return self.asked.setdefault((frag, entry, leave), len(self.asked))


def locate(fg, nodes: DataFrame) -> Asked:
    """Fragments of the asked nodes. A few nodes are looked up in the sorted node table, many are joined to it."""
    named = nodes.select("node").distinct()
    few = [r.node for r in named.limit(LISTED + 1).collect()]
    held = fg.nodes()
    own = held.where(F.col("node").isin(few)) if len(few) <= LISTED else held.join(named, "node", "left_semi")
    rows = own.groupBy("node").agg(F.sort_array(F.collect_set("frag")).alias("f"))
    if len(few) <= LISTED:
        found = [(r.node, tuple(r.f)) for r in rows.collect()]
        sets = sorted({f for _, f in found})
        number = {f: i for i, f in enumerate(sets)}
        return Asked(fg.spark.createDataFrame([(n, number[f]) for n, f in found], "node long, sid int"), dict(enumerate(sets)))
    rows = stored(rows)
    sets = sorted(tuple(r.f) for r in rows.select("f").distinct().collect())
    book = fg.spark.createDataFrame([(list(s), i) for i, s in enumerate(sets)], "f array<int>, sid int")
    return Asked(rows.join(F.broadcast(book), "f").select("node", "sid"), dict(enumerate(sets)))


def best_ends(topology, fa: tuple, fb: tuple) -> tuple[int, int] | None:
    """The fragments that a question between two sets is asked from: the ends of the shortest way."""
    ways = [(len(r), r) for x in fa for y in fb if (r := topology.route(x, y))]
    return (min(ways)[1][0], min(ways)[1][-1]) if ways else None


def plan_routes(fg, starts: Asked, ends: Asked, limit: int = 1000, wanted: set[tuple[int, int]] | None = None) -> Plan:
    """A route for each pair of sets (or the ``wanted`` ones); all simple ones if the fragmentation graph has cycles."""
    plan, acyclic = Plan(), fg.topology.is_acyclic()
    pairs: dict = {}
    for a, fa in starts.sets.items():
        for b, fb in ends.sets.items():
            if wanted is None or (a, b) in wanted:
                at = best_ends(fg.topology, fa, fb)
                if at:
                    own = pairs.setdefault(at, (set(), set()))
                    own[0].add(a)
                    own[1].add(b)
    for (x, y), (own_a, own_b) in sorted(pairs.items()):
        own_a, own_b = tuple(sorted(own_a)), tuple(sorted(own_b))
        for route in [fg.topology.route(x, y)] if acyclic else fg.topology.routes(x, y, limit):
            steps = []
            for k, f in enumerate(route):
                entry = ("ds", route[k - 1], f) if k else ("starts", *own_a)
                leave = ("ds", f, route[k + 1]) if k + 1 < len(route) else ("ends", *own_b)
                steps.append(plan.ask(f, entry, leave))
            plan.routes.append((own_a, own_b, route, steps))
    return plan


def _ends(fg, plan: Plan, which: int, asked: Asked) -> DataFrame:
    """(q, node): the entry (1) or exit (2) nodes of every subquery."""
    spark = fg.spark
    ds = [(q, min(k[which][1:]), max(k[which][1:])) for k, q in plan.asked.items() if k[which][0] == "ds"]
    named = [(q, sid) for k, q in plan.asked.items() if k[which][0] != "ds" for sid in k[which][1:]]
    borders = fg.border.join(F.broadcast(spark.createDataFrame(ds, "q int, fi int, fj int")), ["fi", "fj"]).select("q", "node")
    return borders.unionByName(asked.table.join(F.broadcast(spark.createDataFrame(named, "q int, sid int")), "sid").select("q", "node"))


def _arcs(fg, plan: Plan, parts: list[DataFrame], algebra: Algebra) -> DataFrame:
    """(q, src, dst, val): the route's fragments only, a copy for each of their subqueries."""
    table = fg.spark.createDataFrame([(q, k[0]) for k, q in plan.asked.items()], "n int, q int")
    frags = sorted({k[0] for k in plan.asked})
    rows = [p.where(F.col("q").isin(frags)) for p in parts]
    both = reduce(DataFrame.unionByName, rows).groupBy("q", "src", "dst").agg(algebra.combine(F.col("val")).alias("val"))
    return both.join(F.broadcast(table), "q").select(F.col("n").alias("q"), "src", "dst", "val")


def _one(algebra: Algebra, df: DataFrame) -> DataFrame:
    return df.withColumn("val", F.lit(True)) if algebra is BOOLEAN else df


def _sdv(df: DataFrame) -> DataFrame:
    return df.select(F.col("src").alias("s"), F.col("dst").alias("d"), F.col("val").alias("v"))


def _fold(plan: Plan, pieces: DataFrame, algebra: Algebra, between=None, pairs: DataFrame | None = None) -> DataFrame:
    """Join the pieces of each route end to end; only outer ends and labels stay.

    With ``pairs(s, t, sa, sb)``, asked pairs and the sets of their ends, each start goes on only towards the ends that
    are asked for it, so a route's rows are its pairs times a border, never starts times ends.
    """
    answers, keys = [], ["s", "t"] if pairs is not None else ["s"]
    for own_a, own_b, route, steps in plan.routes:
        chain = None
        for k, q in enumerate(steps):
            own = _sdv(pieces.where(F.col("q") == q))
            last = pairs is not None and k + 1 == len(steps)
            if chain is None:
                chain = own
                if pairs is not None:
                    mine = pairs.where(F.col("sa").isin(list(own_a)) & F.col("sb").isin(list(own_b))).select("s", "t")
                    chain = chain.join(mine, "s").where(F.col("d") == F.col("t")) if last else chain.join(mine, "s")
                continue
            if between is not None:
                own = _step(between(route[k - 1], route[k]), own, algebra)
            chain = _step(chain, own, algebra, keys, last)
        answers.append(chain.select(*keys, "d", "v"))
    return reduce(DataFrame.unionByName, answers).groupBy(F.col("s").alias("src"), F.col("d").alias("dst")).agg(algebra.combine(F.col("v")).alias("val"))


def _step(left: DataFrame, right: DataFrame, algebra: Algebra, keys=("s",), to_target: bool = False) -> DataFrame:
    r = right.select(F.col("s").alias("_m"), F.col("d").alias("_d"), F.col("v").alias("_v"))
    on = left["d"] == F.col("_m")
    made = left.join(r, on & (left["t"] == F.col("_d")) if to_target else on).select(*keys, F.col("_d").alias("d"), algebra.extend(F.col("v"), F.col("_v")).alias("v"))
    return made.groupBy(*keys, "d").agg(algebra.combine(F.col("v")).alias("v"))


def _empty(fg, algebra: Algebra) -> DataFrame:
    return fg.spark.createDataFrame([], "src long, dst long" + ("" if algebra is BOOLEAN else f", val {algebra.type}"))


def _answers(fg, starts: Asked, ends: Asked, plan: Plan, algebra: Algebra, style: str, engine, pairs: DataFrame | None = None) -> DataFrame:
    if not plan.routes:
        return _empty(fg, algebra)
    parts = [labelled(fg, algebra)] + ([by_fragment(fg, algebra)] if style == "absorbed" else [])
    arcs = stored(_arcs(fg, plan, parts, algebra))
    pieces = stored(_one(algebra, local(arcs, _ends(fg, plan, 1, starts), _ends(fg, plan, 2, ends), algebra, identity=True, engine=_by_subquery(plan, engine))))
    between = None
    if style == "interleaved":
        comp = _one(algebra, fg.complement(algebra))

        def between(f, g):
            return _sdv(comp.where((F.col("fi") == min(f, g)) & (F.col("fj") == max(f, g))))

    out = _fold(plan, pieces, algebra, between, pairs).where("src <> dst")
    return out.select("src", "dst") if algebra is BOOLEAN else out


def _by_subquery(plan: Plan, engine):
    """An engine for each fragment, as one for each subquery."""
    return {q: engine.get(k[0], "auto") for k, q in plan.asked.items()} if isinstance(engine, dict) else engine


def ds_query(fg, sources: DataFrame, targets: DataFrame, algebra: Algebra, style: str = "absorbed", engine: str | dict = "auto", limit: int = 1000) -> DataFrame:
    """Answers (src, dst[, val]) for selective starts and ends, a = b left out.

    ``absorbed`` closes each fragment together with its complementary pairs; ``interleaved`` closes bare fragments
    and joins the pairs of each border in between, which is exact where the fragmentation graph is a chain. ``engine``
    is the local engine, or one for each fragment.
    """
    if style == "interleaved" and not fg.topology.is_acyclic():
        raise ValueError("bare fragments miss answers where the fragmentation graph has cycles: use the absorbed style")
    starts, ends = locate(fg, sources), locate(fg, targets)
    return _answers(fg, starts, ends, plan_routes(fg, starts, ends, limit), algebra, style, engine)


def ds_connection(fg, sources: DataFrame, targets: DataFrame, style: str = "absorbed", engine: str | dict = "auto") -> DataFrame:
    return ds_query(fg, sources, targets, BOOLEAN, style, engine)


def ds_min_cost(fg, sources: DataFrame, targets: DataFrame, style: str = "absorbed", engine: str | dict = "auto") -> DataFrame:
    return ds_query(fg, sources, targets, MINCOST, style, engine)


def ds_central(fg, sources: DataFrame, targets: DataFrame, algebra: Algebra = BOOLEAN) -> DataFrame:
    """The same subqueries one after another, as a single processor runs them."""
    a, b = locate(fg, sources), locate(fg, targets)
    plan = plan_routes(fg, a, b)
    if not plan.routes:
        return _empty(fg, algebra)
    arcs = stored(_arcs(fg, plan, [labelled(fg, algebra), by_fragment(fg, algebra)], algebra), ("q",))
    starts, ends = _ends(fg, plan, 1, a), _ends(fg, plan, 2, b)
    done = []
    for q in sorted(plan.asked.values()):
        own = lambda d: d.where(F.col("q") == q).coalesce(1)  # noqa: B023, E731
        done.append(stored(_one(algebra, local(own(arcs), own(starts), own(ends), algebra, identity=True))))
    out = _fold(plan, reduce(DataFrame.unionByName, done), algebra).where("src <> dst")
    return out.select("src", "dst") if algebra is BOOLEAN else out


def ds_bill_of_material(fg, roots: DataFrame, targets: DataFrame, engine: str = "auto") -> DataFrame:
    """(src, dst, val): sums of products, each path counted once.

    A path is split at the first node of each border on the route. A piece lies in its fragment and in excursions
    from it, and stops at the first node of the next border; the last piece does not stop.
    """
    a, b = locate(fg, roots), locate(fg, targets)
    plan = plan_routes(fg, a, b)
    if not plan.routes:
        return _empty(fg, BOM)
    exc = excursions(fg, BOM, engine).select(F.col("frag").alias("q"), "src", "dst", "val")
    arcs = stored(_arcs(fg, plan, [labelled(fg, BOM), exc], BOM))
    enter, leave = _ends(fg, plan, 1, a), _ends(fg, plan, 2, b)
    inner = [q for k, q in plan.asked.items() if k[2][0] == "ds"]
    pieces = local(arcs, enter, leave, BOM, stop=leave.where(F.col("q").isin(inner)), engine=engine)
    # an entry that is an exit already has been hit: it passes on as it is, and goes no further here
    hit = enter.join(leave, ["q", "node"])
    on = hit.where(F.col("q").isin(inner)).select("q", F.col("node").alias("src"))
    pieces = pieces.join(on, ["q", "src"], "left_anti").select("q", "src", "dst", "val")
    same = hit.select("q", F.col("node").alias("src"), F.col("node").alias("dst"), BOM.unit().alias("val"))
    return _fold(plan, stored(pieces.unionByName(same)), BOM).where("src <> dst")


def first_hit(fg, frag: int, entry: DataFrame, leave: DataFrame, engine: str = "auto") -> DataFrame:
    """(src, dst, val): sums of paths from entry nodes to the first exit node they meet."""
    exc = excursions(fg, BOM, engine).where(F.col("frag") == frag).select(F.col("frag").alias("q"), "src", "dst", "val")
    arcs = labelled(fg, BOM).where(F.col("q") == frag).unionByName(exc).groupBy("q", "src", "dst").agg(BOM.combine(F.col("val")).alias("val"))
    tag = lambda d: d.select(F.lit(frag).alias("q"), "node")
    return local(stored(arcs), tag(entry), tag(leave), BOM, stop=tag(leave), engine=engine).drop("q")


def local_between(fg, frag: int, entry: DataFrame, leave: DataFrame, algebra: Algebra = BOOLEAN, engine: str = "auto") -> DataFrame:
    """One fragment's subquery, selective on both sides."""
    parts = labelled(fg, algebra).unionByName(by_fragment(fg, algebra)).where(F.col("q") == frag)
    arcs = parts.groupBy("q", "src", "dst").agg(algebra.combine(F.col("val")).alias("val"))
    tag = lambda d: d.select(F.lit(frag).alias("q"), "node")
    return local(stored(arcs), tag(entry), tag(leave), algebra, engine=engine).drop("q")


def ds_batch(fg, pairs: DataFrame, algebra: Algebra = BOOLEAN, engine: str | dict = "auto") -> DataFrame:
    """Answers for (src, dst) rows asked together: one plan for the sets of their ends, one local pass, one fold.

    Each fragment is closed once from all starts and borders asked of it. Chains then follow the asked pairs only.
    """
    asked = stored(pairs.select("src", "dst").distinct())
    starts, ends = (locate(fg, asked.select(F.col(c).alias("node"))) for c in ("src", "dst"))
    a = starts.table.select(F.col("node").alias("src"), F.col("sid").alias("sa"))
    b = ends.table.select(F.col("node").alias("dst"), F.col("sid").alias("sb"))
    placed = stored(asked.join(a, "src").join(b, "dst").select(F.col("src").alias("s"), F.col("dst").alias("t"), "sa", "sb"))
    wanted = {(r.sa, r.sb) for r in placed.select("sa", "sb").distinct().collect()}
    return _answers(fg, starts, ends, plan_routes(fg, starts, ends, wanted=wanted), algebra, "absorbed", engine, placed)


def ds_reachable(fg, sources: DataFrame, algebra: Algebra = BOOLEAN, engine: str = "auto") -> DataFrame:
    """(src, dst[, val]): everything that the sources reach, in any fragment and on any fragmentation graph.

    Out of the start's fragments to their borders, over the border graph from the border nodes that were reached, and
    from those that this reaches into their fragments. No border node that nothing reaches is closed.
    """
    arcs = stored(labelled(fg, algebra), ("q",))
    borders = border_nodes(fg).withColumnRenamed("frag", "q")
    starts = fg.nodes().join(F.broadcast(sources.select("node").distinct()), "node").select(F.col("frag").alias("q"), "node")
    first = stored(_one(algebra, local(arcs.join(F.broadcast(starts.select("q").distinct()), "q", "left_semi"), starts, None, algebra, engine=engine)))
    own = starts.select(F.col("node").alias("src"), F.col("node").alias("dst"), algebra.unit().alias("val")).distinct()
    hit = stored(_sdv(first.select("src", "dst", "val").unionByName(own).join(borders.select(F.col("node").alias("dst")).distinct(), "dst", "left_semi")))
    over = _sdv(_one(algebra, border_closure(stored(segments(fg, algebra, engine)), algebra, hit.select(F.col("d").alias("node")).distinct())))
    reached = stored(hit.unionByName(_step(hit, over, algebra)))
    seeds = borders.join(reached.select(F.col("d").alias("node")).distinct(), "node", "left_semi").select("q", "node")
    into = _sdv(_one(algebra, local(arcs, seeds, None, algebra, engine=engine)))
    all_ = _sdv(first).unionByName(reached).unionByName(_step(reached, into, algebra))
    out = all_.groupBy(F.col("s").alias("src"), F.col("d").alias("dst")).agg(algebra.combine(F.col("v")).alias("val")).where("src <> dst")
    return out.select("src", "dst") if algebra is BOOLEAN else out


def _hops(found: DataFrame, keys: list[str]) -> DataFrame:
    """(keys.., i, a, b): the steps of ``path``."""
    steps = F.arrays_zip(F.slice("path", F.lit(1), F.size("path") - 1).alias("a"), F.slice("path", F.lit(2), F.size("path") - 1).alias("b"))
    return found.select(*keys, F.posexplode(steps).alias("i", "h")).select(*keys, "i", F.col("h.a").alias("a"), F.col("h.b").alias("b"))


def _unfolded(steps: DataFrame, keys: list[str]) -> DataFrame:
    """(keys.., path) of (keys.., i, way), ways that lie end to end."""
    rest = F.transform(F.array_sort(F.collect_list(F.struct("i", "way"))), lambda x: F.slice(x["way"], F.lit(2), F.size(x["way"])))
    first = F.min(F.struct("i", F.get("way", F.lit(0)).alias("n")))["n"]
    return steps.groupBy(*keys).agg(rest.alias("_r"), first.alias("_f")).select(*keys, F.concat(F.array("_f"), F.flatten("_r")).alias("path"))


def ds_paths(fg, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """(src, dst, val, path): cheapest paths over the routes' fragments, then unfolded.

    A first pass finds paths in which a complementary pair is one hop. The pairs that the answers use are then looked
    up in the border graph, as sequences of segments, and each segment inside its own fragment, between its two ends.
    """
    from .closure import _paths

    a, b = locate(fg, sources), locate(fg, targets)
    plan = plan_routes(fg, a, b)
    if not plan.routes:
        return fg.spark.createDataFrame([], "src long, dst long, val long, path array<long>")
    frags = sorted({k[0] for k in plan.asked})
    real = labelled(fg, MINCOST).where(F.col("q").isin(frags)).select("src", "dst", F.col("val").alias("w"), F.lit(0).alias("hop"))
    told = by_fragment(fg, MINCOST).where(F.col("q").isin(frags)).select("src", "dst", F.col("val").alias("w"), F.lit(1).alias("hop"))
    arcs = stored(real.unionByName(told).groupBy("src", "dst").agg(F.min(F.struct("w", "hop")).alias("a")).select("src", "dst", "a.w", "a.hop"))
    found = stored(_paths(arcs, sources, targets).where("src <> dst"))
    ends = lambda df, c: df.select(F.col(c).alias("node")).distinct()
    both = arcs.select(F.col("src").alias("a"), F.col("dst").alias("b"), "hop")
    steps = stored(_hops(found, ["src", "dst", "val"]).join(both, ["a", "b"]))
    pairs = steps.where("hop = 1").select("a", "b").distinct()
    segs = stored(segments(fg, MINCOST).groupBy("src", "dst").agg(F.min(F.struct("val", "frag")).alias("m")).select("src", "dst", F.col("m.val").alias("w"), "m.frag"))
    over = _paths(segs, ends(pairs, "a"), ends(pairs, "b")).select(F.col("src").alias("a"), F.col("dst").alias("b"), "path").join(pairs, ["a", "b"], "left_semi")
    parts = stored(_hops(over.select(F.col("a").alias("pa"), F.col("b").alias("pb"), "path"), ["pa", "pb"]).join(segs.select(F.col("src").alias("a"), F.col("dst").alias("b"), "frag"), ["a", "b"]))
    tags = lambda c: parts.select("frag", F.col(c).alias("node")).distinct()
    inside = fg.edges.join(F.broadcast(parts.select("frag").distinct()), "frag", "left_semi")
    ways = _paths(inside, tags("a"), tags("b"), ("frag",)).select("frag", F.col("src").alias("a"), F.col("dst").alias("b"), F.col("path").alias("way"))
    hops = _unfolded(parts.join(ways, ["frag", "a", "b"]), ["pa", "pb"]).select(F.col("pa").alias("a"), F.col("pb").alias("b"), F.col("path").alias("way"))
    full = steps.join(hops, ["a", "b"], "left").withColumn("way", F.when(F.col("hop") == 1, F.col("way")).otherwise(F.array("a", "b")))
    return _unfolded(full, ["src", "dst", "val"]).select("src", "dst", "val", "path")
