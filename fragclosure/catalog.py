"""Registered queries of the closure engine, each with the SQL that recomputes it from the whole relation.

No comparison statement reads fragments: it rebuilds a graph view and closes it with plain recursion.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import measures
from .functions import columns as C
from .functions.algebra import BOOLEAN, BOTTLENECK, MINCOST
from .operators import closure as cl
from .operators import relational as rel
from .operators.complement import border_nodes, complement, complement_bruteforce, complement_size, excursions
from .operators.ds import ds_batch, ds_bill_of_material, ds_central, ds_connection, ds_min_cost, ds_paths, ds_reachable, first_hit, local_between
from .operators.fragmentation import cap_border, check_locality, design_from_column, disconnection_sets, fragment_stats, fragmented, is_separator, validate
from .operators.updates import Maintained, MaintainedSums, apply_batch, apply_updates, classify_batch, side_effects
from .plans.chooser import choose_engine, chosen_engines, run_chosen
from .plans.topology import fragmentation_graph
from .sources import graphs
from .sources.graphs import NETWORKS, RELATIONS, random_relation
from .sources.tables import encode_nodes, load, merge_parallel, quality, to_directed
from .streaming.maintenance import as_updates, counts

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return add


# --- comparison statements -----------------------------------------------------------------------------------
def arcs_of(view: graphs.View, keep: str = "src, dst, w") -> str:
    return f"SELECT {keep} FROM ({view.text()}) v"


def closure_of(view: graphs.View, where: str = "TRUE", final: str = "SELECT src, dst FROM c", cycles: bool = True) -> str:
    stay = "" if cycles else " WHERE c.src <> e.dst"
    return f"WITH RECURSIVE e AS ({arcs_of(view)}), c(src, dst) AS (SELECT src, dst FROM e WHERE ({where}) AND {'TRUE' if cycles else 'src <> dst'} UNION SELECT c.src, e.dst FROM c JOIN e ON c.dst = e.src{stay}) {final}"


def costs_of(view: graphs.View, where: str = "TRUE", final: str = "SELECT src, dst, val FROM b WHERE src <> dst") -> str:
    """Cheapest paths by a keyed recursion: a pair's row is replaced whenever a cheaper way is found."""
    return f"""WITH RECURSIVE e AS (SELECT src, dst, min(w) AS w FROM ({view.text()}) v GROUP BY src, dst),
b(src, dst, val) USING KEY (src, dst) AS (SELECT src, dst, w FROM e WHERE {where}
UNION SELECT n.src, n.dst, n.val FROM (SELECT b.src, e.dst, min(b.val + e.w) AS val FROM b JOIN e ON b.dst = e.src GROUP BY b.src, e.dst) n
LEFT JOIN recurring.b o ON o.src = n.src AND o.dst = n.dst WHERE o.val IS NULL OR n.val < o.val) {final}"""


def amounts_of(view: graphs.View, where: str = "TRUE", final: str | None = None) -> str:
    return f"""WITH RECURSIVE e AS (SELECT src, dst, sum(w)::BIGINT AS w FROM ({view.text()}) v GROUP BY src, dst),
f(src, dst, val, hops) AS (SELECT src, dst, w::DECIMAL(38,0), 1 FROM e WHERE {where} UNION ALL SELECT f.src, e.dst, sum(f.val::HUGEINT * e.w)::DECIMAL(38,0), hops + 1 FROM f JOIN e ON f.dst = e.src GROUP BY f.src, e.dst, hops),
t AS (SELECT src, dst, sum(val::HUGEINT)::DECIMAL(38,0) AS val FROM f GROUP BY src, dst) {final or 'SELECT src, dst, val FROM t'}"""


def borders_of(view: graphs.View) -> str:
    return f"SELECT DISTINCT a.frag AS fi, b.frag AS fj, a.node FROM (SELECT frag, src AS node FROM ({view.text()}) x UNION SELECT frag, dst FROM ({view.text()}) y) a JOIN (SELECT frag, src AS node FROM ({view.text()}) z UNION SELECT frag, dst FROM ({view.text()}) u) b ON a.node = b.node AND a.frag < b.frag"


def inlist(nodes) -> str:
    return "(" + ", ".join(map(str, nodes)) + ")"


# --- closures of one relation --------------------------------------------------------------------------------
R50_2 = random_relation(50, 2)


def _engine(name: str):
    return lambda spark, sf: cl.ENGINES[name](R50_2.df(spark, sf)).df.select("src", "dst")


for _name in cl.ENGINES:
    query(f"closure_{_name}", closure_of(R50_2))(_engine(_name))


@query("closure_chosen", closure_of(random_relation(200, 1)))
def closure_chosen(spark, sf):
    return run_chosen(random_relation(200, 1).df(spark, sf)).df.select("src", "dst")


_CARD = " UNION ALL ".join(f"SELECT '{n}' AS relation, (SELECT count(*) FROM ({arcs_of(random_relation(*p))}) a) AS arcs, (SELECT count(*) FROM ({closure_of(random_relation(*p))}) c) AS closure" for n, p in RELATIONS.items())


@query("table1_cardinality", _CARD)
def table1_cardinality(spark, sf):
    rows = []
    for n, p in RELATIONS.items():
        e = random_relation(*p).df(spark, sf)
        rows.append((n, e.count(), cl.smart_delta_closure(e).df.count()))
    return spark.createDataFrame(rows, "relation string, arcs long, closure long")


@query("table1_by_tuples", " UNION ALL ".join(f"SELECT '{n}' AS relation, (SELECT count(*) FROM ({closure_of(random_relation(*p, 'tuples'))}) c) AS closure" for n, p in RELATIONS.items() if p[1] == 2))
def table1_by_tuples(spark, sf):
    return spark.createDataFrame([(n, cl.seminaive_closure(random_relation(*p, "tuples").df(spark, sf)).df.count()) for n, p in RELATIONS.items() if p[1] == 2], "relation string, closure long")


@query("engine_work")
def engine_work(spark, sf):
    """Rounds, derived, duplicate and moved rows of every engine on one relation."""
    e = random_relation(25, 2).df(spark, sf)
    return measures.round_table(spark, {n: f(e, count_work=True) for n, f in cl.ENGINES.items()})


_FROM = inlist((0, 1, 2, 3, 4))


@query("connection_selected", closure_of(random_relation(100, 2), f"src IN {_FROM}", "SELECT src, dst FROM c WHERE dst % 3 = 0"))
def connection_selected(spark, sf):
    ends = spark.range(0, 100).where("id % 3 = 0").select(F.col("id").alias("node"))
    return cl.connection(random_relation(100, 2).df(spark, sf), cl.in_nodes(spark, range(5)), ends, include_cycles=True)


@query("connection_no_return", closure_of(random_relation(100, 2), f"src IN {_FROM}", "SELECT src, dst FROM c WHERE src <> dst"))
def connection_no_return(spark, sf):
    return cl.connection(random_relation(100, 2).df(spark, sf), cl.in_nodes(spark, range(5)))


@query("power_3", f"WITH e AS ({arcs_of(R50_2)}) SELECT DISTINCT a.src, c.dst FROM e a JOIN e b ON a.dst = b.src JOIN e c ON b.dst = c.src")
def power_3(spark, sf):
    return cl.power(R50_2.df(spark, sf), 3)


_UPTO3 = f"WITH RECURSIVE e AS ({arcs_of(R50_2)}), r(src, dst, h) AS (SELECT src, dst, 1 FROM e UNION SELECT r.src, e.dst, h + 1 FROM r JOIN e ON r.dst = e.src WHERE h < 3) SELECT DISTINCT src, dst FROM r"


@query("closure_upto_3", _UPTO3)
def closure_upto_3(spark, sf):
    return cl.closure_upto(R50_2.df(spark, sf), 3)


@query("closure_sql_bounded", _UPTO3)
def closure_sql_bounded(spark, sf):
    R50_2.df(spark, sf).createOrReplaceTempView("fragclosure_bounded")
    return cl.closure_sql(spark, "fragclosure_bounded", 3)


@query("path_labels_bounded", f"WITH e AS ({arcs_of(R50_2, 'src, dst, w + src % 3 AS w')}) SELECT src, dst, w AS val FROM e UNION ALL SELECT a.src, b.dst, a.w + b.w FROM e a JOIN e b ON a.dst = b.src")
def path_labels_bounded(spark, sf):
    return cl.path_labels(R50_2.df(spark, sf).withColumn("w", F.col("w") + F.col("src") % 3), MINCOST, 2)


NET5 = NETWORKS["net5b"][0]


@query("min_cost_single_source", costs_of(NET5, "src = 0"))
def min_cost_single_source(spark, sf):
    return cl.min_cost(NET5.df(spark, sf).drop("frag"), cl.in_nodes(spark, [0]))


@query("min_cost_pairs", costs_of(NET5, "src IN (0, 5)", "SELECT src, dst, val FROM b WHERE dst IN (1489, 1499)"))
def min_cost_pairs(spark, sf):
    return cl.min_cost(NET5.df(spark, sf).drop("frag"), cl.in_nodes(spark, (0, 5)), cl.in_nodes(spark, (1489, 1499)))


@query("min_cost_with_path", costs_of(NET5, "src IN (0, 5)", "SELECT src, dst, val, TRUE AS adds_up FROM b WHERE dst IN (1489, 1499)"))
def min_cost_with_path(spark, sf):
    """The witness is checked instead of compared: its arcs exist and add up to the cost."""
    e = NET5.df(spark, sf).groupBy("src", "dst").agg(F.min("w").alias("w"))
    return adds_up(cl.min_cost(e, cl.in_nodes(spark, (0, 5)), cl.in_nodes(spark, (1489, 1499)), with_path=True), e)


_WIDE = f"""WITH RECURSIVE e AS (SELECT src, dst, max(w) AS w FROM ({NET5.text()}) v GROUP BY src, dst), b(src, dst, val) USING KEY (src, dst) AS (SELECT src, dst, w FROM e WHERE src = 0
UNION SELECT n.src, n.dst, n.val FROM (SELECT b.src, e.dst, max(least(b.val, e.w)) AS val FROM b JOIN e ON b.dst = e.src GROUP BY b.src, e.dst) n LEFT JOIN recurring.b o ON o.src = n.src AND o.dst = n.dst WHERE o.val IS NULL OR n.val > o.val) SELECT src, dst, val FROM b"""


@query("bottleneck_single_source", _WIDE)
def bottleneck_single_source(spark, sf):
    return cl.closure(NET5.df(spark, sf).drop("frag"), BOTTLENECK, cl.in_nodes(spark, [0])).df


PARTS = graphs.part_assembly()


@query("bom_roots", amounts_of(PARTS, "src >= (SELECT max(p_partkey) - 4 FROM part)"))
def bom_roots(spark, sf):
    top = load(spark, sf, "part").agg(F.max("p_partkey")).first()[0]
    return cl.bill_of_material(PARTS.df(spark, sf).drop("frag"), spark.range(top - 4, top + 1).select(F.col("id").alias("node")))


TRADE = graphs.trade_hierarchy()
_L1, _L4 = graphs.LEVEL, 4 * graphs.LEVEL


@query("bom_hierarchy_rollup", "SELECT n_regionkey AS region, c_nationkey AS nation, sum(l_quantity)::BIGINT AS quantity FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey GROUP BY ROLLUP (n_regionkey, c_nationkey)")
def bom_hierarchy_rollup(spark, sf):
    """Amounts of parts below each region, by explosion of the hierarchy, summed up by nation."""
    roots = spark.range(0, 5).select(F.col("id").alias("node"))
    got = cl.bill_of_material(TRADE.df(spark, sf).drop("frag"), roots).where(F.col("dst") >= _L4)
    placed = got.select(F.col("src").cast("int").alias("region"), F.floor((F.col("dst") - _L4) / 10**9).cast("int").alias("nation"), "val")
    return rel.rollup(placed, ["region", "nation"], quantity=F.sum("val").cast("long"))


@query("tree_closure_hierarchy", f"WITH a AS (SELECT n_regionkey::BIGINT AS r, {_L1} + n_nationkey AS n FROM nation), b AS (SELECT {_L1} + c_nationkey AS n, {2 * _L1} + c_custkey AS c FROM customer) SELECT r AS src, n AS dst FROM a UNION ALL SELECT n, c FROM b UNION ALL SELECT r, c FROM a JOIN b USING (n)")
def tree_closure_hierarchy(spark, sf):
    return cl.tree_closure(TRADE.df(spark, sf).where(F.col("dst") < 3 * _L1), 1)


@query("tree_conversation_chain", "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn < b.turn")
def tree_conversation_chain(spark, sf):
    return cl.tree_closure(graphs.conversation_chain().df(spark, sf), 0)


@query("closure_index_maintained", f"WITH RECURSIVE e AS (SELECT * FROM ({arcs_of(random_relation(25, 2))}) x WHERE NOT (src = (SELECT src FROM ({arcs_of(random_relation(25, 2))}) f ORDER BY src, dst LIMIT 1) AND dst = (SELECT dst FROM ({arcs_of(random_relation(25, 2))}) f ORDER BY src, dst LIMIT 1)) UNION SELECT 3, 7, 1), c(src, dst) AS (SELECT src, dst FROM e UNION SELECT c.src, e.dst FROM c JOIN e ON c.dst = e.src) SELECT src, dst FROM c")
def closure_index_maintained(spark, sf):
    e = random_relation(25, 2).df(spark, sf)
    first = e.orderBy("src", "dst").first()
    index = cl.ClosureIndex(e)
    index.delete(first.src, first.dst)
    index.insert(3, 7)
    return index.pairs.select("src", "dst")


# --- fragments -----------------------------------------------------------------------------------------------
def net(spark, sf, name: str, scope: str | None = None):
    view, starts, ends = NETWORKS[name]
    return fragmented(view.df(spark, sf), scope), cl.in_nodes(spark, starts), cl.in_nodes(spark, ends)


NET8, S8, T8 = NETWORKS["net8"]
_HELD8 = f"SELECT frag, src AS node FROM ({NET8.text()}) x UNION SELECT frag, dst FROM ({NET8.text()}) y"
REGION, RING = graphs.region_network(), graphs.region_network(cyclic=True)


@query("fragment_sizes", f"WITH v AS ({NET8.text()}), n AS (SELECT frag, src AS node FROM v UNION SELECT frag, dst FROM v), c AS (SELECT frag, count(*) AS nodes FROM n GROUP BY frag) SELECT v.frag, count(*) AS arcs, any_value(nodes) AS nodes, count(*) / any_value(nodes)::DOUBLE AS average FROM v JOIN c ON v.frag = c.frag GROUP BY v.frag")
def fragment_sizes(spark, sf):
    return fragment_stats(net(spark, sf, "net8")[0]).select("frag", "arcs", "nodes", "average")


_HOPS8 = f"""WITH RECURSIVE v AS ({NET8.text()}), b(frag, src, dst, val) USING KEY (frag, src, dst) AS (SELECT frag, src, dst, 1 FROM v WHERE src <> dst
UNION SELECT n.frag, n.src, n.dst, n.val FROM (SELECT b.frag, b.src, v.dst, min(b.val + 1) AS val FROM b JOIN v ON b.frag = v.frag AND b.dst = v.src WHERE b.src <> v.dst GROUP BY b.frag, b.src, v.dst) n
LEFT JOIN recurring.b o ON o.frag = n.frag AND o.src = n.src AND o.dst = n.dst WHERE o.val IS NULL OR n.val < o.val)"""
_STATS8 = f"""{_HOPS8}, h AS (SELECT frag, src AS node FROM v UNION SELECT frag, dst FROM v), c AS (SELECT frag, count(*) AS nodes FROM h GROUP BY frag), r AS (SELECT frag, count(*) AS arcs FROM v GROUP BY frag), d AS (SELECT frag, max(val)::BIGINT AS diameter FROM b GROUP BY frag)"""


@query("fragment_diameters", f"{_STATS8} SELECT r.frag, arcs, nodes, arcs / nodes::DOUBLE AS average, arcs / (SELECT avg(arcs) FROM r) AS balance, diameter FROM r JOIN c USING (frag) LEFT JOIN d USING (frag)")
def fragment_diameters(spark, sf):
    return fragment_stats(net(spark, sf, "net8")[0], seeds=None)


@query("disconnection_sets", borders_of(NET8))
def disconnection_sets_(spark, sf):
    return disconnection_sets(NET8.df(spark, sf))


@query("fragmentation_graph", f"SELECT fi, fj, count(*) AS nodes FROM ({borders_of(NET8)}) b GROUP BY fi, fj")
def fragmentation_graph_(spark, sf):
    return fragmentation_graph(net(spark, sf, "net8")[0].border)


_SIZES = f"SELECT frag, count(*) AS n FROM (SELECT frag, src AS node FROM ({NET8.text()}) x UNION SELECT frag, dst FROM ({NET8.text()}) y) h GROUP BY frag"


@query("requirements_report", f"WITH b AS ({borders_of(NET8)}), s AS ({_SIZES}), m AS (SELECT node FROM b GROUP BY node HAVING count(*) > 1), g AS (SELECT fi, fj, count(*) AS nodes, count(m.node) AS shared_elsewhere FROM b LEFT JOIN m ON b.node = m.node GROUP BY fi, fj) SELECT fi, fj, nodes, least(a.n, c.n) AS smaller, nodes / least(a.n, c.n)::DOUBLE AS ratio, shared_elsewhere, nodes / least(a.n, c.n)::DOUBLE <= 0.1 AND shared_elsewhere = 0 AS fits FROM g JOIN s a ON a.frag = fi JOIN s c ON c.frag = fj")
def requirements_report(spark, sf):
    return validate(net(spark, sf, "net8")[0])


@query("requirements_dense", f"WITH b AS ({borders_of(graphs.supplier_parts())}) SELECT count(*) > 0 AS overlaps FROM (SELECT node FROM b GROUP BY node HAVING count(*) > 1) m")
def requirements_dense(spark, sf):
    """Suppliers and parts by nation break the rules: borders overlap and are as large as fragments."""
    fg = fragmented(graphs.supplier_parts().df(spark, sf))
    return validate(fg).agg((F.sum("shared_elsewhere") > 0).alias("overlaps"))


def _routes_sql(view: graphs.View, start: int, end: int) -> str:
    """All simple routes between two fragments, by recursion over the borders that the view's rows have."""
    return f"""WITH RECURSIVE l AS (SELECT DISTINCT fi, fj FROM ({borders_of(view)}) b), n AS (SELECT fi AS x, fj AS y FROM l UNION SELECT fj, fi FROM l),
p(path) AS (SELECT [{start}] UNION ALL SELECT list_append(path, y) FROM p JOIN n ON x = path[-1] WHERE NOT list_contains(path, y) AND path[-1] <> {end}),
q AS (SELECT path, row_number() OVER (ORDER BY len(path), path) - 1 AS route FROM p WHERE path[-1] = {end})"""


@query("route_1_8", f"{_routes_sql(NET8, 1, 8)} SELECT unnest(range(0, len(path)))::INTEGER AS step, unnest(path)::INTEGER AS frag FROM q")
def route_1_8(spark, sf):
    fg, _, _ = net(spark, sf, "net8")
    return spark.createDataFrame(list(enumerate(fg.topology.route(1, 8))), "step int, frag int")


@query("routes_in_ring", f"{_routes_sql(RING, 0, 3)} SELECT route::INTEGER AS route, unnest(range(0, len(path)))::INTEGER AS step, unnest(path)::INTEGER AS frag FROM q")
def routes_in_ring(spark, sf):
    t = fragmented(RING.df(spark, sf)).topology
    return spark.createDataFrame([(i, k, f) for i, r in enumerate(t.routes(0, 3)) for k, f in enumerate(r)], "route int, step int, frag int")


@query("separators", f"""WITH RECURSIVE v AS ({NET8.text()}), d AS ({borders_of(NET8)}), l AS (SELECT DISTINCT fi, fj FROM d), n AS (SELECT fi AS x, fj AS y FROM l UNION SELECT fj, fi FROM l),
s(fi, fj, side, frag) AS (SELECT fi, fj, 0, fi FROM l UNION SELECT fi, fj, 1, fj FROM l UNION SELECT s.fi, s.fj, side, y FROM s JOIN n ON x = frag WHERE NOT (x = s.fi AND y = s.fj) AND NOT (x = s.fj AND y = s.fi)),
e AS (SELECT l.fi, l.fj, v.frag, v.src, v.dst FROM l CROSS JOIN v WHERE NOT EXISTS (SELECT 1 FROM d WHERE d.fi = l.fi AND d.fj = l.fj AND d.node IN (v.src, v.dst))),
h AS (SELECT e.fi, e.fj, s.side, unnest([src, dst]) AS node FROM e JOIN s ON s.fi = e.fi AND s.fj = e.fj AND s.frag = e.frag)
SELECT l.fi, l.fj, NOT EXISTS (SELECT 1 FROM s a JOIN s b ON a.frag = b.frag AND a.side < b.side AND a.fi = b.fi AND a.fj = b.fj WHERE a.fi = l.fi AND a.fj = l.fj) AND NOT EXISTS (SELECT 1 FROM h a JOIN h b ON a.node = b.node AND a.side < b.side AND a.fi = b.fi AND a.fj = b.fj WHERE a.fi = l.fi AND a.fj = l.fj) AS separates FROM l""")
def separators(spark, sf):
    fg, _, _ = net(spark, sf, "net8")
    return spark.createDataFrame([(a, b, is_separator(fg, a, b)) for a, b in fg.topology.links], "fi int, fj int, separates boolean")


@query("design_merges_cycles", "SELECT 1::BIGINT AS fragments, 0::BIGINT AS links")
def design_merges_cycles(spark, sf):
    """Customers by nation touch almost every other nation: nothing is left but one fragment."""
    homes = load(spark, sf, "customer").select(F.col("c_custkey").alias("node"), F.col("c_nationkey").alias("home"))
    fg = design_from_column(graphs.nation_network().df(spark, sf).drop("frag"), homes)
    return spark.createDataFrame([(len(fg.topology.fragments), len(fg.topology.links))], "fragments long, links long")


WIDE = graphs.order_network(None, 8, 1, graphs.TREE8, 8)
_LARGE = f"SELECT fi, fj FROM ({borders_of(WIDE)}) b GROUP BY fi, fj HAVING count(*) > 7"


@query("capped_borders", f"""WITH RECURSIVE l AS ({_LARGE}), n AS (SELECT fi AS x, fj AS y FROM l UNION SELECT fj, fi FROM l), f AS (SELECT DISTINCT frag FROM ({WIDE.text()}) v),
r(a, b) AS (SELECT frag, frag FROM f UNION SELECT a, y FROM r JOIN n ON x = b), m AS (SELECT a AS frag, min(b) AS into FROM r GROUP BY a),
h AS (SELECT DISTINCT m.into AS frag, node FROM (SELECT frag, src AS node FROM ({WIDE.text()}) x UNION SELECT frag, dst FROM ({WIDE.text()}) y) x JOIN m ON m.frag = x.frag) SELECT a.frag::INTEGER AS fi, b.frag::INTEGER AS fj, count(*) AS nodes FROM h a JOIN h b ON a.node = b.node AND a.frag < b.frag GROUP BY 1, 2""")
def capped_borders(spark, sf):
    """Borders that are left once fragments with more than seven nodes in common are one."""
    return fragmentation_graph(cap_border(fragmented(WIDE.df(spark, sf)), 7).border)


# --- complementary information -------------------------------------------------------------------------------
_IDENT = "SELECT fi, fj, node AS src, node AS dst{0} FROM d"


@query("complement_connection", closure_of(NET8, f"src IN (SELECT node FROM ({borders_of(NET8)}) q)", f", d AS ({borders_of(NET8)}) SELECT a.fi, a.fj, c.src, c.dst FROM c JOIN d a ON a.node = c.src JOIN d b ON b.node = c.dst AND a.fi = b.fi AND a.fj = b.fj WHERE c.src <> c.dst UNION ALL " + _IDENT.format("")))
def complement_connection(spark, sf):
    return complement(net(spark, sf, "net8")[0], BOOLEAN)


_COST8 = costs_of(NET8, f"src IN (SELECT node FROM ({borders_of(NET8)}) q)", f", d AS ({borders_of(NET8)}) SELECT a.fi, a.fj, b0.src, b0.dst, b0.val FROM b b0 JOIN d a ON a.node = b0.src JOIN d z ON z.node = b0.dst AND a.fi = z.fi AND a.fj = z.fj WHERE b0.src <> b0.dst UNION ALL " + _IDENT.format(", 0::BIGINT AS val"))


@query("complement_cost", _COST8)
def complement_cost(spark, sf):
    return complement(net(spark, sf, "net8")[0], MINCOST)


@query("complement_by_definition", _COST8)
def complement_by_definition(spark, sf):
    return complement_bruteforce(net(spark, sf, "net8")[0], MINCOST)


@query("complement_sizes", f"SELECT p.fi, p.fj, p.pairs, a.n + b.n AS arcs FROM (SELECT fi, fj, count(*) AS pairs FROM ({ORACLES['complement_connection']}) c GROUP BY fi, fj) p JOIN (SELECT frag, count(*) AS n FROM ({NET8.text()}) v GROUP BY frag) a ON a.frag = p.fi JOIN (SELECT frag, count(*) AS n FROM ({NET8.text()}) w GROUP BY frag) b ON b.frag = p.fj")
def complement_sizes(spark, sf):
    return complement_size(net(spark, sf, "net8")[0])


_EXC = f"""WITH RECURSIVE v AS ({PARTS.text()}), h AS (SELECT frag, src AS node FROM v UNION SELECT frag, dst FROM v), d AS ({borders_of(PARTS)}), bn AS (SELECT fi AS frag, node FROM d UNION SELECT fj, node FROM d),
g AS (SELECT DISTINCT frag FROM v), e AS (SELECT g.frag, v.src, v.dst, sum(w)::BIGINT AS w FROM g JOIN v ON v.frag <> g.frag GROUP BY g.frag, v.src, v.dst),
f(frag, src, dst, val, hops) AS (SELECT e.frag, e.src, e.dst, w::DECIMAL(38,0), 1 FROM e JOIN bn ON bn.frag = e.frag AND bn.node = e.src
UNION ALL SELECT f.frag, f.src, e.dst, sum(f.val::HUGEINT * e.w)::DECIMAL(38,0), hops + 1 FROM f JOIN e ON f.frag = e.frag AND f.dst = e.src WHERE NOT EXISTS (SELECT 1 FROM h WHERE h.frag = f.frag AND h.node = f.dst) GROUP BY f.frag, f.src, e.dst, hops)
SELECT f.frag, f.src, f.dst, sum(f.val::HUGEINT)::DECIMAL(38,0) AS val FROM f JOIN bn ON bn.frag = f.frag AND bn.node = f.dst GROUP BY f.frag, f.src, f.dst"""


_MORE = graphs.View(f"SELECT frag, src, dst, w FROM ({PARTS.text()}) base UNION ALL SELECT 2, max(src), min(dst), 2 FROM ({PARTS.text()}) m WHERE frag = 2", ())
_EXC_ADDED = _EXC.replace(PARTS.text(), _MORE.text())


@query("excursions_bom", _EXC)
def excursions_bom(spark, sf):
    return excursions(fragmented(PARTS.df(spark, sf))).select("frag", "src", "dst", "val")


# --- queries over fragments ----------------------------------------------------------------------------------
def _ds_connection(name: str, **how):
    def run(spark, sf):
        fg, a, b = net(spark, sf, name)
        return ds_connection(fg, a, b, **how)

    view, s, t = NETWORKS[name]
    return run, closure_of(view, f"src IN {inlist(s)}", f"SELECT src, dst FROM c WHERE dst IN {inlist(t)} AND src <> dst")


for _q, _n, _how in (("ds_connection_3", "net3b", {}), ("ds_connection_5", "net5b", {}), ("ds_connection_8", "net8", {}), ("ds_connection_5_loop", "net5b", {"engine": "loop"}), ("ds_connection_interleaved", "net5b", {"style": "interleaved"})):
    _run, _sql = _ds_connection(_n, **_how)
    query(_q, _sql)(_run)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two starts and two ends, five fragments: the connection query on the smallest tables."""
    return ds_connection(*net(spark, sf_dir, "net5"))


@query("ds_connection_central", ORACLES["ds_connection_8"])
def ds_connection_central(spark, sf):
    fg, a, b = net(spark, sf, "net8")
    return ds_central(fg, a, b)


@query("unfragmented_connection", ORACLES["ds_connection_8"])
def unfragmented_connection(spark, sf):
    _, s, t = NETWORKS["net8"]
    return cl.connection(NET8.df(spark, sf).drop("frag"), cl.in_nodes(spark, s), cl.in_nodes(spark, t))


@query("ds_same_fragment", closure_of(NET5, "src IN (0, 5)", "SELECT src, dst FROM c WHERE dst % 5 = 0 AND dst >= 1400 AND src <> dst"))
def ds_same_fragment(spark, sf):
    fg, a, _ = net(spark, sf, "net5b")
    return ds_connection(fg, a, fg.nodes().where("node % 5 = 0 and node >= 1400").select("node").distinct())


@query("ds_border_endpoints", closure_of(NET5, "src IN (1, 6)", "SELECT src, dst FROM c WHERE dst IN (2, 7, 13, 1489) AND src <> dst"))
def ds_border_endpoints(spark, sf):
    fg, _, _ = net(spark, sf, "net5b")
    return ds_connection(fg, cl.in_nodes(spark, (1, 6)), cl.in_nodes(spark, (2, 7, 13, 1489)))


@query("ds_batch_pairs", costs_of(NET5, "src IN (0, 5, 10)", "SELECT src, dst, val FROM b JOIN (VALUES (0, 1489), (5, 1499), (10, 23), (10, 1489)) p(s, d) ON src = s AND dst = d"))
def ds_batch_pairs(spark, sf):
    fg, _, _ = net(spark, sf, "net5b")
    return ds_batch(fg, spark.createDataFrame([(0, 1489), (5, 1499), (10, 23), (10, 1489)], "src long, dst long"), MINCOST)


@query("ds_min_cost_8", costs_of(NET8, f"src IN {inlist(S8)}", f"SELECT src, dst, val FROM b WHERE dst IN {inlist(T8)}"))
def ds_min_cost_8(spark, sf):
    fg, a, b = net(spark, sf, "net8")
    return ds_min_cost(fg, a, b)


@query("ds_min_cost_8_loop", ORACLES["ds_min_cost_8"])
def ds_min_cost_8_loop(spark, sf):
    fg, a, b = net(spark, sf, "net8")
    return ds_min_cost(fg, a, b, engine="loop")


def _region_ends(spark, sf):
    """Two customers of the first and two of the last region: smallest keys beyond the borders."""
    c = load(spark, sf, "customer").join(load(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    placed = rel.rank(c.select(F.col("c_custkey").alias("node"), F.col("n_regionkey").alias("home")), ["home"], ["node"])
    return placed.where("home = 0 and rank in (20, 21)").select("node"), placed.where("home = 4 and rank in (20, 21)").select("node")


_PLACE = "(SELECT c_custkey AS node, n_regionkey AS home, row_number() OVER (PARTITION BY n_regionkey ORDER BY c_custkey) AS nth FROM customer JOIN nation ON n_nationkey = c_nationkey)"


def _region_sql(view: graphs.View) -> str:
    pick = lambda h: f"(SELECT node FROM {_PLACE} p WHERE home = {h} AND nth IN (20, 21))"
    return costs_of(view, f"src IN {pick(0)}", f"SELECT src, dst, val FROM b WHERE dst IN {pick(4)}")


@query("ds_min_cost_region", _region_sql(REGION))
def ds_min_cost_region(spark, sf):
    return ds_min_cost(fragmented(REGION.df(spark, sf)), *_region_ends(spark, sf))


@query("ds_cyclic_border_scope", _region_sql(RING))
def ds_cyclic_border_scope(spark, sf):
    return ds_min_cost(fragmented(RING.df(spark, sf), "fragment_border"), *_region_ends(spark, sf))


@query("ds_cyclic_same_ds")
def ds_cyclic_same_ds(spark, sf):
    """The narrower scope on a ring: never below the exact cost."""
    return ds_min_cost(fragmented(RING.df(spark, sf), "same_ds"), *_region_ends(spark, sf))


_LOW = "(SELECT max(p_partkey) - 4 FROM part)"


@query("ds_bom_chain", amounts_of(PARTS, f"src >= {_LOW}", "SELECT src, dst, val FROM t WHERE dst < 40"))
def ds_bom_chain(spark, sf):
    top = load(spark, sf, "part").agg(F.max("p_partkey")).first()[0]
    return ds_bill_of_material(fragmented(PARTS.df(spark, sf)), spark.range(top - 4, top + 1).select(F.col("id").alias("node")), spark.range(0, 40).select(F.col("id").alias("node")))


@query("ds_reachable", closure_of(NET8, "src = 0", "SELECT src, dst FROM c WHERE src <> dst"))
def ds_reachable_(spark, sf):
    return ds_reachable(net(spark, sf, "net8")[0], cl.in_nodes(spark, [0]))


@query("ds_reachable_cost", costs_of(NET8, "src = 0"))
def ds_reachable_cost(spark, sf):
    return ds_reachable(net(spark, sf, "net8")[0], cl.in_nodes(spark, [0]), MINCOST)


@query("local_between_borders", costs_of(NET5, "src IN (SELECT node FROM (" + borders_of(NET5) + ") q WHERE fi = 2 AND fj = 3)", f", d AS ({borders_of(NET5)}) SELECT src, dst, val FROM b WHERE dst IN (SELECT node FROM d WHERE fi = 3 AND fj = 4) AND src <> dst"))
def local_between_borders(spark, sf):
    """A middle fragment's answer between its borders equals the whole graph's, as its complement stands for the rest."""
    fg, _, _ = net(spark, sf, "net5b")
    side = lambda a, b: fg.border.where((F.col("fi") == a) & (F.col("fj") == b)).select("node")
    return local_between(fg, 3, side(2, 3), side(3, 4), MINCOST)


@query("first_hit_amounts", f"""WITH RECURSIVE d AS ({borders_of(PARTS)}), e AS (SELECT src, dst, sum(w)::BIGINT AS w FROM ({PARTS.text()}) v GROUP BY src, dst), x AS (SELECT node FROM d WHERE fi = 2 AND fj = 3),
f(src, dst, val, hops) AS (SELECT src, dst, w::DECIMAL(38,0), 1 FROM e WHERE src IN (SELECT node FROM d WHERE fi = 3 AND fj = 4)
UNION ALL SELECT f.src, e.dst, sum(f.val::HUGEINT * e.w)::DECIMAL(38,0), hops + 1 FROM f JOIN e ON f.dst = e.src WHERE f.dst NOT IN (SELECT node FROM x) GROUP BY f.src, e.dst, hops)
SELECT src, dst, sum(val::HUGEINT)::DECIMAL(38,0) AS val FROM f WHERE dst IN (SELECT node FROM x) GROUP BY src, dst""")
def first_hit_amounts(spark, sf):
    fg = fragmented(PARTS.df(spark, sf))
    side = fg.border.where("fi = 3 and fj = 4").select("node")
    return first_hit(fg, 3, side, fg.border.where("fi = 2 and fj = 3").select("node"))


@query("ds_min_cost_paths", costs_of(NET5, "src IN (0, 5)", "SELECT src, dst, val, TRUE AS adds_up FROM b WHERE dst IN (1489, 1499)"))
def ds_min_cost_paths(spark, sf):
    """Witness paths over fragments, with complementary hops unfolded; checked arc by arc."""
    fg, a, b = net(spark, sf, "net5b")
    e = fg.edges.groupBy("src", "dst").agg(F.min("w").alias("w"))
    return adds_up(ds_paths(fg, a, b), e)


def adds_up(found: DataFrame, e: DataFrame) -> DataFrame:
    """(src, dst, val, adds_up): do a path's arcs exist and cost what it says?"""
    hops = found.select("src", "dst", "val", F.size("path").alias("n"), F.posexplode(F.arrays_zip(F.slice("path", F.lit(1), F.size("path") - 1).alias("a"), F.slice("path", F.lit(2), F.size("path") - 1).alias("b"))).alias("i", "h"))
    priced = hops.join(e.select(F.col("src").alias("_a"), F.col("dst").alias("_b"), "w"), (F.col("h.a") == F.col("_a")) & (F.col("h.b") == F.col("_b")))
    return priced.groupBy("src", "dst", "val", "n").agg(F.sum("w").alias("s"), F.count("*").alias("c")).select("src", "dst", "val", ((F.col("s") == F.col("val")) & (F.col("c") == F.col("n") - 1)).alias("adds_up"))


@query("locality_of_chain", "SELECT 0::BIGINT AS missed")
def locality_of_chain(spark, sf):
    return check_locality(net(spark, sf, "net5b")[0], MINCOST).agg(F.count("*").alias("missed"))


@query("locality_of_ring")
def locality_of_ring(spark, sf):
    return check_locality(fragmented(RING.df(spark, sf)), MINCOST).agg(F.count("*").alias("missed"))


@query("insert_amounts", _EXC_ADDED)
def insert_amounts(spark, sf):
    """Excursions after an arc within the middle range of parts, by products of what leads to it and from it."""
    m = MaintainedSums(fragmented(PARTS.df(spark, sf)))
    low = PARTS.df(spark, sf).where("frag = 2").agg(F.min("dst").alias("d"), F.max("src").alias("s")).first()
    m.insert(2, low.s, low.d, 2)
    return m.excursions.select("frag", "src", "dst", "val")


@query("accuracy_ds_against_whole", "SELECT 0::BIGINT AS extra, 0::BIGINT AS missing")
def accuracy_ds_against_whole(spark, sf):
    fg, a, b = net(spark, sf, "net8")
    return measures.equality(ds_min_cost(fg, a, b), cl.min_cost(NET8.df(spark, sf).drop("frag"), a, b))


# --- updates -------------------------------------------------------------------------------------------------
def _edited(view: graphs.View, drop: tuple = (), add: tuple = ()) -> graphs.View:
    gone = " AND ".join(f"NOT (src = {a} AND dst = {b})" for a, b in drop) or "TRUE"
    more = "".join(f" UNION ALL SELECT {f}, {a}, {b}, {w}" for f, a, b, w in add)
    return graphs.View(f"SELECT frag, src, dst, w FROM ({view.sql}) base WHERE {gone}{more}", view.tables)


ADDED = ((1, 40, 45, 1), (3, 12, 107, 1), (2, 31, 26, 2))
WITH_ADDED = _edited(NET5, add=ADDED)


def _comp_sql(view: graphs.View, cost: bool) -> str:
    d = borders_of(view)
    tail = "SELECT a.fi, a.fj, x.src, x.dst{0} FROM {1} x JOIN d a ON a.node = x.src JOIN d z ON z.node = x.dst AND a.fi = z.fi AND a.fj = z.fj WHERE x.src <> x.dst UNION ALL "
    if cost:
        return costs_of(view, f"src IN (SELECT node FROM ({d}) q)", f", d AS ({d}) " + tail.format(", x.val", "b") + _IDENT.format(", 0::BIGINT AS val"))
    return closure_of(view, f"src IN (SELECT node FROM ({d}) q)", f", d AS ({d}) " + tail.format("", "c") + _IDENT.format(""))


def _inserted(spark, sf, algebra):
    m = Maintained(net(spark, sf, "net5b")[0], algebra)
    for _, a, b, w in ADDED:
        m.insert(a, b, w)
    return m


@query("insert_connection", _comp_sql(WITH_ADDED, False))
def insert_connection(spark, sf):
    return _inserted(spark, sf, BOOLEAN).comp


@query("insert_cost", _comp_sql(WITH_ADDED, True))
def insert_cost(spark, sf):
    return _inserted(spark, sf, MINCOST).comp


def _two_arcs(spark, sf):
    """The first and last arc of the third fragment, which a deletion takes."""
    e = NET5.df(spark, sf).where("frag = 3")
    a, b = e.orderBy("src", "dst").first(), e.orderBy(F.desc("src"), F.desc("dst")).first()
    return [(a.src, a.dst), (b.src, b.dst)]


_PICK = f"(SELECT src, dst FROM ({NET5.text()}) p WHERE frag = 3 ORDER BY src {{0}}, dst {{0}} LIMIT 1)"
_CUT_TEXT = graphs.View(f"SELECT frag, src, dst, w FROM ({NET5.text()}) base WHERE NOT EXISTS (SELECT 1 FROM {_PICK.format('ASC')} f WHERE f.src = base.src AND f.dst = base.dst) AND NOT EXISTS (SELECT 1 FROM {_PICK.format('DESC')} l WHERE l.src = base.src AND l.dst = base.dst)", ())


def _deleted(spark, sf, algebra):
    m = Maintained(net(spark, sf, "net5b")[0], algebra)
    for a, b in _two_arcs(spark, sf):
        m.delete(a, b)
    return m


@query("delete_connection", _comp_sql(_CUT_TEXT, False))
def delete_connection(spark, sf):
    return _deleted(spark, sf, BOOLEAN).comp


@query("delete_cost", _comp_sql(_CUT_TEXT, True))
def delete_cost(spark, sf):
    return _deleted(spark, sf, MINCOST).comp


@query("update_side_effects")
def update_side_effects(spark, sf):
    return spark.createDataFrame([side_effects(_inserted(spark, sf, MINCOST).log)])


def _feed(spark, sf):
    return as_updates(load(spark, sf, "events"))


_FEED = "SELECT event_id AS seq, ts, CASE WHEN event_type IN ('signup', 'purchase') THEN 'insert' WHEN event_type = 'error' THEN 'delete' ELSE 'query' END AS op, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst, CAST(1 + floor(value) AS BIGINT) AS w FROM events"
_LAST = f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY src, dst ORDER BY seq DESC) AS r FROM ({_FEED}) u WHERE op <> 'query') z WHERE r = 1"


@query("update_stream_final", f"WITH l AS ({_LAST}), base AS ({NET5.text()}) SELECT b.frag, b.src, b.dst, b.w FROM base b WHERE NOT EXISTS (SELECT 1 FROM l WHERE l.src = b.src AND l.dst = b.dst) UNION ALL SELECT least(src % 5 + 1, dst % 5 + 1)::INTEGER, src, dst, w FROM l WHERE op = 'insert'")
def update_stream_final(spark, sf):
    return apply_updates(NET5.df(spark, sf), _feed(spark, sf), lambda c: C.home(c, 5))


_AFTER = graphs.View(ORACLES["update_stream_final"].replace("WITH l AS", "WITH l AS MATERIALIZED"), ())
_OWN = f"SELECT fi AS frag, node FROM ({borders_of(_AFTER)}) p UNION SELECT fj, node FROM ({borders_of(_AFTER)}) q"


@query("update_batch_complement", f"WITH RECURSIVE e AS ({arcs_of(_AFTER)}), o AS MATERIALIZED ({_OWN}), c(src, dst) AS (SELECT src, dst FROM e WHERE src IN (SELECT node FROM o) AND src <> dst UNION SELECT c.src, e.dst FROM c JOIN e ON c.dst = e.src WHERE c.src <> e.dst) SELECT a.frag AS fi, a.frag AS fj, c.src, c.dst FROM c JOIN o a ON a.node = c.src JOIN o b ON b.node = c.dst AND a.frag = b.frag UNION ALL SELECT frag, frag, node, node FROM o")
def update_batch_complement(spark, sf):
    """Complement after all updates, from changed fragments only. They close cycles of fragments, so it tells whole borders."""
    fg, _, _ = net(spark, sf, "net5b")
    out, _ = apply_batch(fg, _feed(spark, sf), lambda c: C.home(c, 5), BOOLEAN)
    return out.complement(BOOLEAN)


_HELD = f"SELECT frag, src AS node FROM ({NET5.text()}) x UNION SELECT frag, dst FROM ({NET5.text()}) y"


@query("insert_classify", f"WITH h AS ({_HELD}), i AS (SELECT seq, src, dst FROM ({_FEED}) u WHERE op = 'insert'), p AS (SELECT seq, max(CASE WHEN a.frag = b.frag THEN 2 WHEN abs(a.frag - b.frag) = 1 THEN 1 ELSE 0 END) AS k, least(count(DISTINCT a.frag), count(DISTINCT b.frag)) AS m FROM i JOIN h a ON a.node = i.src JOIN h b ON b.node = i.dst GROUP BY seq) SELECT seq, src, dst, CASE WHEN k IS NULL THEN 'new_node' WHEN k = 2 THEN 'localized' WHEN k = 1 AND m > 1 THEN 'redesign_required' WHEN k = 1 THEN 'adjacent' ELSE 'nonadjacent_cycle' END AS kind FROM i LEFT JOIN p USING (seq)")
def insert_classify(spark, sf):
    return classify_batch(net(spark, sf, "net5b")[0], _feed(spark, sf))


# --- surrounding operators -----------------------------------------------------------------------------------
@query("reach_rollup", f"WITH RECURSIVE e AS ({arcs_of(NET8)}), c(src, dst) AS (SELECT src, dst FROM e WHERE src IN {inlist(S8)} UNION SELECT c.src, e.dst FROM c JOIN e ON c.dst = e.src) SELECT src, (dst % 8 + 1)::INTEGER AS home, count(*) AS n, grouping(src, dst % 8 + 1)::BIGINT AS level FROM c WHERE src <> dst GROUP BY ROLLUP (src, dst % 8 + 1)")
def reach_rollup(spark, sf):
    pairs = cl.connection(NET8.df(spark, sf).drop("frag"), cl.in_nodes(spark, S8)).withColumn("home", C.home("dst", 8))
    return rel.rollup(pairs, ["src", "home"], n=F.count("*"), level=F.grouping_id())


@query("reach_grouping_sets", f"WITH v AS ({NET8.text()}) SELECT frag, w, count(*) AS n FROM v GROUP BY GROUPING SETS ((frag), (w), ())")
def reach_grouping_sets(spark, sf):
    return rel.grouping_sets(NET8.df(spark, sf), [["frag"], ["w"], []], n=F.count("*"))


@query("reach_pivot", f"WITH v AS ({NET5.text()}) SELECT (src % 5 + 1)::INTEGER AS home, " + ", ".join(f"nullif(count(*) FILTER (dst % 5 + 1 = {k}), 0) AS \"{k}\"" for k in range(1, 6)) + " FROM v GROUP BY src % 5 + 1")
def reach_pivot(spark, sf):
    e = NET5.df(spark, sf).select(C.home("src", 5).alias("home"), C.home("dst", 5).alias("to"))
    return rel.pivot(e, "home", "to", [1, 2, 3, 4, 5], F.count(F.lit(1)))


@query("topk_targets", f"WITH x AS ({costs_of(NET5, 'src IN (0, 5)')}) SELECT src, dst, val FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY val, dst) AS r FROM x) y WHERE r <= 5")
def topk_targets(spark, sf):
    costs = cl.min_cost(NET5.df(spark, sf).drop("frag"), cl.in_nodes(spark, (0, 5)))
    return rel.top_k(costs, ["val", "dst"], 5, ["src"])


@query("asof_updates", f"WITH u AS ({_FEED}) SELECT q.seq, q.src, q.dst, l.w FROM u q ASOF LEFT JOIN (SELECT src, dst, ts, arg_max(w, seq) AS w FROM u WHERE op = 'insert' GROUP BY src, dst, ts) l ON q.src = l.src AND q.dst = l.dst AND q.ts >= l.ts WHERE q.op = 'query'")
def asof_updates(spark, sf):
    u = _feed(spark, sf)
    q, i = u.where("op = 'query'").select("seq", "src", "dst", "ts"), u.where("op = 'insert'").groupBy("src", "dst", "ts").agg(F.max_by("w", "seq").alias("w"))
    return rel.as_of(q, i, ["src", "dst"], "ts", "w").drop("ts")


@query("session_updates", f"WITH u AS ({_FEED}), g AS (SELECT src, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY src ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS s FROM u), k AS (SELECT src, ts, sum(s) OVER (PARTITION BY src ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT src, min(ts) AS \"start\", count(*) AS n FROM k GROUP BY src, k")
def session_updates(spark, sf):
    return counts(_feed(spark, sf), "session", gap="6 hours", keys=("src",)).select("src", "start", "n")


@query("daily_updates", f"SELECT date_trunc('day', ts)::TIMESTAMP AS \"start\", op, count(*) AS n FROM ({_FEED}) u GROUP BY 1, 2")
def daily_updates(spark, sf):
    return counts(_feed(spark, sf)).select("start", "op", "n")


@query("range_fragments", f"WITH v AS (SELECT DISTINCT frag, src FROM ({PARTS.text()}) p), m AS (SELECT 1 + max(p_partkey) AS m FROM part) SELECT src, r.range AS key_range FROM v JOIN (SELECT unnest(range(0, 5)) AS range) r ON TRUE CROSS JOIN m WHERE src >= ceil(r.range * m / 5.0) AND src < ceil((r.range + 1) * m / 5.0) GROUP BY 1, 2")
def range_fragments(spark, sf):
    m = 1 + load(spark, sf, "part").agg(F.max("p_partkey")).first()[0]
    bounds = spark.createDataFrame([(k, -(-k * m // 5), -(-(k + 1) * m // 5)) for k in range(5)], "key_range long, low long, high long")
    return rel.range_join(PARTS.df(spark, sf).select("src").distinct(), bounds, "src", "low", "high", max(1, m // 20)).select("src", "key_range")


@query("interval_overlaps", "SELECT a.l_orderkey AS x, b.l_orderkey AS y, count(*) AS n FROM (SELECT l_orderkey, l_partkey, epoch(l_shipdate)::BIGINT // 86400 AS s, epoch(l_shipdate)::BIGINT // 86400 + 30 AS e FROM lineitem WHERE l_linenumber = 1) a JOIN (SELECT l_orderkey, l_partkey, epoch(l_shipdate)::BIGINT // 86400 AS s, epoch(l_shipdate)::BIGINT // 86400 + 30 AS e FROM lineitem WHERE l_linenumber = 1) b ON a.l_partkey = b.l_partkey AND a.l_orderkey < b.l_orderkey AND a.s < b.e AND b.s < a.e GROUP BY 1, 2")
def interval_overlaps(spark, sf):
    """Orders of one part whose months after shipping overlap."""
    day = F.floor(F.unix_seconds(F.col("l_shipdate").cast("timestamp")) / 86400)
    a = load(spark, sf, "lineitem").where("l_linenumber = 1").select("l_orderkey", "l_partkey", day.alias("start"), (day + 30).alias("end"))
    b = a.select(F.col("l_orderkey").alias("y"), F.col("l_partkey").alias("l_partkey"), F.col("start").alias("start2"), F.col("end").alias("end2"))
    return rel.interval_join(a.withColumnRenamed("l_orderkey", "x"), b, ["l_partkey"], 30).where("x < y").groupBy("x", "y").agg(F.count("*").alias("n"))


@query("set_ops_borders", f"WITH v AS ({NET5.text()}), h AS (SELECT frag, src AS node FROM v UNION SELECT frag, dst FROM v) (SELECT 'shared' AS kind, node FROM ((SELECT node FROM h WHERE frag = 1) INTERSECT (SELECT node FROM h WHERE frag = 2)) a) UNION ALL (SELECT 'either', node FROM ((SELECT node FROM h WHERE frag = 1 EXCEPT SELECT node FROM h WHERE frag = 2) UNION (SELECT node FROM h WHERE frag = 2 EXCEPT SELECT node FROM h WHERE frag = 1)) b)")
def set_ops_borders(spark, sf):
    fg, _, _ = net(spark, sf, "net5b")
    one, two = (fg.nodes().where(F.col("frag") == f).select("node") for f in (1, 2))
    return rel.intersect(one, two).select(F.lit("shared").alias("kind"), "node").unionByName(rel.symmetric_difference(one, two).select(F.lit("either").alias("kind"), "node"))


@query("doc_components", "WITH RECURSIVE l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) x WHERE length(line) >= 40), p AS (SELECT DISTINCT a.doc_id AS a, b.doc_id AS b FROM l a JOIN l b ON a.line = b.line AND a.doc_id <> b.doc_id), c(a, b) AS (SELECT a, b FROM p UNION SELECT c.a, p.b FROM c JOIN p ON c.b = p.a) SELECT a AS doc_id, least(a, min(b)) AS component FROM c GROUP BY a")
def doc_components(spark, sf):
    """Documents connected by shared long lines, over the two-sided graph of documents and lines: no pairs are made."""
    l = C.lines(load(spark, sf, "documents", ["doc_id", "text"]), "text", 40).select("doc_id", "line").distinct()  # noqa: E741
    many = l.groupBy("line").agg(F.min("doc_id").alias("head"), F.count("*").alias("n")).where("n > 1")
    arcs = l.join(many, "line").where("doc_id <> head").select(F.col("doc_id").alias("src"), F.col("head").alias("dst")).distinct()
    return cl.components(arcs).select(F.col("node").alias("doc_id"), "component")


@query("pages_bipartite", "SELECT page_id, href, count(*) AS n FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages) x GROUP BY page_id, href")
def pages_bipartite(spark, sf):
    return C.links(load(spark, sf, "pages", ["page_id", "html"]), "html").groupBy("page_id", "href").agg(F.count("*").alias("n"))


@query("knn_label_graph", "WITH d AS (SELECT a.vec_id AS src, b.vec_id AS dst, list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS s FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id), r AS (SELECT *, row_number() OVER (PARTITION BY src ORDER BY round(s, 9) DESC, dst) AS k FROM d) SELECT src, dst, greatest(1, 1 + floor(1000 * (1 - round(s, 9))))::BIGINT AS w FROM r WHERE k <= 5")
def knn_label_graph(spark, sf):
    """The five nearest within a label; labels bound the pairs, and the question is all of them."""
    d = rel.nearest(load(spark, sf, "embeddings"), 5, "vec_id", "embedding", "label")
    return d.select("src", "dst", F.greatest(F.lit(1).cast("long"), (1 + F.floor(1000 * (1 - F.col("s")))).cast("long")).alias("w"))


@query("sql_surface", f"SELECT frag, src, dst FROM ({' UNION ALL '.join('SELECT ' + str(f) + '::INTEGER AS frag, src, dst FROM (' + closure_of(graphs.View('SELECT src, dst, w FROM (' + NET5.sql + ') f WHERE frag = ' + str(f), NET5.tables)) + ')' for f in range(1, 6))}) z")
def sql_surface(spark, sf):
    """Every fragment closed by the table function, one task each."""
    fg, _, _ = net(spark, sf, "net5b")
    rel.register_sql(spark, fg)
    return spark.sql("SELECT * FROM local_closure(TABLE(SELECT frag, src, dst FROM frag_edges) PARTITION BY frag)")


@query("encoded_nodes", "WITH n AS (SELECT DISTINCT lang AS name FROM documents UNION SELECT DISTINCT source FROM documents), k AS (SELECT name, row_number() OVER (ORDER BY name) - 1 AS node FROM n) SELECT a.node AS src, b.node AS dst, count(*) AS n FROM documents d JOIN k a ON a.name = d.lang JOIN k b ON b.name = d.source GROUP BY 1, 2")
def encoded_nodes(spark, sf):
    e, _ = encode_nodes(load(spark, sf, "documents").select(F.col("lang").alias("src"), F.col("source").alias("dst")))
    return e.groupBy("src", "dst").agg(F.count("*").alias("n"))


@query("edge_quality", f"WITH v AS ({NET8.text()}) SELECT count(*) AS n_rows, count(*) FILTER (src IS NULL OR dst IS NULL) AS null_ends, count(*) FILTER (w < 1) AS bad_weights, count(*) FILTER (src = dst) AS loops FROM v")
def edge_quality(spark, sf):
    return quality(NET8.df(spark, sf))


@query("parallel_arcs_summed", "SELECT l_orderkey % 50 AS src, l_partkey % 50 AS dst, sum(l_quantity)::BIGINT AS w FROM lineitem GROUP BY 1, 2")
def parallel_arcs_summed(spark, sf):
    e = load(spark, sf, "lineitem").select((F.col("l_orderkey") % 50).alias("src"), (F.col("l_partkey") % 50).alias("dst"), F.col("l_quantity").cast("long").alias("w"))
    return merge_parallel(e, "sum")


@query("connection_averages", f"WITH v AS ({NET8.text()}), n AS (SELECT frag, src AS node FROM v UNION SELECT frag, dst FROM v) SELECT frag, arcs, nodes, arcs / nodes::DOUBLE AS average FROM (SELECT frag, count(*) AS arcs FROM v GROUP BY frag) a JOIN (SELECT frag, count(*) AS nodes FROM n GROUP BY frag) b USING (frag)")
def connection_averages(spark, sf):
    return measures.connection_average(NET8.df(spark, sf), "frag")


@query("engine_choice", f"{_STATS8} SELECT r.frag, CASE WHEN arcs / nodes::DOUBLE >= 2 OR diameter <= 16 THEN 'seminaive' ELSE 'smart_delta' END AS engine FROM r JOIN c USING (frag) LEFT JOIN d USING (frag)")
def engine_choice(spark, sf):
    rows = fragment_stats(net(spark, sf, "net8")[0], seeds=None).collect()
    return spark.createDataFrame([(r.frag, choose_engine(r.arcs, r.nodes, r.average, r.diameter)) for r in rows], "frag int, engine string")


@query("border_nodes", f"WITH d AS ({borders_of(NET8)}) SELECT fi AS frag, node FROM d UNION SELECT fj, node FROM d")
def border_nodes_(spark, sf):
    return border_nodes(net(spark, sf, "net8")[0])


@query("ds_bom_hierarchy", "SELECT n_regionkey::BIGINT AS src, l_partkey AS part, sum(l_quantity)::DECIMAL(38,0) AS val FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey WHERE l_partkey < 20 AND n_regionkey = 2 GROUP BY 1, 2")
def ds_bom_hierarchy(spark, sf):
    """Amounts over the hierarchy in 26 fragments: region to nation, then one for each nation."""
    fg = fragmented(TRADE.df(spark, sf))
    leaves = fg.edges.where(F.col("dst") >= _L4).where((F.col("dst") - _L4) % 10**9 < 20).select(F.col("dst").alias("node")).distinct()
    got = ds_bill_of_material(fg, cl.in_nodes(spark, [2]), leaves)
    return got.groupBy("src", ((F.col("dst") - _L4) % 10**9).alias("part")).agg(F.sum("val").cast("decimal(38,0)").alias("val"))


from . import workloads  # noqa: E402, F401  (registers more)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(ORACLES)

