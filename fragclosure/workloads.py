"""More registered queries: experiments on fragments and engines, and operators around the closures."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .catalog import _FEED, NET5, NET8, PARTS, R50_2, S8, TRADE, _feed, arcs_of, borders_of, closure_of, costs_of, inlist, net, query
from .catalog import NETWORKS, ORACLES, RING, _L1, _comp_sql, _edited, _region_ends, _region_sql, knn_label_graph
from .functions import columns as C
from .functions.algebra import BOOLEAN, MINCOST, Algebra, check_algebra
from .operators import closure as cl
from .operators import relational as rel
from .operators.complement import border_nodes, by_fragment, labelled
from .operators.ds import ds_connection, ds_min_cost, locate, plan_routes
from .operators.fragmentation import fragment_binary, fragment_stats, fragmented
from .operators.local import count_pairs, local
from .operators.updates import Maintained
from .plans.chooser import chosen_engines
from .sources import graphs
from .sources.tables import load, to_directed
from .store import stored
from .streaming.maintenance import route_queries


# --- engines inside fragments --------------------------------------------------------------------------------
@query("ds_connection_chosen", ORACLES["ds_connection_8"])
def ds_connection_chosen(spark, sf):
    """Each fragment closed by the engine that its connection average and diameter ask for."""
    fg, a, b = net(spark, sf, "net8")
    return ds_connection(fg, a, b, engine=chosen_engines(fragment_stats(fg, seeds=None).collect()))


for _e in ("naive", "smart_delta", "stored"):
    query(f"ds_connection_by_{_e}", ORACLES["ds_connection_5"])(lambda spark, sf, e=_e: ds_connection(*net(spark, sf, "net5b"), engine=e))


@query("ds_connection_binary", closure_of(NET5, "src IN (0, 5)", "SELECT src, dst FROM c WHERE dst IN (1489, 1499)"))
def ds_connection_binary(spark, sf):
    """Two fragments made by a condition: the first two homes against the rest."""
    e = NET5.df(spark, sf)
    fg = fragment_binary(e, F.col("frag") <= 2)
    return ds_connection(fg, cl.in_nodes(spark, (0, 5)), cl.in_nodes(spark, (1489, 1499)))


@query("ds_connection_25", closure_of(NETWORKS["net25"][0], "src IN (0, 25)", "SELECT src, dst FROM c WHERE dst IN (1474, 1499) AND src <> dst"))
def ds_connection_25(spark, sf):
    return ds_connection(*net(spark, sf, "net25"))


@query("ds_cyclic_default_scope", _region_sql(RING))
def ds_cyclic_default_scope(spark, sf):
    """Without a scope a ring of fragments gets whole borders, so no answer is missed."""
    return ds_min_cost(fragmented(RING.df(spark, sf)), *_region_ends(spark, sf))


# --- what fragments and selections each bring ----------------------------------------------------------------
_PER = " UNION ALL ".join(f"SELECT count(*) AS n FROM ({closure_of(graphs.View('SELECT src, dst, w FROM (' + NET5.sql + ') f WHERE frag = ' + str(f), NET5.tables))}) x{f}" for f in range(1, 6))


@query("ablation_5", f"SELECT 'fragments' AS variant, sum(n)::BIGINT AS pairs FROM ({_PER}) p UNION ALL SELECT 'selections', count(*) FROM ({closure_of(NET5, 'src IN (0, 5)')}) s UNION ALL SELECT 'neither', count(*) FROM ({closure_of(NET5)}) w")
def ablation_5(spark, sf):
    """Pairs that a closure makes with fragments alone, selections alone and neither; ``ablation_rounds`` has both."""
    fg, a, _ = net(spark, sf, "net5b")
    e = fg.edges.drop("frag")
    made = {"fragments": count_pairs(fg.edges.withColumnRenamed("frag", "q")), "selections": cl.closure(e, BOOLEAN, a).df.agg(F.count("*").alias("pairs")), "neither": count_pairs(e.withColumn("q", F.lit(0)))}
    return reduce(DataFrame.unionByName, [df.agg(F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs")).select(F.lit(k).alias("variant"), "pairs") for k, df in made.items()])


def both(fg, a, b) -> cl.Closure:
    """The loop form of a question over fragments, for what it makes and how many rounds it takes."""
    starts, ends = locate(fg, a), locate(fg, b)
    plan = plan_routes(fg, starts, ends)
    from .operators.ds import _arcs, _ends

    arcs = _arcs(fg, plan, [labelled(fg, BOOLEAN), by_fragment(fg, BOOLEAN)], BOOLEAN).withColumnRenamed("val", "w")
    seeds, leave = _ends(fg, plan, 1, starts), _ends(fg, plan, 2, ends)
    return cl.closure(arcs, BOOLEAN, seeds, leave, ("q",), include_cycles=False)


@query("ablation_rounds")
def ablation_rounds(spark, sf):
    """Rounds and pairs made, for 3, 5, 8 and 25 fragments: whole and selective, or over fragments and selective."""
    rows = []
    for name, n in (("net3b", 3), ("net5b", 5), ("net8", 8), ("net25", 25)):
        fg, a, b = net(spark, sf, name)
        widest = fragment_stats(fg, seeds=None).agg(F.max("diameter")).first()[0]
        for how, c in (("selections", cl.closure(fg.edges.drop("frag"), BOOLEAN, a, include_cycles=False)), ("both", both(fg, a, b))):
            rows.append((n, how, len(c.rounds) - 1, c.metrics()["new"], int(widest)))
    return spark.createDataFrame(rows, "fragments int, variant string, rounds int, pairs long, widest_fragment int")


# --- families of graphs, similarity, other algebras ----------------------------------------------------------
_TREE = graphs.View(f"SELECT src, dst, w FROM ({TRADE.sql}) t WHERE dst < {3 * _L1}", TRADE.tables)
_DAG = graphs.View(f"SELECT src, dst, w FROM ({PARTS.sql}) t WHERE frag = 1", PARTS.tables)


@query("families", " UNION ALL ".join(f"SELECT '{k}' AS family, (SELECT count(DISTINCT (src, dst)) FROM ({v.text()}) a) AS arcs, (SELECT count(*) FROM ({closure_of(v)}) c) AS pairs" for k, v in (("forest", _TREE), ("dag", _DAG), ("general", R50_2))))
def families(spark, sf):
    """Trees by subtrees, a DAG and a general graph by the loop: arcs and pairs of each."""
    rows = []
    for k, v, how in (("forest", _TREE, cl.tree_closure), ("dag", _DAG, lambda e: cl.seminaive_closure(e).df), ("general", R50_2, lambda e: cl.smart_delta_closure(e).df)):
        e = v.df(spark, sf)
        rows.append((k, e.select("src", "dst").distinct().count(), how(e).count()))
    return spark.createDataFrame(rows, "family string, arcs long, pairs long")


_KNN = graphs.View(ORACLES["knn_label_graph"], ())


@query("similarity_min_cost", costs_of(_KNN, "src IN (SELECT min(vec_id) FROM embeddings GROUP BY label)"))
def similarity_min_cost(spark, sf):
    """Cheapest ways over the nearest-neighbour graph, from the first vector of each label.

    Arcs stay within a label, so labels are closed side by side. Where one number stands in two labels, they do not.
    """
    rows = load(spark, sf, "embeddings", ["vec_id", "label"])
    first = rows.groupBy("label").agg(F.min("vec_id").alias("node")).select("node").distinct()
    homes = rows.where("label is not null").groupBy("vec_id").agg(F.min("label").alias("q"), F.max("label").alias("other"))
    if not homes.where("q <> other").isEmpty():
        return cl.min_cost(knn_label_graph(spark, sf), first)
    home = homes.select(F.col("vec_id").alias("_node"), "q")
    arcs = stored(knn_label_graph(spark, sf).join(home, F.col("src") == F.col("_node")).select("q", "src", "dst", F.col("w").alias("val")))
    seeds = first.join(home, F.col("node") == F.col("_node")).select("q", "node")
    return local(arcs, seeds, None, MINCOST).select("src", "dst", "val")


#: a user's algebra: the dearest path, which exists where there are no cycles
LONGEST = Algebra("longest", "long", 0, lambda a, b: a + b, lambda v: F.max(v), True, lambda new, old: new > old)


@query("longest_path_parts", f"""WITH RECURSIVE e AS (SELECT src, dst, max(w) AS w FROM ({PARTS.text()}) v GROUP BY src, dst), b(src, dst, val) USING KEY (src, dst) AS (SELECT src, dst, w FROM e WHERE src >= (SELECT max(p_partkey) - 4 FROM part)
UNION SELECT n.src, n.dst, n.val FROM (SELECT b.src, e.dst, max(b.val + e.w) AS val FROM b JOIN e ON b.dst = e.src GROUP BY b.src, e.dst) n LEFT JOIN recurring.b o ON o.src = n.src AND o.dst = n.dst WHERE o.val IS NULL OR n.val > o.val) SELECT src, dst, val FROM b""")
def longest_path_parts(spark, sf):
    if not check_algebra(LONGEST, spark):
        raise AssertionError("maximum over sums is an algebra")
    top = load(spark, sf, "part").agg(F.max("p_partkey")).first()[0]
    return cl.closure(PARTS.df(spark, sf).drop("frag"), LONGEST, spark.range(top - 4, top + 1).select(F.col("id").alias("node"))).df


@query("reach_summary_answers", closure_of(NET8, f"src IN {inlist(S8)}"))
def reach_summary_answers(spark, sf):
    """Reach from interval labels of a forest and the arcs outside it."""
    labels, rest = cl.reach_summary(NET8.df(spark, sf))
    return cl.reach_by_summary(labels, rest, cl.in_nodes(spark, S8))


_UNDIRECTED = graphs.View(f"SELECT src, dst, 1 AS w FROM ({NETWORKS['net3b'][0].sql}) x UNION SELECT dst, src, 1 FROM ({NETWORKS['net3b'][0].sql}) y", NETWORKS["net3b"][0].tables)


@query("undirected_connection", closure_of(_UNDIRECTED, "src IN (0, 6)"))
def undirected_connection(spark, sf):
    e = to_directed(NETWORKS["net3b"][0].df(spark, sf).select("src", "dst", F.lit(1).cast("long").alias("w")))
    return cl.connection(e, cl.in_nodes(spark, (0, 6)), include_cycles=True)


# --- updates -------------------------------------------------------------------------------------------------
#: home 1's own node 40 to node 1496 of home 2, which no border holds: it joins the first fragment
_ADJACENT = ((1, 40, 1496, 2),)


@query("insert_adjacent", _comp_sql(_edited(NET5, add=_ADJACENT), True))
def insert_adjacent(spark, sf):
    """Complement after an arc between neighbours, whose border grows by its end."""
    m = Maintained(net(spark, sf, "net5b")[0], MINCOST)
    for _, a, b, w in _ADJACENT:
        if m.insert(a, b, w).kind != "adjacent":
            raise AssertionError("the arc leads from one fragment to the next")
    return m.comp


_FIRST_BORDER = f"SELECT src, dst FROM ({NET5.text()}) p WHERE src IN (SELECT node FROM ({borders_of(NET5)}) b) ORDER BY src, dst LIMIT 3"
_NO_BORDER_ARC = graphs.View(f"SELECT frag, src, dst, w FROM ({NET5.text()}) base WHERE NOT EXISTS (SELECT 1 FROM ({_FIRST_BORDER}) f WHERE f.src = base.src AND f.dst = base.dst)", ())


@query("delete_border_arc", _comp_sql(_NO_BORDER_ARC, False))
def delete_border_arc(spark, sf):
    """Connections after three arcs that leave border nodes went: some nodes may leave their border."""
    fg, _, _ = net(spark, sf, "net5b")
    gone = NET5.df(spark, sf).join(border_nodes(fg).select(F.col("node").alias("src")).distinct(), "src", "left_semi").orderBy("src", "dst").limit(3).collect()
    m = Maintained(fg, BOOLEAN)
    for r in gone:
        m.delete(r.src, r.dst)
    return m.comp


_HOMES = "SELECT c_custkey AS node, (c_custkey % 5 + 1)::INTEGER AS home FROM customer"


@query("routed_queries", f"WITH u AS ({_FEED}), h AS ({_HOMES}) SELECT u.seq, a.home AS from_frag, b.home AS to_frag FROM u JOIN h a ON a.node = u.src JOIN h b ON b.node = u.dst WHERE op = 'query'")
def routed_queries(spark, sf):
    homes = load(spark, sf, "customer", ["c_custkey"]).select(F.col("c_custkey").alias("node"), C.home("c_custkey", 5).alias("home"))
    return route_queries(_feed(spark, sf), homes).select("seq", "from_frag", "to_frag")


# --- relational operators around them ------------------------------------------------------------------------
@query("two_hops", f"WITH e AS ({arcs_of(R50_2)}) SELECT a.src AS a, b.dst AS c, count(*) AS n FROM e a JOIN e b ON a.dst = b.src GROUP BY 1, 2")
def two_hops(spark, sf):
    e = R50_2.df(spark, sf)
    return rel.by(rel.relabel(rel.compose(e, e), {"src": "a", "dst": "c"}), ["a", "c"], n=F.count("*"))


@query("selected_arcs", f"SELECT frag, src, dst, w FROM ({NET8.text()}) v WHERE frag IN (2, 4) AND w BETWEEN 2 AND 9 AND src % 3 = 0 AND dst % 5 = 0")
def selected_arcs(spark, sf):
    e = NET8.df(spark, sf)
    nodes = e.select(F.col("src").alias("node")).union(e.select("dst")).distinct()
    own = rel.select_ends(e, nodes.where("node % 3 = 0"), nodes.where("node % 5 = 0"))
    return rel.weight_between(rel.in_fragments(own, [2, 4]), 2, 9).select("frag", "src", "dst", "w")


@query("join_forms", "SELECT how, n_name AS name, count(*) AS n FROM customer JOIN nation ON n_nationkey = c_nationkey CROSS JOIN (VALUES ('auto'), ('broadcast'), ('shuffle_hash'), ('merge')) h(how) GROUP BY 1, 2")
def join_forms(spark, sf):
    """One equality join under each physical form that can be asked for."""
    c, n = load(spark, sf, "customer"), load(spark, sf, "nation").withColumnRenamed("n_nationkey", "c_nationkey")
    forms = [rel.by(rel.equi(c, n, "c_nationkey", physical=how), ["n_name"], n=F.count("*")).select(F.lit(how).alias("how"), F.col("n_name").alias("name"), "n") for how in rel.PHYSICAL]
    return reduce(DataFrame.unionByName, forms)


@query("semi_anti_outer", "SELECT 'with' AS kind, count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000) UNION ALL SELECT 'without', count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 400000) UNION ALL SELECT 'either', count(*) FROM (SELECT DISTINCT c_nationkey AS k FROM customer WHERE c_nationkey < 15) a FULL JOIN (SELECT DISTINCT s_nationkey AS k FROM supplier WHERE s_nationkey > 9) b ON a.k = b.k")
def semi_anti_outer(spark, sf):
    c = load(spark, sf, "customer")
    dear = load(spark, sf, "orders").where("o_totalprice > 400000").select(F.col("o_custkey").alias("c_custkey")).distinct()
    one = c.where("c_nationkey < 15").select(F.col("c_nationkey").alias("k")).distinct()
    two = load(spark, sf, "supplier").where("s_nationkey > 9").select(F.col("s_nationkey").alias("k")).distinct()
    parts = {"with": rel.semi(c, dear, "c_custkey"), "without": rel.anti(c, dear, "c_custkey"), "either": rel.outer(one, two, "k")}
    return reduce(lambda a, b: rel.union(a, b, all=True), [df.agg(F.count("*").alias("n")).select(F.lit(k).alias("kind"), "n") for k, df in parts.items()])


@query("border_pairs", f"WITH d AS ({borders_of(NET8)}) SELECT a.node AS src, b.node AS dst FROM d a CROSS JOIN d b WHERE a.fi = 1 AND a.fj = 2 AND b.fi = 6 AND b.fj = 8")
def border_pairs(spark, sf):
    fg, _, _ = net(spark, sf, "net8")
    side = lambda f, g, name: fg.border.where((F.col("fi") == f) & (F.col("fj") == g)).select(F.col("node").alias(name))
    return rel.cross(side(1, 2, "src"), side(6, 8, "dst"))


@query("rising_orders", "SELECT a.o_custkey AS o_custkey, count(*) AS n FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_orderdate < b.o_orderdate AND a.o_totalprice < b.o_totalprice GROUP BY 1")
def rising_orders(spark, sf):
    a = load(spark, sf, "orders", ["o_custkey", "o_orderdate", "o_totalprice"])
    b = rel.relabel(a, {"o_orderdate": "later", "o_totalprice": "dearer"})
    return rel.by(rel.theta(a, b, "o_custkey", (F.col("o_orderdate") < F.col("later")) & (F.col("o_totalprice") < F.col("dearer"))), ["o_custkey"], n=F.count("*"))


@query("arcs_cube", f"SELECT frag, (w % 4)::BIGINT AS kind, count(*) AS n, sum(w)::BIGINT AS w FROM ({NET8.text()}) v GROUP BY CUBE (frag, w % 4)")
def arcs_cube(spark, sf):
    return rel.cube(NET8.df(spark, sf).withColumn("kind", F.col("w") % 4).withColumnRenamed("w", "v"), ["frag", "kind"], n=F.count("*"), w=F.sum("v"))


@query("distinct_ends", f"SELECT frag, count(DISTINCT dst) AS n, TRUE AS near FROM ({NET8.text()}) v GROUP BY frag")
def distinct_ends(spark, sf):
    """Ends by fragment, counted exactly, and whether the estimate comes near."""
    e = NET8.df(spark, sf)
    guess = rel.distinct_count(e, ["frag"], "dst", approx=True, rsd=0.02).withColumnRenamed("n", "m")
    return rel.distinct_count(e, ["frag"], "dst").join(guess, "frag").select("frag", "n", (F.abs(F.col("m") - F.col("n")) <= 0.1 * F.col("n") + 1).alias("near"))


@query("weight_quantiles", f"SELECT frag, quantile_disc(w, 0.25) AS low, quantile_disc(w, 0.5) AS middle, quantile_disc(w, 0.75) AS high, round(stddev_samp(w), 6) AS sd FROM ({NET8.text()}) v GROUP BY frag")
def weight_quantiles(spark, sf):
    q = rel.quantiles(NET8.df(spark, sf), ["frag"], "w", [0.25, 0.5, 0.75])
    return q.select("frag", F.col("q")[0].alias("low"), F.col("q")[1].alias("middle"), F.col("q")[2].alias("high"), F.round("sd", 6).alias("sd"))


@query("order_gaps", "SELECT o_orderkey, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, datediff('day', lag(o_orderdate) OVER w, o_orderdate)::INTEGER AS gap, date_trunc('month', o_orderdate)::TIMESTAMP AS month, (1 + floor(o_totalprice / 25000))::BIGINT AS weight FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def order_gaps(spark, sf):
    o, key = load(spark, sf, "orders"), (["o_custkey"], ["o_orderkey"])
    both_ = rel.shift(rel.shift(rel.shift(o, *key, "o_orderkey", 1, "before"), *key, "o_orderkey", -1, "after"), *key, "o_orderdate", 1, "last")
    return both_.select("o_orderkey", "before", "after", C.gap_days("o_orderdate", "last").alias("gap"), C.bucket("o_orderdate", "month").alias("month"), C.int_weight("o_totalprice", 25000).alias("weight"))


@query("running_weights", f"SELECT src, dst, sum(w) OVER (PARTITION BY src ORDER BY dst ROWS BETWEEN 1 PRECEDING AND CURRENT ROW)::BIGINT AS two, sum(w) OVER (PARTITION BY src ORDER BY dst RANGE BETWEEN 100 PRECEDING AND 100 FOLLOWING)::BIGINT AS near FROM ({NET8.text()}) v")
def running_weights(spark, sf):
    e = NET8.df(spark, sf)
    two = rel.frame(e, ["src"], ["dst"], F.sum("w"), rows=(-1, Window.currentRow), name="two")
    return rel.frame(two, ["src"], ["dst"], F.sum("w"), range_=(-100, 100), name="near").select("src", "dst", "two", "near")


@query("dearest_arcs", f"SELECT src, dst, w FROM ({NET5.text()}) v ORDER BY w DESC, src, dst LIMIT 20")
def dearest_arcs(spark, sf):
    return rel.limit(rel.sort(NET5.df(spark, sf).select("src", "dst", "w"), F.desc("w"), "src", "dst"), 20)


@query("bags_and_sets", f"WITH e AS (SELECT src FROM ({arcs_of(R50_2)}) x), f AS (SELECT dst AS src FROM ({arcs_of(R50_2)}) y) SELECT 'union_all' AS kind, count(*) AS n FROM (SELECT * FROM e UNION ALL SELECT * FROM f) UNION ALL SELECT 'union', count(*) FROM (SELECT * FROM e UNION SELECT * FROM f) UNION ALL SELECT 'minus_all', count(*) FROM (SELECT * FROM e EXCEPT ALL SELECT * FROM f) UNION ALL SELECT 'minus', count(*) FROM (SELECT * FROM e EXCEPT SELECT * FROM f) UNION ALL SELECT 'common_all', count(*) FROM (SELECT * FROM e INTERSECT ALL SELECT * FROM f)")
def bags_and_sets(spark, sf):
    e, f = R50_2.df(spark, sf).select("src"), R50_2.df(spark, sf).select(F.col("dst").alias("src"))
    parts = {"union_all": rel.union(e, f, True), "union": rel.union(e, f), "minus_all": rel.minus(e, f, True), "minus": rel.minus(e, f), "common_all": rel.intersect(e, f, True)}
    return reduce(DataFrame.unionByName, [df.agg(F.count("*").alias("n")).select(F.lit(k).alias("kind"), "n") for k, df in parts.items()])


@query("page_hosts", "SELECT lower(regexp_extract(url, '://([^/?#]*)', 1)) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path, count(*) AS n FROM pages GROUP BY 1, 2")
def page_hosts(spark, sf):
    return rel.by(C.url_parts(load(spark, sf, "pages", ["url"]), "url"), ["host", "path"], n=F.count("*"))


@query("event_keys", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def event_keys(spark, sf):
    return rel.by(load(spark, sf, "events", ["props"]).select(C.props("props", "k long")["k"].alias("k")), ["k"], n=F.count("*"))


@query("simple_paths_3", f"WITH e AS ({arcs_of(R50_2)}), t AS (SELECT a.src AS s, a.dst AS x, b.dst AS y FROM e a JOIN e b ON a.dst = b.src WHERE a.src <> a.dst AND b.dst <> a.src AND b.dst <> a.dst), p AS (SELECT t.*, c.dst AS z FROM t JOIN e c ON t.y = c.src WHERE c.dst NOT IN (s, x, y)) SELECT s AS src, z AS dst, count(*) AS n FROM p GROUP BY 1, 2")
def simple_paths_3(spark, sf):
    """Paths of three arcs that visit no node twice."""
    e = R50_2.df(spark, sf).select("src", "dst")
    step = e.where("src <> dst").select("src", F.col("dst").alias("at"), F.array("src", "dst").alias("path"))
    for _ in range(2):
        near = step.join(e.select(F.col("src").alias("at"), "dst"), "at").where(~C.contains("path", F.col("dst")))
        step = near.select("src", F.col("dst").alias("at"), C.path_append("path", "dst").alias("path"))
    return rel.by(rel.relabel(step, {"at": "dst"}), ["src", "dst"], n=F.count("*"))
