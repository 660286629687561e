"""Questions over fragments: what they read, how many rows they make, and that local engines agree."""

import random
import time

import pytest

from fragclosure.functions.algebra import BOM, BOOLEAN, BOTTLENECK, MINCOST, Algebra, CyclicGraphError, RedesignRequired, check_algebra
from fragclosure.operators import closure as cl
from fragclosure.operators import ds
from fragclosure.operators.complement import labelled
from fragclosure.operators.fragmentation import fragmented
from fragclosure.operators.local import local
from fragclosure.operators.updates import Maintained, classify, locate_arc
from fragclosure.plans.topology import Topology
from fragclosure.streaming.maintenance import rate_updates

from .test_random import chain, whole

EDGE = "frag int, src long, dst long, w long"


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


@pytest.fixture(scope="module")
def fg(spark):
    return fragmented(spark.createDataFrame(chain(random.Random(31), n=6), EDGE))


def test_a_question_reads_its_fragments_and_a_few_node_rows(spark, fg):
    asked = ds.locate(fg, cl.in_nodes(spark, [0, 1]))
    assert set(asked.sets.values()) == {(1,)} and asked.table.count() == 2
    nodes = plan(fg.nodes().where("node in (0, 1)"))
    assert "In(node, [0,1])" in nodes
    steps = ds.plan_routes(fg, asked, ds.locate(fg, cl.in_nodes(spark, [8])))
    assert len(steps.routes) >= 1
    frags = {k[0] for k in steps.asked}
    arcs = plan(ds._arcs(fg, steps, [labelled(fg, BOOLEAN)], BOOLEAN))
    scan = [line for line in arcs.splitlines() if "FileScan" in line and "src" in line]
    assert scan and all("PartitionFilters: [isnotnull(frag" in x or "PartitionFilters: [frag" in x or "frag#" in x.split("PartitionFilters")[1][:80] for x in scan) and frags <= set(range(1, 7))


def test_batch_follows_its_pairs_only(spark, fg):
    rows = [tuple(r) for r in fg.edges.select("frag", "src", "dst", "w").collect()]
    want, all_ = whole(rows), sorted({x for r in rows for x in r[1:3]})
    r = random.Random(2)
    pairs = sorted({(r.choice(all_), r.choice(all_)) for _ in range(400)})
    df = spark.createDataFrame(pairs, "src long, dst long")
    assert {(x.src, x.dst): x.val for x in ds.ds_batch(fg, df, MINCOST).collect()} == {p: want[p] for p in pairs if p in want}
    starts, ends = ds.locate(fg, df.select("src").withColumnRenamed("src", "node")), ds.locate(fg, df.select("dst").withColumnRenamed("dst", "node"))
    assert len(starts.sets) < 30 and len(ds.plan_routes(fg, starts, ends).routes) <= 36  # by sets of fragments, not by nodes
    assert ds.ds_batch(fg, df.limit(0)).count() == 0


def test_many_asked_nodes_go_by_a_join(spark, fg, monkeypatch):
    monkeypatch.setattr(ds, "LISTED", 3)
    few, many = ds.locate(fg, cl.in_nodes(spark, [0, 1])), ds.locate(fg, cl.in_nodes(spark, range(30)))
    assert few.table.count() == 2 and many.table.count() == len({r.node for r in fg.nodes().collect()} & set(range(30)))


@pytest.mark.parametrize("engine", ["naive", "smart_delta", "stored", {1: "loop", 2: "stored", 3: "task"}])
def test_any_engine_inside_fragments(spark, fg, engine):
    a, b = cl.in_nodes(spark, [0, 1, 2, 10]), cl.in_nodes(spark, [20, 21, 22, 23, 3])
    want = {tuple(r) for r in ds.ds_connection(fg, a, b).collect()}
    assert {tuple(r) for r in ds.ds_connection(fg, a, b, engine=engine).collect()} == want and want
    if engine == "stored":
        with pytest.raises(ValueError):
            ds.ds_min_cost(fg, a, b, engine=engine)


@pytest.mark.parametrize("engine", ["task", "loop"])
def test_sums_fail_on_cycles_that_are_reached_only(spark, engine):
    arcs = spark.createDataFrame([(1, 1, 2, 3), (1, 2, 3, 2), (1, 8, 9, 1), (1, 9, 8, 1)], "q int, src long, dst long, val long")
    seed = lambda n: spark.createDataFrame([(1, n)], "q int, node long")
    assert {(r.src, r.dst, int(r.val)) for r in local(arcs, seed(1), seed(3), BOM, engine=engine).collect()} == {(1, 3, 6)}
    with pytest.raises(Exception, match="cycle|longer than the graph"):
        local(arcs, seed(8), seed(9), BOM, engine=engine).collect()


def test_cyclic_fragments_are_never_silently_incomplete(spark):
    ring = [(1, 1, 2, 1), (1, 2, 3, 1), (2, 3, 4, 1), (2, 4, 5, 1), (3, 5, 6, 1), (3, 6, 1, 1), (1, 3, 1, 9)]
    fg = fragmented(spark.createDataFrame(ring, EDGE))
    assert not fg.topology.is_acyclic() and fg.scope == "fragment_border"
    want = {k: v for k, v in whole(ring).items() if k[0] in (2, 4)}
    got = ds.ds_min_cost(fg, cl.in_nodes(spark, (2, 4)), cl.in_nodes(spark, range(1, 7)))
    assert {(r.src, r.dst): r.val for r in got.collect()} == want
    with pytest.raises(ValueError):
        ds.ds_connection(fg, cl.in_nodes(spark, [2]), cl.in_nodes(spark, [4]), style="interleaved")


def test_algebras_are_checked_by_their_own_aggregate(spark):
    from pyspark.sql import functions as F

    for a in (BOOLEAN, MINCOST, BOTTLENECK, BOM):
        assert check_algebra(a, spark)
    assert check_algebra(Algebra("dearest", "long", 0, lambda a, b: a + b, lambda v: F.max(v), True, lambda n, o: n > o), spark)
    assert not check_algebra(Algebra("mean", "double", 0, lambda a, b: a + b, lambda v: F.avg(v), True), spark)
    assert not check_algebra(Algebra("sum", "long", 0, lambda a, b: a + b, lambda v: F.sum(v), True), spark)  # not idempotent


def test_a_border_node_joins_no_second_border(spark):
    t = Topology([1, 2, 3], [(1, 2), (2, 3)])
    assert classify(t, {1}, {2, 3}) == ("adjacent", 2)  # the inner end joins the second fragment instead
    assert classify(t, {1, 2}, {3}) == ("adjacent", 2)
    assert classify(Topology([1, 2, 3, 4], [(1, 2), (2, 3), (3, 4)]), {1, 2}, {3, 4}) == ("redesign_required", None)
    rows = [(1, 1, 10, 1), (1, 10, 1, 2), (2, 10, 2, 1), (2, 2, 12, 1), (3, 12, 3, 1), (3, 3, 12, 4)]
    for algebra in (BOOLEAN, MINCOST):
        m = Maintained(fragmented(spark.createDataFrame(rows, EDGE)), algebra)
        assert m.insert(1, 12, 1).kind == "adjacent" and m.fg.topology.links == [(1, 2), (2, 3)] and m.verify().count() == 0
        m.delete(1, 12)
        assert m.verify().count() == 0 and {r.node for r in m.fg.border.where("fi = 1 and fj = 2").collect()} == {10}


def test_parallel_arcs_between_border_nodes(spark):
    rows = [(1, 1, 10, 1), (1, 11, 1, 1), (2, 10, 11, 5), (2, 11, 20, 1), (2, 20, 10, 1)]
    for algebra in (BOOLEAN, MINCOST):
        m = Maintained(fragmented(spark.createDataFrame(rows, EDGE)), algebra)
        m.insert(10, 11, 2)
        assert set(locate_arc(m.fg, 10, 11)) == {2} and m.verify().count() == 0
        both = fragmented(spark.createDataFrame([*rows, (1, 10, 11, 3)], EDGE))
        m = Maintained(both, algebra)
        m.delete(10, 11)
        assert not locate_arc(m.fg, 10, 11) and m.verify().count() == 0


def test_early_halts(spark):
    rows = [(1, 1, 2, 1), (1, 2, 10, 1), (1, 10, 1, 1), (1, 2, 11, 1), (1, 11, 1, 1), (2, 10, 20, 1), (2, 20, 11, 1), (2, 11, 21, 1), (2, 21, 10, 1), (1, 30, 31, 1)]
    kinds = set()
    for (a, b, w), halts in (((31, 32, 1), ("remote",)), ((30, 1, 5), ("max_cost",)), ((1, 31, 1), ("dominated",))):
        m = Maintained(fragmented(spark.createDataFrame(rows, EDGE)), MINCOST)
        kinds |= set(m.insert(a, b, w, halts=halts).halts)
        assert m.verify().count() == 0
    assert kinds == {"remote", "max_cost", "dominated"}


@pytest.mark.parametrize("algebra", [BOOLEAN, MINCOST], ids=["connection", "cost"])
def test_random_updates_among_borders(spark, algebra):
    """Arcs between border nodes, parallel arcs and arcs into other borders: right or refused, and never a cycle."""
    r = random.Random(77)
    rows = chain(r, n=3, per=6, arcs=9)
    m = Maintained(fragmented(spark.createDataFrame(rows, EDGE)), algebra)
    border = sorted({x.node for x in m.fg.border.collect()})
    all_ = sorted({x for row in rows for x in row[1:3]})
    for k in range(8):
        a, b = r.choice(border if k % 2 else all_), r.choice(border if k % 3 else all_)
        if a == b:
            continue
        if k % 4 == 3:
            m.delete(a, b)
        else:
            try:
                m.insert(a, b, r.randint(1, 3))
            except RedesignRequired:
                continue
        assert m.verify().count() == 0 and m.fg.topology.is_acyclic()


def test_reach_from_a_summary(spark):
    r = random.Random(9)
    arcs = {(r.randrange(25), r.randrange(25)) for _ in range(40)} | {(90, 91), (91, 92), (92, 90), (91, 3)}
    e = spark.createDataFrame(sorted(arcs), "src long, dst long")
    labels, rest = cl.reach_summary(e)
    want = {tuple(x) for x in cl.closure(e, BOOLEAN).df.collect() if x.src != x.dst}
    nodes = sorted({x for p in arcs for x in p})
    got = {tuple(x) for x in cl.reach_by_summary(labels, rest, cl.in_nodes(spark, nodes)).collect() if x.src != x.dst}
    assert got == want


def test_rate_source_makes_updates(spark, tmp_path):
    q = rate_updates(spark, 50, 10).writeStream.format("memory").queryName("rate_updates_test").start()
    try:
        for _ in range(60):
            if spark.table("rate_updates_test").count():
                break
            time.sleep(0.5)
        row = spark.table("rate_updates_test").first()
        assert row.op == "insert" and 0 <= row.src < 10 and 0 <= row.dst < 10
    finally:
        q.stop()


def test_sums_of_a_cycle_raise_a_known_error():
    assert issubclass(CyclicGraphError, ValueError)
