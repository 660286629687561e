"""Small graphs with answers by hand."""

import pytest

from fragclosure.functions.algebra import BOM, BOOLEAN, BOTTLENECK, MINCOST, CyclicGraphError, RedesignRequired, check_algebra
from fragclosure.operators import closure as cl
from fragclosure.operators.complement import complement, complement_bruteforce, excursions, excursions_bruteforce
from fragclosure.operators.ds import ds_bill_of_material, ds_connection, ds_min_cost, ds_query
from fragclosure.operators.fragmentation import design_from_column, fragment, fragment_binary, fragmented
from fragclosure.operators.updates import Maintained, classify_insert, side_effects
from fragclosure.plans.chooser import choose_engine
from fragclosure.plans.topology import Topology


def graph(spark, text):
    """``"1: 1>10 11>12*3; 2: 10>11"``: fragment, arcs, weights."""
    rows = []
    for part in text.split(";"):
        frag, arcs = part.split(":")
        for arc in arcs.split():
            ends, _, w = arc.partition("*")
            a, b = ends.split(">")
            rows.append((int(frag), int(a), int(b), int(w or 1)))
    return fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))


def nodes(spark, *n):
    return cl.in_nodes(spark, n)


def pairs(df):
    return sorted(tuple(r) for r in df.collect())


def comp(fg, algebra, scope="same_ds"):
    return {tuple(r)[2:] for r in complement(fg, algebra, scope).collect() if r.src != r.dst}


H1 = "1: 1>10 11>12; 2: 10>11 12>2"
ENGINES = ["task", "loop"]


@pytest.mark.parametrize("engine", ENGINES)
def test_zigzag_over_a_border(spark, engine):
    fg = graph(spark, H1)
    assert comp(fg, BOOLEAN) == {(10, 11), (10, 12), (11, 12)}
    assert pairs(ds_connection(fg, nodes(spark, 1), nodes(spark, 2), engine=engine)) == [(1, 2)]
    assert pairs(ds_connection(fg, nodes(spark, 1), nodes(spark, 2), style="interleaved", engine=engine)) == [(1, 2)]
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 2), engine=engine)) == [(1, 2, 4)]
    fg.complements["connection", "same_ds"] = complement(fg, BOOLEAN).where("src = dst")
    assert pairs(ds_connection(fg, nodes(spark, 1), nodes(spark, 2), engine=engine)) == []


def test_identity_at_a_border(spark):
    fg = graph(spark, "1: 1>10; 2: 10>2")
    assert comp(fg, BOOLEAN) == set()
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 2))) == [(1, 2, 2)]
    assert pairs(ds_min_cost(fg, nodes(spark, 1, 10), nodes(spark, 10, 2))) == [(1, 2, 2), (1, 10, 1), (10, 2, 1)]


def test_branch_off_the_route(spark):
    fg = graph(spark, "1: 1>10; 2: 10>20 21>30; 3: 20>21; 4: 30>4")
    assert fg.topology.route(1, 4) == [1, 2, 4]
    assert comp(fg, MINCOST) == {(20, 21, 1)}
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 4))) == [(1, 4, 5)]


@pytest.mark.parametrize("style", ["absorbed", "interleaved"])
def test_three_in_a_chain(spark, style):
    fg = graph(spark, "1: 1>10; 2: 10>20; 3: 20>3")
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 3), style=style)) == [(1, 3, 3)]
    assert pairs(ds_connection(fg, nodes(spark, 3), nodes(spark, 1), style=style)) == []


@pytest.mark.parametrize("engine", ENGINES)
def test_sums_count_each_path_once(spark, engine):
    fg = graph(spark, "1: 1>10 10>11; 2: 10>2 11>2")
    assert pairs(ds_bill_of_material(fg, nodes(spark, 1), nodes(spark, 2), engine=engine)) == [(1, 2, 2)]
    assert {tuple(r) for r in excursions(fg, BOM).select("frag", "src", "dst", "val").collect()} == {(2, 10, 11, 1)}


def test_ring_of_fragments(spark):
    text = "1: 1>10 30>40; 2: 10>20; 3: 20>30; 4: 40>4"
    fg = graph(spark, text)
    assert not fg.topology.is_acyclic() and len(fg.topology.routes(1, 4)) == 1
    assert fg.scope == "fragment_border"  # chosen, as the narrow scope would miss the answer
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 4))) == [(1, 4, 5)]
    fg.scope = "same_ds"
    assert pairs(ds_min_cost(fg, nodes(spark, 1), nodes(spark, 4))) == []
    with pytest.raises(ValueError):
        excursions(fg, BOM)


def test_own_cycle(spark):
    e = spark.createDataFrame([(1, 2, 1), (2, 1, 1)], "src long, dst long, w long")
    assert pairs(cl.closure(e).df) == [(1, 1), (1, 2), (2, 1), (2, 2)]
    assert pairs(cl.connection(e, nodes(spark, 1, 2))) == [(1, 2), (2, 1)]
    with pytest.raises(CyclicGraphError):
        cl.bill_of_material(e).count()
    for engine in cl.ENGINES.values():
        assert pairs(engine(e).df.select("src", "dst")) == [(1, 1), (1, 2), (2, 1), (2, 2)]


def test_parallel_arcs(spark):
    e = spark.createDataFrame([(1, 2, 5), (1, 2, 3)], "src long, dst long, w long")
    assert pairs(cl.min_cost(e)) == [(1, 2, 3)]
    assert pairs(cl.bill_of_material(e)) == [(1, 2, 8)]


def test_unknown_and_equal_ends(spark):
    fg = graph(spark, H1)
    for a, b in ((99, 1), (1, 99), (2, 1), (1, 1)):
        assert pairs(ds_connection(fg, nodes(spark, a), nodes(spark, b))) == []
    empty = spark.createDataFrame([], "src long, dst long, w long")
    for engine in cl.ENGINES.values():
        assert engine(empty).df.count() == 0


def test_witness_path(spark):
    e = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (1, 3, 5), (3, 4, 1)], "src long, dst long, w long")
    got = {(r.src, r.dst): (r.val, r.path) for r in cl.min_cost(e, nodes(spark, 1), with_path=True).collect()}
    assert got[1, 4] == (3, [1, 2, 3, 4])


def test_algebras(spark):
    for a in (BOOLEAN, MINCOST, BOM, BOTTLENECK):
        assert check_algebra(a, spark)


def test_insert_looks_at_what_reaches_the_start(spark):
    """What reaches the new arc's start is joined to what its end reaches; the other way round adds nothing here."""
    m = Maintained(graph(spark, "1: 10>1 2>11; 2: 10>8 11>9"))
    change = m.insert(1, 2)
    assert (change.kind, change.touched) == ("localized", 1)
    assert {(r.src, r.dst) for r in m.comp.collect() if r.src != r.dst} == {(10, 11)}
    assert m.verify().count() == 0


def test_delete_with_another_way(spark):
    text = "1: 10>1 1>11 1>5 5>11; 2: 10>8 11>9"
    m = Maintained(graph(spark, text))
    assert not m.delete(1, 11).rebuilt and m.verify().count() == 0
    m = Maintained(graph(spark, text), MINCOST)
    assert m.delete(1, 11).rebuilt and m.verify().count() == 0
    assert {tuple(r)[2:] for r in m.comp.collect() if r.src != r.dst} == {(10, 11, 3)}
    assert m.delete(77, 78).kind == "absent"


def test_a_stale_pair_does_not_mask_a_delete(spark):
    m = Maintained(graph(spark, "1: 10>11 10>1; 2: 10>8 11>9"))
    assert m.delete(10, 11).rebuilt
    assert {(r.src, r.dst) for r in m.comp.collect()} == {(10, 10)}
    assert {r.node for r in m.fg.border.collect()} == {10}


def test_delete_that_must_recompute(spark):
    m = Maintained(graph(spark, "1: 10>1 1>11; 2: 10>2*3 2>11*3"), MINCOST)
    assert {tuple(r)[2:] for r in m.comp.collect() if r.src != r.dst} == {(10, 11, 2)}
    assert m.delete(1, 11).rebuilt and m.verify().count() == 0
    # node 11 has left the first fragment with its last arc there, and so the border
    assert {r.node for r in m.fg.border.collect()} == {10}


def test_insert_classes(spark):
    fg = graph(spark, "1: 1>10; 2: 10>2 2>20; 3: 20>3; 4: 40>4")
    assert classify_insert(fg, 1, 10) == ("localized", 1)
    assert classify_insert(fg, 1, 2)[0] == "adjacent"
    assert classify_insert(fg, 1, 3)[0] == "nonadjacent_cycle"
    assert classify_insert(fg, 1, 4)[0] == "nonadjacent_ok"
    assert classify_insert(fg, 1, 99)[0] == "new_node"
    m = Maintained(fg)
    with pytest.raises(RedesignRequired):
        m.insert(1, 3)
    with pytest.raises(RedesignRequired):
        Maintained(fg, on_structural="redesign").insert(1, 2)
    assert m.insert(2, 1).kind == "adjacent" and m.verify().count() == 0
    assert m.insert(1, 4).kind == "nonadjacent_ok" and m.verify().count() == 0
    assert side_effects(m.log)["updates"] == 3


def test_fragments_by_home_and_condition(spark):
    e = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (3, 4, 1), (4, 1, 1)], "src long, dst long, w long")
    homes = spark.createDataFrame([(1, 1), (2, 1), (3, 2), (4, 2)], "node long, home int")
    fg = fragment(e, homes)
    assert {(r.frag, r.src) for r in fg.edges.collect()} == {(1, 1), (1, 2), (2, 3), (1, 4)}
    assert {(r.fi, r.fj, r.node) for r in fg.border.collect()} == {(1, 2, 3), (1, 2, 4)}
    two = fragment_binary(e, e.src < 3)
    assert two.topology.links == [(1, 2)]
    three = spark.createDataFrame([(1, 1), (2, 2), (3, 3), (4, 4)], "node long, home int")
    assert len(design_from_column(e, three).topology.links) == 0


def test_topology():
    t = Topology([1, 2, 3, 4, 5, 6], [(1, 2), (2, 3), (1, 3), (3, 4), (5, 6)])
    assert not t.is_acyclic() and t.components()[6] == 5 and t.route(1, 6) is None
    assert t.routes(1, 4) == [[1, 3, 4], [1, 2, 3, 4]]
    assert t.merged_cycles() == {1: 1, 2: 1, 3: 1, 4: 4, 5: 5, 6: 6}
    with pytest.raises(ValueError):
        t.routes(1, 4, limit=1)


def test_choices():
    assert choose_engine(100, 100, 1.0) == "smart_delta" and choose_engine(100, 50, 2.0) == "seminaive"
    assert choose_engine(100, 100, 1.0, selective=True) == "seminaive"


def test_bottleneck_over_fragments(spark):
    fg = graph(spark, "1: 1>10*5 1>11*9; 2: 10>2*7 11>2*3")
    assert pairs(ds_query(fg, nodes(spark, 1), nodes(spark, 2), BOTTLENECK, engine="loop")) == [(1, 2, 5)]


def test_definitions_agree_on_a_tree(spark):
    fg = graph(spark, "1: 1>10 10>11 12>13; 2: 10>20 11>12 20>21 21>12; 3: 20>22 22>21*2; 4: 13>4 13>14")
    for algebra in (BOOLEAN, MINCOST):
        for scope in ("same_ds", "fragment_border"):
            a, b = complement(fg, algebra, scope), complement_bruteforce(fg, algebra, scope)
            assert sorted(map(tuple, a.collect())) == sorted(tuple(r) for r in b.select(*a.columns).collect())
    a = excursions(fg, BOM).select("frag", "src", "dst", "val")
    assert sorted(map(tuple, a.collect())) == sorted(map(tuple, excursions_bruteforce(fg, BOM).collect()))
