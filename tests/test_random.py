"""Random graphs: fragments change no answer, and maintained tables equal rebuilt ones."""

import random

import pytest

from fragclosure.functions.algebra import BOOLEAN, MINCOST, RedesignRequired
from fragclosure.operators import closure as cl
from fragclosure.operators.ds import ds_bill_of_material, ds_connection, ds_min_cost, ds_reachable
from fragclosure.operators.fragmentation import fragmented
from fragclosure.operators.updates import Maintained


def chain(r, n=4, per=9, arcs=16, dag=False):
    """Fragments of a chain that share two or three nodes with the next one."""
    rows, first = [], 0
    for f in range(1, n + 1):
        own = list(range(first, first + per))
        for _ in range(arcs):
            a, b = r.sample(own, 2)
            rows.append((f, min(a, b), max(a, b), r.randint(1, 4)) if dag or r.random() < 0.6 else (f, a, b, r.randint(1, 4)))
        first += per - r.randint(2, 3)
    seen = {}
    for f, a, b, w in rows:
        seen.setdefault((a, b), (f, a, b, w))
    return list(seen.values())


def whole(rows):
    """All-pairs costs by plain relaxation."""
    best = {}
    for _, a, b, w in rows:
        if a != b:
            best[a, b] = min(w, best.get((a, b), w))
    changed = True
    while changed:
        changed = False
        for (a, b), c in list(best.items()):
            for _, x, y, w in rows:
                if x == b and y != a and c + w < best.get((a, y), 1e9):
                    best[a, y] = c + w
                    changed = True
    return best


@pytest.mark.parametrize("seed", range(3))
def test_fragmented_answers_equal_whole_ones(spark, seed):
    r = random.Random(seed)
    rows = chain(r)
    fg = fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))
    all_ = sorted({x for row in rows for x in row[1:3]})
    a, b = r.sample(all_, 6), r.sample(all_, 6)
    want = {k: v for k, v in whole(rows).items() if k[0] in a and k[1] in b}
    got = ds_min_cost(fg, cl.in_nodes(spark, a), cl.in_nodes(spark, b), engine="loop" if seed == 2 else "auto")
    assert {(x.src, x.dst): x.val for x in got.collect()} == want
    assert {tuple(x) for x in ds_connection(fg, cl.in_nodes(spark, a), cl.in_nodes(spark, b)).collect()} == set(want)
    reach = ds_reachable(fg, cl.in_nodes(spark, a[:2]), MINCOST)
    assert {(x.src, x.dst): x.val for x in reach.collect()} == {k: v for k, v in whole(rows).items() if k[0] in a[:2]}


@pytest.mark.parametrize("seed", range(3))
def test_fragmented_sums_equal_whole_ones(spark, seed):
    r = random.Random(10 + seed)
    rows = chain(r, dag=True)
    fg = fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))
    all_ = sorted({x for row in rows for x in row[1:3]})
    a, b = all_[:5], all_[-8:]
    amount = {}

    def walk(start, n, q):
        for _, x, y, w in rows:
            if x == n:
                amount[start, y] = amount.get((start, y), 0) + q * w
                walk(start, y, q * w)

    for s in a:
        walk(s, s, 1)
    got = ds_bill_of_material(fg, cl.in_nodes(spark, a), cl.in_nodes(spark, b))
    assert {(x.src, x.dst): int(x.val) for x in got.collect()} == {k: v for k, v in amount.items() if k[1] in b and k[0] != k[1]}


@pytest.mark.parametrize("algebra", [BOOLEAN, MINCOST], ids=["connection", "cost"])
def test_random_updates(spark, algebra):
    r = random.Random(5)
    rows = chain(r, n=3, per=7, arcs=9)
    m = Maintained(fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long")), algebra)
    all_ = sorted({x for row in rows for x in row[1:3]})
    live = {(a, b) for _, a, b, _ in rows}
    for _ in range(7):
        if r.random() < 0.5 and live:
            a, b = r.choice(sorted(live))
            m.delete(a, b)
            live.discard((a, b))
        else:
            a, b = r.sample(all_, 2)
            if (a, b) in live:
                continue
            try:
                m.insert(a, b, r.randint(1, 3))
                live.add((a, b))
            except RedesignRequired:
                continue
        assert m.verify().count() == 0


def test_reversed_graph_swaps_answers(spark):
    rows = chain(random.Random(3))
    fg = fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))
    back = fragmented(spark.createDataFrame([(f, b, a, w) for f, a, b, w in rows], "frag int, src long, dst long, w long"))
    a, b = cl.in_nodes(spark, (0, 1, 2)), cl.in_nodes(spark, (14, 15, 16, 17))
    one = {(x.src, x.dst, x.val) for x in ds_min_cost(fg, a, b).collect()}
    assert one == {(x.dst, x.src, x.val) for x in ds_min_cost(back, b, a).collect()}
