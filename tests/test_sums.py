import random

import pytest

from fragclosure.functions.algebra import BOM, Algebra, CyclicGraphError, RedesignRequired, grouped
from fragclosure.operators import closure as cl
from fragclosure.operators.complement import excursions
from fragclosure.operators.ds import ds_paths
from fragclosure.operators.fragmentation import check_locality, fragmented
from fragclosure.operators.updates import MaintainedSums

from .test_random import chain, whole


def table(df):
    return sorted((r.frag, r.via, r.src, r.dst, int(r.val)) for r in df.select("frag", "via", "src", "dst", "val").collect())


def test_sums_follow_single_arcs(spark):
    r = random.Random(21)
    rows = chain(r, n=3, per=7, arcs=9, dag=True)
    m = MaintainedSums(fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long")))
    done = 0
    for _ in range(12):
        f = r.choice([1, 2, 3])
        own = sorted({x for g, a, b, _ in rows if g == f for x in (a, b)})
        a, b = sorted(r.sample(own, 2))
        try:
            if done % 2:
                g, a, b, _ = r.choice(rows)
                m.delete(g, a, b)
                rows = [x for x in rows if x[:3] != (g, a, b)]
            elif not any(x[1:3] == (a, b) for x in rows):
                m.insert(f, a, b, 2)
                rows.append((f, a, b, 2))
        except RedesignRequired:
            continue
        done += 1
        again = fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))
        assert table(m.excursions) == table(excursions(again, BOM))
        if done == 4:
            break
    assert done == 4


def test_sums_refuse_cycles(spark):
    m = MaintainedSums(fragmented(spark.createDataFrame([(1, 1, 2, 1), (1, 2, 3, 1), (2, 3, 4, 1)], "frag int, src long, dst long, w long")))
    with pytest.raises(CyclicGraphError):
        m.insert(1, 3, 1, 1)
    with pytest.raises(RedesignRequired):
        m.insert(1, 1, 4, 1)


def test_paths_over_fragments(spark):
    rows = chain(random.Random(2))
    fg = fragmented(spark.createDataFrame(rows, "frag int, src long, dst long, w long"))
    want = {k: v for k, v in whole(rows).items() if k[0] < 3 and k[1] > 14}
    cost = {}
    for _, a, b, w in rows:
        cost[a, b] = min(w, cost.get((a, b), w))
    got = ds_paths(fg, cl.in_nodes(spark, range(3)), cl.in_nodes(spark, range(15, 40))).collect()
    assert {(r.src, r.dst): r.val for r in got} == want
    assert all(sum(cost[x] for x in zip(r.path[:-1], r.path[1:], strict=True)) == r.val and (r.path[0], r.path[-1]) == (r.src, r.dst) for r in got)


def test_locality(spark):
    from fragclosure.functions.algebra import MINCOST

    ring = fragmented(spark.createDataFrame([(1, 1, 10, 1), (1, 30, 40, 1), (2, 10, 20, 1), (3, 20, 30, 1), (4, 40, 4, 1)], "frag int, src long, dst long, w long"))
    assert {(r.frag, r.src, r.dst) for r in check_locality(ring, MINCOST).collect()} >= {(1, 10, 30)}
    line = fragmented(spark.createDataFrame([(1, 1, 10, 1), (2, 10, 2, 1)], "frag int, src long, dst long, w long"))
    assert check_locality(line, MINCOST).count() == 0


def test_an_algebra_of_ones_own(spark):
    longest = Algebra("longest", "long", 0, lambda a, b: a + b, grouped(lambda v: int(v.max()), "long"), True, lambda new, old: new > old)
    e = spark.createDataFrame([(1, 2, 1), (2, 3, 1), (1, 3, 5), (3, 4, 1)], "src long, dst long, w long")
    assert {(r.src, r.dst): r.val for r in cl.closure(e, longest).df.collect()}[1, 4] == 6


def test_components(spark):
    e = spark.createDataFrame([(5, 3), (3, 9), (20, 21), (7, 7)], "src long, dst long")
    assert {tuple(r) for r in cl.components(e).collect()} == {(3, 3), (5, 3), (9, 3), (20, 20), (21, 20), (7, 7)}
