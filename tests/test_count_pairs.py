import random

from fragclosure.operators import local as lo

from .test_on_the_way import closed


def test_pairs_are_counted_without_a_copy_of_the_arcs_for_each_block(spark, monkeypatch):
    """Loops, cycles and ways between them; more arcs than a closing task holds are still counted, not made."""
    rng = random.Random(8)
    own = {q: {(rng.randrange(n), rng.randrange(n)) for _ in range(m)} for q, n, m in ((0, 40, 50), (3, 60, 55), (4, 9, 30))}
    own[5] = {(k, k + 1) for k in range(90)} | {(20, 18), (50, 50)}
    arcs = spark.createDataFrame([(q, a, b) for q in own for a, b in own[q]], "q int, src long, dst long")
    monkeypatch.setattr(lo, "TASK_ARCS", 10)
    monkeypatch.setattr(lo, "closure", None)  # no pair becomes a row
    want = {q: len(closed(own[q])) for q in own}
    assert {r.q: r.pairs for r in lo.count_pairs(arcs).collect()} == want
    nodes, one = [k for k in range(91)], lo.np.ones(91, lo.np.int64)
    chain = lo.np.arange(90)
    monkeypatch.setattr(lo, "SIDE_BY_SIDE", 7)
    assert sum(lo._pairs_before(chain, chain + 1, lo.np.array(nodes), one, k, 4) for k in range(4)) == 91 * 90 // 2
