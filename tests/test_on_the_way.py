import random

from fragclosure.functions.algebra import BOOLEAN
from fragclosure.operators import local as lo


def closed(arcs):
    pairs = set(arcs)
    while more := {(a, d) for a, b in pairs for c, d in arcs if b == c} - pairs:
        pairs |= more
    return pairs


def test_engines_close_what_a_question_can_use(spark, monkeypatch):
    """Arcs that no start reaches or that lead to no end never come to the engine; the rows are those of the whole closure."""
    rng = random.Random(5)
    own = {q: {(a, b) for a, b in ((rng.randrange(16), rng.randrange(16)) for _ in range(22)) if a != b} for q in (1, 2)}
    own[1] |= {(k, k + 1) for k in range(100, 130)}
    own[2] |= {(0, 300), (300, 301), (400, 401), (401, 0)}
    starts, ends = {1: {0, 3, 7}, 2: {0, 3, 400}}, {1: {3, 11, 12}, 2: {0, 11, 999}}
    arcs = spark.createDataFrame([(q, a, b, True) for q in own for a, b in own[q]], "q int, src long, dst long, val boolean")
    seeds, exits = (spark.createDataFrame([(q, n) for q in x for n in x[q]], "q int, node long") for x in (starts, ends))
    came, keep = [], lo._closed

    def noted(relation, name):
        came.append(relation.count())
        return keep(relation, name)

    monkeypatch.setattr(lo, "_closed", noted)
    got = {tuple(r) for r in lo.local(arcs, seeds, exits, BOOLEAN, identity=True, engine="naive").select("q", "src", "dst").collect()}
    want = {(q, a, b) for q in own for a, b in closed(own[q]) if a in starts[q] and b in ends[q] and a != b}
    assert got == want | {(q, n, n) for q in own for n in starts[q] & ends[q]} and want
    assert came and came[0] < 30  # neither the tail of 30 arcs nor what leads away is closed
    for leave in (exits, None):
        left = {tuple(r) for r in lo.on_the_way(arcs, seeds, leave).collect()}
        reach = {q: starts[q] | {b for a, b in closed(own[q]) if a in starts[q]} for q in own}
        back = {q: {x for p in own[q] for x in p} if leave is None else ends[q] | {a for a, b in closed(own[q]) if b in ends[q]} for q in own}
        assert left == {(q, a, b) for q in own for a, b in own[q] if a in reach[q] and b in back[q]}
