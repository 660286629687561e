from collections import Counter

import numpy as np
import pytest

from fragclosure.llm import embeddings as emb
from fragclosure.llm import jaccard as jac
from fragclosure.llm.common import connected_components, maybe_among
from fragclosure.llm.queries import op3_jaccard, op5_embeddings, oracle_sql

from .util import oracle, spark_rows

SF = "/root/testdata/sf0.001"


def components(n, pairs):
    root = list(range(n))
    for _ in range(n):
        before = list(root)
        for a, b in pairs:
            root[a] = root[b] = min(root[a], root[b])
        if before == root:
            break
    return root


def brute_jaccard(docs, threshold=0.8, size=5):
    docs = sorted(docs)
    sets = []
    for _, t in docs:
        w = (t or "").encode().split()
        k = min(size, max(1, len(w)))
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if w else set())
    pairs = [(i, j) for i in range(len(docs)) for j in range(i) if sets[i] and sets[j] and len(sets[i] & sets[j]) >= threshold * len(sets[i] | sets[j]) - 1e-9]
    root = components(len(docs), pairs)
    n = [0] * len(docs)
    for i, j in pairs:
        n[i] += 1
        n[j] += 1
    cls = [min((j for j in range(len(docs)) if sets[j] and sets[j] == sets[i]), default=i) for i in range(len(docs))]
    return sorted((docs[i][0], docs[cls[i]][0], docs[root[i]][0], n[i]) for i in range(len(docs)))


def test_prefixes_get_shorter_until_the_recall_is_there(spark):
    assert jac.detection(0.8, jac.DEPTH) < jac.detection(0.8, jac.DEPTH - 1) and jac.detection(1.0, jac.DEPTH) == 1
    links = lambda *s: spark.createDataFrame([(i, 100 + i, x) for i, x in enumerate(s)], "a long, b long, likeness double")
    assert jac.estimated_recall(links(), 7, 0.8) == 1
    assert jac.estimated_recall(links(1.0, 0.99), 7, 0.8) >= jac.RECALL  # only close copies
    weak = [jac.estimated_recall(links(1.0, 0.99, 0.8, 0.82), d, 0.8) for d in (7, 6, 5)]
    assert weak == sorted(weak) and weak[0] < jac.RECALL < weak[-1]


def test_nodes_join_branches(spark):
    sketch = lambda *steps: np.array([*steps, *range(1000 * steps[0] + 20, 1000 * steps[0] + 20 + jac.TREES * jac.DEPTH - len(steps))], ">u2").tobytes()
    heads = spark.createDataFrame([(1, sketch(1, 2, 3)), (2, sketch(1, 2, 4)), (3, sketch(1, 5, 6)), (4, sketch(9, 9, 9)), (5, b"")], "doc long, sketch binary")
    at = lambda d: sorted({r.doc for r in jac.trie_level(heads, d).collect()})
    assert at(2) == [1, 2] and at(1) == [1, 2, 3] and 5 not in at(jac.DEPTH)


def test_measured_recall(spark):
    """Links of every hundredth document against all others, exactly, at sf0.1."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    got = {r.doc_id: r for r in jac.join(docs).collect()}
    sets = {}
    for r in docs.collect():
        w = (r.text or "").encode().split()
        k = min(5, max(1, len(w)))
        sets[r.doc_id] = {hash(tuple(w[i : i + k])) for i in range(len(w) - k + 1)} if w else set()
    by = {}
    for d, s in sets.items():
        for x in s:
            by.setdefault(x, []).append(d)
    want = missed = 0
    for q in [d for d in sets if d % 100 == 0 and sets[d]]:
        both = Counter(d for x in sets[q] for d in by[x] if d != q)
        near = [d for d, n in both.items() if n >= 0.8 * (len(sets[q]) + len(sets[d]) - n) - 1e-9]
        want += len(near)
        missed += sum(got[d].component_id != got[q].component_id for d in near) + abs(len(near) - got[q].n_links)
    assert want > 0 and missed <= 0.1 * want


def test_table_equals_brute_force(spark):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    assert sorted(tuple(r) for r in op3_jaccard(spark, SF).collect()) == brute_jaccard(docs)


@pytest.mark.parametrize("block", [1500, 7])
def test_edited_copies(spark, monkeypatch, block):
    monkeypatch.setattr(jac, "BLOCK", block)
    r = np.random.default_rng(4)
    docs = [(1, None), (2, ""), (3, " "), (4, "a b"), (5, "a b"), (6, "a b c d e"), (7, "a  b c\nd e")]
    base = [f"w{x}" for x in r.integers(0, 5000, 120)]
    for i in range(30):
        w = list(base)
        for p in r.integers(0, 120, i % 5):
            w[p] = f"e{i}"
        docs.append((100 + i, " ".join(w)))
    docs += [(300, "z " * 9000), (301, "z " * 8000)]
    df = spark.createDataFrame([(*d, 1) for d in docs], "doc_id long, text string, size int")
    assert sorted(tuple(x) for x in jac.join(df).collect()) == brute_jaccard(docs)
    kept = {x.doc_id for x in jac.keep_one(df).collect()}
    assert kept == {d for d, _, c, _ in brute_jaccard(docs) if d == c} and jac.keep_one(df).columns == df.columns


def test_jaccard_of_nothing(spark):
    df = spark.createDataFrame([], "doc_id long, text string")
    assert jac.join(df).count() == 0
    twice = spark.createDataFrame([(1, "a b c"), (1, "d e f"), (1, "a b c"), (2, "a b c")], "doc_id long, text string")
    assert jac.join(twice).count() == 2
    judged = {r.doc_id: r.class_id for r in jac.join(twice).collect()}
    same = jac.keep_one(twice).collect()
    assert [r.text for r in same if r.doc_id == 1] == (["a b c"] if judged[2] == 1 else ["d e f"]) and len(same) == (1 if judged[2] == 1 else 2)
    no_id = spark.createDataFrame([(None, "a"), (None, "a"), (3, None)], "doc_id long, text string")
    assert jac.join(no_id).count() == 1 and jac.keep_one(no_id).count() == 3


def test_components(spark):
    r = np.random.default_rng(0)
    pairs = [(int(a), int(b)) for a, b in r.integers(0, 400, (260, 2))] + [(1000 + i, 1001 + i) for i in range(70)] + [(2000, 2001 + i) for i in range(50)]
    got = {x.node: x.component for x in connected_components(spark.createDataFrame(pairs, "a long, b long")).collect()}
    nodes = sorted({x for p in pairs if p[0] != p[1] for x in p})
    place = {n: i for i, n in enumerate(nodes)}
    root = components(len(nodes), [(place[a], place[b]) for a, b in pairs if a != b])
    assert got == {n: nodes[root[i]] for i, n in enumerate(nodes)}


def brute_embeddings(rows, threshold=0.9):
    rows = sorted(rows)
    good = [v is not None and len(v) > 0 and all(c is not None and np.isfinite(c) for c in v) and any(v) for _, v in rows]
    u = [np.array(v, float) / np.linalg.norm(v) if g else None for (_, v), g in zip(rows, good, strict=True)]
    pairs = [(i, j) for i in range(len(rows)) for j in range(i) if good[i] and good[j] and len(u[i]) == len(u[j]) and u[i] @ u[j] >= threshold]
    root = components(len(rows), pairs)
    return sorted((rows[i][0], sum(i in p for p in pairs), rows[root[i]][0], root[i] == i) for i in range(len(rows)))


def test_embeddings_equal_sql(spark):
    assert spark_rows(op5_embeddings(spark, SF)) == oracle(oracle_sql()["op5_embeddings"], SF)


@pytest.mark.parametrize("cell,leaf", [(4096, 256), (20, 4)])
def test_embeddings_cases(spark, monkeypatch, cell, leaf):
    monkeypatch.setattr(emb, "CELL", cell)
    monkeypatch.setattr(emb, "LEAF", leaf)
    r = np.random.default_rng(3)
    rows = [(i, r.normal(size=3).round(2).tolist()) for i in range(150)]
    rows += [(200 + i, [1.0, 2.0, 3.0]) for i in range(40)] + [(300, None), (301, [0.0, 0.0, 0.0]), (302, [1.0, None, 2.0]), (303, [float("nan"), 1.0, 1.0]), (304, [float("inf"), 1.0, 1.0]), (305, []), (306, [2.0, 4.0, 6.0]), (307, [1.0, 0.0]), (308, [1.0, 0.1]), (309, [1.0, 0.0, 0.0, 0.0]), (310, [2.0, 0.0, 0.0, 0.0])]
    df = spark.createDataFrame([(*x, 1) for x in rows], "vec_id long, embedding array<double>, size int")
    assert sorted(tuple(x) for x in emb.near_duplicates(df).collect()) == brute_embeddings(rows)
    assert emb.near_duplicates(df.limit(0)).count() == 0
    assert emb.near_duplicates(df.where("vec_id in (300, 301)")).count() == 2


def test_dual_traversal_finds_every_pair(monkeypatch):
    monkeypatch.setattr(emb, "LEAF", 5)
    r = np.random.default_rng(5)
    x = emb.unit(np.concatenate([r.normal(size=(200, 8)), *(r.normal(size=(1, 8)) + 0.05 * r.normal(size=(60, 8)) for _ in range(5))]))
    for spread in (1, 8):
        monkeypatch.setattr(emb, "SPREAD", spread)
        node = emb.tree(x, np.arange(len(x)))
        got = {(int(i), int(j)) for a, b in emb.dual_traversal(x, node, node, 0.9) for i, j in zip(a, b, strict=True)}
        assert got == {(i, j) for i, j in zip(*np.nonzero(x @ x.T >= 0.9), strict=True)}


def test_cover_tree_levels_are_nested_and_halve(monkeypatch):
    monkeypatch.setattr(emb, "LEAF", 2)
    monkeypatch.setattr(emb, "SPREAD", 1)
    r = np.random.default_rng(6)
    x = emb.unit(np.concatenate([r.normal(size=(1, 4)) + 0.02 * r.normal(size=(80, 4)) for _ in range(6)]))
    away = lambda a, b: np.sqrt(np.maximum(0, 2 - 2 * (x[a] @ x[b].T)))
    todo, inner = [emb.tree(x, np.arange(len(x)))], 0
    while todo:
        node = todo.pop()
        assert node.centre in node.rows and abs(node.radius - away(node.rows, [node.centre]).max()) < 1e-7
        kids = node.children(x)
        if kids:
            inner += 1
            centres = [k.centre for k in kids]
            assert centres[0] == node.centre  # nested
            assert sorted(np.concatenate([k.rows for k in kids]).tolist()) == sorted(node.rows.tolist())
            level = kids[0].level
            assert level <= node.level / 2 and np.log2(node.level / level) % 1 == 0  # halving
            assert all(k.radius <= level + 1e-7 for k in kids)  # covering
            gap = away(centres, centres) + 9 * np.eye(len(kids))
            assert gap.min() > level - 1e-7  # apart
        todo += kids
    assert inner > 20


def test_top_levels(monkeypatch):
    r = np.random.default_rng(8)
    x = emb.unit(r.normal(size=(300, 6)))
    top = emb.Top(x, 40)
    assert top.chain.shape == (40, len(top.sizes)) and top.sizes[0] == 1 and top.sizes[-1] == 40 and (np.diff(top.sizes) >= 0).all()
    assert all((top.chain[:, k] < n).all() for k, n in enumerate(top.sizes))
    assert all(top.chain[c, k] == c for k, n in enumerate(top.sizes) for c in range(n))  # nested


def test_texts_without_a_group_stay_where_they_are(spark, monkeypatch):
    rows, keys = spark.range(20_000).withColumnRenamed("id", "doc"), spark.range(0, 20_000, 100).withColumnRenamed("id", "node")
    for bits, most in ((1 << 23, 210), (1 << 10, 20_000)):  # a full bitmap lets more through, and never holds a key back
        passed = {r.doc for r in maybe_among(rows, keys, "doc", bits).collect()}
        assert passed >= set(range(0, 20_000, 100)) and len(passed) <= most
    assert maybe_among(rows, keys.limit(0), "doc").isEmpty()
    moved, plain = [], jac.maybe_among
    monkeypatch.setattr(jac, "maybe_among", lambda *a: moved.append(plain(*a)) or moved[-1])
    words = lambda k: " ".join(f"w{k}x{i}" for i in range(30))
    docs = spark.createDataFrame([(k, words(k)) for k in range(50)] + [(50, words(7) + " more"), (51, None)], "doc_id long, text string")
    got = {r.doc_id: (r.component_id, r.n_links) for r in jac.join(docs).collect()}
    assert got == {k: (k, 0) for k in range(52)} | {7: (7, 1), 50: (7, 1)}
    assert {r.doc for r in moved[0].collect()} == {7, 50}
