import copy
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from fragclosure.llm import bpe, lm
from fragclosure.llm.queries import SPACED_BPE, op8_lm, vocabulary

SF = "/root/testdata/sf0.001"


def tokens(text):
    return re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))


def base(docs):
    """(doc, held_out, n_tokens, n_known, train_tokens, base_score) by plain counting."""
    count = Counter()
    for d, t in docs:
        if zlib.crc32(str(d).encode()) % 10:
            count.update(tokens(t))
            count[None] += 1
    n, v = sum(count.values()), len(count)
    out = []
    for d, t in docs:
        own = [*tokens(t), None]
        out.append((d, zlib.crc32(str(d).encode()) % 10 == 0, len(own), sum(count[w] > 0 for w in own), n, sum(np.log10((count[w] + 0.1) / (n + 0.1 * (v + 1))) for w in own)))
    return sorted(out)


def test_windows_cover_each_target_once():
    for sizes in ([1, 6, 32, 33, 34, 200], [1], [59, 58, 60]):
        sizes = np.array(sizes, np.int64)
        ids = np.arange(sizes.sum())
        inputs, targets, at, live, doc = lm.windows_of(sizes, ids, 999_999)
        assert sorted(targets[live].tolist()) == ids.tolist() and (targets[live] == at[live]).all()
        starts = set((np.cumsum(sizes) - sizes).tolist())
        assert all(p == (999_999 if t in starts else t - 1) for p, t in zip(inputs[live].tolist(), targets[live].tolist(), strict=True))
        owner = np.repeat(np.arange(len(sizes)), sizes)
        assert (owner[at][live] == np.broadcast_to(doc[:, None], live.shape)[live]).all()


def test_word_tables_add_up():
    """After each beginning of a word, shares of what follows and what is left for the attention sum to one."""
    r = np.random.default_rng(1)
    words = {tuple(r.integers(0, 6, int(r.integers(1, 5))).tolist()): int(c) for c in r.integers(1, 50, 80)}
    lengths, ids, uses = np.array([len(w) for w in words]), np.array([i for w in words for i in w]), np.array(list(words.values()))
    tables = lm.WordTables(lengths, ids, uses)
    for begin in [(0,), (1, 2), (3, 3, 1), (5, 5, 5, 5)]:
        a, b = 0.0, None
        for nxt in range(6):
            w = np.array([*begin, nxt])
            pa_, pb_, _, _ = tables.mix(np.array([len(w)]), w)
            a += pa_[-1]
            assert b is None or b == pytest.approx(pb_[-1])
            b = pb_[-1]
        _, _, ea, eb = tables.mix(np.array([len(begin)]), np.array(begin))
        assert eb[0] == pytest.approx(b) and a + ea[0] + b == pytest.approx(1, abs=1e-4)


def _model(classes=4):
    r = np.random.default_rng(0)
    group = r.integers(0, classes, 30)
    group[29] = classes
    return lm.Attention(np.arange(30), group, classes + 1), r


def test_gradients_by_differences():
    m, r = _model()
    m.p = {k: v.astype(np.float64) for k, v in m.p.items()}
    ids, targets = r.integers(0, 30, (3, lm.WINDOW)), r.integers(0, 30, (3, lm.WINDOW))
    live = r.random((3, lm.WINDOW)) < 0.7
    _, grad = m.gradients(ids, targets, live)
    for name in m.p:
        at = np.unravel_index(np.abs(grad[name]).argmax(), grad[name].shape)
        old, eps = m.p[name][at], 1e-5
        m.p[name][at] = old + eps
        up, _ = m.gradients(ids, targets, live)
        m.p[name][at] = old - eps
        down, _ = m.gradients(ids, targets, live)
        m.p[name][at] = old
        assert (up - down) / (2 * eps) == pytest.approx(grad[name][at], rel=1e-3, abs=1e-7)


def test_later_ids_do_not_matter_and_probabilities_add_up():
    m, r = _model()
    ids = r.integers(0, 30, (2, lm.WINDOW))
    a, _ = m.forward(ids)
    changed = ids.copy()
    changed[:, 20:] = 1
    b, _ = m.forward(changed)
    a, b = (x.reshape(2, lm.WINDOW, -1) for x in (a, b))
    assert np.allclose(a[:, :20], b[:, :20], atol=1e-5)
    first = {int(g): i for i, g in enumerate(m.group)}
    total = sum(np.exp(m.log_probabilities(ids, np.full_like(ids, i))[0]) for i in first.values())
    assert np.allclose(total, 1, atol=1e-4)


def test_fitting_lowers_the_loss():
    m, r = _model()
    ids = (np.cumsum(r.integers(1, 3, (200, lm.WINDOW + 1)), 1)) % 29
    losses = m.fit((ids[:, :-1], ids[:, 1:], np.ones((200, lm.WINDOW), bool)), steps=120)
    assert np.mean(losses[-10:]) < 0.8 * np.mean(losses[:10])


def test_table(spark):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").collect()]
    rows = sorted(op8_lm(spark, SF).collect(), key=lambda r: r.doc_id)
    want = base(docs)
    assert [tuple(r)[:5] for r in rows] == [w[:5] for w in want]
    assert np.allclose([r.base_score for r in rows], [w[5] for w in want])
    assert all(np.isfinite(r.score) and r.score < 0 for r in rows)


def plain_score(text, model, inner, tables, data, end):
    """log10 of a text's probability, place by place, without windows' batches or blocks."""
    seq, mix, before = [], [], None
    for w in (text or "").encode().lower().split():
        n, ids = bpe.encode_spaced(data, [w])
        a, b, last_a, last_b = tables.mix(n, ids)
        for k, i in enumerate(ids.tolist()):
            seq.append(i)
            mix.append((True, *(before or (1.0, 0.0))) if k == 0 else (False, a[k], b[k]))
        before = last_a[0], last_b[0]
    seq.append(end)
    mix.append((True, *(before or (1.0, 0.0))))
    p, total, step = model.p, 0.0, lm.WINDOW - lm.OVERLAP
    for t, (begins, a, b) in enumerate(mix):
        first = 0 if t < lm.WINDOW else -(-(t - lm.WINDOW + 1) // step) * step
        seen = [end if k == 0 else seq[k - 1] for k in range(first, t + 1)]
        x = np.array([p["embed"][model.slot[i]] + p["place"][k] for k, i in enumerate(seen)], np.float64)
        query = x[-1] @ p["query"]
        weight = np.exp([query @ (y @ p["key"]) / lm.WIDTH**0.5 for y in x])
        h = np.tanh(x[-1] + sum(w * (y @ p["value"]) for w, y in zip(weight / weight.sum(), x, strict=True)))
        logits = h @ p["out"] + p["bias"][model.group[seen[-1]]]
        prob = np.exp(logits) / np.exp(logits).sum()
        own = prob[model.group[seq[t]]] * np.exp(inner[seq[t]])
        total += np.log10((a / prob[model.starts].sum() + b) * own if begins else a + b * own)
    return total


def test_scores_equal_plain_ones(spark, monkeypatch):
    """Every document's score against a place-by-place version with the learned weights and one table of all words."""
    kept, learn = {}, lm.learn
    monkeypatch.setattr(lm, "learn", lambda *a: kept.setdefault("model", learn(*a)))
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SF}/documents.parquet").limit(120).collect()] + [(100_000, None), (100_001, "Ünï x " * 30)]
    got = {r.doc_id: r.score for r in lm.score(spark.createDataFrame(docs, "doc_id long, text string"), vocabulary(SPACED_BPE)).collect()}
    with open(vocabulary(SPACED_BPE), "rb") as f:
        data = f.read()
    used = Counter()
    for d, t in docs:
        for w in (t or "").encode().lower().split():
            used[w] += not lm.held_out(d)
    n, ids = bpe.encode_spaced(data, list(used))
    tables = lm.WordTables(n, ids, np.array(list(used.values())))
    short = [(d, t) for d, t in docs if len(t or "") < 1500][:15]
    assert len(short) > 5
    for d, t in short:
        assert got[d] == pytest.approx(plain_score(t, *kept["model"], tables, data, bpe.spaced_size(vocabulary(SPACED_BPE))), rel=2e-3, abs=1e-3)


def test_blocks_go_on_from_the_start():
    m, r = _model()
    ids = (np.cumsum(r.integers(1, 3, (300, lm.WINDOW + 1)), 1)) % 29
    windows = ids[:, :-1], ids[:, 1:], np.ones((300, lm.WINDOW), bool)
    loss = lambda x: x.gradients(*windows)[0]
    first = loss(m)
    m.fit(windows, steps=60)
    second = loss(m)
    local = []
    for k in range(3):
        other = lm.Attention(m.slot, m.group, m.classes)
        other.unflat(m.flat())
        assert loss(other) == pytest.approx(second, rel=1e-4)
        other.fit_once(tuple(w[k * 100 : k * 100 + 100] for w in windows), k)
        local.append(other.flat())
    m.unflat(np.mean(local, 0))
    assert loss(m) < second < first


def test_held_out_documents_score_above_the_base(spark):
    held = [r for r in op8_lm(spark, "/root/testdata/sf0.1").collect() if r.held_out]
    assert len(held) > 500
    assert sum(r.score for r in held) > sum(r.base_score for r in held)
    assert np.mean([r.score > r.base_score for r in held]) > 0.7


def test_odd_rows(spark):
    texts = [(1, None), (2, ""), (3, "One TWO two É é\x1cx"), (3, "one"), (20, "zz " * 3000), (11, "a"), (5, "new words here")]
    df = spark.createDataFrame([(*t, 1) for t in texts], "doc_id long, text string, counts int")
    rows = lm.score(df, vocabulary(SPACED_BPE)).collect()
    got, want = sorted(tuple(r)[:6] for r in rows), base(texts)
    assert [g[:5] for g in got] == [w[:5] for w in want] and np.allclose([g[5] for g in got], [w[5] for w in want])
    assert lm.score(df.limit(0), vocabulary(SPACED_BPE)).count() == 0
    held = df.where("doc_id = 20" if zlib.crc32(b"20") % 10 == 0 else "false")
    assert all(np.isfinite(r.score) for r in lm.score(held, vocabulary(SPACED_BPE)).collect())


def test_spaced_ids_spell_the_words():
    with open(vocabulary(SPACED_BPE), "rb") as f:
        data = f.read()
    words = [b"hello", "größe".encode(), b"1234", b"a!b"]
    n, ids = bpe.encode_spaced(data, words)
    back = {i: w for w, i in bpe._ranks(data).items()}
    assert b"".join(back[i] for i in ids.tolist()) == b" " + b" ".join(words) and n.sum() == len(ids)


def test_word_tables_keep_every_word():
    """Buckets' and shards' answers are those of one table over all words, however many a bucket holds."""
    import pyarrow as pa

    with open(vocabulary(SPACED_BPE), "rb") as f:
        data = f.read()
    words = [b"w%d" % (i * 7919) for i in range(7000)]
    used = np.arange(len(words)) % 5  # some only in held-out documents
    held, shards = (slice(0, 3500), slice(3500, 7000)), 4
    bodies = [pa.table({"bucket": pa.array([k], pa.int32()), "block": pa.array([k], pa.int64()), "counts": [lm.pack(bpe.planes(used[h], 4))], "body": [lm.pack(b"\n".join(words[h]))]}) for k, h in enumerate(held)]
    buckets = [lm._bucket(data, bpe.spaced_size(vocabulary(SPACED_BPE)) + 1, shards)(b) for b in bodies]
    every = pa.concat_tables(buckets).to_pandas()
    asked = every[every.kind == 2]
    answers = pa.concat_tables([lm._shares(shards)(pa.Table.from_pandas(g, preserve_index=False)) for _, g in asked.groupby("shard")])
    n, ids = bpe.encode_spaced(data, words)
    starts = np.cumsum(n) - n
    want = lm.WordTables(n, ids, used).mix(n, ids)
    for k, h in enumerate(held):
        mine = buckets[k].filter(pa.compute.less(buckets[k].column("kind"), 2))
        out = lm._mixtures(shards)(mine, answers.filter(pa.compute.equal(answers.column("bucket"), k))).to_pylist()[0]
        mix = bpe._floats(lm.unpack(out["mix"]))
        got = lm.placed_mix(n[h], starts[h] - starts[h][0], *mix)
        at = slice(starts[h][0], starts[h][-1] + n[h][-1])
        for g, w, s in zip(got, want, (at, at, h, h), strict=True):
            assert np.allclose(g, w[s], rtol=1e-3, atol=1e-6)
    seen = used > 1
    assert (want[2][seen] > 0).all()  # no training word used twice or more lost its end


def test_arrays_used_again_change_nothing():
    m, r = _model()
    ids, targets = r.integers(0, 30, (9, lm.WINDOW)), r.integers(0, 30, (9, lm.WINDOW))
    live, space = r.random((9, lm.WINDOW)) < 0.7, lm.Space(keep=True)
    for n in (9, 2, 5):  # larger and smaller ones in turn
        i, t, on = ids[:n], targets[:n], live[:n]
        every = m.log_probabilities(i, t)
        some = m.log_probabilities(i, t, on, space)
        assert all(np.allclose(a[on], b, atol=1e-5) for a, b in zip(every, some, strict=True))
        want, got = m.gradients(i, t, on), m.gradients(i, t, on, space=space)
        assert np.isclose(want[0], got[0]) and all(np.allclose(want[1][k], got[1][k], atol=1e-6) for k in m.p)
    # steps as Adam states them, from the same weights
    plain, order = copy.deepcopy(m), np.random.default_rng(4).permutation(9)
    a, b = ({k: np.zeros(w.shape) for k, w in m.p.items()} for _ in range(2))
    for step, at in enumerate((order[:4], order[4:8], order[8:]), 1):
        _, grad = plain.gradients(ids[at], targets[at], live[at])
        for k, g in grad.items():
            a[k], b[k] = 0.9 * a[k] + 0.1 * g, 0.99 * b[k] + 0.01 * g * g
            plain.p[k] = (plain.p[k] - 0.02 * step / 20 * (1 - step / 4) * (a[k] / (1 - 0.9**step)) / (np.sqrt(b[k] / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
    m._adam((ids, targets, live), [order[:4], order[4:8], order[8:]], 0.02, False)
    assert all(np.allclose(m.p[k], plain.p[k], atol=2e-5) for k in m.p)


def test_graph_does_what_numpy_does(monkeypatch):
    """Also for weights whose logits are clipped; and fitting by it ends where numpy's ends."""
    from fragclosure.llm import kernels

    pytest.importorskip("onnxruntime")
    assert kernels.session("score", False) is not None
    used, session = [], kernels.session
    monkeypatch.setattr(kernels, "session", lambda *a: used.append(a) or session(*a))
    m, r = _model()
    ids, targets = r.integers(0, 30, (300, lm.WINDOW)), r.integers(0, 30, (300, lm.WINDOW))
    live = r.random((300, lm.WINDOW)) < 0.7
    fitted = copy.deepcopy(m)
    fitted.fit_once((ids.astype(np.uint16), targets.astype(np.uint16), live), 3)
    large = copy.deepcopy(m)
    large.p["out"] *= 200
    large.p["query"] *= 40
    got = [(x.log_probabilities(ids[:9], targets[:9], live[:9]), x.log_probabilities(ids[:9], targets[:9]), x.gradients(ids[:9], targets[:9], live[:9], loss=False)[1]) for x in (m, large)]
    assert {c for _, c in used} == {False, True} and {w for w, _ in used} == {"score", "gradients"}
    monkeypatch.setattr(kernels, "session", lambda *a: None)
    for x, (some, every, grad) in zip((m, large), got, strict=True):
        assert all(np.allclose(a, b, rtol=1e-5, atol=1e-4) for a, b in zip(some, x.log_probabilities(ids[:9], targets[:9], live[:9]), strict=True))
        assert all(np.allclose(a, b, rtol=1e-5, atol=1e-4) for a, b in zip(every, x.log_probabilities(ids[:9], targets[:9]), strict=True))
        want = x.gradients(ids[:9], targets[:9], live[:9], loss=False)[1]
        assert set(grad) == set(want) and all(np.allclose(grad[k], want[k], rtol=1e-3, atol=1e-5 * np.abs(want[k]).max() + 1e-7) for k in want)
    m.fit_once((ids.astype(np.uint16), targets.astype(np.uint16), live), 3)
    assert np.allclose(m.flat(), fitted.flat(), atol=1e-5)


def test_neighbours_are_summed_pair_by_pair():
    r = np.random.default_rng(2)
    ids, sign = r.integers(0, 7, 200), lm.signs(7)
    want = np.zeros((7, 2 * lm.NEIGHBOURS))
    for a, b in zip(ids[:-1].tolist(), ids[1:].tolist(), strict=True):
        want[b, : lm.NEIGHBOURS] += sign[a]
        want[a, lm.NEIGHBOURS :] += sign[b]
    assert np.allclose(lm.neighbours(ids, sign), want, atol=1e-4) and not lm.neighbours(ids[:1], sign).any()


def test_graph_takes_places_of_one_class_together(monkeypatch):
    """Each live place is scored in one call for its id's class, whatever the number of windows; dead places have no gradient."""
    from fragclosure.llm import kernels

    pytest.importorskip("onnxruntime")
    m, r = _model()
    ids, targets = r.integers(0, 30, (300, lm.WINDOW)), r.integers(0, 30, (300, lm.WINDOW))
    live, rows, graphs = r.random((300, lm.WINDOW)) < 0.7, [], kernels.session("score", False)
    live[:3] = False

    class Watched:
        get_inputs = graphs[1].get_inputs

        def run(self, names, fed):
            rows.append(len(fed["h"]))
            return graphs[1].run(names, fed)

    monkeypatch.setattr(kernels, "session", lambda what, clipped: (graphs[0], Watched()))
    got = m.log_probabilities(ids, targets, live, lm.Space(keep=True))
    assert sum(rows) == live.sum() and len(rows) == len(np.unique(m.group[ids[live]]))
    assert len(m.log_probabilities(ids[:3], targets[:3], live[:3])[0]) == 0
    monkeypatch.undo()
    large = copy.deepcopy(m)
    large.p["out"] *= 200  # whose logits are clipped
    for x in (m, large):
        _, grad = x.gradients(ids[:9], targets[:9], live[:9], loss=False)
        _, none = x.gradients(ids[:3], targets[:3], live[:3], loss=False)
        assert not any(g.any() for g in none.values())
        _, other = x.gradients(ids[3:9], targets[3:9], live[3:9], loss=False)
        assert all(np.allclose(grad[k], other[k], rtol=1e-4, atol=1e-6) for k in grad)
    monkeypatch.setattr(kernels, "session", lambda *a: None)
    assert all(np.allclose(a, b, rtol=1e-5, atol=1e-4) for a, b in zip(got, m.log_probabilities(ids, targets, live), strict=True))
