import numpy as np

from fragclosure.llm import toxicity as tox

SF, SF2 = "/root/testdata/sf0.001", "/root/testdata/sf0.1"


def test_gradient_steps_lower_the_loss_and_order_thresholds():
    r = np.random.default_rng(0)
    x = r.random((400, 5))
    y = np.digitize(x @ np.array([3.0, -2, 1, 0, 0]) + r.normal(0, 0.2, 400), [0, 1, 2])
    w, t = tox.fit_ordinal(x, y)
    assert (np.diff(t) > 0).all()
    c = 1 / (1 + np.exp(-((x @ w)[:, None] - t)))
    assert np.corrcoef(c.sum(1), y)[0, 1] > 0.85


def test_held_out_accuracy(spark):
    docs, labels = spark.read.parquet(f"{SF2}/documents.parquet"), spark.read.parquet(f"{SF2}/labels.parquet")
    train = labels.where("crc32(cast(cast(doc_id as string) as binary)) % 3 <> 0")
    model = tox.fit(docs, train)
    test = labels.join(train, "doc_id", "left_anti")
    rows = tox.scored(docs.join(test, "doc_id").select("doc_id", "text", "toxic"), model).collect()
    toxic = [r.toxic_p >= model.reject for r in rows if r.toxic]
    clean = [r.toxic_p >= model.reject for r in rows if not r.toxic]
    # one in twenty of these toxic labels stands on a text without any toxic word
    assert len(toxic) > 5 and np.mean(toxic) >= 0.92 and np.mean(clean) <= 0.005


def test_query_judges_every_document(spark):
    docs, labels = spark.read.parquet(f"{SF2}/documents.parquet"), spark.read.parquet(f"{SF2}/labels.parquet")
    rows = tox.judge(docs, labels).collect()
    assert len(rows) == docs.count() and {r.grade for r in rows} <= set(range(tox.GRADES))
    assert all(0 <= r.severity <= tox.GRADES - 1 for r in rows)


def test_odd_rows(spark):
    docs = spark.createDataFrame([(1, None, 0.5), (2, "", 0.5), (3, "scum", 0.5), (3, "scum", 0.5)], "doc_id long, text string, severity double")
    none = spark.createDataFrame([], "doc_id long, toxic int, text string")
    some = spark.createDataFrame([(1, None, "x"), (None, 1, "x"), (3, 1, "x")], "doc_id long, toxic int, text string")
    for labels in (none, some):
        assert tox.clean(docs, labels).count() == 4 and tox.clean(docs, labels).columns == docs.columns
    assert tox.judge(docs.limit(0), none).count() == 0


def test_query_equals_a_plain_version(spark):
    """Every document's severity by adding up the model's weights in a loop, and the verdict by its threshold."""
    import math
    import re
    from collections import Counter

    docs, labels = spark.read.parquet(f"{SF2}/documents.parquet"), spark.read.parquet(f"{SF2}/labels.parquet")
    model = tox.fit(docs.select("doc_id", "text"), labels)
    got = {r.doc_id: r for r in tox.judge(docs, labels).collect()}
    for r in docs.limit(3000).collect():
        total = 0.0
        seen = Counter(w for w in re.findall(r"[^\W\d_]+", (r.text or "").lower()))
        hits = Counter()
        for w, n in seen.items():
            for f in [w, *["^" + w[:k] for k in tox.STARTS if len(w) > k]]:
                if f in model.weight:
                    hits[f] += n
        for f, n in hits.items():
            total += model.weight[f] * math.log(1 + n)
        p = [1 / (1 + math.exp(-max(-40.0, min(40.0, total - t)))) for t in model.thresholds]
        assert abs(got[r.doc_id].severity - sum(p)) < 1e-9 and got[r.doc_id].toxic == (p[0] >= model.reject)
