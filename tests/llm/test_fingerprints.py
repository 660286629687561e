import hashlib

import numpy as np

from fragclosure.llm import fingerprints as fp

SF = "/root/testdata/sf0.001"


def slow_sketch(text):
    """The same fingerprint without vectors: occurrence numbers by a counter, minima by sorting."""
    points = [ord(c) for c in text]
    k = min(fp.KMER, len(points))
    grams = [tuple(points[i : i + k]) for i in range(len(points) - k + 1)] if k else [()]
    seen, hashes = {}, []
    for g in grams:
        h = k
        for j, c in enumerate(g):
            h = (h + (c + 1) * int(fp._BASE[j + 1])) % 2**64
        h = int(fp.mix64(np.array([h], np.uint64))[0])
        n = seen.get(g, 0)
        seen[g] = n + 1
        hashes.append(int(fp.mix64(np.array([(h + n * int(fp._BASE[1])) % 2**64], np.uint64))[0]) if n else h)
    out = []
    for m in fp.MULTIPLIERS.tolist():
        picked = sorted(sorted(range(len(hashes)), key=lambda i: hashes[i] * m % 2**64)[: fp.PICKED])
        h = 0
        for i in picked:
            h = int(fp.mix64(np.array([(h * int(fp._BASE[3]) + hashes[i]) % 2**64], np.uint64))[0])
        out.append(h >> 32)
    return out


def test_sketch_equals_the_slow_one():
    for text in ("", "a", "abcdefg", "abcdefgh", "abab" * 40, "the quick brown fox " * 3, "日本語テキスト😀" * 5, "aaaaaaaaaaaaaaaaaaaa"):
        assert fp.sketch(text).tolist() == slow_sketch(text)
    long = "".join(chr(97 + (i * i * 7 + i // 3) % 26) for i in range(6000))
    assert fp.sketch(long).tolist() == slow_sketch(long)


def _check(got, docs):
    """docs: (id, text) in any order."""
    order = sorted(((d, t or "") for d, t in docs), key=lambda x: (-x[0], x[1]))
    want = []
    for i, (d, t) in enumerate(order):
        n = order[(i + 1) % len(order)][1]
        cut = len(t) // 3
        e = t[: len(t) - cut] + n[:cut]
        s, se, sn = fp.sketch(t), fp.sketch(e), fp.sketch(n)
        want.append((d, len(t), hashlib.sha256(e.encode()).hexdigest(), fp.spelled(s), fp.spelled(se), fp.likeness(s, se), fp.likeness(s, sn)))
    assert sorted(tuple(r) for r in got) == sorted(want)


def test_table_equals_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = fp.edit_study(docs).collect()
    _check(rows, [(r.doc_id, r.text) for r in docs.collect()])
    assert np.mean([r.near_edited for r in rows]) > 0.15 > np.mean([r.near_next for r in rows])


def test_odd_rows(spark):
    texts = [(5, None), (9, ""), (9, "zz top of the world"), (1, "x" * 70000), (3, "same text here"), (2, "same text here"), (7, "é😀" * 9)]
    df = spark.createDataFrame([(*t, 1, False) for t in texts], "doc_id long, text string, part int, extra boolean")
    _check(fp.edit_study(df).collect(), texts)
    _check(fp.edit_study(df.where("doc_id = 3")).collect(), texts[4:5])
    assert fp.edit_study(df.limit(0)).count() == 0
    one = {r.doc_id: r.fingerprint for r in fp.fingerprints(df.where("doc_id < 4")).collect()}
    assert one[2] == one[3] != one[1]


def test_order_matters():
    a, b = "alpha beta gamma delta epsilon zeta eta theta ", "one two three four five six seven eight nine "
    assert fp.likeness(fp.sketch(a * 3 + b * 3), fp.sketch(b * 3 + a * 3)) < 1
