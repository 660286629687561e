import hashlib
import re

import numpy as np
import pandas as pd
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from fragclosure.llm import substrings as sub
from fragclosure.llm.queries import op7_substrings, oracle_sql

from .util import oracle, spark_rows

SF = "/root/testdata/sf0.001"


def brute(docs, window):
    """(doc, n_words, n_removed, sha) for rows (doc, text)."""
    words = [(d, re.findall(r"[^\x20\x09-\x0D]+", t or "")) for d, t in docs]
    owner = {}
    for d, w in words:
        for i in range(len(w) - window + 1):
            s = tuple(w[i : i + window])
            owner[s] = min(d, owner.get(s, d))
    out = []
    for d, w in words:
        gone = [False] * len(w)
        for i in range(len(w) - window + 1):
            if owner[tuple(w[i : i + window])] < d:
                gone[i : i + window] = [True] * window
        kept = " ".join(x for x, g in zip(w, gone, strict=True) if not g)
        out.append((d, len(w), sum(gone), hashlib.sha256(kept.encode()).hexdigest()))
    return sorted(out)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.lists(st.sampled_from("abc"), max_size=12), max_size=4), st.lists(st.sampled_from("abc"), max_size=14))
def test_matching_statistics(fed, seq):
    a = sub.SuffixAutomaton()
    for f in fed:
        a.feed(f)
    want = []
    for i in range(len(seq)):
        n = i + 1
        while n and not any("".join(seq[i + 1 - n : i + 1]) in "".join(f) for f in fed):
            n -= 1
        want.append(n)
    assert a.matching_statistics(seq) == want


def test_table_equals_brute_force_and_sql(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = op7_substrings(spark, SF)
    assert sorted(tuple(r) for r in rows.collect()) == brute([(r.doc_id, r.text) for r in docs.collect()], 13)
    assert spark_rows(rows) == oracle(oracle_sql()["op7_substrings"], SF)


def test_odd_rows(spark):
    r = np.random.default_rng(1)
    long = " ".join(map(str, r.integers(0, 4, 3000)))
    passage = " ".join(f"w{i}" for i in range(40))
    texts = [(1, None), (2, ""), (3, " \n "), (4, passage), (5, f"a b {passage} c"), (6, passage), (9, f"x {passage[30:]}"), (9, f"y {passage}"), (9, f"y {passage}"), (12, long), (11, long[200:4000]), (13, "same " * 50), (14, "same " * 30), (15, "é\xa0ü " * 20), (16, "é\xa0ü " * 20)]
    df = spark.createDataFrame([(*t, "k", 1) for t in texts], "doc_id long, text string, kept string, shard int")
    assert sorted(tuple(x) for x in sub.dedup(df).collect()) == brute(texts, 13)
    assert sorted(tuple(x) for x in sub.dedup(df, window=2).collect()) == brute(texts, 2)
    assert sub.dedup(df.limit(0)).count() == 0
    assert spark_rows(sub.dedup(df.where("doc_id < 9"))) == oracle(oracle_sql()["op7_substrings"], documents=pd.DataFrame(texts[:6], columns=["doc_id", "text"]))


def test_small_parts_and_routes(spark, monkeypatch):
    """The same rows when reference shards, routes and groups are cut as small as can be."""
    for name, v in (("PART_WORDS", 20), ("BLOCK_WORDS", 50), ("ROUTE_LOAD", 40), ("SHARD_BYTES", 200), ("GROUP_BYTES", 100), ("ROUTE_BYTES", 100)):
        monkeypatch.setattr(sub, name, v)
    r = np.random.default_rng(2)
    texts = [(i, " ".join(map(str, r.integers(0, 3, int(r.integers(0, 60)))))) for i in range(60)]
    df = spark.createDataFrame(texts, "doc_id long, text string")
    assert sorted(tuple(x) for x in sub.dedup(df, window=5).collect()) == brute(texts, 5)


def test_kept_text(spark):
    df = spark.createDataFrame([(1, "a b c d"), (2, "x a b c y"), (3, "q")], "doc_id long, text string")
    got = {r.doc_id: r.kept for r in sub.dedup(df, window=3, with_text=True).collect()}
    assert got == {1: None, 2: "x y", 3: None}


def test_windows_that_agree_in_half_a_hash(spark, monkeypatch):
    """Windows whose hashes share their upper 38 bits keep owners of their own."""
    plain = sub.gram_hashes
    monkeypatch.setattr(sub, "gram_hashes", lambda words, k: plain(words, k) >> np.uint64(38))
    texts = [(2, "f g h"), (5, "a b c"), (9, "x a b c y")]
    blocks = list(sub._window_blocks(64, 4, 3)(iter([pa.RecordBatch.from_pydict({"doc": [d for d, _ in texts], "t": [t for _, t in texts]})])))
    answers = sub._owners(4, 64)(pa.Table.from_batches(blocks))
    assert {b["shard"] for x in blocks for b in x.to_pylist()} == {0}
    held = [(int(d), r) for a in answers.to_pylist() for d, r in zip(np.cumsum(sub.unpack(a["docs"], np.int64)), sub.unpack(a["route"], np.int32), strict=True)]
    assert sorted(d for d, _ in held) == [5, 9] and dict(held)[5] == -1 and dict(held)[9] == sub._route(np.array([5]), 64)[0]
    table = pa.table({"doc": [5, 9], "row": [1, 2], "t": ["a b c", "x a b c y"]})
    rows = sub._spans(64, 64, 3)(table, answers).to_pylist()
    assert [(r["kind"], r["doc"]) for r in rows if r["kind"] > 1] == [(2, 5), (3, 9)]
