import hashlib
import zlib

import numpy as np
import pytest

from fragclosure.llm import bpe, packing
from fragclosure.llm.queries import op1_pack, op2_bpe, vocabulary

ODD = ["", None, "a", "  spaced   out\n\nlines\t", "don't we'll I'M", "x<|endoftext|>y <|startoftext|>", "<|endoftext|>", "é ́x É ß İ Σας", "1234 5,6!!..", " nb sp\x1cfs\x85nel", "日本語 テキスト 😀😀", "<|endoftext|<|endoftext|> <", "same same same " * 50]


def _docs(spark, texts):
    return spark.createDataFrame([(i, t, "x") for i, t in enumerate(texts)], "doc_id long, text string, ids string")


def _check(rows, texts):
    t = bpe.load_tokenizer(vocabulary())
    assert len(rows) == len(texts)
    for r in rows:
        ids = t.encode(texts[r.doc_id] or "", add_special_tokens=False).ids
        assert r.n_tokens == len(ids)
        assert r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(t.decode(ids, skip_special_tokens=False).encode()).hexdigest()


def test_encoding_equals_the_library(spark):
    _check(bpe.digests(_docs(spark, ODD), vocabulary()).collect(), ODD)


def test_encoding_of_the_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    _check(op2_bpe(spark, sf).collect(), texts)


@pytest.mark.parametrize("texts", [[], [None], [""]])
def test_encoding_of_nothing(spark, texts):
    rows = bpe.digests(_docs(spark, texts), vocabulary()).collect()
    assert [r.n_tokens for r in rows] == [0] * len(texts)


def test_general_encode_then_decode(spark):
    t = bpe.load_tokenizer(vocabulary())
    enc = bpe.encode(_docs(spark, ODD), vocabulary())
    got = {r.doc_id: r.decoded for r in bpe.decode(enc, vocabulary()).collect()}
    assert got == {i: t.decode(t.encode(x or "", add_special_tokens=False).ids, skip_special_tokens=False) for i, x in enumerate(ODD)}


def _check_packing(rows, texts):
    t, at = bpe.load_tokenizer(vocabulary()), {}
    for i, x in texts.items():
        ids = t.encode(x or "", add_special_tokens=False).ids + [0]
        own = sorted((r for r in rows if r.doc_id == i), key=lambda r: r.piece)
        assert [(r.piece, r.start, r.length) for r in own] == [(k, s, min(2048, len(ids) - s)) for k, s in enumerate(range(0, len(ids), 2048))]
        for r in own:
            assert r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes())
            at.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for own in at.values():
        end = 0
        for offset, length in sorted(own):
            assert offset == end
            end += length
        assert end <= 2048
    return len(at)


def test_packing_of_the_table(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = op1_pack(spark, sf).collect()
    n = _check_packing(rows, texts)
    assert n <= 1.02 * sum(r.length for r in rows) / 2048 + 2


def test_packing_of_odd_texts(spark):
    rows = packing.pack_documents(_docs(spark, ODD), vocabulary()).collect()
    assert _check_packing(rows, dict(enumerate(ODD))) == 1
    assert packing.pack_documents(_docs(spark, []), vocabulary()).count() == 0


@pytest.mark.parametrize("seed", (0, 1, 4))
def test_rounds_pack_as_well_as_best_fit_decreasing(spark, seed):
    rng = np.random.default_rng(seed)
    cap = int(rng.integers(8, 60)) if seed < 4 else 2048
    sizes = rng.integers(1, cap + 1, 400) if seed % 2 else np.minimum(cap, rng.geometric(0.2 if seed < 4 else 0.003, 400))
    bins = []
    for s in sorted(sizes.tolist(), reverse=True):
        fit = [g for g in bins if g >= s]
        if fit:
            bins[bins.index(min(fit))] -= s
        else:
            bins.append(cap - s)
    values, counts = np.unique(sizes, return_counts=True)
    table = spark.createDataFrame([(int(v), int(c)) for v, c in zip(values, counts, strict=True)], "size long, n long")
    moves = [tuple(r) for r in packing.rounds(table, cap).collect()]
    used, ranks = {}, {}
    for length, rank, n, first, offset in moves:
        ranks.setdefault(length, []).extend(range(rank, rank + n))
        for q in range(first, first + n):
            used.setdefault(q, []).append((offset, length))
    assert {k: sorted(v) for k, v in ranks.items()} == {int(v): list(range(c)) for v, c in zip(values, counts, strict=True)}
    for own in used.values():
        own.sort()
        assert [o for o, _ in own] == np.cumsum([0] + [x for _, x in own])[:-1].tolist()
        assert sum(x for _, x in own) <= cap
    assert len(used) <= 1.01 * len(bins) + 1


def test_a_sweep_takes_the_smallest_gap_that_holds():
    moves, over, gaps, opened = packing.sweep([(5, 0, 3), (2, 0, 4)], [(6, 10, 1), (9, 20, 1)], 10, None)
    assert [m[:4] for m in moves if m[0] == 5] == [(5, 0, 1, 10), (5, 1, 1, 20)] and over == [(5, 2, 1), (2, 2, 2)] and opened is None
    assert sum(n for *_, n in gaps) == 1  # the gap of 1 that is left


def test_rows_without_an_id(spark):
    df = spark.createDataFrame([(None, "a b"), (1, "a b"), (1, "a b"), (None, None)], "doc_id long, text string")
    assert bpe.digests(df, vocabulary()).count() == 2 and packing.pack_documents(df, vocabulary()).count() == 2
