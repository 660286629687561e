import pytest

from fragclosure.llm import toxicity

pipeline = pytest.importorskip("corpus_pipeline")

SF = "/root/testdata/sf0.001"


def test_stages_by_hand(spark):
    """Each stage against a plain version on the rows that its predecessor kept."""
    from .test_pairs import brute_jaccard
    from .test_substrings import brute

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    labels = spark.read.parquet(f"{SF}/labels.parquet")
    names = docs.columns
    model = toxicity.fit(docs, labels)
    first = pipeline.drop_toxic(spark, docs, SF)
    assert first.columns == names
    all_ = docs.collect()
    p = model.probabilities([r.text for r in all_])[:, 0]
    stay = {r.doc_id for r, x in zip(all_, p, strict=True) if x < model.reject}
    assert {r.doc_id for r in first.collect()} == stay and len(stay) > 0.7 * len(all_)
    second = pipeline.one_of_each_group(spark, first, SF)
    assert second.columns == names
    kept = {d for d, _, c, _ in brute_jaccard([(r.doc_id, r.text) for r in first.collect()]) if d == c}
    assert {r.doc_id for r in second.collect()} == kept
    third = pipeline.cut_passages(spark, second, SF)
    assert third.columns == names
    left = {d: n - gone for d, n, gone, _ in brute([(r.doc_id, r.text) for r in second.collect()], 13)}
    words = {d: n for d, n, _, _ in brute([(r.doc_id, r.text) for r in second.collect()], 13)}
    got = {r.doc_id: r for r in third.collect()}
    assert set(got) == {d for d in left if left[d] or not words[d]}
    assert all(len((r.text or "").encode().split()) == left[d] and r.n_chars == len(r.text) for d, r in got.items())
    last = pipeline.pack(spark, third, SF).collect()
    assert {r.doc_id for r in last} == set(got)


def test_run_and_contract(spark):
    rows = pipeline.run(spark, SF)
    assert rows.count() > 0 and [n for n, _ in pipeline.STAGES] == ["toxicity", "ngram_jaccard_join", "substring_dedup", "best_fit_packing"]


def test_odd_rows(spark, tmp_path):
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    rows = [(1, None, None, "s", None), (2, "", "en", None, 0), (2, "", "en", None, 0), (3, "a b c", "en", "s", 5)]
    for data in (rows, []):
        sf = str(tmp_path / f"t{len(data)}")
        spark.createDataFrame(data, schema).write.parquet(f"{sf}/documents.parquet")
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{sf}/labels.parquet")
        out = pipeline.run(spark, sf)
        assert {r.doc_id for r in out.collect()} == {r[0] for r in data}


def test_clashing_names_and_missing_ids(spark):
    """Stages keep columns that are called like their own, and rows without an id."""
    passage = " ".join(f"p{i}" for i in range(40))
    rows = [(1, f"{passage} one two", 5, "r1", "x", 9.0), (2, f"start here {passage}", 6, "r2", "y", 8.0), (None, passage, 7, "r3", "z", 7.0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, n_chars long, _row string, _kept string, severity double")
    out = {r._row: r for r in pipeline.cut_passages(spark, df, SF).collect()}
    assert pipeline.cut_passages(spark, df, SF).columns == df.columns
    assert out["r1"].text == rows[0][1] and out["r2"].text == "start here" and out["r2"].n_chars == 10 and out["r3"].text == passage
    named = df.withColumnRenamed("_row", "_nth").withColumnRenamed("_kept", "_toxicity")
    assert pipeline.one_of_each_group(spark, named, SF).columns == named.columns and pipeline.one_of_each_group(spark, named, SF).count() == 3
    scored = toxicity.scored(named, toxicity.fit(named, spark.createDataFrame([], "doc_id long, toxic int")))
    assert scored.columns.count("severity") == 1 and scored.count() == 3
