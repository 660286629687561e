from fragclosure.llm import common, jaccard


def test_growing_tables_are_never_broadcast(spark, monkeypatch):
    """Small as these tables are, joins of what grows with the input deal both sides: only the bitmap goes to every task."""
    docs = spark.createDataFrame([(i, " ".join(f"w{i // 3}_{j}" for j in range(30)) + f" x{i % 3}") for i in range(60)], "doc_id long, text string")
    plans, keep = [], common.written

    def noted(df, *rest):
        plans.append(df._jdf.queryExecution().executedPlan().toString())
        return keep(df, *rest)

    monkeypatch.setattr(jaccard, "written", noted)
    out = jaccard.join(docs)
    plans.append(out._jdf.queryExecution().executedPlan().toString())
    monkeypatch.setattr(common, "written", noted)
    common.connected_components(spark.createDataFrame([(1, 2), (2, 3), (5, 6)], "a long, b long"))
    assert len(plans) > 8 and not any("BroadcastHashJoin" in p for p in plans)
    assert {(r.doc_id, r.component_id) for r in out.collect()} == {(i, i // 3 * 3) for i in range(60)}
