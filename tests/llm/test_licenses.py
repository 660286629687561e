import re

import pandas as pd

from fragclosure.llm import licenses
from fragclosure.llm.queries import op10_licenses, oracle_sql

from .util import oracle, spark_rows

SF = "/root/testdata/sf0.001"

TEXTS = [
    None, "", "...", "MIT License", "mit-license, Mit LICENSE", "the gnu general public  license! Apache license; cc by-nc 4", "apache public license",
    "Permission is hereby granted, free of charge, to ANY kind person obtaining a copy of this software",
    "Licensed under the Apache License, Version 2.0 (the License)", "cc", "cc by cc by", "mít license ＭＩＴ license", "mit license " * 500 + "x " * 30000,
    "cc by cc by cc by cc by", "software is software is " * 9, "2.0 2.0 2.0 2.0 2.0", "4.0 4.0 4.0 4.0 4.0 4.0 " * 3, "under the gnu lesser general public license",
    "licensed under CC BY 4.0", "licensed under cc by sa 4 0", "licensed under cc by nc 4.0 or cc by sa 4 0", "public license " * 40,
    "this library is free software you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License",
]


def test_table_equals_sql(spark):
    assert spark_rows(op10_licenses(spark, SF)) == oracle(oracle_sql()["op10_licenses"], SF)


def test_cases_equal_sql(spark):
    frame = pd.DataFrame({"doc_id": range(len(TEXTS)), "text": TEXTS, "label": "x", "h": 1})
    df = spark.createDataFrame([(i, t, "x", 1) for i, t in enumerate(TEXTS)], "doc_id long, text string, label string, h int")
    got = licenses.scan(df)
    assert spark_rows(got) == oracle(oracle_sql()["op10_licenses"], documents=frame)
    by = {r.doc_id: r for r in got.collect()}
    assert (by[4].n_base, by[4].first_word, by[4].last_word, by[4].labels) == (2, 0, 2, "mit")
    assert by[5].base_labels == "apache,cc-by,gpl" and by[5].n_base == 3
    assert by[7].base_labels == "" and by[7].labels == "mit"  # a word put in, the end left out
    assert by[12].n_base == 500
    for i in range(13, len(TEXTS)):  # no label from grams that a text only repeats
        assert by[i].labels == {13: "cc-by", 18: "cc-by", 19: "cc-by,cc-by-sa", 20: "cc-by,cc-by-nc", 22: "lgpl"}.get(i, ""), i
    for r in by.values():
        n, base, extra, score = brute(TEXTS[r.doc_id])
        assert (r.n_words, r.base_labels, r.labels) == (n, ",".join(sorted(base)), ",".join(sorted(base | extra))) and abs(r.score - score) < 1e-9


def brute(text):
    """Words, labels of phrases, labels of wordings and the best share, by sliding each template over the text."""
    w = re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if c.isascii() else c for c in text or ""))
    base, extra, best = set(), set(), 0.0
    own = set(w)
    for t, label, exact, must in licenses.templates():
        if not own & set(t):
            continue
        n = len(t) - 1
        for start in range(-len(t), len(w)):
            slack = 0 if exact else licenses.SLACK
            found = {i for i in range(n) for k in range(slack + 1) if 0 <= start + i + k < len(w) - 1 and w[start + i + k : start + i + k + 2] == t[i : i + 2]}
            best = max(best, len(found) / n)
            if exact and len(found) == n:
                base.add(label)
            if not exact and len(found) >= licenses.SHARE * n - 1e-9 and set(must) <= found:
                extra.add(label)
    return len(w), base, extra, best


def test_rows_that_repeat_and_none(spark):
    df = spark.createDataFrame([(1, "mit license"), (1, "mit license"), (1, "x")], "doc_id long, text string")
    assert sorted(r.n_base for r in licenses.scan(df).collect()) == [0, 1, 1]
    assert licenses.scan(df.limit(0)).count() == 0


def test_no_python_in_the_plan(spark):
    plan = op10_licenses(spark, SF)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Pandas" not in plan and "Arrow" not in plan
