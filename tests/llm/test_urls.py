import numpy as np
import pytest

from fragclosure.llm import urls
from fragclosure.llm.queries import BLOCKED, RULES, op9_urls, oracle_sql

from .util import oracle, spark_rows

SF = "/root/testdata/sf0.001"


def test_table_equals_sql(spark):
    assert spark_rows(op9_urls(spark, SF)) == oracle(oracle_sql()["op9_urls"], SF)


CASES = [
    (None, ("", "", None, "allow")),
    ("no scheme", ("", "", None, "allow")),
    ("HTTP://Foo.Example.NET/en/x?y", ("foo.example.net", "/en/x", "example.net/en/", "allow")),
    ("a://example.net", ("example.net", "", None, "allow")),
    ("a://example.net/", ("example.net", "/", "net/", "block")),
    ("a://example.net/EN/", ("example.net", "/EN/", "net/", "block")),
    ("a://notexample.com/de/1", ("notexample.com", "/de/1", None, "allow")),
    ("a://x.example.com/de/1#f", ("x.example.com", "/de/1", "example.com/de/", "block")),
    ("a://b://c.org/fr/", ("b:", "//c.org/fr/", None, "allow")),
    ("a://q.org/fr/1", ("q.org", "/fr/1", "org/fr/", "allow")),
    ("a://www.spam-farm.example.org/x", ("www.spam-farm.example.org", "/x", None, "block")),
    ("a://É.org/\nfr", ("É.org", "/\nfr", None, "allow")),
]


def test_cases(spark):
    df = spark.createDataFrame([(i, u, "x") for i, (u, _) in enumerate(CASES)] + [(0, None, "x")], "page_id long, url string, verdict string")
    got = sorted(urls.judge(df, RULES, BLOCKED).collect(), key=lambda r: r.page_id)
    assert len(got) == len(CASES) + 1
    assert [tuple(r)[1:] for r in got[1:]] == [w for _, w in CASES]
    assert urls.judge(df.limit(0), RULES, BLOCKED).count() == 0


@pytest.mark.parametrize("digest", [lambda b: 7, lambda b: len(b) % 3])
def test_digests_that_collide(tmp_path, digest):
    words = [b"w%d" % i for i in range(50)]
    order = urls.DigestArray.build(words[:30] + words[:5], str(tmp_path / "d"), digest)
    assert len(order) == 30
    found = urls.DigestArray(str(tmp_path / "d"), digest).probe(words)
    assert [order[f] if f >= 0 else None for f in found] == words[:30] + [None] * 20


def test_empty_array(tmp_path):
    urls.DigestArray.build([], str(tmp_path / "d"))
    assert (urls.DigestArray(str(tmp_path / "d")).probe([b"a"]) == np.array([-1])).all()
