"""What the smallest tables do not show: more customers than 1500, more values than a sketch keeps, larger groups."""

import duckdb
import pytest
from pyspark.sql import functions as F

from fragclosure import catalog

from .util import duck_rows, spark_rows


@pytest.fixture(scope="module")
def wide(spark, tmp_path_factory):
    """Orders of 3000 customers, and a connection that reads them."""
    sf = str(tmp_path_factory.mktemp("wide"))
    key = F.pmod(F.xxhash64("id", F.lit(3)), F.lit(3000))
    price = (F.pmod(F.xxhash64("id", F.lit(4)), F.lit(500_000)) / 1.0).alias("o_totalprice")
    spark.range(1, 12_001).select(F.col("id").alias("o_orderkey"), key.alias("o_custkey"), price).coalesce(1).write.parquet(f"{sf}/orders.parquet")
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{sf}/orders.parquet/*.parquet'")
    return sf, con


def test_ends_in_one_fragment_are_all_that_the_graph_holds(spark, wide):
    sf, con = wide
    got = spark_rows(catalog.QUERIES["ds_same_fragment"](spark, sf))
    assert got == duck_rows(con, catalog.ORACLES["ds_same_fragment"]) and max(r[0] for r in got[1]) > 1500


def test_quantiles_are_exact(spark):
    """On more distinct values than an estimate keeps, with nulls, a null key and a group without values."""
    from fragclosure.operators.relational import quantiles

    con = duckdb.connect()
    con.execute("CREATE TABLE v AS SELECT i % 2 AS k, (i * 7919) % 1000003 AS w FROM range(200001) t(i) UNION ALL SELECT NULL, i FROM range(7) t(i) UNION ALL SELECT 5, NULL UNION ALL SELECT 0, NULL")
    want = con.execute("SELECT k, quantile_disc(w, 0.25), quantile_disc(w, 0.5), quantile_disc(w, 0.75), quantile_disc(w, 0), quantile_disc(w, 1) FROM v GROUP BY k ORDER BY k NULLS FIRST").fetchall()
    rows = spark.range(200_001).select((F.col("id") % 2).alias("k"), (F.col("id") * 7919 % 1_000_003).alias("w"))
    rows = rows.unionByName(spark.range(7).select(F.lit(None).cast("long").alias("k"), F.col("id").alias("w"))).unionByName(spark.createDataFrame([(5, None), (0, None)], "k long, w long"))
    got = quantiles(rows, ["k"], "w", [0.25, 0.5, 0.75, 0, 1]).orderBy(F.col("k").asc_nulls_first()).collect()
    assert [(r.k, *(r.q or [None] * 5)) for r in got] == want


def _reached(arcs):
    """{q: {start: {end: hops}}} by plain fronts, ways back to the start included."""
    near, got = {}, {}
    for q, a, b in arcs:
        near.setdefault(q, {}).setdefault(a, set()).add(b)
    for q, of in near.items():
        for s in of:
            seen, front, hops = {}, {s}, 0
            while front := {d for n in front for d in of.get(n, ())} - set(seen):
                hops += 1
                seen |= dict.fromkeys(front, hops)
            got.setdefault(q, {})[s] = seen
    return got


def _some_relations():
    import random

    r = random.Random(5)
    arcs = [(q, r.randrange(n), r.randrange(n)) for q, n, m in ((0, 150, 170), (1, 90, 300), (2, 200, 120)) for _ in range(m)]
    return [*arcs, (3, 7, 7), *((4, i, (i + 1) % 130) for i in range(130))]


def test_hops_and_pairs_are_counted_without_making_pairs(spark, monkeypatch):
    from fragclosure.operators import fragmentation, local

    monkeypatch.setattr(local, "SIDE_BY_SIDE", 64)
    monkeypatch.setattr(fragmentation, "closure", None)
    monkeypatch.setattr(local, "closure", None)
    arcs = _some_relations()
    reach = _reached(arcs)
    df = spark.createDataFrame(arcs, "q int, src long, dst long")
    assert {r.q: r.pairs for r in local.count_pairs(df).collect()} == {q: sum(map(len, of.values())) for q, of in reach.items()}
    fg = fragmentation.fragmented(df.select(F.col("q").alias("frag"), "src", "dst", F.lit(1).cast("long").alias("w")))
    longest = {q: max((h for s, seen in of.items() for d, h in seen.items() if s != d), default=None) for q, of in reach.items()}
    assert {r.frag: r.diameter for r in fragmentation.fragment_stats(fg, seeds=None).collect()} == longest


@pytest.mark.parametrize("engine", ["naive", "smart_delta", "stored", "seminaive"])
def test_engines_close_contracted_relations(spark, monkeypatch, engine):
    from fragclosure.functions.algebra import BOOLEAN
    from fragclosure.operators import local

    sizes, plain = [], local._closed
    monkeypatch.setattr(local, "_closed", lambda e, name: sizes.append(e.count()) or plain(e, name), raising=False)
    arcs = _some_relations()
    reach = _reached(arcs)
    seeds = [(q, n) for q in range(5) for n in range(0, 150, 7)]
    exits = [(q, n) for q in range(5) for n in range(0, 150, 2)]
    tables = [spark.createDataFrame(x, "q int, node long") for x in (seeds, exits)]
    df = spark.createDataFrame(arcs, "q int, src long, dst long")
    for cycles, free in ((True, False), (False, False), (False, True)):
        want = {(q, s, d) for q, s in seeds for d in reach[q].get(s, ()) if (free or (q, d) in exits) and (cycles or s != d)}
        got = local.local(df, tables[0], None if free else tables[1], BOOLEAN, engine=engine, include_cycles=cycles).collect()
        assert len(got) == len(want) and {tuple(r) for r in got} == want
    assert sizes and max(sizes) < len(set(arcs)) / 2


def test_nearest_in_blocks_makes_no_pairs(spark):
    """Groups beyond a block, copies whose ties go by key, a repeated key, nulls and a group of one."""
    import random

    from fragclosure.operators.relational import nearest

    r = random.Random(3)
    vectors = [[r.choice((-1.0, 0.5, 1.0)) for _ in range(6)] for _ in range(40)]
    rows = [(i, r.choice(vectors), i % 3) for i in range(300)] + [(7, vectors[0], 0), (900, vectors[1], 9), (901, None, 1), (902, vectors[2], None)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    con = duckdb.connect()
    con.execute("CREATE TABLE embeddings (vec_id BIGINT, embedding FLOAT[], label INTEGER)")
    con.executemany("INSERT INTO embeddings VALUES (?, ?, ?)", rows)
    sql = "SELECT src, dst, round(s, 9) AS s FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY round(s, 9) DESC, dst) AS k FROM (SELECT a.vec_id AS src, b.vec_id AS dst, list_dot_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) AS s FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id)) WHERE k <= 5"
    got = nearest(df, 5, "vec_id", "embedding", "label", block=32)
    # ties beyond the fifth place may fall on the null vector's row, whose products are all null
    full = lambda x: sorted((t for t in x if t[0] != 901), key=repr)
    assert full(tuple(t) for t in got.collect()) == full(con.execute(sql).fetchall())
    assert [tuple(t) for t in got.where("src = 901").orderBy("dst").collect()] == [(901, d, None) for d in (1, 4, 7, 10, 13)]
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "FlatMapCoGroupsInArrow" in plan and "zip_with" not in plan


def test_table_function_closes_fragments_in_arrays(spark, wide):
    sf, con = wide
    got = catalog.QUERIES["sql_surface"](spark, sf)
    assert "ArrowEvalPythonUDTF" in got._jdf.queryExecution().executedPlan().toString()
    assert spark_rows(got) == duck_rows(con, catalog.ORACLES["sql_surface"])


def test_border_pairs_are_told_without_the_rest(spark, monkeypatch):
    """Two fragments and a long tail that leads to no border; nothing closes border pairs or the tail one by one."""
    from fragclosure.functions.algebra import BOOLEAN, MINCOST
    from fragclosure.operators import complement as co
    from fragclosure.operators import local
    from fragclosure.operators.fragmentation import fragmented

    monkeypatch.setattr(local, "SIDE_BY_SIDE", 64)
    monkeypatch.setattr(co, "border_closure", None)
    monkeypatch.setattr(co, "closure", None)
    import random

    r = random.Random(8)
    arcs = [(f, r.randrange(100) + 60 * f, r.randrange(100) + 60 * f, r.randrange(1, 9)) for f in (0, 1) for _ in range(160)]
    arcs += [(1, 1000 + i, 1001 + i, 1) for i in range(60)] + [(1, 150, 1000, 1)]
    fg = fragmented(spark.createDataFrame(arcs, "frag int, src long, dst long, w long"))
    own = sorted(x.node for x in fg.border.collect())
    reach = _reached([(0, a, b) for _, a, b, _ in arcs])[0]
    want = sorted([(0, 1, a, b) for a in own for b in own if a == b or b in reach.get(a, ())])
    assert len(own) > 20 and sorted(tuple(x) for x in co.complement(fg, BOOLEAN).collect()) == want
    by = {x[:4]: x.val for x in co.complement_bruteforce(fg, MINCOST).collect()}
    assert sorted(by) == want
    assert co.leading_to(fg.edges, fg.border.select("node")).where("dst >= 1000").isEmpty()


def test_cheapest_ways_between_near_vectors_take_no_round_a_hop(spark, tmp_path, monkeypatch):
    """Vectors along arcs of a circle, whose ways have dozens of hops; then with one number in two labels."""
    import math

    from fragclosure.operators import closure

    rows = [(i, [math.cos(i / 50), math.sin(i / 50)], i % 2) for i in range(1, 121)] + [(0, [1.0, 0.0], None), (121, [0.5, 0.5], 2), (None, [1.0, 0.0], 1)]
    rounds = []
    loop = closure.closure
    monkeypatch.setattr(closure, "closure", lambda *a, **b: rounds.append(1) or loop(*a, **b))
    for name, own, loops in (("apart", rows, 0), ("shared", rows[:24] + [(7, [0.9, 0.1], 0)], 1)):
        sf, con = str(tmp_path / name), duckdb.connect()
        spark.createDataFrame(own, "vec_id long, embedding array<float>, label int").coalesce(1).write.parquet(f"{sf}/embeddings.parquet")
        con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{sf}/embeddings.parquet/*.parquet' WHERE vec_id IS NOT NULL")
        want = duck_rows(con, catalog.ORACLES["similarity_min_cost"])
        got = spark_rows(catalog.QUERIES["similarity_min_cost"](spark, sf))
        assert got == want and len(got[1]) >= (22 if loops else 118) and len(rounds) == loops
