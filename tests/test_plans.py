"""What plans look like, and that the entry point works without the training-data part."""

import importlib.util
import os
import pathlib
import shutil
import subprocess
import sys

import pytest
from pyspark.sql import functions as F

from fragclosure import catalog
from fragclosure.functions.algebra import BOOLEAN
from fragclosure.operators import closure as cl
from fragclosure.operators.fragmentation import fragmented
from fragclosure.sources import sinks
from fragclosure.sources.graphs import NETWORKS
from fragclosure.sources.tables import load


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_a_route_reads_only_its_fragments(spark, sf, tmp_path):
    edges = NETWORKS["net8"][0].df(spark, sf)
    sinks.write_fragments(edges, str(tmp_path / "f"))
    text = plan(sinks.read_fragments(spark, str(tmp_path / "f"), [1, 2]).select("src", "dst"))
    assert "PartitionFilters: [isnotnull(frag" in text or "frag#" in text.split("PartitionFilters")[1][:60]
    assert "w:bigint" not in text.split("ReadSchema")[1]


def test_filters_and_columns_reach_the_scan(spark, sf):
    text = plan(load(spark, sf, "lineitem", ["l_orderkey", "l_partkey"]).where("l_orderkey < 10"))
    assert "LessThan(l_orderkey,10)" in text and "l_comment" not in text and "l_tax" not in text.split("ReadSchema")[1]


def test_a_round_joins_in_the_engine(spark, sf):
    e = NETWORKS["net3b"][0].df(spark, sf).drop("frag")
    text = plan(cl.closure(e, BOOLEAN, cl.in_nodes(spark, [0]), max_hops=3).df)
    assert "Python" not in text and "CartesianProduct" not in text


def test_stored_index_and_lookup(spark, sf, tmp_path):
    e = cl.in_nodes(spark, range(6)).select(F.col("node").alias("src"), (F.col("node") + 1).alias("dst"))
    cl.materialize_closure(e, str(tmp_path / "c"))
    assert cl.lookup(spark, str(tmp_path / "c"), 0, 6) and not cl.lookup(spark, str(tmp_path / "c"), 6, 0)


def test_reach_summary(spark):
    e = spark.createDataFrame([(1, 2), (1, 3), (2, 4), (3, 4), (4, 5)], "src long, dst long")
    labels, rest = cl.reach_summary(e)
    by = {r.node: r for r in labels.collect()}
    inside = lambda a, b: by[a].low < by[b].low < by[a].high
    assert inside(1, 5) and inside(2, 5) and not inside(3, 5)
    assert {tuple(r) for r in rest.collect()} == {(3, 4)}


def test_work_of_lanes(spark, sf):
    from fragclosure.sources.graphs import random_relation

    e = random_relation(25, 2).df(spark, sf)
    lanes, central, filters = (f(e, count_work=True).metrics() for f in (cl.power_splitting, cl.smart_delta_closure, cl.filtered_powers))
    assert lanes["duplicates"] > central["duplicates"] and filters["transferred"] > 2 * filters["new"]


def test_activity_from_an_event_log(tmp_path, spark):
    from fragclosure import measures

    event = '{"Event":"SparkListenerTaskEnd","Stage ID":%d,"Task Info":{"Task ID":%d,"Executor ID":"%s","Launch Time":%d,"Finish Time":%d},"Task Metrics":{"Shuffle Write Metrics":{"Shuffle Records Written":5}}}'
    stage = '{"Event":"SparkListenerStageCompleted","Stage Info":{"Stage ID":0,"RDD Info":[{"Name":"SortMergeJoin"}]}}'
    (tmp_path / "log").write_text("\n".join([event % (0, 1, "a", 0, 1000), event % (0, 2, "b", 0, 500), event % (0, 3, "b", 700, 1000), stage]))
    tasks = measures.activity(spark, str(tmp_path / "log"))
    assert {r.op for r in tasks.collect()} == {"J"}
    r = measures.parallelism(tasks, 2).first()
    assert 0.75 < r.mean_busy < 0.95 and 0 < r.share_all_busy < 1
    assert {x.host: x.idle_ms for x in measures.idle_gaps(tasks).collect()} == {"a": 0, "b": 200}
    assert measures.speedup(6.59, 3.29, 3)["speedup"] > 2


def test_entry_and_its_parts(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 4
    assert set(entry.oracle_sql()) <= set(entry.queries())
    if importlib.util.find_spec("fragclosure.llm"):
        assert sum(n.startswith("op") and n[2].isdigit() for n in entry.queries()) == 10


@pytest.mark.parametrize("pipeline_too", [True, False])
def test_library_without_the_training_data_part(tmp_path, pipeline_too):
    """Queries and the flagship in a copy without both folders, with and without the pipeline's file."""
    top = pathlib.Path(catalog.__file__).resolve().parent.parent
    shutil.copytree(top, tmp_path / "copy", ignore=shutil.ignore_patterns("llm", ".git", "__pycache__", ".pytest_cache", "spark-warehouse"))
    if pipeline_too:
        (tmp_path / "copy" / "corpus_pipeline.py").unlink(missing_ok=True)
    code = "import __spark_entry__ as e; from pyspark.sql import SparkSession; s = SparkSession.builder.master('local[2]').config('spark.ui.enabled', 'false').config('spark.sql.shuffle.partitions', '2').getOrCreate(); q = e.queries(); assert len(q) > 80 and not any(n.startswith('op') or n == 'pipeline' for n in q) and set(e.oracle_sql()) <= set(q)" + ("; assert e.entry(s).count() == 4" if pipeline_too else "")
    env = {**os.environ, "PYTHONPATH": str(tmp_path / "copy")}
    done = subprocess.run([sys.executable, "-c", code], cwd=tmp_path / "copy", env=env, capture_output=True, text=True, timeout=300)
    assert done.returncode == 0, done.stderr[-2000:]


def test_nothing_else_imports_the_training_data_part():
    code = "import sys; import fragclosure.catalog, fragclosure.measures, fragclosure.streaming.maintenance; assert not any(m.startswith('fragclosure.llm') for m in sys.modules)"
    assert subprocess.run([sys.executable, "-c", code], capture_output=True).returncode == 0


def test_sources_and_sinks(spark, tmp_path):
    from fragclosure.sources.tables import read_edges

    df = spark.createDataFrame([(1, 2, 3), (4, 5, 0), (None, 1, 1)], "a long, b long, c long")
    for fmt in ("csv", "json", "parquet", "orc"):
        sinks.export(df, str(tmp_path / fmt), fmt)
        got = read_edges(spark, str(tmp_path / fmt), fmt, "a", "b", "c", "a long, b long, c long" if fmt in ("csv", "json") else None, {"header": "true"} if fmt == "csv" else None)
        assert [tuple(r) for r in got.collect()] == [(1, 2, 3)]
    fg = fragmented(spark.createDataFrame([(1, 1, 10, 1), (2, 10, 2, 1)], "frag int, src long, dst long, w long"))
    sinks.write_complement(fg.complement(BOOLEAN), str(tmp_path / "comp"))
    assert spark.read.parquet(str(tmp_path / "comp")).count() == 1
    sinks.write_bucketed(fg.edges, "edges_by_src", ["src"], 2)
    assert spark.table("edges_by_src").count() == 2
    spark.sql("DROP TABLE edges_by_src")
