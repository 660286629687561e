"""What a run cost and how right it was."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .sources.sinks import noop


def timed(make, runs: int = 1) -> tuple[float, object]:
    """Seconds of the fastest of some runs, and the last result. A DataFrame is run to its end."""
    best, out = float("inf"), None
    for _ in range(runs):
        t = time.perf_counter()
        out = make()
        if isinstance(out, DataFrame):
            noop(out)
        best = min(best, time.perf_counter() - t)
    return best, out


def speedup(central: float, parallel: float, processors: int) -> dict:
    return {"speedup": central / parallel, "efficiency": central / parallel / processors, "percent_of_central": 100 * parallel / central}


def equality(got: DataFrame, want: DataFrame) -> DataFrame:
    """(extra, missing): rows of one that the other lacks, counted with repeats."""
    cols = want.columns
    e = got.select(*cols).exceptAll(want).agg(F.count("*").alias("extra"))
    return e.crossJoin(want.exceptAll(got.select(*cols)).agg(F.count("*").alias("missing")))


def connection_average(edges: DataFrame, by: str | None = None) -> DataFrame:
    """Arcs by node, whole or for each fragment."""
    keys = [by] if by else []
    arcs = edges.groupBy(*keys).agg(F.count("*").alias("arcs"))
    ends = edges.select(*keys, F.explode(F.array("src", "dst")).alias("node")).distinct().groupBy(*keys).agg(F.count("*").alias("nodes"))
    both = arcs.join(ends, by) if by else arcs.crossJoin(ends)
    return both.withColumn("average", F.col("arcs") / F.col("nodes"))


def round_table(spark: SparkSession, closures: dict) -> DataFrame:
    """(engine, rounds, derived, new, duplicates, transferred) of named closures."""
    rows = [(name, *(int(c.metrics()[k]) for k in ("rounds", "derived", "new", "duplicates", "transferred"))) for name, c in closures.items()]
    return spark.createDataFrame(rows, "engine string, rounds int, derived long, new long, duplicates long, transferred long")


def activity(spark: SparkSession, event_log: str) -> DataFrame:
    """(stage, task, host, op, start, end, shuffled) from Spark's event log.

    ``op`` is J for stages with a join, U for unions and duplicate removal, T for the rest, which moves rows.
    """
    lines = spark.read.text(event_log)
    kind = F.get_json_object("value", "$.Event")
    stages = lines.where(kind == "SparkListenerStageCompleted").select(
        F.get_json_object("value", "$['Stage Info']['Stage ID']").cast("int").alias("stage"), F.get_json_object("value", "$['Stage Info']['RDD Info']").alias("rdds")
    )
    op = F.when(F.col("rdds").rlike("Join"), "J").when(F.col("rdds").rlike("Union|HashAggregate|WholeStageCodegen"), "U").otherwise("T")
    tasks = lines.where(kind == "SparkListenerTaskEnd").select(
        F.get_json_object("value", "$['Stage ID']").cast("int").alias("stage"),
        F.get_json_object("value", "$['Task Info']['Task ID']").cast("long").alias("task"),
        F.get_json_object("value", "$['Task Info']['Executor ID']").alias("host"),
        F.get_json_object("value", "$['Task Info']['Launch Time']").cast("long").alias("start"),
        F.get_json_object("value", "$['Task Info']['Finish Time']").cast("long").alias("end"),
        F.coalesce(F.get_json_object("value", "$['Task Metrics']['Shuffle Write Metrics']['Shuffle Records Written']").cast("long"), F.lit(0)).alias("shuffled"),
    )
    return tasks.join(F.broadcast(stages.select("stage", op.alias("op"))), "stage", "left")


def busy(tasks: DataFrame, slots: int, bucket_ms: int = 100) -> DataFrame:
    """(bucket, busy): mean busy slots in each stretch of time; a sweep without a global sort."""
    cut = tasks.withColumn("b", F.explode(F.sequence(F.floor(F.col("start") / bucket_ms), F.floor(F.col("end") / bucket_ms))))
    inside = F.least(F.col("end"), (F.col("b") + 1) * bucket_ms) - F.greatest(F.col("start"), F.col("b") * bucket_ms)
    return cut.groupBy(F.col("b").alias("bucket")).agg(F.least(F.lit(float(slots)), F.sum(inside) / bucket_ms).alias("busy"))


def parallelism(tasks: DataFrame, slots: int, bucket_ms: int = 100) -> DataFrame:
    """(mean_busy, share_all_busy, share_waiting) over the run."""
    b = busy(tasks, slots, bucket_ms)
    span = tasks.agg((F.floor(F.max("end") / bucket_ms) - F.floor(F.min("start") / bucket_ms) + 1).alias("n"))
    return b.agg(F.sum("busy").alias("s"), F.count_if(F.col("busy") >= slots - 0.05).alias("full")).crossJoin(span).select((F.col("s") / F.col("n") / slots).alias("mean_busy"), (F.col("full") / F.col("n")).alias("share_all_busy"), (1 - F.col("s") / F.col("n") / slots).alias("share_waiting"))


def idle_gaps(tasks: DataFrame) -> DataFrame:
    """(host, idle_ms): time an executor waited between its tasks."""
    w = Window.partitionBy("host").orderBy("start")
    gap = F.col("start") - F.max("end").over(w.rowsBetween(Window.unboundedPreceding, -1))
    return tasks.withColumn("gap", F.greatest(gap, F.lit(0))).groupBy("host").agg(F.sum("gap").alias("idle_ms"))
