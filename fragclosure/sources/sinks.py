"""Where fragments, complements and results go."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession


def write_fragments(frag_edges: DataFrame, path: str, mode: str = "overwrite") -> None:
    """One folder a fragment, so that a route reads only its own. Small fragments end up in one file each."""
    frag_edges.repartition("frag").sortWithinPartitions("frag", "src").write.mode(mode).partitionBy("frag").parquet(path)


def read_fragments(spark: SparkSession, path: str, frags: list[int] | None = None) -> DataFrame:
    df = spark.read.parquet(path)
    return df.where(df.frag.isin(frags)) if frags is not None else df


def write_complement(comp: DataFrame, path: str, mode: str = "overwrite") -> None:
    """A copy for each of the two fragments that share the border."""
    comp.write.mode(mode).partitionBy("fi", "fj").parquet(path)


def write_bucketed(df: DataFrame, table: str, keys: list[str], buckets: int) -> None:
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)


def write_manifest(spark: SparkSession, path: str, **facts) -> None:
    """A one-row table naming the current versions; replacing it is what publishes an update."""
    spark.createDataFrame([(json.dumps(facts, sort_keys=True),)], "manifest string").coalesce(1).write.mode("overwrite").parquet(path)


def read_manifest(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.parquet(path).first()[0])


def noop(df: DataFrame) -> None:
    """Run a plan and keep nothing: for timing."""
    df.write.format("noop").mode("overwrite").save()


def export(df: DataFrame, path: str, fmt: str = "csv") -> None:
    df.write.mode("overwrite").option("header", True).format(fmt).save(path)
