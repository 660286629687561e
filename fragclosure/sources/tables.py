"""Reading base tables and edge relations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE = "src long, dst long, w long"


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", src: str = "src", dst: str = "dst", w: str | None = None, schema: str | None = None, options: dict | None = None) -> DataFrame:
    """Edges from csv, json, parquet or orc with a given schema; rows without an end are rejected."""
    reader = spark.read.options(**(options or {}))
    df = (reader.schema(schema) if schema else reader).format(fmt).load(path)
    weight = F.col(w) if w else F.lit(1)
    return checked(df.select(F.col(src).cast("long").alias("src"), F.col(dst).cast("long").alias("dst"), weight.cast("long").alias("w")))


def checked(edges: DataFrame) -> DataFrame:
    """Rows with both ends and a weight of at least 1."""
    return edges.where("src is not null and dst is not null and w >= 1")


def quality(edges: DataFrame) -> DataFrame:
    """How many rows break a rule, in one pass."""
    return edges.agg(
        F.count("*").alias("n_rows"),
        F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("null_ends"),
        F.count_if(F.col("w") < 1).alias("bad_weights"),
        F.count_if(F.col("src") == F.col("dst")).alias("loops"),
    )


def merge_parallel(edges: DataFrame, how: str = "min") -> DataFrame:
    """One row for each arc: the smallest weight, the sum, any, or all kept."""
    if how == "keep":
        return edges
    if how == "distinct":
        return edges.select("src", "dst").distinct().withColumn("w", F.lit(1).cast("long"))
    return edges.groupBy("src", "dst").agg({"min": F.min, "sum": F.sum}[how]("w").alias("w"))


def to_directed(edges: DataFrame) -> DataFrame:
    """Each undirected row as both arcs."""
    back = edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])
    return edges.unionByName(back).distinct()


def encode_nodes(edges: DataFrame, keys: list[str] = ("src", "dst")) -> tuple[DataFrame, DataFrame]:
    """Edges with string ends as longs, and the dictionary (name, node): numbers follow the names' order.

    The numbers come from a range sort and each partition's size, so no task sees all names.
    """
    from .. import store

    names = edges.select(F.col(keys[0]).alias("name")).union(edges.select(keys[1])).where("name is not null").distinct()
    placed = store.stored(names.repartitionByRange("name").sortWithinPartitions("name").select("name", F.spark_partition_id().alias("part")))
    sizes = placed.groupBy("part").count().orderBy("part").collect()  # one row a partition
    before, total = {}, 0
    for r in sizes:
        before[r.part] = total
        total += r["count"]
    from pyspark.sql import Window

    base = edges.sparkSession.createDataFrame(list(before.items()) or [(0, 0)], "part int, base long")
    number = F.row_number().over(Window.partitionBy("part").orderBy("name")) - 1
    book = placed.withColumn("n", number).join(F.broadcast(base), "part").select("name", (F.col("base") + F.col("n")).alias("node"))
    rest = [c for c in edges.columns if c not in keys]
    out = edges.join(book.withColumnRenamed("name", keys[0]).withColumnRenamed("node", "_s"), keys[0]).join(book.withColumnRenamed("name", keys[1]).withColumnRenamed("node", "_d"), keys[1])
    return out.select(F.col("_s").alias("src"), F.col("_d").alias("dst"), *rest), book
