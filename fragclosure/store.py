"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session; a temporary folder only for local sessions without one."""
    at = spark.conf.get("spark.checkpoint.dir", None)
    if not at:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        at = os.path.join(tempfile.gettempdir(), f"fragclosure-{os.getpid()}")
        spark.conf.set("spark.checkpoint.dir", at)
    return at.rstrip("/")


class Rounds:
    """Tables that a loop writes round by round, read back as one scan each.

    A round is cut from its lineage by its files, which outlive any executor; counting it reads only their footers.
    """

    def __init__(self, spark: SparkSession):
        self.spark, self.base, self.n = spark, f"{shared_dir(spark)}/rounds-{uuid.uuid4().hex}", 0
        _made(spark).append(self.base)
        self.parts: dict[str, list[str]] = {}
        self.schema: dict[str, object] = {}

    def add(self, name: str, df: DataFrame, by: tuple[str, ...] = ()) -> int:
        """Append rows to a table, in a folder for each value of ``by``; returns how many came."""
        self.n += 1
        path = f"{self.base}/{name}-{self.n}"
        df.write.partitionBy(*by).parquet(path)
        self.parts.setdefault(name, []).append(path)
        self.schema[name] = df.schema
        return self.last(name).count()

    def put(self, name: str, df: DataFrame) -> int:
        """Replace a table."""
        old = self.parts.pop(name, [])
        try:
            return self.add(name, df)
        except Exception:
            self.parts[name] = old
            raise

    def all(self, name: str) -> DataFrame:
        return self.spark.read.schema(self.schema[name]).parquet(*self.parts[name])

    def last(self, name: str) -> DataFrame:
        return self.spark.read.schema(self.schema[name]).parquet(self.parts[name][-1])


def stored(df: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """``df`` written once and read back."""
    r = Rounds(df.sparkSession)
    r.add("table", df, by)
    return r.all("table").select(*df.columns)


def _made(spark: SparkSession) -> list[str]:
    sc = spark.sparkContext
    if not hasattr(sc, "_fragclosure_rounds"):
        sc._fragclosure_rounds = []
    return sc._fragclosure_rounds


def clear(spark: SparkSession) -> int:
    """Delete the intermediate tables that this session has written; results still being read must be done with."""
    made, gone = _made(spark), 0
    while made:
        path = spark._jvm.org.apache.hadoop.fs.Path(made.pop())
        gone += bool(path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True))
    return gone
