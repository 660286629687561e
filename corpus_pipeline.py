"""A corpus pipeline of four training-data stages: toxicity, near duplicates, repeated passages, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which is written as Parquet and read back as the
next one's ``docs``. All but the last keep the columns of ``documents``.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fragclosure.llm import jaccard, packing, substrings, toxicity
from fragclosure.llm.common import clear, shared_dir, ship_package, unused
from fragclosure.llm.queries import vocabulary

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the severity model does not reject. It is fitted on labels of documents that are there."""
    ship_package(spark)
    return toxicity.clean(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of documents linked by a Jaccard similarity of 0.8 or more of their five-word shingles, the smallest id."""
    ship_package(spark)
    return jaccard.keep_one(docs)


def cut_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without the passages of 13 words or more that an earlier document holds; ``n_chars`` is counted anew.

    A text that loses nothing stays as it is, white space included. One that loses all its words goes.
    """
    ship_package(spark)
    row, kept = unused(docs, "_row"), unused(docs, "_kept")
    found = substrings.dedup(docs, with_text=True).where("kept is not null").dropDuplicates(["doc_id", "row"])
    own = docs.withColumn(row, F.xxhash64("text"))
    told = found.select(F.col("doc_id").alias("doc_id"), F.col("row").alias(row), F.col("kept").alias(kept))
    cut = F.col(f"`{kept}`")
    joined = own.join(told, ["doc_id", row], "left").where(cut.isNull() | (cut != ""))
    new = {"text": F.coalesce(cut, F.col("text")), "n_chars": F.when(cut.isNotNull(), F.length(cut)).otherwise(F.col("n_chars"))}
    return joined.select(*[new[c].cast(docs.schema[c].dataType).alias(c) if c in new else F.col(f"`{c}`") for c in docs.columns])


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of the kept documents in sequences of at most 2048 tokens; rows without an id have no piece."""
    ship_package(spark)
    return packing.pack_documents(docs, vocabulary()).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset")


STAGES = [("toxicity", drop_toxic), ("ngram_jaccard_join", one_of_each_group), ("substring_dedup", cut_passages), ("best_fit_packing", pack)]

#: A classifier fitted here and a tokenizer's vocabulary are in it: SQL cannot express it. Tests compare it with a
#: plain version instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    base = f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{name}")
        clear(spark)  # what the stage wrote on its way
        docs = spark.read.parquet(f"{base}/{name}")
    return docs


def queries() -> dict:
    return {"pipeline": run}


def oracle_sql() -> dict:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
