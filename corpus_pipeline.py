"""A corpus pipeline: toxicity, near-duplicates, benchmark decontamination, encoding.

Each stage works on all rows that its predecessor kept; what it rejects is gone for the rest.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from tilejoin.llm import decontaminate, minhash, queries, toxicity, wordbpe
from tilejoin.llm.common import scratch, table


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return toxicity.clean(docs, table(spark, sf_dir, "labels"))


def drop_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return minhash.deduplicate(docs)


def drop_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean(docs, table(spark, sf_dir, "benchmark"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return wordbpe.query(docs, queries.vocabulary())


STAGES = [("toxicity", drop_toxic), ("minhash", drop_copies), ("decontamination", drop_benchmark), ("encoding", encode)]

#: SQL can express neither the trained classifier nor the vocabulary's merges.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if i < len(STAGES) - 1:
            path = scratch(spark, f"stage-{name}")
            docs.write.parquet(path)
            docs = spark.read.parquet(path)
    return docs
