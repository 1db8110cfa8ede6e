"""Table readers and round trips through file formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

NAMES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def register_views(spark: SparkSession, sf_dir: str, names=NAMES, prefix: str = "") -> None:
    """Temporary views, so that SQL strings can name the tables."""
    for n in names:
        table(spark, sf_dir, n).createOrReplaceTempView(prefix + n)


def round_trip(df: DataFrame, path: str, fmt: str, **options) -> DataFrame:
    """Write in a format and read back with the same schema: csv, json, orc, parquet."""
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)
