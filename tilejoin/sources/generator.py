"""Synthetic key tables: rows by formula from a range, uniform or power-law foreign keys, and a data source."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

ALPHA = 0.01


def key_table(spark: SparkSession, n: int) -> DataFrame:
    """Primary keys 0..n-1."""
    return spark.range(n).select(F.col("id").alias("key"))


def uniform01(seed: Column) -> Column:
    """A number in (0, 1) from the md5 of a value; the same in every engine."""
    return (F.conv(F.substring(F.md5(seed.cast("string")), 1, 8), 16, 10).cast("bigint") + F.lit(0.5)) / F.lit(float(2**32))


def power_law_key(seed: Column, n: int, alpha: float = ALPHA) -> Column:
    """floor(n * u^(1/alpha)): with a small alpha nearly all rows fall on key 0."""
    return F.floor(F.lit(n) * F.pow(uniform01(seed), F.lit(1 / alpha))).cast("bigint")


def foreign_table(spark: SparkSession, n: int, keys: int, skew: float | None = None) -> DataFrame:
    rows = spark.range(n)
    key = F.col("id") % keys if skew is None else power_law_key(F.col("id"), keys, skew)
    return rows.select(F.col("id").alias("row"), key.cast("bigint").alias("fkey"))


class KeyTableSource(DataSource):
    """``spark.read.format("tilejoin_keys").option("rows", n).option("keys", k)``: uniform keys, in parallel."""

    @classmethod
    def name(cls) -> str:
        return "tilejoin_keys"

    def schema(self) -> str:
        return "row bigint, fkey bigint"

    def reader(self, schema):
        return _KeyReader(int(self.options.get("rows", 1000)), int(self.options.get("keys", 100)), int(self.options.get("partitions", 4)))


class _KeyReader(DataSourceReader):
    def __init__(self, rows: int, keys: int, parts: int):
        self.rows, self.keys, self.parts = rows, keys, max(1, parts)

    def partitions(self):
        return [InputPartition(i) for i in range(self.parts)]

    def read(self, partition):
        lo, hi = partition.value * self.rows // self.parts, (partition.value + 1) * self.rows // self.parts
        for i in range(lo, hi):
            yield (i, i % self.keys)
