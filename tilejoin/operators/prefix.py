"""Running sums over a total order, without a window over all rows."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..storage import materialize


#: A key with more rows is numbered segment by segment.
HOT_KEY = 1 << 16


def partitions_of(df: DataFrame) -> int:
    return max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def prefix_sum(df: DataFrame, order: list, value, name: str, parts: int | None = None) -> tuple[DataFrame, int]:
    """Adds the exclusive running sum of ``value`` in the given order; returns it with the total.

    Rows are dealt to ranges and written with their range number, which pins the ranges.  One total for each
    range goes to the driver; the running sum inside a range is a window over that range alone.
    """
    spark, keys = df.sparkSession, [F.col(c) if isinstance(c, str) else c for c in order]
    ranged = df.withColumn("__v", value).repartitionByRange(parts or partitions_of(df), *keys).withColumn("__part", F.spark_partition_id())
    ranged = materialize(ranged, "ranges")
    at, offsets = 0, []
    for r in ranged.groupBy("__part").agg(F.sum("__v").alias("s")).orderBy("__part").collect():
        offsets.append((r["__part"], at))
        at += r["s"] or 0
    inside = Window.partitionBy("__part").orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    known = spark.createDataFrame(offsets, "__part int, __from bigint")
    out = ranged.join(F.broadcast(known), "__part").withColumn(name, F.col("__from") + F.coalesce(F.sum("__v").over(inside), F.lit(0)))
    return out.drop("__part", "__v", "__from"), at


def row_numbers(df: DataFrame, order: list, name: str = "row_idx", parts: int | None = None) -> tuple[DataFrame, int]:
    """Consecutive numbers from 0 in a total order."""
    return prefix_sum(df, order, F.lit(1).cast("bigint"), name, parts)


def rank_in_key(df: DataFrame, key: str, count: str, tid: str = "tid", name: str = "rank") -> DataFrame:
    """Number of a row among the rows of its key in tid order, from 0; ``count`` has the rows of the key.

    Rows of a hot key are counted inside their segment, then its segments inside the key, so that a window never
    holds more than one segment of it.  Other keys are one window each.
    """
    hot = F.col(count) > HOT_KEY
    placed = df.withColumn("__seg", F.when(hot, F.col(f"{tid}.seg"))).repartition(F.col(key), F.col("__seg"))
    local = placed.withColumn("__local", F.row_number().over(Window.partitionBy(key, "__seg").orderBy(f"{tid}.seg", f"{tid}.pos")) - 1)
    sizes = df.filter(hot).groupBy(key, F.col(f"{tid}.seg").alias("__seg")).agg(F.count("*").alias("__n"))
    before = sizes.withColumn("__before", F.coalesce(F.sum("__n").over(Window.partitionBy(key).orderBy("__seg").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    return local.join(before.drop("__n"), [key, "__seg"], "left").withColumn(name, F.col("__local") + F.coalesce("__before", F.lit(0))).drop("__local", "__before", "__seg")
