"""Fetch kernel: bring positions to the rows, drop rows without a match, vectorize what is left."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectorize import Vectorizer
from ..storage import scratch

#: Runs that may be broadcast to every task.
BROADCAST_RUNS = 5_000_000
MODES = ("auto", "broadcast", "shuffle", "sliced")


def publish(rows: DataFrame, runs: DataFrame, mode: str = "auto") -> DataFrame:
    """``rows`` (with tid) that have runs, with their base, count and stride.

    auto: runs are written tables, so Catalyst knows their size and broadcasts them below its threshold; beyond it
    rows and runs meet by a shuffle on the tid.  broadcast: the runs go to every task and the payload doesn't move (the
    published form); runs of more than ``BROADCAST_RUNS`` rows are shuffled instead.  shuffle: both sides are dealt by tid,
    which no skewed key can upset.  sliced: the runs are written by segment first, and the
    join is on the segment as well, so that tasks of one segment need that slice only.
    """
    if mode == "auto":
        return rows.join(runs, "tid")
    if mode == "broadcast" and runs.limit(BROADCAST_RUNS + 1).count() <= BROADCAST_RUNS:
        return rows.join(F.broadcast(runs), "tid")
    if mode in ("shuffle", "broadcast"):
        return rows.join(runs.hint("merge"), "tid")
    if mode == "sliced":
        path = scratch(rows.sparkSession, "slices")
        keyed = runs.withColumn("slice", F.pmod(F.xxhash64("tid.seg"), F.lit(64)).cast("int"))
        keyed.write.partitionBy("slice").parquet(path)
        slices = rows.sparkSession.read.schema(keyed.schema).parquet(path)
        return rows.withColumn("slice", F.pmod(F.xxhash64("tid.seg"), F.lit(64)).cast("int")).join(slices, ["slice", "tid"]).drop("slice")
    raise ValueError(f"no such publish mode: {mode}")


def prune(rows: DataFrame, runs: DataFrame) -> DataFrame:
    """Rows with a match only."""
    return rows.join(runs.select("tid"), "tid", "left_semi")


def vectorize(rows: DataFrame, vectorizer: Vectorizer) -> DataFrame:
    """(base, count, stride, vec), and offs where runs are scattered: one call of the vectorizer for each run."""
    place = ["base", "count", "stride"] + (["offs"] if "offs" in rows.columns else [])
    return rows.select(*place, vectorizer.build(rows).alias("vec"))


def fetch(rows: DataFrame, runs: DataFrame, vectorizer: Vectorizer, mode: str = "auto") -> DataFrame:
    return vectorize(publish(rows, runs, mode), vectorizer)
