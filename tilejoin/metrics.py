"""Measured costs: wall time, phases, shuffled bytes and records, speedups, outcomes, skew."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def to_noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def timed(make: Callable[[], DataFrame], runs: int = 7) -> float:
    """Median seconds of building and consuming a frame."""
    took = []
    for _ in range(runs):
        began = time.perf_counter()
        to_noop(make())
        took.append(time.perf_counter() - began)
    return median(took)


def outcome(make: Callable[[], DataFrame]) -> tuple[str, float]:
    """ok, oom or failed, and the seconds until then."""
    began = time.perf_counter()
    try:
        to_noop(make())
        return "ok", time.perf_counter() - began
    except Exception as e:
        return "oom" if "OutOfMemory" in str(e) or "MemoryError" in str(e) else "failed", time.perf_counter() - began


def speedup(baseline: float, other: float) -> float:
    return baseline / max(other, 1e-9)


def phases(join, runs: int = 1) -> dict[str, float]:
    """Seconds for matching, for fetching with vectorizing, and for all; the rest of all is blocking.

    Phases of one job overlap, so each is timed as a job of its own that ends in a noop sink.
    """
    from dataclasses import replace

    fresh = lambda: replace(join, inputs=[replace(i) for i in join.inputs], _matches=None)
    match = timed(lambda: fresh().match().runs[0], runs)
    fetched = timed(lambda: fresh().fragments()[-1], runs)
    whole = timed(lambda: fresh().to_matrix().df, runs)
    return {"join": match, "vectorize": max(0.0, fetched - match), "block": max(0.0, whole - fetched), "all": whole}


def shuffle(spark, action: Callable[[], None]) -> dict[str, int]:
    """Bytes and records that an action writes to shuffles, from the driver's own record of stages."""
    sc = spark.sparkContext
    listed = sc._jsc.sc().statusStore()
    none = sc._gateway.new_array(sc._jvm.double, 0)

    def read(known: int) -> tuple[int, int, int]:
        sc._jsc.sc().listenerBus().waitUntilEmpty()
        stages, top, size, records = listed.stageList(None, False, False, none, None), known, 0, 0
        for i in range(stages.size()):
            s = stages.apply(i)
            if s.stageId() > known:
                top, size, records = max(top, s.stageId()), size + s.shuffleWriteBytes(), records + s.shuffleWriteRecords()
        return top, size, records

    before = read(-1)[0]
    action()
    _, size, records = read(before)
    return {"bytes": size, "records": records}


def skew_ratio(df: DataFrame) -> float:
    """Rows of the fullest partition over the mean of partitions that have rows."""
    r = df.groupBy(F.spark_partition_id().alias("p")).count().agg(F.max("count").alias("m"), F.avg("count").alias("a")).first()
    return float(r["m"] / r["a"]) if r["a"] else 1.0
