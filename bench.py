"""Headline queries over $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line.

Each query runs to a noop sink, so all blocks are built and nothing is written.  ``wide_*`` join stored tables of vectors in
blocks of 100 x 100, where the baseline has its published numbering; ``speedups`` are join-then-block over fused.
Rounds over all queries go on until BENCH_RUNS (7) or BENCH_SECONDS (180) are reached, and medians count.  ``report`` has
the model trained on measured sweeps, its choices for other joins, phase times and resistance to skew
(BENCH_REPORT=0 leaves it out).
"""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path
from statistics import median

ROOT = str(Path(__file__).resolve().parent)
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "7"))
SECONDS = float(os.environ.get("BENCH_SECONDS", "180"))

HEADLINES = ["flagship_part_lineitem_blocks", "w2_early_dense", "w2_late_dense", "w3_late_dense", "w2_late_sparse", "w7_s10_baseline", "w7_s10", "gram_blocks", "row_index_assignment", "agg_cube_flags"]
STRATEGIES = ("baseline", "late", "early")


def wide_cases() -> dict:
    """Left columns scaled, right columns scaled, power-law keys, and one in ten left rows kept."""
    from dataclasses import replace

    from tilejoin.plans import experiments as X
    from tilejoin.plans import workloads as W

    return {
        "wide_w2": X.scaled(500, 50), "wide_w3": X.scaled(50, 500), "wide_w4": X.scaled(500, 50, skew=True), "wide_w7_s10_left": replace(W.selective(10, 200, 50), shape=X.SHAPE), "wide_w7_s10_right": replace(W.selective(10, 50, 100), shape=X.SHAPE),
        "wide_w7_s10_skew": replace(W.selective(10, 500, 50, skew=True), shape=X.SHAPE),
    }


def report(spark) -> dict:
    from tilejoin import metrics
    from tilejoin.plans import experiments as X

    found = X.model_report(spark, SF_DIR)
    rounded = lambda d: {k: round(v, 3) if isinstance(v, float) else v for k, v in d.items()}
    runs = [{k: r[k] for k in ("case", "strategy", "bytes", "tuples", "shuffle_bytes", "shuffle_records")} | {"seconds": round(r["seconds"], 2)} for r in found["runs"]]
    stored = X.store(spark, SF_DIR, X.scaled(250, X.FIXED))
    phases = {s: rounded(metrics.phases(stored.join(strategy=s))) for s in X.FUSED}
    return {"train": rounded(found["train"]), "test": rounded(found["test"]), "chosen": found["chosen"], "phases": phases, "skew_resistance": rounded(X.skew_resistance(spark, SF_DIR)), "runs": runs}


def main() -> None:
    from pyspark.sql import SparkSession

    from tilejoin.plans import experiments, registry

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    queries = {n: (lambda q=registry.queries()[n]: q(spark, SF_DIR)) for n in HEADLINES}
    for name, w in wide_cases().items():
        stored = experiments.store(spark, SF_DIR, w)
        queries |= {f"{name}_{s}": (lambda stored=stored, s=s: stored.blocks(s)) for s in STRATEGIES}
    names = os.environ.get("BENCH_QUERIES", " ".join(queries)).split()
    queries["agg_cube_flags"]().write.format("noop").mode("overwrite").save()  # starts the engine
    took: dict[str, list[float]] = {n: [] for n in names}
    began = time.perf_counter()
    for i in range(RUNS):
        for name in names:
            start = time.perf_counter()
            queries[name]().write.format("noop").mode("overwrite").save()
            took[name].append(time.perf_counter() - start)
            print(i, name, round(took[name][-1], 3), file=sys.stderr, flush=True)
        if (time.perf_counter() - began) * (i + 2) / (i + 1) > SECONDS:
            break
    seconds = {n: round(median(t), 3) for n, t in took.items()}
    ratio = lambda a, b: round(seconds[a] / seconds[b], 2)
    pairs = [(f"{w}_baseline", f"{w}_{s}") for w in wide_cases() for s in ("late", "early")] + [("w7_s10_baseline", "w7_s10")]
    speedups = {b: ratio(a, b) for a, b in pairs if a in seconds and b in seconds}
    out = {"metric": "total_seconds", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "speedups": speedups, "rounds": min(map(len, took.values())), "sf": SF_DIR.rstrip("/").rpartition("sf")[2]}
    if os.environ.get("BENCH_REPORT", "1") != "0":
        out["report"] = report(spark)
    print(json.dumps(out), flush=True)
    spark.stop()


if __name__ == "__main__":
    main()
