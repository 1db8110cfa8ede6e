"""Cutting lineage through the folder that the cluster shares."""

from __future__ import annotations

import atexit
import tempfile
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a temporary folder only in local mode without that setting."""
    sc = spark.sparkContext
    base = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        if not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        base = tempfile.mkdtemp(prefix="tilejoin-")
        sc.setCheckpointDir(base)
    return base.rstrip("/")


_ROOTS: set[str] = set()


def scratch(spark: SparkSession, tag: str) -> str:
    """A new path in this application's part of the shared folder; that part is removed when the driver ends."""
    root = f"{shared_dir(spark)}/tilejoin-{spark.sparkContext.applicationId}"
    if root not in _ROOTS:
        _ROOTS.add(root)
        atexit.register(_remove, spark._jvm, spark._jsc.hadoopConfiguration(), root)
    return f"{root}/{tag}-{uuid.uuid4().hex}"


def _remove(jvm, conf, path: str) -> None:
    try:
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(conf).delete(p, True)
    except Exception:  # the JVM may be gone by now; the files then stay
        pass


def plan_bytes(df: DataFrame) -> int | None:
    """Bytes of a frame by the optimizer's estimate, without a job; None where it has none."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return size if size < 1 << 60 else None


def materialize(df: DataFrame, tag: str = "step") -> DataFrame:
    """Write once, read back: later passes see the same rows, and a lost executor costs no recomputation."""
    path = scratch(df.sparkSession, tag)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def materialize_all(frames: list[DataFrame], tag: str = "step") -> list[DataFrame]:
    """Several frames at once: their jobs share the cluster."""
    with ThreadPoolExecutor(max_workers=max(1, len(frames))) as pool:
        return list(pool.map(lambda f: materialize(f, tag), frames))
