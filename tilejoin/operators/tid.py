"""Surrogate ids of input rows.

``file``: file and row position, stable across scans of the same files and open to filter pushdown.
``columns``: a unique list of columns, for oracles, streams and inputs that are no files.
``partition``: partition and position in it; stable only on written data, so the input is written first.

An id is a struct (seg, pos): ``seg`` groups rows that lie together, so numbering inside a key can
count segments first and rows inside a segment second, and no hot key is sorted in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..storage import materialize

#: Rows of one file, or numbers in a row of an integer id, that form a segment.
SEGMENT = 1 << 16


def with_tid(df: DataFrame, mode: str = "file", columns: tuple[str, ...] = (), name: str = "tid") -> DataFrame:
    if mode == "file":
        pos = F.col("_metadata.row_index")
        seg = F.struct(F.col("_metadata.file_path").alias("file"), F.shiftright(pos, 16).alias("part"))
        return df.withColumn(name, F.struct(seg.alias("seg"), pos.alias("pos")))
    if mode == "partition":
        df = materialize(df, "tid")
        made = materialize(df.withColumn("__id", F.monotonically_increasing_id()), "tid")
        split = lambda c: F.struct(F.shiftright(c, 16).alias("seg"), c.alias("pos"))
        return made.withColumn(name, split(F.col("__id"))).drop("__id")
    if mode == "columns":
        if not columns:
            raise ValueError("name the columns that identify a row")
        return df.withColumn(name, F.struct(segment(df, columns[0]).alias("seg"), F.struct(*columns).alias("pos")))
    raise ValueError(f"no such tid mode: {mode}")


def segment(df: DataFrame, column: str) -> Column:
    """A coarse value of the first id column in its order, so that order by (seg, pos) is order by the columns."""
    kind, c = dict(df.dtypes)[column], F.col(column)
    if kind in ("tinyint", "smallint", "int", "bigint"):
        return F.call_function("div", c.cast("bigint"), F.lit(SEGMENT).cast("bigint"))
    if kind == "date":
        return F.unix_date(c)
    if kind == "timestamp":
        return F.call_function("div", F.unix_seconds(c), F.lit(3600).cast("bigint"))
    return F.substring(c, 1, 2) if kind == "string" else F.lit(0)


def pick_mode(df: DataFrame, columns: tuple[str, ...]) -> str:
    if columns:
        return "columns"
    return "file" if df.inputFiles() else "partition"


def key_view(df: DataFrame, key: Column, name: str = "key") -> DataFrame:
    """Keys and ids alone; null keys match nothing and are left out.  The scan reads no other column."""
    return df.select(key.alias(name), "tid").filter(F.col(name).isNotNull())
