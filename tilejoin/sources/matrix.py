"""Blocked matrices on disk: Parquet clustered by row-block with a small description beside it."""

from __future__ import annotations

import json

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..shape import BLOCK_SCHEMA, BlockShape, MatrixMeta


def write_matrix(m, path: str, bands: int = 16) -> None:
    """Blocks by band of row-blocks (so a range of rows reads few folders), and the matrix' description."""
    band = (F.col("blk_row") * bands / F.lit(max(1, m.meta.blk_rows))).cast("int")
    m.df.withColumn("band", band).write.partitionBy("band").parquet(f"{path}/blocks")
    s = m.meta
    text = json.dumps({"n_rows": s.n_rows, "widths": list(s.widths), "rows": s.shape.rows, "cols": s.shape.cols, "layout": s.layout})
    m.df.sparkSession.createDataFrame([(text,)], "value string").coalesce(1).write.text(f"{path}/meta")


def read_matrix(spark: SparkSession, path: str):
    from ..plans.planner import BlockedMatrix

    d = json.loads(spark.read.text(f"{path}/meta").first()["value"])
    meta = MatrixMeta(d["n_rows"], tuple(d["widths"]), BlockShape(d["rows"], d["cols"]), d["layout"])
    return BlockedMatrix(spark.read.schema(BLOCK_SCHEMA + ", band int").parquet(f"{path}/blocks").drop("band"), meta)


def write_cells(m, path: str) -> None:
    """Text triples (row, column, value) of the nonzeros, as other systems read them."""
    cells: DataFrame = m.cells(zeros=False)
    cells.select(F.concat_ws(" ", F.col("row_idx"), F.col("col_idx"), F.col("v"))).write.text(path)
