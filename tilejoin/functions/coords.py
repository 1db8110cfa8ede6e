"""Coordinates of blocks: which block a cell belongs to, and where in it."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..shape import BlockShape


def as_column(x) -> Column:
    return x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x)


def div(a, b) -> Column:
    """Integer division of longs that are not negative."""
    return F.call_function("div", as_column(a).cast("bigint"), as_column(b).cast("bigint"))


def block_row(row, shape: BlockShape) -> Column:
    return div(row, shape.b_r)


def block_col(col, shape: BlockShape, offset: int = 0) -> Column:
    """Block column of a column; an input that begins at ``offset`` is merely shifted."""
    return div(as_column(col) + F.lit(offset), shape.b_c)


def block_of(row, col, shape: BlockShape, offset: int = 0) -> Column:
    return F.struct(block_row(row, shape).alias("blk_row"), block_col(col, shape, offset).alias("blk_col"))


def register(spark, dictionary=None) -> None:
    """SQL functions block_row(i, b) and block_col(j, b), usable from SQL strings."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_row(i BIGINT, b BIGINT) RETURNS BIGINT RETURN i div b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION block_col(j BIGINT, b BIGINT) RETURNS BIGINT RETURN j div b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION token_slot(t STRING, width INT) RETURNS BIGINT RETURN pmod(cast(conv(substr(md5(t), 1, 8), 16, 10) as bigint), width)")
