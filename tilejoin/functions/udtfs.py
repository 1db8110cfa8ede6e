"""Table functions usable from SQL."""

from __future__ import annotations

from pyspark.sql.functions import udtf


@udtf(returnType="blk_col bigint, n bigint, total double")
class RowSplits:
    """row_splits(vec, b, offset): the slices of a vector by block column, with their size and sum."""

    def eval(self, vec, b: int, offset: int):
        at = 0
        while vec is not None and at < len(vec):
            block = (offset + at) // b
            end = min(len(vec), (block + 1) * b - offset)
            yield block, end - at, float(sum(vec[at:end]))
            at = end


@udtf(returnType="row_off int, col_off int, v double")
class BlockCells:
    """block_cells(n_cols, vals): the cells of a dense block."""

    def eval(self, n_cols: int, vals):
        for i, v in enumerate(vals or ()):
            yield i // n_cols, i % n_cols, v


def register_udtfs(spark) -> None:
    spark.udtf.register("row_splits", RowSplits)
    spark.udtf.register("block_cells", BlockCells)
