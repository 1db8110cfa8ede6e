"""Block shapes and what is known about a matrix."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class BlockShape:
    """Rows and columns of a full block; square unless columns are given.  Edge blocks are clipped."""

    rows: int
    cols: int | None = None

    def __post_init__(self):
        if self.rows < 1 or (self.cols is not None and self.cols < 1):
            raise ValueError("a block needs at least one row and one column")

    @property
    def b_r(self) -> int:
        return self.rows

    @property
    def b_c(self) -> int:
        return self.cols or self.rows


@dataclass(frozen=True)
class MatrixMeta:
    """Size of a matrix and its blocks; ``widths`` has the columns that each input contributes."""

    n_rows: int
    widths: tuple[int, ...]
    shape: BlockShape
    layout: str = "dense"

    @property
    def n_cols(self) -> int:
        return sum(self.widths)

    @property
    def blk_rows(self) -> int:
        return -(-self.n_rows // self.shape.b_r)

    @property
    def blk_cols(self) -> int:
        return -(-self.n_cols // self.shape.b_c)

    def offsets(self) -> list[int]:
        """First column of each input."""
        out, at = [], 0
        for w in self.widths:
            out.append(at)
            at += w
        return out


#: Blocks: dense blocks hold all values row by row; sparse ones are CSR (row_ptr, col_ind).
BLOCK_SCHEMA = "blk_row bigint, blk_col bigint, n_rows int, n_cols int, layout string, vals array<double>, row_ptr array<int>, col_ind array<int>"
#: Part of a block: its own rectangle [r_lo, r_hi) x [c_lo, c_hi), dense or (with idx) as cells.
PARTIAL_SCHEMA = "blk_row bigint, blk_col bigint, r_lo int, r_hi int, c_lo int, c_hi int, vals array<double>, idx array<int>"
