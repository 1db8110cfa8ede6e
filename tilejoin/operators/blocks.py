"""From positioned vectors to blocks: fragments, the late and the early strategy, codecs.

A *fragment* is the part of a run that falls into one row-block.  The late strategy cuts each fragment by
block column at once and sends every cut to its block, where repeats are written out.  The early strategy
sends whole rows to partitions that hold whole row-blocks, builds blocks there for each input, and merges the
few that both inputs share.
"""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.coords import div
from ..shape import BLOCK_SCHEMA, PARTIAL_SCHEMA, MatrixMeta
from .prefix import partitions_of

#: Share of nonzeros up to which the automatic layout stores a block as CSR.
SPARSE_SHARE = 1 / 3
#: Cells that a task fills at a time; a single block (late) or row-block (early) may have more.
FILL_CELLS = 1 << 21


#: Cells in a partition of the early strategy over lists; right vectors that may go to every task.
LISTED_CELLS, SHARED_CELLS = 1 << 26, 1 << 22
SUMMARY_SCHEMA = "blk_row bigint, blk_col bigint, n_rows int, n_cols int, nnz bigint, total double"


# -- fragments ------------------------------------------------------------------------
def fragment(runs: DataFrame, b_r: int) -> DataFrame:
    """One row for each (input row, row-block): blk_row, row_off, reps, stride, and what else the runs carry.

    Runs are arithmetic progressions of matrix rows.  With a stride below the block height each row-block between
    the first and the last is touched; with a larger one each repeat has a row-block of its own.  So
    nothing is exploded that isn't emitted.  Scattered runs are cut the same way; their fragments keep ``offs``, rows from
    ``row_off`` on.
    """
    if "offs" in runs.columns:
        plain = fragment(runs.filter("offs is null").drop("offs"), b_r)
        lists = runs.filter("offs is not null")
        row = lambda o: F.call_function("div", F.col("base") + o, F.lit(b_r).cast("bigint"))
        cut = lists.withColumn("blk_row", F.explode(F.array_distinct(F.transform("offs", row))))
        cut = cut.withColumn("offs", F.filter("offs", lambda o: row(o) == F.col("blk_row")))
        first = F.col("offs")[0]
        cut = cut.withColumn("row_off", (F.col("base") + first - F.col("blk_row") * b_r).cast("int")).withColumn("reps", F.size("offs")).withColumn("stride", F.lit(1))
        cut = cut.withColumn("offs", F.transform("offs", lambda o: o - F.col("offs")[0])).drop("base", "count")
        return plain.withColumn("offs", F.lit(None).cast("array<int>")).unionByName(cut)
    last = F.col("base") + (F.col("count") - 1) * F.col("stride")
    dense = F.sequence(div("base", b_r), div(last, b_r))
    wide = F.transform(F.sequence(F.lit(0).cast("bigint"), F.col("count") - 1), lambda q: F.call_function("div", F.col("base") + q * F.col("stride"), F.lit(b_r).cast("bigint")))
    blocks = F.when(F.col("stride") < b_r, dense).otherwise(wide)
    cut = runs.filter("count > 0").withColumn("blk_row", F.explode(blocks))
    start = F.col("blk_row") * b_r
    q0 = F.when(start <= F.col("base"), F.lit(0)).otherwise(div(start - F.col("base") + F.col("stride") - 1, F.col("stride")))
    q1 = F.least(F.col("count") - 1, div(start + b_r - 1 - F.col("base"), F.col("stride")))
    cut = cut.withColumn("__q0", q0).withColumn("reps", (q1 - F.col("__q0") + 1).cast("int"))
    return cut.withColumn("row_off", (F.col("base") + F.col("__q0") * F.col("stride") - start).cast("int")).withColumn("stride", F.col("stride").cast("int")).drop("__q0", "base", "count")


# -- late -----------------------------------------------------------------------------
def late_split(fragments: DataFrame, meta: MatrixMeta, side: int, layout: str = "dense") -> DataFrame:
    """Row-splits: the slice of a fragment that fits one block column, with its place there."""
    b_c, offset, width = meta.shape.b_c, meta.offsets()[side], meta.widths[side]
    if not width:
        return fragments.limit(0).selectExpr("blk_row", "0L blk_col", *_place(fragments), "0 col_off", "array(0D) vals", "array(0) idx")
    cut = fragments.withColumn("blk_col", F.explode(F.sequence(F.lit(offset // b_c).cast("bigint"), F.lit((offset + width - 1) // b_c).cast("bigint"))))
    lo = F.greatest(F.col("blk_col") * b_c, F.lit(offset).cast("bigint"))
    hi = F.least((F.col("blk_col") + 1) * b_c, F.lit(offset + width).cast("bigint"))
    col_off = (lo - F.col("blk_col") * b_c).cast("int")
    if layout == "sparse":
        part = F.filter(F.arrays_zip(F.col("vec.idx").alias("i"), F.col("vec.val").alias("v")), lambda x: (x["i"] + offset >= lo) & (x["i"] + offset < hi))
        vals, idx = F.transform(part, lambda x: x["v"]), F.transform(part, lambda x: (x["i"] + offset - F.col("blk_col") * b_c).cast("int"))
    else:
        vals, idx = F.slice("vec", (lo - offset + 1).cast("int"), (hi - lo).cast("int")), F.lit(None).cast("array<int>")
    return cut.select("blk_row", "blk_col", *_place(cut), col_off.alias("col_off"), vals.alias("vals"), idx.alias("idx"))


def _place(df: DataFrame) -> list[str]:
    """Columns that say which rows of a row-block a fragment fills."""
    return ["row_off", "reps", "stride"] + (["offs"] if "offs" in df.columns else [])


def late_assemble(splits: DataFrame, meta: MatrixMeta, order: tuple[str, ...] = ()) -> DataFrame:
    """One exchange on the block's coordinates, then blocks written in one pass over sorted splits.

    A block never gets more splits than its rows from each input, so no partition depends on a hot key.  Where splits
    overlap, single cells go over whole slices, and of single cells the last in ``order`` stays.
    """
    dealt = splits.repartition(partitions_of(splits), "blk_row", "blk_col").sortWithinPartitions("blk_row", "blk_col", *order)
    kernel = _assembler(meta)
    return dealt.mapInArrow(kernel, BLOCK_SCHEMA)


def pack_splits(splits: DataFrame, parts: int) -> DataFrame:
    """Splits of one row-block and target partition as one record: fewer records, the same bytes."""
    target = F.pmod(F.xxhash64("blk_row", "blk_col"), F.lit(parts)).cast("int")
    packed = splits.withColumn("target", target).groupBy("blk_row", *_place(splits), "target").agg(F.collect_list(F.struct("blk_col", "col_off", "vals", "idx")).alias("cuts"))
    return packed.select("blk_row", *_place(splits), F.inline("cuts")).select("blk_row", "blk_col", *_place(splits), "col_off", "vals", "idx")


def _lists(column) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of a list column (null lists are empty)."""
    offsets = column.offsets.to_numpy(zero_copy_only=False).astype(np.int64)
    return column.values.to_numpy(zero_copy_only=False), offsets


def _extent(meta: MatrixMeta, r: int, c: int) -> tuple[int, int]:
    return min(meta.shape.b_r, meta.n_rows - r * meta.shape.b_r), min(meta.shape.b_c, meta.n_cols - c * meta.shape.b_c)


class BlockWriter:
    """Collects finished blocks and hands them on as Arrow batches of bounded size."""

    LIMIT = 1 << 20

    def __init__(self, meta: MatrixMeta):
        self.meta = meta
        self.clear()

    def clear(self):
        self.cols: list[list] = [[] for _ in range(8)]
        self.cells = 0

    def add(self, r: int, c: int, m: np.ndarray) -> None:
        layout = self.meta.layout
        if layout == "auto":
            layout = "sparse" if np.count_nonzero(m) <= SPARSE_SHARE * m.size else "dense"
        if layout == "dense":
            row = (r, c, m.shape[0], m.shape[1], layout, m.ravel().copy(), None, None)
        else:
            i, j = np.nonzero(m)
            row = (r, c, m.shape[0], m.shape[1], layout, m[i, j], np.searchsorted(i, np.arange(m.shape[0] + 1)).astype(np.int32), j.astype(np.int32))
        for col, v in zip(self.cols, row):
            col.append(v)
        self.cells += m.size

    def batch(self) -> pa.RecordBatch:
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.list_(pa.float64()), pa.list_(pa.int32()), pa.list_(pa.int32()))
        names = ["blk_row", "blk_col", "n_rows", "n_cols", "layout", "vals", "row_ptr", "col_ind"]
        out = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(self.cols, kinds)], names=names)
        self.clear()
        return out

    def add_all(self, r: np.ndarray, c: np.ndarray, heights: np.ndarray, buffer: np.ndarray):
        """Blocks that lie one below the other in a buffer as wide as a full block; yields finished batches."""
        b_c, dense = self.meta.shape.b_c, self.meta.layout == "dense"
        widths = np.minimum(b_c, self.meta.n_cols - c * b_c)
        if dense and len(r):
            if len(self):
                yield self.batch()
            for w in np.unique(widths).tolist():
                mine = widths == w
                cells = buffer if mine.all() else buffer[np.repeat(mine, heights)]
                yield dense_blocks(r[mine], c[mine], heights[mine], widths[mine], np.ascontiguousarray(cells[:, :w]))
            return
        at = np.concatenate([[0], np.cumsum(heights)]).tolist()
        for k, (i, j, w) in enumerate(zip(r.tolist(), c.tolist(), widths.tolist())):
            self.add(i, j, buffer[at[k] : at[k + 1], :w])
            if self.full():
                yield self.batch()

    def full(self) -> bool:
        return self.cells >= self.LIMIT

    def __len__(self) -> int:
        return len(self.cols[0])


def dense_blocks(r: np.ndarray, c: np.ndarray, heights: np.ndarray, widths: np.ndarray, buffer: np.ndarray) -> pa.RecordBatch:
    """Blocks straight from the buffer that holds their cells in order."""
    n, ends = len(r), np.cumsum(heights * widths)
    vals = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]), pa.int32()), pa.array(buffer.ravel()))
    none = pa.nulls(n, pa.list_(pa.int32()))
    parts = [pa.array(r, pa.int64()), pa.array(c, pa.int64()), pa.array(heights, pa.int32()), pa.array(widths, pa.int32()), pa.array(["dense"] * n), vals, none, none]
    return pa.RecordBatch.from_arrays(parts, names=["blk_row", "blk_col", "n_rows", "n_cols", "layout", "vals", "row_ptr", "col_ind"])


class _Rows:
    """The rows that splits of a batch fill: an arithmetic progression or a list from ``row_off`` on."""

    def __init__(self, batch: pa.RecordBatch):
        self.off, self.reps, self.stride = (batch.column(n).to_numpy() for n in ("row_off", "reps", "stride"))
        self.listed = None
        if "offs" in batch.schema.names:
            column = batch.column("offs")
            self.listed = column.is_valid().to_numpy(zero_copy_only=False)
            self.offs, self.offs_at = _lists(column)

    def spread(self, k: np.ndarray, top: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Target rows of the splits ``k``, which begin at row ``top`` of a buffer, and the split each is a copy of."""
        reps, start = self.reps[k], self.off[k] + top
        if (reps == 1).all():
            return start, np.arange(len(k))
        src = np.repeat(np.arange(len(k)), reps)
        nth = np.arange(len(src)) - np.repeat(np.cumsum(reps) - reps, reps)
        step = nth * self.stride[k][src]
        if self.listed is not None:
            mine = self.listed[k][src]
            step[mine] = self.offs[self.offs_at[k][src[mine]] + nth[mine]]
        return start[src] + step, src


def _place_dense(buffer: np.ndarray, rows: _Rows, k: np.ndarray, top: np.ndarray, col, vals, v_at) -> None:
    """Writes the values of the splits ``k`` to their rows: one assignment for each column and length."""
    lo, size = v_at[k], v_at[k + 1] - v_at[k]
    kind = col.astype(np.int64) * (buffer.shape[1] + 1) + size
    for code in np.unique(kind).tolist():
        c, n = divmod(code, buffer.shape[1] + 1)
        mine = np.flatnonzero(kind == code)
        if not n:
            continue
        first = lo[mine]
        if (np.diff(first) == n).all():
            v = vals[first[0] : first[0] + n * len(mine)].reshape(-1, n)
        else:
            v = vals[first[:, None] + np.arange(n)]
        at, src = rows.spread(k[mine], top[mine])
        buffer[at, c : c + n] = v if len(at) == len(mine) else v[src]


def _sparse_cells(rows: _Rows, k: np.ndarray, top: np.ndarray, idx, i_at, vals, v_at) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Row, column and value of all cells of the splits ``k``."""
    at, src = rows.spread(k, top)
    size = (v_at[k + 1] - v_at[k])[src]
    nth = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
    return np.repeat(at, size), idx[np.repeat(i_at[k][src], size) + nth], vals[np.repeat(v_at[k][src], size) + nth]


def _groups(*keys: np.ndarray) -> np.ndarray:
    """Where runs of equal keys begin, and the length."""
    n = len(keys[0])
    new = np.zeros(max(0, n - 1), bool)
    for k in keys:
        new |= k[1:] != k[:-1]
    return np.concatenate([[0], np.flatnonzero(new) + 1, [n]]) if n else np.array([0])


def _portions(cells: np.ndarray, limit: int = FILL_CELLS) -> list[tuple[int, int]]:
    """Consecutive items in portions of at most ``limit`` cells; at least one item each."""
    total, at, out = np.concatenate([[0], np.cumsum(cells)]), 0, []
    while at < len(cells):
        to = max(at + 1, int(np.searchsorted(total, total[at] + limit, side="right")) - 1)
        out.append((at, to))
        at = to
    return out


def _assembler(meta: MatrixMeta):
    b_r, b_c = meta.shape.b_r, meta.shape.b_c

    def run(batches):
        out, open_ = BlockWriter(meta), None
        for batch in batches:
            if not batch.num_rows:
                continue
            r, c, col = (batch.column(n).to_numpy() for n in ("blk_row", "blk_col", "col_off"))
            rows = _Rows(batch)
            vals, v_at = _lists(batch.column("vals"))
            idx, i_at = _lists(batch.column("idx"))
            sparse = batch.column("idx").is_valid().to_numpy(zero_copy_only=False)
            starts = _groups(r, c)
            br, bc = r[starts[:-1]], c[starts[:-1]]
            heights = np.minimum(b_r, meta.n_rows - br * b_r)
            width = min(b_c, meta.n_cols)
            for at, to in _portions(heights * width):
                buffer = np.zeros((int(heights[at:to].sum()), width))
                if open_ is not None:
                    if (open_[0], open_[1]) == (br[at], bc[at]):
                        buffer[: heights[at]] = open_[2]
                    else:
                        yield from out.add_all(np.array([open_[0]]), np.array([open_[1]]), np.array([len(open_[2])]), open_[2])
                    open_ = None
                lo, hi = starts[at], starts[to]
                top = np.repeat(np.cumsum(heights[at:to]) - heights[at:to], np.diff(starts[at : to + 1]))
                flat, single = np.flatnonzero(~sparse[lo:hi]), np.flatnonzero(sparse[lo:hi])
                if len(flat):
                    _place_dense(buffer, rows, lo + flat, top[flat], col[lo + flat], vals, v_at)
                if len(single):
                    i, j, v = _sparse_cells(rows, lo + single, top[single], idx, i_at, vals, v_at)
                    buffer[i, j] = v  # of equal cells the later split's stays
                # The last block may go on in the next batch.
                done = to - at - 1 if to == len(br) else to - at
                cut = int(heights[at : at + done].sum())
                yield from out.add_all(br[at : at + done], bc[at : at + done], heights[at : at + done], buffer[:cut])
                if to == len(br):
                    open_ = (br[to - 1], bc[to - 1], buffer[cut:])
        if open_ is not None:
            yield from out.add_all(np.array([open_[0]]), np.array([open_[1]]), np.array([len(open_[2])]), open_[2])
        if len(out):
            yield out.batch()

    return run


# -- early ----------------------------------------------------------------------------
def early_exchange(fragments: DataFrame, meta: MatrixMeta, parts: int | None = None) -> DataFrame:
    """Whole rows, once for each row-block, to partitions cut on row-block borders.

    The partition is arithmetic on the block number, so no sampling pass is needed and row-blocks stay whole.
    """
    parts = max(1, min(parts or partitions_of(fragments), max(1, meta.blk_rows)))
    place = F.call_function("div", F.col("blk_row") * parts, F.lit(max(1, meta.blk_rows)).cast("bigint")).cast("int")
    return fragments.repartitionById(parts, place).sortWithinPartitions("blk_row", "row_off")


def early_build(dealt: DataFrame, meta: MatrixMeta, side: int, columns: str = "all") -> DataFrame:
    """Blocks of one input, streaming over a partition that is sorted by row-block.

    ``columns``: all or border (parts of blocks: every block column of the input, or those that it shares), or inner
    (whole blocks: the block columns that this input fills alone).  A task holds the rows of one row-block as they
    come; of sparse rows never more than one block is written out at a time.
    """
    b_r, b_c = meta.shape.b_r, meta.shape.b_c
    offset, width = meta.offsets()[side], meta.widths[side]
    shared = set(shared_columns(meta))
    wanted = [c for c in range(offset // b_c, (offset + width - 1) // b_c + 1) if width and (columns == "all" or (c in shared) == (columns == "border"))]
    schema = BLOCK_SCHEMA if columns == "inner" else PARTIAL_SCHEMA

    def whole(batches):
        """Row-blocks never straddle what this yields: (blk_row, row_off, reps, stride, values)."""
        held, at = [], None
        for batch in batches:
            if not batch.num_rows:
                continue
            blk = batch.column("blk_row").to_numpy()
            cut = int(_groups(blk)[-2])
            if cut or (held and blk[0] != at):
                yield joined(held + [batch.slice(0, cut)])
                held = []
            held, at = held + [batch.slice(cut)], blk[cut]
        if held:
            yield joined(held)

    def joined(parts):
        parts = [p for p in parts if p.num_rows]
        return parts[0] if len(parts) == 1 else pa.Table.from_batches(parts).combine_chunks().to_batches()[0]

    def run(batches):
        out = BlockWriter(meta)
        for batch in whole(batches):
            blk, rows = batch.column("blk_row").to_numpy(), _Rows(batch)
            vec = batch.column("vec")
            if pa.types.is_struct(vec.type):
                idx, val = vec.flatten()
                idx, i_at = _lists(idx)
                vals, v_at = _lists(val)
            else:
                idx = None
                vals, v_at = _lists(vec)
            starts = _groups(blk)
            br = blk[starts[:-1]]
            heights = np.minimum(b_r, meta.n_rows - br * b_r)
            for at, to in _portions(heights * (b_c if idx is not None else width)):
                k = np.arange(starts[at], starts[to])
                top = np.repeat(np.cumsum(heights[at:to]) - heights[at:to], np.diff(starts[at : to + 1]))
                place, height = (br[at:to], heights[at:to]), int(heights[at:to].sum())
                if idx is None:
                    full = np.zeros((height, width))
                    _place_dense(full, rows, k, top, np.zeros(len(k), np.int64), vals, v_at)
                    parts = ((c, full[:, max(c * b_c - offset, 0) : (c + 1) * b_c - offset]) for c in wanted)
                else:
                    parts = sparse_parts(height, *_sparse_cells(rows, k, top, idx, i_at, vals, v_at))
                for c, part in parts:
                    if columns == "inner":
                        yield from out.add_all(place[0], np.full(to - at, c), place[1], np.ascontiguousarray(part))
                    else:
                        yield part_batch(*place, c, max(offset - c * b_c, 0), part)
        if len(out):
            yield out.batch()

    def sparse_parts(height, row, col, v):
        col = col + offset
        by = np.argsort(col // b_c, kind="stable")
        row, col, v = row[by], col[by], v[by]
        for c in wanted:
            a, b = np.searchsorted(col // b_c, [c, c + 1])
            left, right = max(c * b_c, offset), min((c + 1) * b_c, offset + width)
            part = np.zeros((height, right - left))
            part[row[a:b], col[a:b] - left] = v[a:b]
            yield c, part

    if not wanted:
        return dealt.sparkSession.createDataFrame([], schema)
    return dealt.select("blk_row", *_place(dealt), "vec").mapInArrow(run, schema)


def part_batch(blk: np.ndarray, heights: np.ndarray, c: int, c_lo: int, part: np.ndarray, r_lo: np.ndarray | None = None) -> pa.RecordBatch:
    """Parts of blocks of one block column, one below the other in ``part``."""
    n, width = len(blk), part.shape[1]
    r_lo = np.zeros(n, np.int64) if r_lo is None else r_lo
    vals = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(heights * width)]), pa.int32()), pa.array(np.ascontiguousarray(part).ravel()))
    ints = lambda x, k=pa.int32(): pa.array(x, k)
    parts = [ints(blk, pa.int64()), ints(np.full(n, c), pa.int64()), ints(r_lo), ints(r_lo + heights), ints(np.full(n, c_lo)), ints(np.full(n, c_lo + width)), vals, pa.nulls(n, pa.list_(pa.int32()))]
    return pa.RecordBatch.from_arrays(parts, names=["blk_row", "blk_col", "r_lo", "r_hi", "c_lo", "c_hi", "vals", "idx"])


def shared_columns(meta: MatrixMeta) -> list[int]:
    """Block columns that more than one input fills."""
    b_c, seen, out = meta.shape.b_c, set(), set()
    for o, w in zip(meta.offsets(), meta.widths):
        mine = set(range(o // b_c, (o + w - 1) // b_c + 1)) if w else set()
        out |= mine & seen
        seen |= mine
    return sorted(out)


def merge_partials(partials: DataFrame, meta: MatrixMeta) -> DataFrame:
    """Blocks from their parts; parts are disjoint rectangles, so merging is writing, never adding."""
    dealt = partials.repartition(partitions_of(partials), "blk_row", "blk_col").sortWithinPartitions("blk_row", "blk_col")
    return dealt.mapInArrow(_merger(meta), BLOCK_SCHEMA)


def _merger(meta: MatrixMeta):
    def run(batches):
        out, at, m = BlockWriter(meta), None, None
        for batch in batches:
            cols = [batch.column(n).to_pylist() for n in ("blk_row", "blk_col", "r_lo", "r_hi", "c_lo", "c_hi")]
            vals, v_at = _lists(batch.column("vals"))
            for k, (br, bc, r0, r1, c0, c1) in enumerate(zip(*cols)):
                if at != (br, bc):
                    if m is not None:
                        out.add(*at, m)
                        if out.full():
                            yield out.batch()
                    at, m = (br, bc), np.zeros(_extent(meta, br, bc))
                m[r0:r1, c0:c1] = vals[v_at[k] : v_at[k + 1]].reshape(r1 - r0, c1 - c0)
        if m is not None:
            out.add(*at, m)
        if len(out):
            yield out.batch()

    return run


def early(fragments: list[DataFrame], meta: MatrixMeta, merge: str = "border", parts: int | None = None) -> DataFrame:
    """The whole early strategy.  ``merge='all'`` sends every partial block through the merge exchange, as the
    published cost does; ``'border'`` only those of shared block columns."""
    dealt = [early_exchange(f, meta, parts) for f in fragments]
    if merge == "all":
        return merge_partials(reduce(DataFrame.unionByName, [early_build(d, meta, i) for i, d in enumerate(dealt)]), meta)
    inner = [early_build(d, meta, i, "inner") for i, d in enumerate(dealt)]
    out = reduce(DataFrame.unionByName, inner)
    if shared_columns(meta):
        border = [early_build(d, meta, i, "border") for i, d in enumerate(dealt)]
        out = out.unionByName(merge_partials(reduce(DataFrame.unionByName, border), meta))
    return out


# -- lists ------------------------------------------------------------------------------
def listed(rows: DataFrame, vectors: DataFrame, matches, meta: MatrixMeta) -> tuple[DataFrame, object]:
    """The early strategy over matches in lists, as a frame and the kernel that makes blocks of it.

    ``rows`` are left rows (tid, base, count, kind, vec), ``vectors`` the right ones (__no, vec), few enough for every task.
    A partition holds whole row-blocks, and a task writes both inputs into them: no pair is ever dealt, and nothing is
    merged.  A left row whose matches span partitions goes to each of them.
    """
    b_r, blk_rows = meta.shape.b_r, max(1, meta.blk_rows)
    parts = max(1, min(blk_rows, max(partitions_of(rows), -(-meta.n_rows * max(8, meta.n_cols) // LISTED_CELLS))))
    place = lambda row: div(div(row, b_r) * parts, blk_rows)
    start = lambda p: div(p * blk_rows + (parts - 1), parts) * b_r
    end, p = F.col("base") + F.col("count"), F.col("place")
    cut = rows.withColumn("place", F.explode(F.sequence(place("base"), place(end - 1))))
    lo, hi = F.greatest("base", start(p)), F.least(end, start(p + 1))
    cut = cut.select("place", *matches.keys, lo.alias("base"), (lo - F.col("base")).alias("skip"), (hi - lo).alias("count"), "vec")
    if matches.few:
        dealt = matches.with_lists(cut.repartitionById(parts, F.col("place").cast("int")))
    else:
        dealt = matches.with_lists(cut).repartitionById(parts, F.col("place").cast("int"))
    dealt = dealt.select("base", "skip", "count", "vec", "nos").sortWithinPartitions("base")
    got = vectors.toArrow().combine_chunks()
    right = np.zeros((matches.n_right, meta.widths[1]))
    if got.num_rows:
        right[got.column("__no").to_numpy()] = _matrix(got.column("vec").combine_chunks(), meta.widths[1])
    return dealt, _lister(meta, rows.sparkSession.sparkContext.broadcast(right))


def _matrix(column, width: int) -> np.ndarray:
    """Lists as rows of a matrix; what a short one lacks is zero."""
    vals, at = _lists(column)
    size = np.diff(at)
    out = np.zeros((len(size), width))
    out[np.repeat(np.arange(len(size)), size), np.arange(at[-1] - at[0]) - np.repeat(at[:-1] - at[0], size)] = vals[at[0] : at[-1]]
    return out


def _lister(meta: MatrixMeta, shared):
    b_r, b_c, d_p = meta.shape.b_r, meta.shape.b_c, meta.widths[0]

    def run(batches):
        right, out, step = shared.value, BlockWriter(meta), max(b_r, FILL_CELLS // max(1, meta.n_cols))
        held, row = np.zeros((0, meta.n_cols)), None

        def finished(buffer, first, n):
            """The blocks of ``n`` rows from the block border ``first`` on."""
            blk = np.arange(first // b_r, -(-(first + n) // b_r))
            heights = np.minimum(b_r, first + n - blk * b_r)
            for c in range(meta.blk_cols):
                yield from out.add_all(blk, np.full(len(blk), c), heights, np.ascontiguousarray(buffer[:n, c * b_c : (c + 1) * b_c]))

        for batch in batches:
            if not batch.num_rows:
                continue
            base, skip, count = (batch.column(n).to_numpy() for n in ("base", "skip", "count"))
            vec, (nos, at) = _matrix(batch.column("vec"), d_p), _lists(batch.column("nos"))
            ends = np.cumsum(count)
            if (base != (base[0] if row is None else row) + ends - count).any() or row is None and base[0] % b_r:
                raise ValueError("the rows of a partition don't follow each other")
            row = int(base[0] + ends[-1])
            for lo in range(0, int(ends[-1]), step):
                hi = min(lo + step, int(ends[-1]))
                i = np.arange(np.searchsorted(ends, lo, side="right"), np.searchsorted(ends, hi, side="left") + 1)
                begun = ends[i] - count[i]
                n = np.minimum(ends[i], hi) - np.maximum(begun, lo)
                part = np.empty((len(held) + hi - lo, meta.n_cols))
                part[: len(held)] = held
                part[len(held) :, :d_p] = np.repeat(vec[i], n, axis=0)
                part[len(held) :, d_p:] = right[nos[np.repeat(at[i] + skip[i] - begun, n) + np.arange(lo, hi)]]
                first, whole = int(base[0]) + lo - len(held), len(part) // b_r * b_r
                yield from finished(part, first, whole)
                held = part[whole:].copy()
        if len(held):
            if row != meta.n_rows:
                raise ValueError("a partition ends inside a row-block")
            yield from finished(held, row - len(held), len(held))
        if len(out):
            yield out.batch()

    return run


def summed(kernel):
    """A kernel's dense blocks as their summaries, in the tasks that make them."""

    def run(batches):
        for batch in kernel(batches):
            vals, at = _lists(batch.column("vals"))
            size, nnz, total = np.diff(at), np.zeros(batch.num_rows, np.int64), np.zeros(batch.num_rows)
            edges = _groups(size)
            for a, b in zip(edges[:-1], edges[1:]):
                cells = vals[at[a] : at[b]].reshape(b - a, -1)
                nnz[a:b], total[a:b] = np.count_nonzero(cells, axis=1), cells.sum(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns[:4], pa.array(nnz), pa.array(total)], names=[*batch.schema.names[:4], "nnz", "total"])

    return run


def late(fragments: list[DataFrame], meta: MatrixMeta, layouts: list[str], pack: bool = False) -> DataFrame:
    splits = reduce(lambda a, b: a.unionByName(b, True), [late_split(f, meta, i, layouts[i]) for i, f in enumerate(fragments)])
    return late_assemble(pack_splits(splits, partitions_of(splits)) if pack else splits, meta)


# -- views of blocks --------------------------------------------------------------------
def cells(blocks: DataFrame, meta: MatrixMeta, zeros: bool = True, keep: tuple[str, ...] = ()) -> DataFrame:
    """(row_idx, col_idx, v) of every cell (or of the nonzeros), and columns of its block to ``keep``."""
    at = blocks.select("blk_row", "blk_col", "n_cols", "layout", "row_ptr", "col_ind", *keep, F.posexplode("vals").alias("p", "v"))
    row = F.when(F.col("layout") == "dense", div("p", F.col("n_cols"))).otherwise((F.size(F.filter("row_ptr", lambda x: x <= F.col("p"))) - 1).cast("bigint"))
    col = F.when(F.col("layout") == "dense", F.col("p") % F.col("n_cols")).otherwise(F.element_at("col_ind", F.col("p") + 1))
    out = at.select((F.col("blk_row") * meta.shape.b_r + row).alias("row_idx"), (F.col("blk_col") * meta.shape.b_c + col).alias("col_idx"), "v", *keep)
    return out if zeros else out.filter("v <> 0")


def differing(a: DataFrame, b: DataFrame, meta: MatrixMeta) -> DataFrame:
    """Number of cells, counted with their repeats, that one of two matrices has and the other has not.

    Each matrix is made once.  Equal blocks cancel out whole, so only blocks without a counterpart are written out as cells.
    """
    content = [f.split()[0] for f in BLOCK_SCHEMA.split(", ")]
    both = a.select(*content, F.lit(1).alias("n")).unionByName(b.select(*content, F.lit(-1).alias("n")))
    odd = both.groupBy(*content).agg(F.sum("n").alias("n")).filter("n <> 0")
    apart = cells(odd, meta, keep=("n",)).groupBy("row_idx", "col_idx", "v").agg(F.abs(F.sum("n")).alias("n"))
    return apart.agg(F.coalesce(F.sum("n"), F.lit(0).cast("bigint")).alias("differing"))


def summary(blocks: DataFrame) -> DataFrame:
    """Per block: its extent, nonzeros and sum."""
    return blocks.select("blk_row", "blk_col", "n_rows", "n_cols", F.size(F.filter("vals", lambda x: x != 0)).cast("bigint").alias("nnz"), F.aggregate("vals", F.lit(0.0), lambda a, x: a + x).alias("total"))
