"""Linear algebra over blocked matrices, and the row-partitioned forms it is compared with."""

from __future__ import annotations

from dataclasses import replace

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.planner import BlockedMatrix
from ..shape import BLOCK_SCHEMA, BlockShape, MatrixMeta
from ..storage import materialize
from .blocks import BlockWriter, _lists
from .prefix import partitions_of


#: Partial sums of blocks.
PARTS = "blk_row bigint, blk_col bigint, n_rows int, n_cols int, vals array<double>"
#: Numbers of a vector that the driver may hand to every task; longer ones are tables.
DRIVER_VECTOR = 1 << 20
#: Cells in one record of training rows.
TRAIN_CELLS = 1 << 20


def _arrays(batch):
    """(blk_row, blk_col, dense block) of each row of a batch of blocks."""
    cols = [batch.column(n).to_pylist() for n in ("blk_row", "blk_col", "n_rows", "n_cols", "layout")]
    vals, at = _lists(batch.column("vals"))
    ptr, ptr_at = _lists(batch.column("row_ptr"))
    ind, ind_at = _lists(batch.column("col_ind"))
    for k, (r, c, n, m, layout) in enumerate(zip(*cols)):
        v = vals[at[k] : at[k + 1]]
        if layout == "dense":
            yield r, c, v.reshape(n, m)
        else:
            full = np.zeros((n, m))
            rows = np.repeat(np.arange(n), np.diff(ptr[ptr_at[k] : ptr_at[k + 1]]))
            full[rows, ind[ind_at[k] : ind_at[k + 1]]] = v
            yield r, c, full


def map_blocks(m: BlockedMatrix, fn, meta: MatrixMeta | None = None) -> BlockedMatrix:
    """Block by block: fn(blk_row, blk_col, array) -> (blk_row, blk_col, array)."""
    meta = meta or m.meta

    def run(batches):
        out = BlockWriter(meta)
        for batch in batches:
            for r, c, a in _arrays(batch):
                out.add(*fn(r, c, a))
                if out.full():
                    yield out.batch()
        if len(out):
            yield out.batch()

    return BlockedMatrix(m.df.mapInArrow(run, BLOCK_SCHEMA), meta, m.plan)


def transpose(m: BlockedMatrix) -> BlockedMatrix:
    s = m.meta.shape
    meta = MatrixMeta(m.meta.n_cols, (m.meta.n_rows,), BlockShape(s.b_c, s.b_r), m.meta.layout)
    return map_blocks(m, lambda r, c, a: (c, r, a.T), meta)


def scale(m: BlockedMatrix, factor: float) -> BlockedMatrix:
    return map_blocks(m, lambda r, c, a: (r, c, a * factor))


def recode(m: BlockedMatrix, layout: str) -> BlockedMatrix:
    """The same matrix with dense, sparse or automatically chosen blocks."""
    return map_blocks(m, lambda r, c, a: (r, c, a), replace(m.meta, layout=layout))


def zip_blocks(a: BlockedMatrix, b: BlockedMatrix, fn) -> BlockedMatrix:
    """Elementwise: fn(array, array) on blocks of equal coordinates; an absent block is zeros."""
    if (a.meta.n_rows, a.meta.n_cols, a.meta.shape) != (b.meta.n_rows, b.meta.n_cols, b.meta.shape):
        raise ValueError("matrices and blocks must have the same shape")
    meta = a.meta
    tagged = a.df.withColumn("side", F.lit(0)).unionByName(b.df.withColumn("side", F.lit(1)))

    def run(key, table):
        parts = {}
        for batch in table.to_batches():
            for (_, _, x), side in zip(_arrays(batch), batch.column("side").to_pylist()):
                parts[side] = x
        any_ = next(iter(parts.values()))
        out = BlockWriter(meta)
        out.add(key[0].as_py(), key[1].as_py(), fn(parts.get(0, np.zeros_like(any_)), parts.get(1, np.zeros_like(any_))))
        return pa.Table.from_batches([out.batch()])

    return BlockedMatrix(tagged.groupBy("blk_row", "blk_col").applyInArrow(run, BLOCK_SCHEMA), a.meta)


def add(a: BlockedMatrix, b: BlockedMatrix) -> BlockedMatrix:
    return zip_blocks(a, b, np.add)


def multiply(a: BlockedMatrix, b: BlockedMatrix) -> BlockedMatrix:
    """Elementwise product."""
    return zip_blocks(a, b, np.multiply)


def _product_cells(pairs: DataFrame, cols: int) -> DataFrame:
    """Products of block pairs, added up by target cell: partial sums are made in each task first."""

    def run(batches):
        sums: dict = {}
        for batch in batches:
            left = pa.RecordBatch.from_struct_array(batch.column("l"))
            right = pa.RecordBatch.from_struct_array(batch.column("r"))
            for (r, _, x), (_, c, y) in zip(_arrays(left), _arrays(right)):
                p = x @ y
                sums[r, c] = sums[r, c] + p if (r, c) in sums else p
            if sum(v.size for v in sums.values()) > 4 << 20:
                yield flush(sums)
        if sums:
            yield flush(sums)

    def flush(sums):
        keys = list(sums)
        out = pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.int64()), pa.array([k[1] for k in keys], pa.int64()), pa.array([sums[k].shape[0] for k in keys], pa.int32()), pa.array([sums[k].shape[1] for k in keys], pa.int32()), pa.array([sums[k].ravel() for k in keys], pa.list_(pa.float64()))], names=["blk_row", "blk_col", "n_rows", "n_cols", "vals"])
        sums.clear()
        return out

    return pairs.mapInArrow(run, PARTS)


def matmul(a: BlockedMatrix, b: BlockedMatrix) -> BlockedMatrix:
    """Product of two blocked matrices: blocks meet on the inner index, products are summed by target block."""
    if a.meta.n_cols != b.meta.n_rows or a.meta.shape.b_c != b.meta.shape.b_r:
        raise ValueError("inner dimensions and blocks must agree")
    meta = MatrixMeta(a.meta.n_rows, (b.meta.n_cols,), BlockShape(a.meta.shape.b_r, b.meta.shape.b_c), "dense")
    l = a.df.select(F.col("blk_col").alias("k"), F.struct(*a.df.columns).alias("l"))
    r = b.df.select(F.col("blk_row").alias("k"), F.struct(*b.df.columns).alias("r"))
    return BlockedMatrix(_sum_blocks(_product_cells(l.join(r, "k").select("l", "r"), meta.n_cols), meta), meta)


def _sum_blocks(parts: DataFrame, meta: MatrixMeta) -> DataFrame:
    """Partial blocks added up by target in two levels, so that no task reads all partial blocks of a target.

    A task streams over sorted parts and holds one sum.
    """
    n = partitions_of(parts)
    salted = parts.withColumn("salt", F.spark_partition_id() % max(1, int(n**0.5)))

    def add(batches, done):
        at, total = None, None
        for batch in batches:
            keys = zip(*(batch.column(c).to_pylist() for c in ("blk_row", "blk_col", "n_rows", "n_cols")))
            vals, v_at = _lists(batch.column("vals"))
            for k, key in enumerate(keys):
                if key != at:
                    if at is not None:
                        yield from done(at, total)
                    at, total = key, np.zeros(key[2] * key[3])
                total += vals[v_at[k] : v_at[k + 1]]
        if at is not None:
            yield from done(at, total)

    def partial(key, total):
        kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32())
        yield pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(key, kinds)] + [pa.array([total], pa.list_(pa.float64()))], names=["blk_row", "blk_col", "n_rows", "n_cols", "vals"])

    def block(key, total):
        out = BlockWriter(meta)
        out.add(key[0], key[1], total.reshape(key[2], key[3]))
        yield out.batch()

    once = salted.repartition(n, "blk_row", "blk_col", "salt").sortWithinPartitions("blk_row", "blk_col").drop("salt").mapInArrow(lambda b: add(b, partial), PARTS)
    return once.repartition(n, "blk_row", "blk_col").sortWithinPartitions("blk_row", "blk_col").mapInArrow(lambda b: add(b, block), BLOCK_SCHEMA)


def gram(m: BlockedMatrix) -> BlockedMatrix:
    """M'M: blocks of one row-block meet; nothing is transposed or shipped twice."""
    meta = MatrixMeta(m.meta.n_cols, (m.meta.n_cols,), BlockShape(m.meta.shape.b_c), "dense")
    return matmul(transpose(m), m) if m.meta.shape.b_c != meta.shape.b_r else BlockedMatrix(matmul(transpose(m), m).df, meta)


def _vector_pass(m: BlockedMatrix, x, along: str) -> DataFrame:
    """Products of every block with its part of a vector, summed by row (or column).

    A vector of bounded length travels to every task; one given as a table (i, v) is cut by blocks and joined with them.
    """
    b_r, b_c = m.meta.shape.b_r, m.meta.shape.b_c
    step, by, size = (b_c, "blk_col", b_r) if along == "rows" else (b_r, "blk_row", b_c)
    if isinstance(x, DataFrame):
        cut = x.select(F.call_function("div", F.col("i").cast("bigint"), F.lit(step).cast("bigint")).alias(by), (F.col("i") % step).cast("int").alias("p"), F.col("v").cast("double").alias("x"))
        pieces = cut.groupBy(by).agg(F.collect_list("p").alias("p"), F.collect_list("x").alias("x"))
        blocks, part_of = m.df.join(pieces, by), None
    else:
        if len(x) > DRIVER_VECTOR:
            raise ValueError(f"a vector of more than {DRIVER_VECTOR} numbers has to be a table (i, v)")
        shared, blocks = m.df.sparkSession.sparkContext.broadcast(x), m.df
        part_of = lambda at, n: shared.value[at * step : at * step + n]

    def run(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            if part_of is None:
                place, p_at = _lists(batch.column("p"))
                given, g_at = _lists(batch.column("x"))
            for k, (r, c, a) in enumerate(_arrays(batch)):
                key, at, a = (r, c, a) if along == "rows" else (c, r, a.T)
                if part_of is None:
                    part = np.zeros(a.shape[1])
                    part[place[p_at[k] : p_at[k + 1]]] = given[g_at[k] : g_at[k + 1]]
                else:
                    part = part_of(at, a.shape[1])
                part = a @ part
                sums[key] = sums[key] + part if key in sums else part
            if len(sums) * size > DRIVER_VECTOR:
                yield from flush(sums)
        yield from flush(sums)

    def flush(sums):
        for k, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(k * size + np.arange(len(v)), pa.int64()), pa.array(v, pa.float64())], names=["i", "v"])
        sums.clear()

    return blocks.mapInArrow(run, "i bigint, v double").groupBy("i").agg(F.sum("v").alias("v"))


def matvec(m: BlockedMatrix, x) -> DataFrame:
    """M x, as (i, v); x is an array or a table (i, v), in which absent numbers are zero."""
    return _vector_pass(m, x if isinstance(x, DataFrame) else np.asarray(x, float), "rows")


def vecmat(m: BlockedMatrix, x) -> DataFrame:
    """M' x, as (i, v); x as in ``matvec``."""
    return _vector_pass(m, x if isinstance(x, DataFrame) else np.asarray(x, float), "cols")


def map_rows(m: BlockedMatrix, fn) -> DataFrame:
    """(i, v): a number for each row of a block, added up over the block columns."""
    b_r = m.meta.shape.b_r

    def run(batches):
        for batch in batches:
            for r, _, a in _arrays(batch):
                v = fn(a)
                yield pa.RecordBatch.from_arrays([pa.array(r * b_r + np.arange(len(v)), pa.int64()), pa.array(v, pa.float64())], names=["i", "v"])

    return m.df.mapInArrow(run, "i bigint, v double").groupBy("i").agg(F.sum("v").alias("v"))


def row_sums(m: BlockedMatrix) -> DataFrame:
    return map_rows(m, lambda a: a.sum(1))


def row_means(m: BlockedMatrix) -> DataFrame:
    return row_sums(m).withColumn("v", F.col("v") / m.meta.n_cols)


def col_sums(m: BlockedMatrix) -> DataFrame:
    return vecmat_ones(m)


def vecmat_ones(m: BlockedMatrix) -> DataFrame:
    """Column sums without a vector as long as the matrix is high."""
    b_c = m.meta.shape.b_c

    def run(batches):
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for _, c, a in _arrays(batch):
                sums[c] = sums[c] + a.sum(0) if c in sums else a.sum(0)
        for c, v in sums.items():
            yield pa.RecordBatch.from_arrays([pa.array(c * b_c + np.arange(len(v)), pa.int64()), pa.array(v, pa.float64())], names=["i", "v"])

    return m.df.mapInArrow(run, "i bigint, v double").groupBy("i").agg(F.sum("v").alias("v"))


def col_means(m: BlockedMatrix) -> DataFrame:
    return col_sums(m).withColumn("v", F.col("v") / max(1, m.meta.n_rows))


def frobenius(m: BlockedMatrix) -> float:
    r = m.df.select(F.aggregate("vals", F.lit(0.0), lambda a, x: a + x * x).alias("s")).agg(F.sum("s").alias("s")).first()
    return float(np.sqrt(r["s"] or 0.0))


def nnz(m: BlockedMatrix) -> int:
    return int(m.summary().agg(F.sum("nnz").alias("n")).first()["n"] or 0)


def from_cells(cells: DataFrame, n_rows: int, n_cols: int, shape: BlockShape, layout: str = "dense") -> BlockedMatrix:
    """A blocked matrix of (row_idx, col_idx, v); absent cells are zeros, absent blocks are left out."""
    from .blocks import late_assemble

    meta = MatrixMeta(n_rows, (n_cols,), shape, layout)
    b_r, b_c = shape.b_r, shape.b_c
    split = cells.select(
        F.expr(f"row_idx div {b_r}").alias("blk_row"), F.expr(f"col_idx div {b_c}").alias("blk_col"), (F.col("row_idx") % b_r).cast("int").alias("row_off"), F.lit(1).alias("reps"), F.lit(1).alias("stride"),
        F.lit(0).alias("col_off"), F.array(F.col("v").cast("double")).alias("vals"), F.array((F.col("col_idx") % b_c).cast("int")).alias("idx"),
    )
    return BlockedMatrix(late_assemble(split, meta), meta)


def sliced(m: BlockedMatrix, rows: tuple[int, int], cols: tuple[int, int]) -> DataFrame:
    """Cells of a rectangle [from, to); blocks outside it are not read."""
    b_r, b_c = m.meta.shape.b_r, m.meta.shape.b_c
    near = BlockedMatrix(m.df.filter(F.col("blk_row").between(rows[0] // b_r, (rows[1] - 1) // b_r) & F.col("blk_col").between(cols[0] // b_c, (cols[1] - 1) // b_c)), m.meta)
    return near.cells().filter(F.col("row_idx").between(rows[0], rows[1] - 1) & F.col("col_idx").between(cols[0], cols[1] - 1))


def rows_matmul(a: DataFrame, b: DataFrame) -> DataFrame:
    """Row-partitioned product on cells (row_idx, col_idx, v): every cell meets a whole row of the other side."""
    l, r = a.select("row_idx", F.col("col_idx").alias("k"), F.col("v").alias("x")), b.select(F.col("row_idx").alias("k"), "col_idx", F.col("v").alias("y"))
    return l.join(r, "k").groupBy("row_idx", "col_idx").agg(F.sum(F.col("x") * F.col("y")).alias("v"))


def rows_mean(rows: DataFrame) -> DataFrame:
    """Row means of (row_idx, vec): no exchange at all."""
    return rows.select("row_idx", (F.aggregate("vec", F.lit(0.0), lambda a, x: a + x) / F.size("vec")).alias("v"))


def training_rows(m: BlockedMatrix, label: int) -> DataFrame:
    """Rows of the matrix in records of bounded size, written once: (first, n, x, y).

    One exchange gathers the blocks of a row-block; each round of a training only scans what it left.
    """
    width, b_c, b_r = m.meta.n_cols, m.meta.shape.b_c, m.meta.shape.b_r
    features = np.array([c for c in range(width) if c != label])
    step = max(1, TRAIN_CELLS // max(1, width))
    dealt = m.df.repartition("blk_row").sortWithinPartitions("blk_row", "blk_col")

    def run(batches):
        at, parts = None, []

        def close():
            rows = np.zeros((parts[0][1].shape[0], width))
            for c, a in parts:
                rows[:, c * b_c : c * b_c + a.shape[1]] = a
            for lo in range(0, len(rows), step):
                part = rows[lo : lo + step]
                lists = [pa.array([v], pa.list_(pa.float64())) for v in (part[:, features].ravel(), part[:, label])]
                yield pa.RecordBatch.from_arrays([pa.array([at * b_r + lo], pa.int64()), pa.array([len(part)], pa.int64()), *lists], names=["first", "n", "x", "y"])

        for batch in batches:
            for r, c, a in _arrays(batch):
                if at is not None and r != at:
                    yield from close()
                    parts.clear()
                at = r
                parts.append((c, a))
        if parts:
            yield from close()

    return materialize(dealt.mapInArrow(run, "first bigint, n bigint, x array<double>, y array<double>"), "training")


def gradient(rows: DataFrame, weights: np.ndarray, keep=None, logistic: bool = True) -> tuple[np.ndarray, float]:
    """Mean gradient and loss over the training rows whose number passes ``keep``; the last weight is the constant.

    Tasks hand on one gradient each, which are added up by position before the driver sees them.
    """
    width = len(weights)
    shared = rows.sparkSession.sparkContext.broadcast(weights)

    def run(batches):
        w, total = shared.value, np.zeros(width + 2)
        for batch in batches:
            first, n = (batch.column(c).to_pylist() for c in ("first", "n"))
            xs, x_at = _lists(batch.column("x"))
            ys, y_at = _lists(batch.column("y"))
            for k, (f, m) in enumerate(zip(first, n)):
                x, y = np.hstack([xs[x_at[k] : x_at[k + 1]].reshape(m, width - 1), np.ones((m, 1))]), ys[y_at[k] : y_at[k + 1]]
                if keep is not None:
                    mine = np.array([keep(f + i) for i in range(m)], bool)
                    x, y = x[mine], y[mine]
                z = x @ w
                p = 1 / (1 + np.exp(-np.clip(z, -30, 30))) if logistic else z
                loss = -(y * np.log(p + 1e-12) + (1 - y) * np.log(1 - p + 1e-12)).sum() if logistic else ((p - y) ** 2).sum() / 2
                total[:width] += x.T @ (p - y)
                total[width:] += (loss, len(y))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(width + 2), pa.int64()), pa.array(total)], names=["i", "v"])

    found = np.zeros(width + 2)
    for r in rows.mapInArrow(run, "i bigint, v double").groupBy("i").agg(F.sum("v").alias("v")).collect():
        found[r["i"]] = r["v"]
    found[:-1] /= max(1.0, found[-1])
    return found[:width], float(found[width])


def fit_linear(m: BlockedMatrix, label: int, rounds: int = 10, step: float = 0.5, folds: int = 0, fold: int = 0, logistic: bool = True) -> dict:
    """Logistic (or least-squares) regression of one column on the others, by gradient descent over blocks.

    With ``folds`` rows whose number leaves remainder ``fold`` are held out, and their loss is reported too.
    """
    rows, w, history = training_rows(m, label), np.zeros(m.meta.n_cols), []
    inside = (lambda i: i % folds != fold) if folds else None
    for _ in range(rounds):
        g, loss = gradient(rows, w, inside, logistic)
        history.append(loss)
        w = w - step * g
    out = {"weights": w, "loss": history}
    if folds:
        out["held_out_loss"] = gradient(rows, w, lambda i: i % folds == fold, logistic)[1]
    return out
