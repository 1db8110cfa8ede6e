"""The join-then-block plan and its ablations.

The joined rows are made in full, numbered, vectorized row by row, built into blocks inside each
partition, and blocks cut by partition borders are merged.  The published numbering counts the rows of each partition
and adds offsets; for comparing blocks there is also the row order of the other strategies, which sorts the rows.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.vectorize import Vectorizer, dense
from ..shape import PARTIAL_SCHEMA, MatrixMeta
from ..storage import materialize
from .blocks import _groups, _lists, _portions, early, late, merge_partials, part_batch
from .prefix import row_numbers

HINTS = {"merge": "merge", "shuffle_hash": "shuffle_hash", "broadcast": "broadcast", None: None}


def join(left: DataFrame, right: DataFrame, hint: str | None = None) -> DataFrame:
    """Both payloads, shuffled by key unless the hint says otherwise.  Inputs carry ``key`` and ``tid``."""
    l = left.select("key", F.col("tid").alias("l_tid"), F.struct(*[c for c in left.columns if c not in ("key", "tid")]).alias("l"))
    r = right.select("key", F.col("tid").alias("r_tid"), F.struct(*[c for c in right.columns if c not in ("key", "tid")]).alias("r"))
    return l.join(r.hint(HINTS[hint]) if hint else r, "key")


def zip_index(rows: DataFrame) -> tuple[DataFrame, int]:
    """Consecutive numbers in physical order by two passes: count the rows of each partition, then add offsets.

    The rows are written first, so both passes see the same partitions.
    """
    placed = materialize(rows.withColumn("__id", F.monotonically_increasing_id()), "zip")
    part, pos = F.shiftright("__id", 33), F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    at, offsets = 0, []
    for r in placed.groupBy(part.alias("p")).count().orderBy("p").collect():
        offsets.append((r["p"], at))
        at += r["count"]
    known = placed.sparkSession.createDataFrame(offsets, "p bigint, at bigint")
    out = placed.withColumn("p", part).join(F.broadcast(known), "p").withColumn("row_idx", F.col("at") + pos)
    return out.drop("p", "at", "__id"), at


def local_blocks(numbered: DataFrame, meta: MatrixMeta, buffer: str = "row_block", buffer_bytes: int | None = None) -> DataFrame:
    """Partial blocks of each partition; rows (row_idx, vec) come in ascending order within a partition.

    ``row_block`` keeps one row-block in memory; ``partition`` buffers all blocks of the partition first, as the
    plan that is compared with does, and so shares its appetite for memory; beyond ``buffer_bytes`` it gives up.
    """
    b_r, b_c, width = meta.shape.b_r, meta.shape.b_c, meta.n_cols

    def parts(index, rows):
        """Row-blocks of consecutive rows, cut by block column."""
        starts = _groups(index // b_r, index - np.arange(len(index)))
        first, heights = index[starts[:-1]], np.diff(starts)
        for at, to in _portions(heights * width):
            lo, hi = starts[at], starts[to]
            for c in range(0, width, b_c):
                yield part_batch(first[at:to] // b_r, heights[at:to], c // b_c, 0, rows[lo:hi, c : c + b_c], first[at:to] % b_r)

    def run(batches):
        index, rows, held = np.empty(0, np.int64), np.empty((0, width)), []
        for batch in batches:
            vals, at = _lists(batch.column("vec"))
            index = np.concatenate([index, batch.column("row_idx").to_numpy()])
            rows = np.concatenate([rows, vals[at[0] : at[-1]].reshape(-1, width)]) if len(rows) else vals[at[0] : at[-1]].reshape(-1, width)
            cut = int(_groups(index // b_r)[-2]) if len(index) else 0  # the last row-block may go on
            if cut:
                made = parts(index[:cut], rows[:cut])
                if buffer == "partition":
                    held += made
                    if buffer_bytes is not None and sum(x.nbytes for x in held) > buffer_bytes:
                        raise MemoryError(f"the blocks of one partition take more than {buffer_bytes} bytes")
                else:
                    yield from made
                index, rows = index[cut:], rows[cut:].copy()
        yield from held
        if len(index):
            yield from parts(index, rows)

    return numbered.select("row_idx", "vec").mapInArrow(run, PARTIAL_SCHEMA)


def vectors_of(rows: DataFrame, l_vec: Vectorizer, r_vec: Vectorizer) -> DataFrame:
    """(row_idx, vec): one concatenated vector for each joined row; both functions run once a joined row."""
    one = rows.select("row_idx", "r", "l.*")
    named = one.select("row_idx", l_vec.build(one).alias("__l"), "r.*")  # a column of its own, so that it is made once
    both = named.select("row_idx", "__l", r_vec.build(named).alias("__r"))
    return both.select("row_idx", F.concat(dense(F.col("__l"), l_vec.width, l_vec.layout), dense(F.col("__r"), r_vec.width, r_vec.layout)).alias("vec"))


def number(rows: DataFrame, order: str) -> tuple[DataFrame, int]:
    """``canonical``: by (key, left tid, right tid), which all strategies share.  ``physical``: as they come."""
    if order == "physical":
        return zip_index(rows)
    return row_numbers(rows, ["key", "l_tid", "r_tid"])


def numbered_vectors(left, right, l_vec: Vectorizer, r_vec: Vectorizer, hint: str | None, order: str) -> tuple[DataFrame, int]:
    numbered, n = number(join(left, right, hint), order)
    vectors = vectors_of(numbered, l_vec, r_vec)
    return (vectors if order == "physical" else vectors.sortWithinPartitions("row_idx")), n


def join_then_block(left, right, l_vec: Vectorizer, r_vec: Vectorizer, meta_of, order: str = "canonical", hint: str | None = None, buffer: str = "row_block", buffer_bytes: int | None = None) -> tuple[DataFrame, MatrixMeta]:
    numbered, n = numbered_vectors(left, right, l_vec, r_vec, hint, order)
    meta = meta_of(n)
    return merge_partials(local_blocks(numbered, meta, buffer, buffer_bytes), meta), meta


def _single_runs(numbered: DataFrame) -> DataFrame:
    return numbered.select(F.col("row_idx").alias("base"), F.lit(1).cast("bigint").alias("count"), F.lit(1).cast("bigint").alias("stride"), "vec")


def _one_input(meta: MatrixMeta) -> MatrixMeta:
    return MatrixMeta(meta.n_rows, (meta.n_cols,), meta.shape, meta.layout)


def join_then_late(left, right, l_vec, r_vec, meta_of, hint: str | None = None) -> tuple[DataFrame, MatrixMeta]:
    """The late split applied to joined rows: as many bytes as the baseline, many more tuples."""
    from .blocks import fragment

    numbered, n = numbered_vectors(left, right, l_vec, r_vec, hint, "canonical")
    meta = meta_of(n)
    return late([fragment(_single_runs(numbered), meta.shape.b_r)], _one_input(meta), ["dense"]), meta


def join_then_early(left, right, l_vec, r_vec, meta_of, hint: str | None = None) -> tuple[DataFrame, MatrixMeta]:
    """The block-aligned partitioner applied to joined rows: one exchange more than the baseline."""
    from .blocks import fragment

    numbered, n = numbered_vectors(left, right, l_vec, r_vec, hint, "canonical")
    meta = meta_of(n)
    return early([fragment(_single_runs(numbered), meta.shape.b_r)], _one_input(meta)), meta
