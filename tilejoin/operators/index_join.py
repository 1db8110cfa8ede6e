"""Join kernels: find the matching pairs on narrow rows and number them; the payload stays on disk.

The result is, for each side, *runs*: the matrix rows that an input row fills, as
(tid, base, count, stride).  The row order is (key, left tid, right tid): a left row fills a contiguous run, a
right row of a key with several left rows fills every ``stride``-th row.  Kernels that go through pairs also give runs
of scattered rows, with an array ``offs`` of the rows from ``base`` on.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property, reduce
from operator import and_

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import materialize, materialize_all, plan_bytes
from .prefix import prefix_sum, rank_in_key, row_numbers

#: Key views up to so many rows may be joined on the driver.
DRIVER_ROWS = 5_000_000
#: Bytes (estimated) and rows of key views up to which the planner joins them on the driver unasked.
SMALL_BYTES, SMALL_ROWS = 32 << 20, 1_000_000
#: Runs that may stand in a plan themselves; the optimizer copies them wherever the plan names them, so more are written out.
LOCAL_RUNS = 1 << 18
#: Right rows of a theta join up to which matches are kept as lists, and the numbers in all lists that may go to every task.
LISTED_ROWS, LISTED_NOS = 1 << 18, 1 << 22
#: Types of which equal values are the same to any predicate.
PLAIN = ("boolean", "tinyint", "smallint", "int", "bigint", "date", "string")
#: Matrix rows that one scattered run may span, unless the caller names a multiple of its block height.
CHUNK = 4096


@dataclass
class Matches:
    """Runs of every input (left first) and the number of matrix rows."""

    runs: list[DataFrame]
    n_rows: int
    kernel: str

    @property
    def sides(self) -> int:
        return len(self.runs)


class Listed:
    """Matches of a theta join, kept as a list of right rows for each kind of left row; pairs are numbered on demand only.

    ``left`` has tid, base, count and the kind (``keys``) of left rows with a match, ``lists`` the sorted numbers ``nos`` of
    the right rows that match a kind, ``numbers`` the number (``__no``) of each right row in tid order.
    """

    kernel, sides = "theta", 2

    def __init__(self, left: DataFrame, lists: DataFrame, numbers: DataFrame, keys: list[str], n_rows: int, n_right: int, chunk: int):
        self.left, self.lists, self.numbers, self.keys, self.n_rows, self.n_right, self.chunk = left, lists, numbers, keys, n_rows, n_right, chunk

    def with_lists(self, left: DataFrame) -> DataFrame:
        """Left rows with the list of their kind."""
        lists = self.lists.select(*[F.col(k).alias(f"of_{k}") for k in self.keys], "nos")
        same = [F.col(k).eqNullSafe(F.col(f"of_{k}")) for k in self.keys]
        return left.join(F.broadcast(lists) if self.few else lists, reduce(and_, same))

    @cached_property
    def few(self) -> bool:
        """Whether the lists may go to every task."""
        return (self.lists.agg(F.sum("n")).first()[0] or 0) <= LISTED_NOS

    @cached_property
    def runs(self) -> list[DataFrame]:
        pairs = self.with_lists(self.left).select("base", F.posexplode("nos").alias("nth", "__no"))
        pairs = pairs.join(self.numbers, "__no").select((F.col("base") + F.col("nth")).alias("row_idx"), F.col("tid").alias("r_tid"))
        right = pairs_to_runs(materialize(pairs, "pairs"), ["r_tid"], None, self.chunk)
        return [_runs(self.left.withColumn("stride", F.lit(1))), *right]


def _runs(df: DataFrame) -> DataFrame:
    return df.select("tid", F.col("base").cast("bigint").alias("base"), F.col("count").cast("bigint").alias("count"), F.col("stride").cast("bigint").alias("stride"))


def kernel_runs(left: DataFrame, right: DataFrame) -> Matches:
    """Positions by counting keys; the pairs are never enumerated."""
    counts = left.groupBy("key").agg(F.count("*").alias("c_l")).join(right.groupBy("key").agg(F.count("*").alias("c_r")), "key")
    based, total = prefix_sum(counts, ["key"], F.col("c_l") * F.col("c_r"), "key_base")
    l_runs = rank_in_key(left.join(based, "key"), "key", "c_l").select("tid", (F.col("key_base") + F.col("rank") * F.col("c_r")).alias("base"), F.col("c_r").alias("count"), F.lit(1).alias("stride"))
    r_runs = rank_in_key(right.join(based, "key"), "key", "c_r").select("tid", (F.col("key_base") + F.col("rank")).alias("base"), F.col("c_l").alias("count"), F.col("c_r").alias("stride"))
    return Matches(materialize_all([_runs(l_runs), _runs(r_runs)], "runs"), total, "runs")


def pairs_to_runs(pairs: DataFrame, tids: list[str], grouped: int | None = 0, chunk: int = CHUNK) -> list[DataFrame]:
    """Runs from numbered pairs: the input that the order groups by gets contiguous runs, others scattered ones.

    A scattered run holds the rows of one input row among ``chunk`` consecutive matrix rows, so it is of bounded size
    however often the input row matches, and with a multiple of the block height a row goes to a row-block once.
    """
    out = []
    for i, t in enumerate(tids):
        if i == grouped:
            out.append(_runs(pairs.groupBy(F.col(t).alias("tid")).agg(F.min("row_idx").alias("base"), F.count("*").alias("count")).withColumn("stride", F.lit(1))))
            continue
        part = F.call_function("div", F.col("row_idx"), F.lit(chunk).cast("bigint"))
        rows = pairs.groupBy(F.col(t).alias("tid"), part.alias("__part")).agg(F.array_sort(F.collect_list("row_idx")).alias("rows"))
        base, n = F.col("rows")[0], F.size("rows")
        offs = F.when(F.element_at("rows", -1) - base >= n, F.transform("rows", lambda x: (x - F.col("rows")[0]).cast("int")))
        out.append(rows.select("tid", base.alias("base"), n.cast("bigint").alias("count"), F.lit(1).cast("bigint").alias("stride"), offs.alias("offs")))
    return out


def kernel_pairs(left: DataFrame, right: DataFrame, order: str = "left_grouped", chunk: int = CHUNK) -> Matches:
    """All matching pairs by a join of the key views, numbered by a two-level prefix sum.

    ``order``: left_grouped (key, left, right), right (right, left), or as_joined (whatever order the join leaves).
    """
    pairs = left.select("key", F.col("tid").alias("l_tid")).join(right.select("key", F.col("tid").alias("r_tid")), "key")
    if order == "as_joined":
        pairs = materialize(pairs.withColumn("__at", F.monotonically_increasing_id()), "pairs")
        numbered, total = row_numbers(pairs, ["__at"])
    else:
        numbered, total = row_numbers(pairs, ["key", "l_tid", "r_tid"] if order == "left_grouped" else ["r_tid", "l_tid"])
    numbered = materialize(numbered.select("row_idx", "l_tid", "r_tid"), "pairs")
    return Matches(pairs_to_runs(numbered, ["l_tid", "r_tid"], 0 if order == "left_grouped" else None, chunk), total, f"pairs/{order}")


def kernel_driver(left: DataFrame, right: DataFrame, limit: int = DRIVER_ROWS) -> Matches:
    """The coordinator form: both key views are gathered and joined on the driver.

    Only for key views of checked size; larger ones raise, and the planner takes another kernel.
    """
    sides = [side.select("key", "tid").limit(limit + 1).toArrow().combine_chunks() for side in (left, right)]
    if max(t.num_rows for t in sides) > limit:
        raise ValueError(f"a key view has more than {limit} rows; use the runs kernel")
    ranks, distinct = key_ranks([t.column("key") for t in sides])
    counts = [np.bincount(r, minlength=distinct) for r in ranks]
    base = np.concatenate([[0], np.cumsum(counts[0] * counts[1])]).astype(np.int64)
    out = []
    for i, (rows, rank) in enumerate(zip(sides, ranks)):
        leaves = enumerate_leaves(rows.column("tid"))
        by_tid = pc.sort_indices(pa.table(dict(leaves)), sort_keys=[(n, "ascending") for n, _ in leaves], null_placement="at_start").to_numpy()
        order = by_tid[np.argsort(rank[by_tid], kind="stable")]
        key = rank[order]
        nth = np.arange(len(key)) - (np.cumsum(counts[i]) - counts[i])[key]
        n_right, other = counts[1][key], counts[1 - i][key]
        found = np.flatnonzero(other)
        first = base[key] + (nth * n_right if i == 0 else nth)
        stride = np.ones(len(key), np.int64) if i == 0 else n_right
        columns = [rows.column("tid").take(pa.array(order[found])), *(pa.array(x[found].astype(np.int64)) for x in (first, other, stride))]
        made = pa.table(dict(zip(("tid", "base", "count", "stride"), columns)))
        # Few runs may go to every task; longer ones are a table, which knows its size.
        out.append(_runs(left.sparkSession.createDataFrame(made)).hint("broadcast") if len(found) <= LOCAL_RUNS else materialize(_runs(from_arrow(left.sparkSession, made)), "runs"))
    return Matches(out, int(base[-1]), "driver")


def from_arrow(spark: SparkSession, table: pa.Table) -> DataFrame:
    """A frame over Arrow batches as they are, never as rows in the driver's plan."""
    name = "spark.sql.execution.arrow.localRelationThreshold"
    before = spark.conf.get(name)
    spark.conf.set(name, "0")
    try:
        return spark.createDataFrame(table)
    finally:
        spark.conf.set(name, before)


def key_ranks(columns: list[pa.ChunkedArray]) -> tuple[list[np.ndarray], int]:
    """Place of each row's key among all keys in order, and how many there are."""
    codes = pa.chunked_array([c for col in columns for c in col.chunks], columns[0].type).combine_chunks().dictionary_encode()
    codes = codes.combine_chunks() if isinstance(codes, pa.ChunkedArray) else codes
    place = np.empty(len(codes.dictionary), np.int64)
    place[pc.sort_indices(codes.dictionary).to_numpy()] = np.arange(len(place))
    rank = place[codes.indices.to_numpy()] if len(codes) else np.empty(0, np.int64)
    cut = len(columns[0])
    return [rank[:cut], rank[cut:]], len(place)


def enumerate_leaves(column, name: str = "c") -> list[tuple[str, pa.Array]]:
    """Simple columns of a nested one, in the order by which structs compare."""
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not pa.types.is_struct(column.type):
        return [(name, column)]
    return [leaf for i, child in enumerate(column.flatten()) for leaf in enumerate_leaves(child, f"{name}.{i}")]


def small_enough(views: list[DataFrame]) -> bool:
    """Whether two key views may be joined on the driver: small by the optimizer's estimate, keys that Arrow orders alike."""
    if dict(views[0].dtypes)["key"] not in ("tinyint", "smallint", "int", "bigint", "string", "date") or dict(views[0].dtypes)["key"] != dict(views[1].dtypes)["key"]:
        return False
    sizes = [plan_bytes(v) for v in views]
    return None not in sizes and max(sizes) <= SMALL_BYTES


def kernel_listed(left: DataFrame, right: DataFrame, predicate: Column, chunk: int = CHUNK) -> Listed | None:
    """Matches of a theta join with a right input of bounded size, without its pairs; None if these lists don't serve.

    Left rows that agree in all columns which the predicate reads match the same right rows, so the predicate is tried
    once for each such kind.  Where values that Spark takes as equal might differ to a predicate (fractions, nested
    values), each row is a kind of its own.
    """
    n_right = right.limit(LISTED_ROWS + 1).count()
    l, r = left.withColumnRenamed("tid", "l_tid"), right.withColumnRenamed("tid", "r_tid")
    read = [a.name() for a in scala_items(l.join(r, predicate)._jdf.queryExecution().analyzed().condition().get().references().toSeq())]
    mine = [c for c in l.columns if c in read]
    yours = [c for c in r.columns if c in read]
    if n_right > LISTED_ROWS or not mine or not yours or set(mine) & set(yours) or set(read) - set(mine) - set(yours):
        return None
    plain = all(dict(l.dtypes)[c] in PLAIN for c in mine)
    keys = {f"__k{i}": c for i, c in enumerate(mine if plain else ["l_tid"])}
    numbers, _ = row_numbers(right.select("tid"), ["tid"], "__no")
    numbers = materialize(numbers.select("tid", F.col("__no").cast("int").alias("__no")), "numbers")
    kinds = l.select(*mine).distinct() if plain else l.select("l_tid", *mine)
    numbered = r.join(F.broadcast(numbers.withColumnRenamed("tid", "r_tid")), "r_tid")
    pairs = kinds.join(F.broadcast(numbered.select("__no", *yours)), predicate)
    lists = pairs.groupBy(*[F.col(c).alias(k) for k, c in keys.items()]).agg(F.array_sort(F.collect_list("__no")).alias("nos"))
    lists = materialize(lists.withColumn("n", F.size("nos").cast("bigint")), "lists")
    sizes = lists.select(*[F.col(k).alias(f"of_{k}") for k in keys], "n")
    rows = l.select(F.col("l_tid").alias("tid"), *[F.col(c).alias(k) for k, c in keys.items()])
    counted = rows.join(sizes, reduce(and_, [F.col(k).eqNullSafe(F.col(f"of_{k}")) for k in keys]))
    based, total = prefix_sum(counted.select("tid", *keys, "n"), ["tid"], F.col("n"), "base")
    based = materialize(based.select("tid", *keys, F.col("base").cast("bigint").alias("base"), F.col("n").alias("count")), "runs")
    return Listed(based, lists, numbers, list(keys), total, n_right, chunk)


def scala_items(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def kernel_theta(left: DataFrame, right: DataFrame, predicate: Column, bands: tuple[str, str, float] | None = None, chunk: int = CHUNK) -> Matches | Listed:
    """Pairs by any predicate over the columns of both views: as lists, or one by one where the right input is large.

    ``bands`` = (left column, right column, width) names a band the predicate implies, |left - right| <= width:
    the join is then an equi-join on bins of that width, of a bin with its neighbours.
    """
    if not bands and (listed := kernel_listed(left, right, predicate, chunk)):
        return listed
    l, r = left.withColumnRenamed("tid", "l_tid"), right.withColumnRenamed("tid", "r_tid")
    if bands:
        a, b, width = bands
        l = l.withColumn("__bin", F.floor(F.col(a) / F.lit(width)))
        r = r.withColumn("__bin", F.explode(F.transform(F.array(F.lit(-1), F.lit(0), F.lit(1)), lambda d: F.floor(F.col(b) / F.lit(width)) + d)))
        pairs = l.join(r, "__bin").filter(predicate)
    else:
        pairs = l.join(r, predicate)
    numbered, total = row_numbers(pairs.select("l_tid", "r_tid"), ["l_tid", "r_tid"])
    numbered = materialize(numbered, "pairs")
    return Matches(pairs_to_runs(numbered, ["l_tid", "r_tid"], 0, chunk), total, "theta")


def kernel_nary(views: list[DataFrame], keys: list[tuple[str, str]], chunk: int = CHUNK) -> Matches:
    """Matches over several inputs: a cascade of joins of narrow views.

    ``views[0]`` is the fact side with a column for each key; view i joins on keys[i - 1] = (fact column,
    view column).  Rows are ordered by the fact's tid, then those of the others in turn.
    """
    joined = views[0].withColumnRenamed("tid", "t0")
    for i, (view, (fact_col, col)) in enumerate(zip(views[1:], keys), start=1):
        narrow = view.select(F.col(col).alias(f"__k{i}"), F.col("tid").alias(f"t{i}"))
        joined = joined.join(narrow, F.col(fact_col) == F.col(f"__k{i}"))
    names = [f"t{i}" for i in range(len(views))]
    numbered, total = row_numbers(joined.select(*names), names)
    numbered = materialize(numbered, "pairs")
    return Matches(pairs_to_runs(numbered, names, 0, chunk), total, "nary")


def outer_runs(left: DataFrame, right: DataFrame, how: str) -> Matches:
    """Outer, semi and anti joins: rows without a partner follow the matches of an inner join, side by side.

    A side's absent vector is zeros.  ``left_semi`` and ``left_anti`` have left runs only.
    """
    if how in ("left_semi", "left_anti"):
        kept = left.join(right.select("key").distinct(), "key", how)
        numbered, total = row_numbers(kept.select("key", "tid"), ["key", "tid"], "base")
        one = _runs(numbered.select("tid", "base", F.lit(1).alias("count"), F.lit(1).alias("stride")))
        return Matches([materialize(one, "runs")], total, how)
    inner = kernel_runs(left, right)
    runs, total = list(inner.runs), inner.n_rows
    for i, (side, other, hows) in enumerate(((left, right, ("left", "full")), (right, left, ("right", "full")))):
        if how in hows:
            lone = side.join(other.select("key").distinct(), "key", "left_anti")
            numbered, n = row_numbers(lone.select("key", "tid"), ["key", "tid"], "at")
            more = numbered.select("tid", (F.col("at") + F.lit(total)).alias("base"), F.lit(1).alias("count"), F.lit(1).alias("stride"))
            runs[i] = runs[i].unionByName(_runs(more))
            total += n
    return Matches(runs, total, how)


def identity_index(df: DataFrame, key: str) -> DataFrame:
    """The simplified 1:1 case: keys are consecutive from 0 on both sides, so the key is the matrix row."""
    return df.select("tid", F.col(key).cast("bigint").alias("base"), F.lit(1).cast("bigint").alias("count"), F.lit(1).cast("bigint").alias("stride"))


def assert_identity(df: DataFrame, key: str) -> int:
    """Rows of an input whose keys are 0..n-1, each once; raises ValueError otherwise."""
    r = df.agg(F.count("*").alias("n"), F.min(key).alias("lo"), F.max(key).alias("hi"), F.count_distinct(key).alias("d")).first()
    if r["n"] and not (r["lo"] == 0 and r["hi"] == r["n"] - 1 and r["d"] == r["n"]):
        raise ValueError(f"{key} isn't 0..n-1 without gaps and repeats")
    return r["n"]
