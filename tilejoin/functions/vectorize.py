"""Vectorizers: from a row to its part of the matrix row, as column expressions where possible.

Dense vectors are ``array<double>``; sparse ones ``struct<idx:array<int>,val:array<double>>``.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SPARSE = "struct<idx:array<int>,val:array<double>>"


@dataclass(frozen=True)
class Vectorizer:
    """``build`` makes the vector column; ``width`` may be found from one row when it is not declared.

    ``joint`` marks a function of both rows together: it cannot be applied to the inputs one by one, so
    the planner falls back to the join-then-block plan.
    """

    build: Callable[[DataFrame], Column]
    width: int | None = None
    layout: str = "dense"
    joint: bool = False
    columns: tuple[str, ...] = field(default=())

    # -- constructors -----------------------------------------------------------------
    @staticmethod
    def numeric(*cols: str, fill: float = 0.0) -> "Vectorizer":
        """Numbers, booleans, decimals and timestamps (as epoch seconds); null becomes ``fill``."""

        def build(df):
            kinds = dict(df.dtypes)
            one = lambda c: F.unix_timestamp(F.col(c).cast("timestamp")) if kinds[c].startswith(("timestamp", "date")) else F.col(c)
            return F.array(*[F.coalesce(one(c).cast("double"), F.lit(fill)) for c in cols])

        return Vectorizer(build, len(cols), columns=cols)

    @staticmethod
    def one_hot(col: str, dictionary: list) -> "Vectorizer":
        """1 at the place of the value in the dictionary; other values and null give zeros."""
        return Vectorizer(lambda df: F.array(*[F.when(F.col(col) == F.lit(v), 1.0).otherwise(0.0) for v in dictionary]), len(dictionary), columns=(col,))

    @staticmethod
    def hashed(col: str, width: int, tokenizer: Callable[[Column], Column] | None = None, hash_mode: str = "md5", layout: str = "dense") -> "Vectorizer":
        """Token counts by hash slot.  ``md5`` is portable across engines, ``xxhash64`` faster."""

        def build(df):
            tokens = F.filter((tokenizer or words)(F.coalesce(F.col(col), F.lit(""))), lambda t: t != "")
            slot = lambda t: token_slot(t, width, hash_mode)
            slots = F.array_sort(F.transform(tokens, slot))
            if layout == "sparse":
                idx = F.array_distinct(slots)
                return F.struct(idx.alias("idx"), F.transform(idx, lambda i: F.size(F.filter(slots, lambda s: s == i)).cast("double")).alias("val"))
            return F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.size(F.filter(slots, lambda s: s == i)).cast("double"))

        return Vectorizer(build, width, layout, columns=(col,))

    @staticmethod
    def array(col: str, width: int | None = None) -> "Vectorizer":
        return Vectorizer(lambda df: F.transform(F.col(col), lambda x: x.cast("double")), width, columns=(col,))

    @staticmethod
    def date_parts(col: str) -> "Vectorizer":
        return Vectorizer(lambda df: F.array(*[f(F.col(col)).cast("double") for f in (F.year, F.month, F.dayofmonth, F.dayofweek)]), 4, columns=(col,))

    @staticmethod
    def json(col: str, *paths: str) -> "Vectorizer":
        """Numbers at JSON paths; what is missing or no number counts as zero."""
        return Vectorizer(lambda df: F.array(*[F.coalesce(F.expr(f"try_cast(get_json_object({col}, '{p}') as double)"), F.lit(0.0)) for p in paths]), len(paths), columns=(col,))

    @staticmethod
    def scaled(stats: dict[str, tuple[float, float]]) -> "Vectorizer":
        """(x - shift) / scale of each column; a scale of zero gives zeros."""
        return Vectorizer(lambda df: F.array(*[((F.col(c).cast("double") - F.lit(a)) / F.lit(b)) if b else F.lit(0.0) for c, (a, b) in stats.items()]), len(stats), columns=tuple(stats))

    @staticmethod
    def concat(*parts: "Vectorizer") -> "Vectorizer":
        width = None if any(p.width is None for p in parts) else sum(p.width for p in parts)
        return Vectorizer(lambda df: F.concat(*[dense(p.build(df), p.width, p.layout) for p in parts]), width, "dense", any(p.joint for p in parts), tuple(c for p in parts for c in p.columns))

    @staticmethod
    def udf(fn: Callable, *cols: str, width: int | None = None, layout: str = "dense", joint: bool = False) -> "Vectorizer":
        """Any function of pandas Series that returns a Series of float lists, as an Arrow-batched UDF."""
        kind = T.ArrayType(T.DoubleType()) if layout == "dense" else SPARSE
        made = F.pandas_udf(fn, kind)
        return Vectorizer(lambda df: made(*[F.col(c) for c in cols]), width, layout, joint, cols)

    @staticmethod
    def formula(key: str, width: int, layout: str = "dense", shift: int = 0) -> "Vectorizer":
        """Synthetic features of a row number: exact eighths, either dense or one in ten set."""

        def build(df):
            k = F.col(key).cast("bigint") + F.lit(shift)
            cols = F.sequence(F.lit(0), F.lit(width - 1))
            if layout == "sparse":
                idx = F.filter(cols, lambda c: (k * 13 + c * 7) % 10 == 0)
                return F.struct(idx.alias("idx"), F.transform(idx, lambda c: (F.lit(1) + (k * 31 + c * 17) % 63) / F.lit(8.0)).alias("val"))
            return F.transform(cols, lambda c: ((k * 31 + c * 17) % 64 - 32) / F.lit(8.0))

        return Vectorizer(build, width, layout, columns=(key,))


def token_slot(token: Column, width: int, mode: str = "md5") -> Column:
    if mode == "md5":
        return F.pmod(F.conv(F.substring(F.md5(token), 1, 8), 16, 10).cast("bigint"), F.lit(width)).cast("int")
    return F.pmod(F.xxhash64(token), F.lit(width)).cast("int")


def words(text: Column) -> Column:
    """Tokens of running text: runs of ASCII letters and digits of the lower-cased text."""
    return F.split(F.lower(text), "[^a-z0-9]+")


def name_parts(text: Column) -> Column:
    """Tokens of names: camel case, spaces and delimiters part them."""
    return F.split(F.lower(F.regexp_replace(text, "([a-z])([A-Z])", "$1 $2")), "[^a-z0-9]+")


def dense(vec: Column, width: int, layout: str) -> Column:
    """A sparse vector written out."""
    if layout == "dense":
        return vec
    return F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.coalesce(F.get(vec["val"], (F.array_position(vec["idx"], i) - 1).cast("int")), F.lit(0.0)))


def width_of(v: Vectorizer, df: DataFrame) -> int:
    """Declared width, or that of one vectorized row (0 for an empty input)."""
    if v.width is not None:
        return v.width
    if v.layout != "dense":
        raise ValueError("a sparse vectorizer has to declare its width")
    row = df.limit(1).select(F.size(v.build(df)).alias("n")).first()
    return row["n"] if row else 0
