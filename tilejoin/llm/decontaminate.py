"""Benchmark decontamination by a multi-pattern search over words.

The search keeps the three parts of the Wu-Manber scheme, with words as the alphabet:
a shift table over blocks of two words says how far the window may jump, a zero shift
selects the bucket of patterns that end in this block, a prefix table those of them that begin as the
window does, and a direct comparison confirms the pattern.  A text without benchmark passages is looked at every twelfth word only.

Patterns are the windows of ``window`` consecutive words of an item (an item of fewer
words is one window); patterns of each length have tables of their own.

Defined results: null or empty text has no words and no hit; an item without words has no
window; items that repeat an id count once; a null item id reads as the empty string;
an empty benchmark hits nothing; repeated rows are searched each; texts are read whole.  Columns of the input other
than the text pass through ``scan`` untouched; one with the name of a new column needs ``prefix``, else ``scan`` raises.

A benchmark is cut into sets of bounded size, each a file in the shared folder.  A worker holds the tables of one
set at a time: of the only one for all its tasks, of several in turn over chunks of documents.
"""

from __future__ import annotations

import hashlib
import pickle
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_file, put_file, scratch, texts

WINDOW = 13
#: Bytes of benchmark text in one set of tables; a larger benchmark is searched in several sets.
TABLE_BYTES = 32 << 20
#: Bytes of documents that are searched for one set after the other.
CHUNK_BYTES = 64 << 20
#: ASCII bytes that are no letter or digit become spaces; A-Z become a-z; others stay.
_WORDS = bytes((b + 32 if 65 <= b <= 90 else b) if b > 127 or chr(b).isalnum() else 32 for b in range(256))

SPAN_SCHEMA = "n_words bigint, n_hit bigint, items array<string>, spans array<struct<first:int,last:int>>"


def words(text: bytes) -> list[bytes]:
    return text.translate(_WORDS).split()


class PatternTables:
    """Shift table and suffix buckets for patterns of one length."""

    def __init__(self, length: int, patterns: dict[tuple, set[str]]):
        self.length, self.block = length, min(2, length)
        self.jump = length - self.block + 1
        self.shift: dict = {}
        self.bucket: dict = {}
        for words_, items in patterns.items():
            for end in range(self.block - 1, length):
                key, left = words_[end - self.block + 1 : end + 1], length - 1 - end
                if left < self.shift.get(key, self.jump):
                    self.shift[key] = left
            self.bucket.setdefault(words_[-self.block :], {}).setdefault(words_[: self.block], []).append((words_, frozenset(items)))

    def search(self, w: list[bytes]) -> Iterator[tuple[int, frozenset]]:
        """(first word, items) of each occurrence, in text order."""
        m, n, shift, jump, bucket = self.length, len(w), self.shift, self.jump, self.bucket
        at, two = m - 1, self.block == 2
        while at < n:
            key = (w[at - 1], w[at]) if two else (w[at],)
            by = shift.get(key, jump)
            if by:
                at += by
                continue
            first = at - m + 1
            for pattern, items in bucket[key].get((w[first], w[first + 1]) if two else key, ()):
                if pattern == tuple(w[first : at + 1]):
                    yield first, items
            at += 1


def compile_tables(items: list[tuple[str, bytes]], window: int = WINDOW) -> list[PatternTables]:
    by_length: dict[int, dict[tuple, set[str]]] = {}
    for item, text in items:
        w = words(text)
        size = min(window, len(w))
        for i in range(len(w) - size + 1 if w else 0):
            by_length.setdefault(size, {}).setdefault(tuple(w[i : i + size]), set()).add(item)
    return [PatternTables(k, v) for k, v in sorted(by_length.items())]


def find(text: bytes, tables: list[PatternTables]) -> tuple[int, set[str], list[tuple[int, int]]]:
    """Words in the text, items found, and the merged word spans (first, last) of all occurrences."""
    w, items, found = words(text), set(), []
    for t in tables:
        for first, ids in t.search(w):
            items |= ids
            found.append((first, first + t.length - 1))
    return len(w), items, merge_spans(found)


def merge_spans(found: list[tuple[int, int]]) -> list[tuple[int, int]]:
    spans: list[tuple[int, int]] = []
    for first, last in sorted(found):
        if spans and first <= spans[-1][1] + 1:
            spans[-1] = (spans[-1][0], max(last, spans[-1][1]))
        else:
            spans.append((first, last))
    return spans


def benchmark_sets(benchmark: DataFrame, item_col: str, text_col: str, limit: int = TABLE_BYTES) -> Iterator[list[tuple[str, bytes]]]:
    """Benchmark rows in sets of bounded size; only one set is on the driver at a time."""
    rows = benchmark.select(F.coalesce(F.col(item_col).cast("string"), F.lit("")).alias("i"), F.coalesce(F.col(text_col), F.lit("")).alias("t"))
    part, size = [], 0
    for r in rows.toLocalIterator():
        text = r["t"].encode()
        if part and size + len(text) > limit:
            yield part
            part, size = [], 0
        part.append((r["i"], text))
        size += len(text)
    if part:
        yield part


def scan(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", item_text_col: str = "text", window: int = WINDOW, keep=None, prefix: str = "", table_bytes: int = TABLE_BYTES, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """Search every document for every benchmark window.

    Without ``keep``: the columns of ``docs`` but the text, plus n_words, n_hit, items and spans
    (each name after ``prefix``, for inputs that hold a column of that name).
    With ``keep`` (a function of n_words, n_hit): the rows of ``docs`` for which it is true.
    """
    spark, folder, sets = docs.sparkSession, None, []
    for i, items_ in enumerate(benchmark_sets(benchmark, item_col, item_text_col, table_bytes)):
        folder = folder or scratch(spark, "benchmark")
        sets.append(f"{folder}/set-{i:05d}.bin")
        put_file(sets[-1], [pickle.dumps(items_)])
    others = [c for c in docs.columns if c != text_col]
    if keep is None:
        extra = T._parse_datatype_string(SPAN_SCHEMA)
        if {prefix + f.name for f in extra} & set(others):
            raise ValueError("a column has the name of a new one; give a prefix")
        schema = T.StructType([docs.schema[c] for c in others] + [T.StructField(prefix + f.name, f.dataType) for f in extra])
    else:
        schema = docs.schema

    span_type = pa.list_(pa.struct([("first", pa.int32()), ("last", pa.int32())]))

    def run(batches):
        for held in chunks(batches, chunk_bytes if len(sets) > 1 else 0):
            found = [[(0, set(), []) for _ in range(b.num_rows)] for b in held]
            if not sets:
                found = [[(len(words(t)), set(), []) for t in texts(b.column(text_col))] for b in held]
            for path in sets:
                tables = tables_of(path, window)
                for batch, rows in zip(held, found):
                    for i, text in enumerate(texts(batch.column(text_col))):
                        count, ids, at = find(text, tables)
                        rows[i] = (count, rows[i][1] | ids, rows[i][2] + at)
            for batch, rows in zip(held, found):
                spans = [merge_spans(at) if len(sets) > 1 else at for _, _, at in rows]
                n_hit = [sum(b - a + 1 for a, b in at) for at in spans]
                if keep is not None:
                    yield batch.filter(pa.array([bool(keep(n, h)) for (n, _, _), h in zip(rows, n_hit)], pa.bool_()))
                    continue
                made = [pa.array([n for n, _, _ in rows], pa.int64()), pa.array(n_hit, pa.int64()), pa.array([sorted(ids) for _, ids, _ in rows], pa.list_(pa.string()))]
                made.append(pa.array([[{"first": a, "last": b} for a, b in at] for at in spans], span_type))
                yield pa.RecordBatch.from_arrays([batch.column(c) for c in others] + made, names=schema.names)

    return docs.mapInArrow(run, schema)


_TABLES: dict = {}


def tables_of(path: str, window: int) -> list[PatternTables]:
    """The tables of one set; a worker keeps those it used last."""
    if (path, window) not in _TABLES:
        _TABLES.clear()
        _TABLES[path, window] = compile_tables(pickle.loads(map_file(path)), window)
    return _TABLES[path, window]


def chunks(batches, size: int) -> Iterator[list[pa.RecordBatch]]:
    """Batches in lists of about ``size`` bytes; at least one each."""
    held, total = [], 0
    for b in batches:
        held.append(b)
        total += b.nbytes
        if total >= size:
            yield held
            held, total = [], 0
    if held:
        yield held


def contaminated(n_words: int, n_hit: int) -> bool:
    """A document counts as contaminated when hits cover a twentieth of its words or more."""
    return n_hit > 0 and 20 * n_hit >= n_words


def clean(docs: DataFrame, benchmark: DataFrame, text_col: str = "text") -> DataFrame:
    """The documents that are not contaminated, all columns as they came."""
    return scan(docs, benchmark, text_col, keep=lambda n, h: not contaminated(n, h))


def items_digest(items: list[str]) -> str:
    return hashlib.sha256(",".join(items).encode()).hexdigest()


def query(docs: DataFrame, benchmark: DataFrame) -> DataFrame:
    found = scan(docs.select("doc_id", "text"), benchmark)
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.concat_ws(",", F.array_sort("items")), 256).alias("items_sha256"),
        ((F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"),
    )
