"""Small helpers that the operators of this subpackage share.

Files that several stages read are written below ``spark.checkpoint.dir`` (the folder
the cluster shares).  Executors reach it through ``pyarrow.fs``, so any file system that
pyarrow knows works; for local or mounted folders the files are memory-mapped.
"""

from __future__ import annotations

import uuid
from urllib.parse import unquote, urlparse

import numpy as np
import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import plan_bytes, scratch  # noqa: F401

#: Splitting on these bytes is what ``bytes.split()`` does: space and 0x09-0x0D.
EMPTY = b""


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def materialize(df: DataFrame, tag: str) -> DataFrame:
    """Cut the lineage: write to the shared folder and read back."""
    spark = df.sparkSession
    path = scratch(spark, tag)
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(df: DataFrame | None) -> None:
    """Remove what ``materialize`` wrote, once nothing reads it any more."""
    path = getattr(df, "_scratch_path", None)
    if path:
        remove_path(df.sparkSession, path)


def remove_path(spark: SparkSession, path: str) -> None:
    jvm, conf = spark._jvm, spark._jsc.hadoopConfiguration()
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(conf).delete(p, True)


def filesystem(uri: str) -> tuple[pafs.FileSystem, str]:
    """The pyarrow file system of a path and the path inside it."""
    parsed = urlparse(uri)
    if parsed.scheme in ("", "file"):
        return pafs.LocalFileSystem(), unquote(parsed.path)
    return pafs.FileSystem.from_uri(uri)


def put_file(uri: str, parts) -> int:
    """Write a file whole or not at all: a retry or a twin of the task replaces it by equal bytes."""
    fs, path = filesystem(uri)
    fs.create_dir(path.rsplit("/", 1)[0], recursive=True)
    temp, size = f"{path}.{uuid.uuid4().hex}.part", 0
    with fs.open_output_stream(temp) as out:
        for part in parts:
            out.write(part)
            size += len(part)
    fs.move(temp, path)
    return size


def map_file(uri: str) -> memoryview:
    """A file's bytes: memory-mapped where the folder is mounted, else read."""
    fs, path = filesystem(uri)
    if isinstance(fs, pafs.LocalFileSystem):
        if fs.get_file_info(path).size == 0:
            return memoryview(b"")
        return memoryview(pa.memory_map(path).read_buffer())
    with fs.open_input_file(path) as f:
        return memoryview(f.read_buffer())


def texts(column) -> list[bytes]:
    """UTF-8 bytes of an Arrow string column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return [x or b"" for x in column.cast(pa.large_binary()).to_pylist()]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finalizer on 64 bits (shift, xor, odd multiply)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def remainder(column: str, modulus: int):
    """crc32 of a column as text, modulo: the fold of a row, the same on every run."""
    return F.pmod(F.crc32(F.col(column).cast("string").cast("binary")), F.lit(modulus))
