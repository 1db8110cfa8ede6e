"""Token ids as length-delimited binary records, with an offset index for reads in any order.

A shard file holds one record after the other::

    length   uint64 little endian, bytes of the payload
    check    uint32, masked CRC-32 of the eight length bytes
    payload  doc id int64 (0 where null), null flag and id width as two bytes, ids little endian
    check    uint32, masked CRC-32 of the payload

The mask rotates the checksum right by 15 bits and adds a constant, so that a checksum over data
that holds checksums stays meaningful.  Ids take two bytes where the vocabulary allows, else four.
Beside each shard ``*.idx`` has, per record, its byte offset and the ids before it in the shard,
as two uint64.  Shards follow ascending doc id; ids of a shard never exceed what one task writes.

Every text counts (null as empty).  Rows with equal doc ids are kept, in order of their text's hash, and rows without an
id come first, in that order too; ranges are cut on both, so one id of any number of texts spreads over files.
Files are moved into place whole, so retried tasks leave no halves.  Only id and text are read; names of other
columns don't matter.  An empty table makes no file and reads back as no row.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_file, put_file, scratch
from .wordbpe import encoder, slices

#: Fixed values of the format.
MASK_DELTA = 0xA282EAD8
HEAD = struct.Struct("<QI")
BODY = struct.Struct("<qBB")
CHECK = struct.Struct("<I")
END_ID = 2
SHARD_BYTES = 64 << 20
#: Shards are numbered by partition and part; so many parts a partition may have.
PARTS = 1_000_000
#: Partitions whose shards are added up together.
GROUP = 256

MANIFEST = "shard bigint, path string, n_records bigint, n_ids bigint, n_bytes bigint"


def masked(data: bytes) -> int:
    crc = zlib.crc32(data)
    return (((crc >> 15) | (crc << 17)) + MASK_DELTA) & 0xFFFFFFFF


def frame(doc_id: int | None, ids: np.ndarray) -> bytes:
    payload = BODY.pack(doc_id or 0, doc_id is None, ids.dtype.itemsize) + ids.tobytes()
    length = struct.pack("<Q", len(payload))
    return length + CHECK.pack(masked(length)) + payload + CHECK.pack(masked(payload))


def unframe(data, at: int) -> tuple[int | None, np.ndarray, int]:
    """The record at an offset and the offset behind it; raises ValueError if a checksum disagrees."""
    length, check = HEAD.unpack_from(data, at)
    if masked(bytes(data[at : at + 8])) != check:
        raise ValueError(f"the length at byte {at} is damaged")
    body = at + HEAD.size
    payload = bytes(data[body : body + length])
    if len(payload) != length or masked(payload) != CHECK.unpack_from(data, body + length)[0]:
        raise ValueError(f"the record at byte {at} is damaged")
    doc_id, null, width = BODY.unpack_from(payload)
    ids = np.frombuffer(payload, np.dtype(f"<u{width}"), offset=BODY.size)
    return None if null else doc_id, ids, body + length + CHECK.size


class ShardReader:
    """Reads one shard in any order through its index."""

    def __init__(self, path: str):
        self.data = map_file(path)
        self.index = np.frombuffer(map_file(f"{path}.idx"), np.uint64).reshape(-1, 2)

    def __len__(self) -> int:
        return len(self.index)

    def __getitem__(self, i: int) -> tuple[int | None, np.ndarray, int]:
        """Doc id, ids, and ids before them in this shard."""
        offset, before = self.index[i].tolist()
        doc_id, ids, _ = unframe(self.data, offset)
        return doc_id, ids, before


def write(docs: DataFrame, vocabulary: str, path: str | None = None, id_col: str = "doc_id", text_col: str = "text", parts: int | None = None, end_id: int = END_ID) -> DataFrame:
    """Encode all texts and write the shards; returns the manifest, a row per shard in doc-id order.

    One exchange moves the texts to their range of doc ids; ids are made after it, so only
    text travels.  The sort inside a partition is on the id, which Spark may spill.
    """
    spark = docs.sparkSession
    path = path or scratch(spark, "records")
    order = [F.col("doc_id").asc_nulls_first(), F.col("hash").asc_nulls_first()]
    docs = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).withColumn("hash", F.xxhash64("text"))
    parts = parts or int(spark.conf.get("spark.sql.shuffle.partitions"))
    dealt = docs.repartitionByRange(parts, *order).sortWithinPartitions(*order).select("doc_id", "text", F.spark_partition_id().alias("shard"))

    def run(batches):
        bpe, shard, part, out = encoder(vocabulary, None, "bytes"), None, 0, ShardWriter(path)
        end = np.array([end_id], bpe.kind).tobytes()
        for batch in batches:
            for at, texts in slices(batch, "text"):
                ids = batch.column("doc_id").slice(at, len(texts)).to_pylist()
                shard = batch.column("shard")[0].as_py()
                for doc_id, coded in zip(ids, bpe.encode(texts)):
                    if out.size >= SHARD_BYTES:
                        yield manifest([out.close(shard, part)])
                        part += 1
                    out.add(doc_id, np.frombuffer(coded + end, bpe.kind))
        if out.records:
            yield manifest([out.close(shard, part)])

    return dealt.mapInArrow(run, MANIFEST)


def manifest(rows: list[dict]) -> pa.RecordBatch:
    kinds = pa.schema([("shard", pa.int64()), ("path", pa.string()), ("n_records", pa.int64()), ("n_ids", pa.int64()), ("n_bytes", pa.int64())])
    return pa.RecordBatch.from_pylist(rows, schema=kinds)


class ShardWriter:
    def __init__(self, path: str):
        self.path = path
        self.reset()

    def reset(self) -> None:
        self.frames, self.index, self.size, self.ids, self.records = [], [], 0, 0, 0

    def add(self, doc_id: int | None, ids: np.ndarray) -> None:
        framed = frame(doc_id, ids)
        self.index += [self.size, self.ids]
        self.frames.append(framed)
        self.size, self.ids, self.records = self.size + len(framed), self.ids + len(ids), self.records + 1

    def close(self, shard: int, part: int) -> dict:
        name = f"{self.path}/shard-{shard:06d}-{part:04d}.rec"
        put_file(name, self.frames)
        put_file(f"{name}.idx", [np.array(self.index, np.uint64).tobytes()])
        row = {"shard": shard * PARTS + part, "path": name, "n_records": self.records, "n_ids": self.ids, "n_bytes": self.size}
        self.reset()
        return row


def read(manifest_df: DataFrame) -> DataFrame:
    """All records of the shards in a manifest: doc_id, start (ids of all records before), ids and their CRC-32.

    Ids before a shard are summed up in two levels: the driver sees one number for each ``GROUP`` partitions.
    """
    spark = manifest_df.sparkSession
    grouped = manifest_df.select("shard", "path", "n_ids", F.expr(f"shard div {PARTS * GROUP}").alias("group"))
    totals = grouped.groupBy("group").agg(F.sum("n_ids").alias("ids"), F.count("*").alias("files"))
    start, rows, files = 0, [], 0
    for r in totals.orderBy("group").collect():
        rows.append((r["group"], start))
        start, files = start + r["ids"], files + r["files"]
    schema = "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint"
    if not rows:
        return spark.createDataFrame([], schema)
    inside = Window.partitionBy("group").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    known = spark.createDataFrame(rows, "group bigint, first bigint")
    based = grouped.join(F.broadcast(known), "group").select("path", (F.col("first") + F.coalesce(F.sum("n_ids").over(inside), F.lit(0))).alias("base"))

    def run(batches) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, base in zip(batch.column("path").to_pylist(), batch.column("base").to_pylist()):
                reader, cols = ShardReader(path), ([], [], [], [])
                for i in range(len(reader)):
                    doc_id, ids, before = reader[i]
                    for c, v in zip(cols, (doc_id, base + before, len(ids), zlib.crc32(ids.astype("<u4").tobytes()))):
                        c.append(v)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["doc_id", "start", "n_tokens", "ids_crc32"])

    return based.repartition(files).mapInArrow(run, schema)


def query(docs: DataFrame, vocabulary: str) -> DataFrame:
    from .common import materialize

    return read(materialize(write(docs, vocabulary), "manifest"))
