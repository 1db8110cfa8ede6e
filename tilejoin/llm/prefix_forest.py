"""Nearest neighbours by a forest of hash prefixes.

Every tree gives a vector a long bit string, the signs of projections on random directions that are orthogonal within the
tree, and keeps the strings of a shard as one sorted array.  A query descends in each tree to its longest matching
prefix; then all trees ascend together, a bit at a time and the last bit tree by tree, until the prefixes cover
enough distinct candidates.  Prefix lengths so vary with the query: short where vectors are sparse, long inside clusters.

On the cluster rows are dealt into shards of bounded size.  A task builds the forest of a shard once and puts it into the
shared folder; queries are put there in blocks.  A search task maps one shard and one block and hands on
the best of the pair, so no vector is copied for a query block.  Equal vectors are one entry that
carries its smallest ids, as many as an answer can use, so a vector held by a third of all rows costs one.

All rows are indexed.  Candidates are ranked by the cosine of the original vectors in double precision.

Defined results: vectors that are null, zero, or hold null or non-finite components take no part, on either
side; vectors of each length are searched among themselves; rows without an id take no part; rows that repeat an id and
a vector are one row, and of rows that repeat an id with different vectors each is a candidate (and each a
query; their answers merge); fewer candidates give fewer rows, an empty table none.  Other columns are not read.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import map_file, materialize, put_file, scratch
from .lexicon import dump, load

TREES, BITS, SEED = 512, 20, 7
#: Rows in a shard, queries in a block.
SHARD_ROWS, BLOCK_QUERIES = 16_384, 2_048
#: Share of a shard that a query looks at; in small shards ``ROOTS`` times the root of its rows, if that is more.
REACH, ROOTS = 0.2, 15.0
#: Partitions of the search at most; each takes the pairs of some shards and blocks in turn.
TASKS = 20_000


@lru_cache(maxsize=4)
def planes(width: int, trees: int = TREES, bits: int = BITS) -> np.ndarray:
    """Directions of all trees' projections, the same on every executor; orthogonal in a tree as far as the width allows."""
    rng, step = np.random.default_rng(SEED), min(bits, width)
    frames = [np.linalg.qr(rng.standard_normal((trees, width, step)))[0] for _ in range(-(-bits // step))]
    return np.concatenate(frames, axis=2)[:, :, :bits].transpose(1, 0, 2).reshape(width, trees * bits)


def strings(vectors: np.ndarray, directions: np.ndarray, trees: int = TREES, bits: int = BITS) -> np.ndarray:
    """One integer a tree and vector (a row a tree); its leading bits are the hash string."""
    out, weight = np.empty((trees, len(vectors)), np.int32), (1 << np.arange(bits - 1, -1, -1)).astype(np.float32)
    for at in range(0, len(vectors), 1024):
        signs = (vectors[at : at + 1024] @ directions > 0).astype(np.float32)
        out[:, at : at + 1024] = (signs.reshape(-1, bits) @ weight).reshape(-1, trees).T  # below 2^24, so exact
    return out


def target(n: int, reach: float = REACH) -> int:
    """Distinct candidates that a query wants among n entries."""
    return min(n, int(max(reach * n, ROOTS * n**0.5)))


class Forest:
    """Sorted strings of all trees over unit vectors; ``arrays`` is what a file holds."""

    def __init__(self, arrays: dict[str, np.ndarray]):
        self.trees, self.bits, width, self.n = arrays["shape"].tolist()
        self.unit = arrays["unit"].reshape(self.n, width)
        self.order, self.sorted = (arrays[k].reshape(self.trees, self.n) for k in ("order", "sorted"))

    @staticmethod
    def build(unit: np.ndarray, trees: int = TREES, bits: int = BITS) -> dict[str, np.ndarray]:
        codes = strings(unit, planes(unit.shape[1], trees, bits), trees, bits)
        both = np.sort((codes.astype(np.int64) << 32) | np.arange(len(unit)), axis=1)
        return {"shape": np.array([trees, bits, unit.shape[1], len(unit)]), "unit": unit.ravel(), "order": (both & 0xFFFFFFFF).astype(np.int32).ravel(), "sorted": (both >> 32).astype(np.int32).ravel()}

    def ranges(self, codes: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Entries that share a prefix of the given length with each query, in each tree."""
        shift = (self.bits - length).astype(np.int32)
        low, high = np.empty(codes.shape, np.int32), np.empty(codes.shape, np.int32)
        for t in range(self.trees):
            prefix = codes[t] >> shift
            low[t] = self.sorted[t].searchsorted(prefix << shift)
            high[t] = self.sorted[t].searchsorted((prefix + 1) << shift)
        return low, high

    def candidates(self, codes: np.ndarray, reach: float = REACH):
        """For each query (a column of ``codes``) the entries that its trees reach, by the synchronous ascent."""
        want = target(self.n, reach)
        # Sums over trees shrink with the length; the least length whose sum is too small for enough entries is found by halving.
        short, long_ = np.zeros(codes.shape[1], np.int64), np.full(codes.shape[1], self.bits + 1)
        while (long_ - short > 1).any():
            mid = np.minimum((short + long_) // 2, self.bits)
            low, high = self.ranges(codes, mid)
            enough = (high - low).sum(0) >= want
            short, long_ = np.where(enough, mid, short), np.where(enough, long_, mid)
        depth = np.clip(np.stack([short + 1, short, short - 1]), 0, self.bits)
        levels = [self.ranges(codes, d) for d in depth]
        for q in range(codes.shape[1]):
            seen, at = np.zeros(self.n, bool), int(depth[0, q])
            seen[self.entries(levels[0][0][:, q], levels[0][1][:, q])[0]] = True
            step = 0
            while np.count_nonzero(seen) < want and at >= 0:
                step, at = step + 1, int(depth[0, q]) - step - 1
                if at < 0:
                    break
                low, high = (levels[step][0][:, q], levels[step][1][:, q]) if step < 3 and depth[step, q] == at else (x[:, 0] for x in self.ranges(codes[:, q : q + 1], np.array([at])))
                self.widen(seen, *self.entries(low, high), want)
            yield np.flatnonzero(seen)

    def entries(self, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Entries of one range a tree, tree after tree, and where each tree's end."""
        size = (high - low).astype(np.int64)
        ends = np.cumsum(size)
        at = np.arange(int(ends[-1])) + np.repeat(low + np.arange(self.trees) * self.n - (ends - size), size)
        return self.order.ravel()[at], ends

    def widen(self, seen: np.ndarray, entries: np.ndarray, ends: np.ndarray, want: int) -> None:
        """Adds the entries of as many trees as it takes for ``want`` distinct ones."""
        first = np.full(self.n, len(entries))
        first[entries[::-1]] = np.arange(len(entries))[::-1]
        new = np.sort(first[~seen & (first < len(entries))])
        missing = want - np.count_nonzero(seen)
        if len(new) >= missing > 0:
            entries = entries[: ends[np.searchsorted(ends, new[missing - 1], side="right")]]
        seen[entries] = True


def usable(vector_col: str):
    """Whether a vector has a direction: finite components without nulls, not all zero."""
    v = F.col(vector_col)
    fine = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return v.isNotNull() & (F.size(v) > 0) & fine & F.exists(v, lambda x: x != 0)


def search(rows: DataFrame, is_query, k: int = 5, id_col: str = "vec_id", vector_col: str = "embedding", trees: int = TREES, bits: int = BITS, reach: float = REACH, shard_rows: int = SHARD_ROWS) -> DataFrame:
    """(query_id, rank, vec_id, score): the k nearest found of each row for which ``is_query`` holds."""
    spark = rows.sparkSession
    rows = rows.select(F.col(id_col).cast("bigint").alias("id"), F.transform(vector_col, lambda x: x.cast("double")).alias("v"), is_query.alias("q")).filter(F.col("id").isNotNull() & usable("v"))

    # Equal vectors meet under their bytes; a task hands on the smallest ids it saw of each.
    def smallest(batches):
        best: dict[bytes, list[int]] = {}
        for batch in batches:
            for raw, i in zip(raw_vectors(batch.column("v")), batch.column("id").to_pylist()):
                held = best.setdefault(raw, [])
                if i not in held:
                    held.append(i)
                    if len(held) > 4 * k:
                        held.sort()
                        del held[k + 1 :]
            if len(best) > 50_000:
                yield from flush(best)
        yield from flush(best)

    def flush(best):
        keys = list(best)
        for at in range(0, len(keys), 5_000):
            part = keys[at : at + 5_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.binary()), pa.array([sorted(best[x])[: k + 1] for x in part], pa.list_(pa.int64()))], names=["raw", "ids"])
        best.clear()

    def raw_queries(batches):
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array(raw_vectors(batch.column("v")), pa.binary()), batch.column("id")], names=["raw", "id"])

    merged = rows.select("id", "v").mapInArrow(smallest, "raw binary, ids array<bigint>").groupBy("raw").agg(F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ids")))), 1, k + 1).alias("ids"))
    entries = materialize(merged.withColumn("width", F.expr("length(raw) div 8")), "entries")
    asked = materialize(rows.filter("q").select("id", "v").mapInArrow(raw_queries, "raw binary, id bigint").distinct().withColumn("width", F.expr("length(raw) div 8")), "asked")
    # Lengths of vectors are few; the driver sees a row for each.
    sizes = {r["width"]: r["count"] for r in entries.groupBy("width").count().collect()}
    blocks = {r["width"]: -(-r["count"] // BLOCK_QUERIES) for r in asked.groupBy("width").count().collect()}
    shards = {w: -(-sizes[w] // shard_rows) for w in blocks}
    if not shards:
        return spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    folder = scratch(spark, "forest")

    def write_shard(key, table):
        width, shard = (x.as_py() for x in key)
        vectors = np.frombuffer(b"".join(table.column("raw").to_pylist()), np.float64).reshape(-1, width)
        ids = table.column("ids").combine_chunks()
        with np.errstate(all="ignore"):
            made = Forest.build(scaled(vectors), trees, bits)
        made |= {"vectors": vectors.ravel(), "ids": ids.flatten().to_numpy(), "id_at": np.asarray(ids.offsets, np.int64)}
        put_file(f"{folder}/shard-{width}-{shard}.bin", [dump(made)])
        return pa.table({"n": pa.array([len(vectors)], pa.int64())})

    def write_block(key, table):
        width, block = (x.as_py() for x in key)
        put_file(f"{folder}/block-{width}-{block}.bin", [dump({"vectors": np.frombuffer(b"".join(table.column("raw").to_pylist()), np.float64), "ids": table.column("id").to_numpy()})])
        return pa.table({"n": pa.array([table.num_rows], pa.int64())})

    def dealt(df: DataFrame, counts: dict[int, int], by: str, parts: int) -> DataFrame:
        known = F.create_map(*[F.lit(x) for w, n in counts.items() for x in (int(w), int(n))])
        at = F.pmod(F.xxhash64(by), known[F.col("width").cast("int")]).cast("int")
        return df.filter(F.col("width").isin(*[int(w) for w in counts])).withColumn("part", at).repartition(parts, "width", "part").groupBy("width", "part")

    parts = max(sum(shards.values()), int(spark.conf.get("spark.sql.shuffle.partitions")))
    dealt(entries, shards, "raw", parts).applyInArrow(write_shard, "n bigint").agg(F.sum("n")).collect()
    dealt(asked, blocks, "id", max(1, sum(blocks.values()))).applyInArrow(write_block, "n bigint").agg(F.sum("n")).collect()

    def meet(batches):
        kinds = pa.schema([("query_id", pa.int64()), ("vec_id", pa.int64()), ("score", pa.float64())])
        for batch in batches:
            for width, shard, block in zip(*(batch.column(c).to_pylist() for c in ("width", "shard", "block"))):
                parts = [read_arrays(f"{folder}/{name}.bin") for name in (f"shard-{width}-{shard}", f"block-{width}-{block}")]
                if None in parts:  # hashing left a shard or a block empty
                    continue
                out = nearest(parts[0], parts[1]["vectors"].reshape(-1, width), parts[1]["ids"].tolist(), k, reach)
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(out, kinds)], schema=kinds)

    # One row of work for each block of queries and shard: these numbers grow with rows / shard_rows, not with rows.
    plan = [spark.range(shards[w] * blocks[w]).select(F.lit(int(w)).alias("width"), F.expr(f"id div {blocks[w]}").alias("shard"), F.expr(f"id % {blocks[w]}").alias("block")) for w in shards]
    work = plan[0]
    for p in plan[1:]:
        work = work.unionByName(p)
    pairs = work.repartition(min(TASKS, sum(shards[w] * blocks[w] for w in shards))).mapInArrow(meet, "query_id bigint, vec_id bigint, score double")
    best = pairs.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    ranked = best.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")


def raw_vectors(column) -> list[bytes]:
    """The components of each vector as bytes; minus zero counts as zero."""
    flat, at = column.flatten().to_numpy(zero_copy_only=False) + 0.0, np.concatenate([[0], np.cumsum(pc.list_value_length(column).to_numpy(zero_copy_only=False))]).astype(np.int64) * 8
    data = flat.tobytes()
    return [data[a:b] for a, b in zip(at[:-1].tolist(), at[1:].tolist())]


def read_arrays(path: str) -> dict[str, np.ndarray] | None:
    try:
        return load(map_file(path))
    except FileNotFoundError:
        return None


def nearest(shard: dict[str, np.ndarray], queries: np.ndarray, names: list[int], k: int, reach: float) -> tuple[list, list, list]:
    """(query, candidate, cosine) of the k nearest of each query that one shard's forest finds."""
    forest, vectors = Forest(shard), shard["vectors"].reshape(-1, queries.shape[1])
    ids, at_id = shard["ids"].tolist(), shard["id_at"].tolist()
    with np.errstate(all="ignore"):
        ask = scaled(queries)
    codes = strings(ask, planes(queries.shape[1], forest.trees, forest.bits), forest.trees, forest.bits)
    out: tuple = ([], [], [])
    for q, at in enumerate(forest.candidates(codes, reach)):
        dots = forest.unit[at] @ ask[q]
        take = min(len(at), k + 1)
        edge = np.partition(dots, len(dots) - take)[len(dots) - take] if take else 0
        near = at[dots >= edge - 1e-9]
        score = cosine(vectors[near], queries[q])
        found = sorted((-s, i) for s, e in zip(score.tolist(), near.tolist()) for i in ids[at_id[e] : at_id[e + 1]] if i != names[q])[:k]
        for s, i in found:
            for c, x in zip(out, (names[q], i, -s)):
                c.append(x)
    return out


def scaled(v: np.ndarray) -> np.ndarray:
    """Unit vectors; the largest component is divided out first, so squares neither overflow nor vanish."""
    v = v / np.abs(v).max(1, keepdims=True)
    return v / np.sqrt((v * v).sum(1, keepdims=True))


def cosine(vectors: np.ndarray, query: np.ndarray) -> np.ndarray:
    """Cosine of the original vectors in double precision."""
    norms = np.sqrt((vectors * vectors).sum(1)) * np.sqrt((query * query).sum())
    score = (vectors * query).sum(1) / norms
    odd = ~np.isfinite(score) | (norms < 1e-150)
    if odd.any():  # squares overflowed or vanished
        score[odd] = (scaled(vectors[odd]) * scaled(query[None, :])).sum(1)
    return np.clip(score, -1.0, 1.0)


def query(rows: DataFrame) -> DataFrame:
    return search(rows.select("vec_id", "embedding"), F.pmod(F.col("vec_id"), F.lit(50)) == 0)
