"""Near-duplicate documents: MinHash bands, signature check, full-set confirmation, components.

1. One pass makes of each text its set of distinct word shingles (as 64-bit hashes), a digest of
   the set, and the minima of many universal hash functions over it.
2. Documents of equal sets are one class from here on; the smallest id stands for it.
3. Minima are cut into bands; classes that agree on a whole band share a bucket.  Small buckets
   propose all their pairs.  In a larger one every member is compared with three centres: the
   member that agrees with most others over all bands, one at random, and the smallest.  Linked members
   are one cluster.  In buckets that still hold several clusters, the members outside the largest meet all members,
   dealt into blocks; each pair of blocks compares full sets across clusters by products of incidence
   matrices and hands on only links that join clusters.  So no link is lost to a cap, and no row is made for a pair that isn't one.
4. Pairs whose signatures agree on clearly too few minima are dropped.  For the others the full
   shingle sets are compared: ``100 * common >= percent * union`` decides.
5. Alternating large-star and small-star turn links into components.

Chance of missing a pair at exactly the default of 0.80: it shares no band, (1 - 0.80^4)^20 = 3e-5; or its
signature agrees on fewer than 43 of 80 minima, below 1e-7.  At 0.85: 4e-7; fewer than 49, below 1e-6.  64-bit hashes stand for shingles and sets of 128-bit digests.

Defined results: text without words has an empty set, is its own component and is never linked;
fewer words than a shingle has make one shingle of the whole sequence; rows that repeat a doc id are
one document per distinct text and share the id's component; null ids are in no component (null).
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, mix64, texts
from .components import connected_components

SHINGLE, PERCENT = 5, 80
#: Minimum similarity of the query.
QUERY_PERCENT = 85
BANDS, ROWS = 20, 4
HASHES = BANDS * ROWS
#: Buckets of up to so many classes propose all pairs; larger ones have centres.
SMALL_BUCKET = 6
#: Members of a block where a bucket is compared in blocks.
BLOCK = 192
#: A pair goes on to the full comparison when its minima agree to this many deviations below the minimum similarity.
DEVIATIONS = 5.75
#: Coefficients of the universal hash functions: odd multipliers and offsets from one seeded stream.
_RNG = np.random.default_rng(20_240_501)
MULTIPLY = _RNG.integers(0, 2**63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
OFFSET = _RNG.integers(0, 2**63, HASHES, dtype=np.uint64)
#: Ids of candidate documents that may be broadcast to fetch their texts; more are joined by a shuffle.
BROADCAST_ROWS = 1_000_000


class WordHashes(dict):
    """64-bit hash of each distinct word, made once a task; emptied when it grows large."""

    LIMIT = 400_000

    def __missing__(self, word: bytes) -> int:
        value = self[word] = int.from_bytes(hashlib.blake2b(word, digest_size=8).digest(), "little")
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        if len(self) > self.LIMIT:
            self.clear()
        return np.array(list(map(self.__getitem__, words)), np.uint64)


def shingle_set(words: list[bytes], hashes: WordHashes, size: int = SHINGLE) -> np.ndarray:
    """Sorted distinct hashes of the word shingles of a text."""
    n = len(words)
    if not n:
        return np.empty(0, np.uint64)
    h, k = hashes.of(words), min(n, size)
    with np.errstate(over="ignore"):
        total = np.full(n - k + 1, k, np.uint64)
        for i in range(k):
            total = total * np.uint64(0x9E3779B97F4A7C15) + h[i : n - k + 1 + i]
            total ^= total >> np.uint64(29)
        return np.unique(mix64(total))


def signatures(sets: list[np.ndarray]) -> np.ndarray:
    """Minimum of every hash function over each non-empty set, a row a set."""
    items = np.concatenate(sets)
    starts = np.cumsum([0] + [len(x) for x in sets[:-1]])
    out = np.empty((len(sets), HASHES), np.uint32)
    with np.errstate(over="ignore"):
        for i in range(HASHES):
            out[:, i] = np.minimum.reduceat((items * MULTIPLY[i] + OFFSET[i]) >> np.uint64(32), starts)
    return out


def band_keys(sig: np.ndarray) -> list[int]:
    """One 64-bit key for each band."""
    with np.errstate(over="ignore"):
        key = np.arange(1, BANDS + 1, dtype=np.uint64) << np.uint64(40)
        for col in sig.reshape(BANDS, ROWS).T.astype(np.uint64):
            key = mix64(key ^ col)
    return key.view(np.int64).tolist()


FEATURES = "doc_id bigint, n_shingles bigint, digest binary, bands array<bigint>, sig binary"


def features(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    def run(batches):
        hashes = WordHashes()
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sets = [shingle_set(text.lower().split(), hashes, shingle) for text in texts(part.column("text"))]
                full = [x for x in sets if len(x)]
                sigs = iter(signatures(full)) if full else iter(())
                cols: tuple = ([], [], [], [])
                for items in sets:
                    sig = next(sigs) if len(items) else None
                    for c, v in zip(cols, (len(items), hashlib.blake2b(items.tobytes(), digest_size=16).digest(), [] if sig is None else band_keys(sig), b"" if sig is None else sig.tobytes())):
                        c.append(v)
                kinds = (pa.int64(), pa.binary(), pa.list_(pa.int64()), pa.binary())
                yield pa.RecordBatch.from_arrays([part.column("doc_id")] + [pa.array(c, k) for c, k in zip(cols, kinds)], names=["doc_id", "n_shingles", "digest", "bands", "sig"])

    return docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(run, FEATURES)


def agree(a: str, b: str):
    """Number of minima that two signature columns share, counted on the JVM."""
    return F.expr(f"aggregate(sequence(0, {HASHES - 1}), 0, (n, i) -> n + if(substring({a}, i * 4 + 1, 4) = substring({b}, i * 4 + 1, 4), 1, 0))")


def signature_share(percent: int) -> float:
    """Share of minima on which pairs of at least this similarity agree."""
    p = percent / 100
    return max(0.0, p - DEVIATIONS * (p * (1 - p) / HASHES) ** 0.5)


def likely(a: str, b: str, share: float):
    return agree(a, b) >= int(share * HASHES)


def confirm(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose full sets are close enough."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("items").alias("x"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("items").alias("y"))
    joined = pairs.join(left, "a").join(right, "b")

    def run(batches):
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist()):
                x, y = np.frombuffer(x, np.uint64), np.frombuffer(y, np.uint64)
                small, large = (x, y) if len(x) <= len(y) else (y, x)
                if 100 * len(small) < percent * len(large):
                    keep.append(False)
                    continue
                at = np.minimum(np.searchsorted(large, small), len(large) - 1)
                common = int((large[at] == small).sum())
                keep.append(100 * common >= percent * (len(x) + len(y) - common))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return joined.select("a", "b", "x", "y").mapInArrow(run, "a bigint, b bigint")


def sets_of(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, shingle: int) -> DataFrame:
    """Shingle sets, as sorted 64-bit arrays, of the wanted documents (doc_id, digest).

    The digest picks the row where several share the id.
    """
    wanted = wanted.select("doc_id", "digest")
    if wanted.count() <= BROADCAST_ROWS:
        wanted = F.broadcast(wanted)
    chosen = docs.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text")).join(wanted, "doc_id")

    def run(batches):
        hashes = WordHashes()
        for batch in batches:
            ids, sets = [], []
            for doc_id, digest, text in zip(batch.column("doc_id").to_pylist(), batch.column("digest").to_pylist(), texts(batch.column("text"))):
                items = shingle_set(text.lower().split(), hashes, shingle).tobytes()
                if hashlib.blake2b(items, digest_size=16).digest() == digest:
                    ids.append(doc_id)
                    sets.append(items)
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(sets, pa.binary())], names=["doc_id", "items"])

    return chosen.select("doc_id", "digest", "text").mapInArrow(run, "doc_id bigint, items binary")


def near_duplicates(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", percent: int = PERCENT, shingle: int = SHINGLE, share: float | None = None) -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``docs``."""
    share = signature_share(percent) if share is None else share
    made = materialize(features(docs, id_col, text_col, shingle), "features")
    full = made.filter("n_shingles > 0 and doc_id is not null")
    # Classes of equal sets.  Grouping sums up before it shuffles, so a class of any size is a few rows;
    # each grouped table is written before it is joined back, so that both sides of the join are plain
    # exchanges and a hot key is split over tasks.
    grouped = materialize(full.groupBy("digest").agg(F.min("doc_id").alias("rep")), "classes")
    classes = full.join(grouped, "digest").filter("doc_id = rep").select("doc_id", "digest", "bands", "sig")
    classes = materialize(classes.dropDuplicates(["doc_id", "digest"]), "classes")

    banded = classes.select("doc_id", F.explode("bands").alias("band"))
    shared = materialize(banded.groupBy("band").agg(F.count("*").alias("size"), F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).filter("size > 1 and lo <> hi").select("band", "size"), "shared")
    members = materialize(banded.join(shared, "band"), "members")
    weight = members.groupBy("doc_id").agg(F.sum("size").alias("weight"))
    members = materialize(members.join(weight, "doc_id").select("band", "doc_id", "size", "weight"), "members")
    busy = members.select("doc_id").distinct()
    sigs = materialize(classes.join(busy, "doc_id", "left_semi").select("doc_id", "digest", "sig"), "sigs")
    sets = materialize(sets_of(docs, sigs, id_col, text_col, shingle), "sets")

    def links(pairs: DataFrame) -> DataFrame:
        pairs = pairs.filter("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
        pairs = pairs.join(sigs.select(F.col("doc_id").alias("a"), F.col("sig").alias("sa")), "a").join(sigs.select(F.col("doc_id").alias("b"), F.col("sig").alias("sb")), "b")
        return materialize(confirm(pairs.filter(likely("sa", "sb", share)).select("a", "b"), sets, percent), "links")

    # All pairs of small buckets, and in larger ones each member with the bucket's centres, in one go.
    small = members.filter(F.col("size") <= SMALL_BUCKET)
    close = small.alias("l").join(small.alias("r"), "band").filter("l.doc_id < r.doc_id").select(F.col("l.doc_id").alias("a"), F.col("r.doc_id").alias("b"))
    large = members.filter(F.col("size") > SMALL_BUCKET)
    # A centre is a maximum over the bucket, so it is summed up before the shuffle.
    centres = large.groupBy("band").agg(F.array_distinct(F.array(F.max_by("doc_id", F.struct("weight", "doc_id")), F.max_by("doc_id", F.xxhash64("doc_id")), F.min("doc_id"))).alias("c"))
    starred = large.join(materialize(centres, "centres"), "band").select(F.col("doc_id").alias("a"), F.explode("c").alias("b"))
    found = links(close.union(starred))

    # A larger bucket that is not one cluster by now may hide links that no centre saw: all its members are
    # compared across clusters, block by block.
    comps = materialize(connected_components(found), "clusters")
    placed_ = large.join(comps, large["doc_id"] == comps["node"], "left").select("band", "doc_id", F.coalesce("component", "doc_id").alias("cluster"))
    mixed = materialize(placed_.groupBy("band").agg(F.min("cluster").alias("lo"), F.max("cluster").alias("hi")).filter("lo <> hi").select("band"), "mixed")
    more = not mixed.isEmpty()
    if more:
        new = materialize(across(placed_.join(mixed, "band").select("band", "doc_id", "cluster"), sets, percent), "links")
        more = not new.isEmpty()
        found = found.union(new) if more else found

    # Rows of one doc id with different texts belong together, by the id itself.
    twins = repeated_ids(full)
    if not twins.isEmpty():
        same = full.join(grouped, "digest").select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).filter("a <> b").join(twins, F.col("a") == F.col("twin"), "left_semi")
        more, found = True, found.unionByName(same)
    if more:
        comps = materialize(connected_components(found), "clusters")
    by_class = grouped.join(comps, F.col("rep") == F.col("node"), "left").select("digest", F.coalesce("component", "rep").alias("component_id"))
    placed = full.join(by_class, "digest").select("doc_id", "n_shingles", "component_id")
    lone = made.filter("n_shingles = 0 or doc_id is null").select("doc_id", "n_shingles", F.col("doc_id").alias("component_id"))
    return placed.union(lone).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def across(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links between different clusters of the same bucket: (a, b), enough of them to join what is joined.

    ``members``: band, doc_id, cluster.  A link between clusters has an end outside the bucket's largest cluster, so the
    members outside meet all members, block by block: where one cluster has nearly all of a bucket, the work and
    the copies grow with the bucket and not with its square.
    """
    members = materialize(members, "open")
    counted = members.groupBy("band", "cluster").agg(F.count("*").alias("n"))
    sizes = counted.groupBy("band").agg(F.max_by("cluster", F.struct("n", "cluster")).alias("top"), F.ceil(F.sum("n") / BLOCK).cast("int").alias("all"), F.ceil((F.sum("n") - F.max("n")) / BLOCK).cast("int").alias("some"))
    known = members.join(materialize(sizes, "sizes"), "band")
    place = lambda n: F.pmod(F.xxhash64("doc_id", "band"), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    outside = known.filter("cluster <> top").select("band", place("some").alias("i"), every("all").alias("j"), F.lit(True).alias("outside"), "doc_id", "cluster")
    all_ = known.select("band", every("some").alias("i"), place("all").alias("j"), F.lit(False).alias("outside"), "doc_id", "cluster")
    dealt = outside.unionByName(all_).join(sets, "doc_id")

    def run(table: pa.Table) -> pa.Table:
        docs, clusters, outside, items = (table.column(c).to_pylist() for c in ("doc_id", "cluster", "outside", "items"))
        links = join_clusters(docs, clusters, [np.frombuffer(x, np.uint64) for x in items], np.array(outside), percent)
        return pa.Table.from_arrays([pa.array([a for a, _ in links], pa.int64()), pa.array([b for _, b in links], pa.int64())], names=["a", "b"])

    return dealt.groupBy("band", "i", "j").applyInArrow(run, "a bigint, b bigint")


def join_clusters(docs: list[int], clusters: list[int], sets: list[np.ndarray], outside: np.ndarray, percent: int) -> list[tuple[int, int]]:
    """Close pairs of a row outside and one of the others that join clusters."""
    n = len(docs)
    left, right = np.flatnonzero(outside), np.flatnonzero(~outside)
    sizes = np.array([len(x) for x in sets], np.int64)
    _, of, seen = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    row = np.repeat(np.arange(n), sizes)
    common_items = seen[of] > 1  # an item of one set alone is in no intersection
    row, of = row[common_items], np.cumsum(seen > 1)[of[common_items]] - 1
    common = np.zeros((len(left), len(right)), np.float32)
    for lo in range(0, int((seen > 1).sum()), 4096):
        inside = (of >= lo) & (of < lo + 4096)
        part = np.zeros((n, 4096), np.float32)
        part[row[inside], of[inside] - lo] = 1
        common += part[left] @ part[right].T
    common = common.astype(np.int64)
    cluster = np.unique(np.array(clusters), return_inverse=True)[1]
    close = (100 * common >= percent * (sizes[left][:, None] + sizes[right][None, :] - common)) & (cluster[left][:, None] != cluster[right][None, :])
    parent = list(range(n))

    def root(x: int) -> int:
        while parent[x] != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    links = []
    for x, y in np.argwhere(close).tolist():
        x, y = left[x], right[y]
        a, b = root(cluster[x]), root(cluster[y])
        if a != b:
            parent[max(a, b)] = min(a, b)
            links.append((min(docs[x], docs[y]), max(docs[x], docs[y])))
    return links


def repeated_ids(full: DataFrame) -> DataFrame:
    """Ids that stand for more than one set."""
    return full.groupBy("doc_id").agg(F.min("digest").alias("lo"), F.max("digest").alias("hi")).filter("lo <> hi").select(F.col("doc_id").alias("twin"))


def deduplicate(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One document of each group of near copies, all columns as they came.

    Rows that share an id are one group, and one row of them stays: that of the smallest text (null first), and of equal
    texts any.  Rows without an id have no group; of those with equal texts one stays.
    """
    groups = near_duplicates(docs, id_col, text_col, **options)
    gone = groups.filter("not kept").select(F.col("doc_id").alias("__gone")).distinct()
    key = docs[id_col].cast("bigint")
    kept = docs.join(gone, key == gone["__gone"], "left_anti")
    # Ids alone say which rows need a look; only those rows travel.
    again = docs.groupBy(key.alias("__again")).count().filter("count > 1 and __again is not null").select("__again")
    again = materialize(again, "again")
    nameless = docs.filter(key.isNull()).limit(2).count() > 1
    if again.isEmpty() and not nameless:
        return kept
    single = kept.filter(key.isNotNull()).join(again, key == again["__again"], "left_anti")
    several = kept.join(again, key == again["__again"]).drop("__again")
    rest = [F.col(c) for c in docs.columns]
    # Sums up inside tasks before it shuffles, so an id of any number of rows is a few of them.
    one = several.groupBy(key.alias("__again")).agg(F.min_by(F.struct(*rest), F.struct(F.col(text_col).isNotNull(), F.col(text_col))).alias("__row")).select("__row.*")
    lone = kept.filter(key.isNull()).groupBy(F.sha2(F.col(text_col), 256).alias("__text")).agg(F.first(F.struct(*rest)).alias("__row")).select("__row.*")
    return single.unionByName(one).unionByName(lone)


def query(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs.select("doc_id", "text"), percent=QUERY_PERCENT)
