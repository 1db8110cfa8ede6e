"""A language model over words, kept as a sharded n-gram trie in Elias-Fano form.

Building takes two passes over the training texts and two exchanges of packed count blocks:

1. Word counts.  A task hands on one block per vocabulary bucket (sorted 64-bit word hashes, counts);
   a bucket merges its blocks and writes them.  A word's id is its rank over all buckets.
2. Counts of pairs and longer n-grams.  A task hands on one block per trie shard and length; a shard merges its blocks, and writes
   the histories it holds, the pointers to their successors and the successors themselves as three
   monotone Elias-Fano sequences, with the smoothed probabilities quantised to 16 bits.  Successor
   ids are made monotone by adding the last value of the history before (context-relative form).

   A longer n-gram is a child of the node of all its words but the last, by the same three sequences without
   the first, and keeps its count in 16 bits.  It is in the shard of its first two words, so its
   ancestors are too.

The shard of a pair is a hash of its history; histories with a large share of all tokens are dealt
over all shards by their successor too, so no shard holds a hot history alone.

Model: ``P(w | h) = (c(h w) + mu * P1(w)) / (c(h) + mu)`` with ``P1(w) = (c(w) - d) / N`` for known words
and ``d * V / N`` for the class of all unknown ones; ``d`` comes from the counts of counts.  Stored values
are rounded down, so the probabilities after a history never sum to more than one.  Unknown histories
use P1.  From three words on, ``P(w | a..b) = (c(a..b w) + nu * P(w | ..b)) / (c(a..b) + nu)`` with the shorter context's
value of the query time; unknown contexts leave it as it is.  Counts that 16 bits can't hold are rounded so that sums stay
below one.  Contexts don't reach over the start of a text.  Texts end with one end token, which is also the history of the first word.

Words are told apart by 64-bit hashes of their bytes.  Levels stay in the shared folder and are
memory-mapped where it is mounted.  Null text counts as empty (only the end token); an empty training
set gives N = V = 0, and every token the whole probability of the unknown class, one (score 0).  Rows without an
id or with a repeated one are scored each by its own text; an empty table gives an empty one.  A column with the name
of a new one needs ``prefix``, else ``score`` raises.
"""

from __future__ import annotations

from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import map_file, mix64, plan_bytes, put_file, remainder, scratch, texts
from .eliasfano import EliasFano, encode
from .lexicon import dump, load

MU = 200.0
#: Weight of the shorter context from three words on.
NU = 5.0
#: Words of the longest n-grams of the query.
QUERY_ORDER = 3
#: Steps of a quantised log10 probability: 1/4096, down to 10^-16.
STEP = 4096.0
#: Pairs a shard should hold at most, about.
SHARD_TOKENS = 4_000_000
#: Bytes of training text, as the plan estimates them, for one vocabulary bucket.
BUCKET_BYTES = 4 << 30
#: A history with more than this share of a shard's tokens is dealt over all shards.
HOT_SHARE = 0.125
END = b""
#: Bytes of texts that are looked up at a time (a single text may have more).
LOOK_BYTES = 6 << 20
#: Tokens that a task counts at a time.
COUNT_TOKENS = 2_000_000
#: Counts below are stored as they are, others on a logarithmic scale.
EXACT = 1 << 15


def hashes_of(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def bucket_of(hashes: np.ndarray, buckets: int) -> np.ndarray:
    """Buckets are consecutive ranges of the hash."""
    return (((hashes >> np.uint64(32)) * np.uint64(buckets)) >> np.uint64(32)).astype(np.int64)


def pack(*arrays: np.ndarray) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(dump({str(i): a for i, a in enumerate(arrays)}))


def unpack(block: bytes) -> list[np.ndarray]:
    found = load(memoryview(zstandard.ZstdDecompressor().decompress(block)))
    return [found[str(i)] for i in range(len(found))]


def merge(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order and their summed counts."""
    key, count = np.concatenate(keys), np.concatenate(counts).astype(np.int64)
    order = np.argsort(key, kind="stable")
    key, count = key[order], count[order]
    if not len(key):
        return key, count
    first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
    return key[first], np.add.reduceat(count, first)


def code_counts(counts: np.ndarray) -> np.ndarray:
    """Counts in 16 bits, rounded down where they are large."""
    steps = np.floor(np.log2(np.maximum(counts, EXACT) / EXACT) * 2048)
    return np.where(counts < EXACT, counts, EXACT + np.minimum(steps, EXACT - 1)).astype(np.uint16)


def counts_of(codes: np.ndarray, up: bool = False) -> np.ndarray:
    """The counts; with ``up`` at least the counts that were coded."""
    codes = codes.astype(np.float64)
    return np.where(codes < EXACT, codes, EXACT * 2.0 ** ((codes - EXACT + up) / 2048))


def halves(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return (keys >> np.uint64(32)).astype(np.int64), (keys & np.uint64(0xFFFFFFFF)).astype(np.int64)


def joined(high: np.ndarray, low: np.ndarray) -> np.ndarray:
    return (high.astype(np.uint64) << np.uint64(32)) | low.astype(np.uint64)


def places(sizes: np.ndarray) -> np.ndarray:
    """Position of each token in its text."""
    return np.arange(int(sizes.sum())) - np.repeat(np.cumsum(sizes) - sizes, sizes)


def count_ngrams(ids: np.ndarray, sizes: np.ndarray, end_id: int, order: int):
    """For each length from two: columns of the distinct n-grams in order, and their counts."""
    at = places(sizes)
    keys, node, counts = np.unique(joined(with_history(ids, sizes, end_id), ids), return_inverse=True, return_counts=True)
    columns = list(halves(keys))
    yield columns, counts
    for n in range(3, order + 1):
        ask = np.flatnonzero(at >= n - 2)
        keys, of, counts = np.unique(joined(node[ask - 1], ids[ask]), return_inverse=True, return_counts=True)
        parent, word = halves(keys)
        columns = [c[parent] for c in columns] + [word]
        yield columns, counts
        node = np.full(len(ids), -1, np.int64)
        node[ask] = of


class Vocabulary:
    """Word counts by hash, over the buckets' mapped files."""

    def __init__(self, path: str, buckets: int, sizes: list[int], tokens: int, discount: float):
        self.buckets, self.tokens, self.types = buckets, tokens, sum(sizes)
        self.base = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int64)
        parts = [load(map_file(f"{path}/words-{b:05d}.bin")) if n else None for b, n in enumerate(sizes)]
        self.keys = [p["hash"] if p else np.empty(0, np.uint64) for p in parts]
        self.counts = [p["count"] if p else np.empty(0, np.int64) for p in parts]
        self.discount = discount

    def ids(self, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Id (-1 if unknown) and count of each hash."""
        order = np.argsort(hashes)
        ordered = hashes[order]
        ids, counts = np.full(len(hashes), -1, np.int64), np.zeros(len(hashes), np.int64)
        at = bucket_of(ordered, self.buckets)
        cuts = np.searchsorted(at, np.arange(self.buckets + 1))
        for b in range(self.buckets):
            lo, hi, keys = cuts[b], cuts[b + 1], self.keys[b]
            if lo == hi or not len(keys):
                continue
            pos = np.minimum(np.searchsorted(keys, ordered[lo:hi]), len(keys) - 1)
            hit = keys[pos] == ordered[lo:hi]
            place = order[lo:hi][hit]
            ids[place] = self.base[b] + pos[hit]
            counts[place] = self.counts[b][pos[hit]]
        return ids, counts

    def count_of(self, ids: np.ndarray) -> np.ndarray:
        """Counts of known ids."""
        out = np.zeros(len(ids), np.int64)
        at = np.searchsorted(self.base, ids, side="right") - 1
        order = np.argsort(at, kind="stable")
        cuts = np.searchsorted(at[order], np.arange(self.buckets + 1))
        for b in np.flatnonzero(np.diff(cuts)):
            place = order[cuts[b] : cuts[b + 1]]
            out[place] = self.counts[b][ids[place] - self.base[b]]
        return out

    def unigram(self, counts: np.ndarray) -> np.ndarray:
        """Probability of words with these counts; 0 stands for the class of unknown words."""
        if not self.tokens:
            return np.ones(len(counts))
        known = (counts - self.discount) / self.tokens
        return np.where(counts > 0, known, self.discount * self.types / self.tokens)

    def hot(self, shards: int) -> np.ndarray:
        """Ids of histories that are dealt over all shards."""
        least = HOT_SHARE * self.tokens / shards
        return np.concatenate([self.base[b] + np.flatnonzero(c > least) for b, c in enumerate(self.counts)] or [np.empty(0, np.int64)]).astype(np.int64)


def slices(batch: pa.RecordBatch, column: str):
    """Slices of a batch with texts of bounded size."""
    sizes = np.asarray(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), np.int64)
    total, at = np.concatenate([[0], np.cumsum(sizes)]), 0
    while at < batch.num_rows:
        to = max(at + 1, int(np.searchsorted(total, total[at] + LOOK_BYTES, side="right")) - 1)
        yield batch.slice(at, to - at)
        at = to


class Sequences:
    """Ids of texts; distinct words are looked up once a task."""

    LIMIT = 400_000

    def __init__(self, vocabulary: Vocabulary):
        self.vocabulary = vocabulary
        self.local: dict[bytes, int] = {}
        self.known: np.ndarray = np.empty(0, np.int64)
        self.counts: np.ndarray = np.empty(0, np.int64)

    def of(self, batch: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Global ids and counts of all tokens of the texts (each closed by the end token), and token counts by text."""
        split = [t.lower().split() for t in batch]
        for w in split:
            w.append(END)
        if len(self.local) > self.LIMIT:
            self.local, self.known, self.counts = {}, np.empty(0, np.int64), np.empty(0, np.int64)
        new = list(set(chain.from_iterable(split)).difference(self.local))
        if new:
            ids, counts = self.vocabulary.ids(hashes_of(new))
            self.local.update(zip(new, range(len(self.local), len(self.local) + len(new))))
            self.known, self.counts = np.concatenate([self.known, ids]), np.concatenate([self.counts, counts])
        sizes = np.fromiter(map(len, split), np.int64, len(split))
        local = np.fromiter(map(self.local.__getitem__, chain.from_iterable(split)), np.int64, int(sizes.sum()))
        return self.known[local], self.counts[local], sizes


def with_history(ids: np.ndarray, sizes: np.ndarray, end_id: int) -> np.ndarray:
    """The token before each; the end token before the first of a text."""
    before = np.empty_like(ids)
    before[1:] = ids[:-1]
    before[np.cumsum(sizes) - sizes] = end_id
    return before


class Shard:
    """One part of the trie, over its mapped file."""

    def __init__(self, path: str):
        parts = load(map_file(path))
        level = lambda name: EliasFano({k: parts[f"{name}.{k}"] for k in ("n", "high", "rank", "low")})
        self.histories, self.prob = level("histories"), parts["prob"]
        self.pointers, self.children, self.counts = {}, {}, {}
        for n in range(2, int(parts["order"][0]) + 1):
            tag = "" if n == 2 else str(n)
            self.pointers[n], self.children[n], self.counts[n] = level(f"pointers{tag}"), level(f"children{tag}"), parts.get(f"count{n}")

    def find(self, history: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Index of each pair among the children, or -1; the search is relative to the history's range."""
        if not len(history):
            return np.empty(0, np.int64)
        # Queries come in order of the history, so each distinct one is resolved once.
        first = np.flatnonzero(np.concatenate([[True], history[1:] != history[:-1]]))
        size = np.diff(np.append(first, len(history)))
        return self.child(2, np.repeat(self.histories.find(history[first].astype(np.uint64)), size), word)

    def child(self, n: int, parent: np.ndarray, word: np.ndarray) -> np.ndarray:
        """Index of the n-gram made of each parent node (-1: none) and word, or -1; equal parents stand together."""
        out = np.full(len(parent), -1, np.int64)
        pointers, children = self.pointers[n], self.children[n]
        first = np.flatnonzero(np.concatenate([[True], parent[1:] != parent[:-1]])) if len(parent) else np.empty(0, np.int64)
        node = parent[first]
        low = np.zeros(len(first), np.int64)
        high, base = low.copy(), np.zeros(len(first), np.uint64)
        some = np.flatnonzero(node >= 0)
        if not len(some):
            return out
        low[some] = pointers.get(node[some]).astype(np.int64)
        high[some] = pointers.get(node[some] + 1).astype(np.int64)
        later = some[(low[some] > 0) & (high[some] > low[some])]
        base[later] = children.get(low[later] - 1) + np.uint64(1)
        size = np.diff(np.append(first, len(parent)))
        ask = np.flatnonzero(np.repeat(high > low, size))
        at = children.find(np.repeat(base, size)[ask] + word[ask].astype(np.uint64))
        inside = (at >= np.repeat(low, size)[ask]) & (at < np.repeat(high, size)[ask])
        out[ask] = np.where(inside, at, -1)
        return out


def shard_of(history: np.ndarray, word: np.ndarray, shards: int, hot: np.ndarray) -> np.ndarray:
    key = mix64(history.astype(np.uint64))
    if len(hot):
        at = np.minimum(np.searchsorted(hot, history), len(hot) - 1)
        spread = np.flatnonzero(hot[at] == history)
        key[spread] = mix64(key[spread] ^ word[spread].astype(np.uint64))
    return (key % np.uint64(shards)).astype(np.int64)


def relative(parent: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """First row of each parent, and the words as one monotone sequence."""
    if not len(parent):
        return np.empty(0, np.int64), word
    first = np.flatnonzero(np.concatenate([[True], parent[1:] != parent[:-1]]))
    size = np.diff(np.append(first, len(parent)))
    last = word[np.cumsum(size) - 1]
    return first, word + np.repeat(np.concatenate([[0], np.cumsum(last + 1)])[:-1], size)


def write_shard(path: str, levels: list[tuple[np.ndarray, np.ndarray]], vocabulary: Vocabulary, mu: float) -> None:
    """``levels``: keys in order and counts, of pairs (history, word) and then of (index of the parent, word)."""
    keys, counts = levels[0]
    history, word = halves(keys)
    first, children = relative(history, word)
    size = np.diff(np.append(first, len(keys)))
    names, of = np.unique(word, return_inverse=True)
    p1 = vocabulary.unigram(vocabulary.count_of(names))[of]
    total = np.repeat(vocabulary.count_of(history[first]), size)
    prob = (counts + mu * p1) / (total + mu)
    parts = {"order": np.array([len(levels) + 1]), "prob": np.minimum(np.ceil(-np.log10(prob) * STEP), 65535).astype(np.uint16)}
    sequences = {"histories": history[first], "pointers": np.append(first, len(keys)), "children": children}
    for n, (keys, counts) in enumerate(levels, 2):
        if n > 2:
            parent, word = halves(keys)
            sequences |= {f"pointers{n}": np.searchsorted(parent, np.arange(len(levels[n - 3][0]) + 1)), f"children{n}": relative(parent, word)[1]}
        if len(levels) > 1:
            parts[f"count{n}"] = code_counts(counts)
    for name, values in sequences.items():
        parts |= {f"{name}.{k}": v for k, v in encode(values).items()}
    put_file(path, [dump(parts)])


class Trie:
    """The whole model: vocabulary and shards, opened when first asked."""

    def __init__(self, meta: dict):
        self.meta = meta
        self.vocabulary = Vocabulary(meta["path"], meta["buckets"], meta["sizes"], meta["tokens"], meta["discount"])
        self.end_id = int(self.vocabulary.ids(hashes_of([END]))[0][0])
        self.hot = self.vocabulary.hot(meta["shards"])
        self.shards: dict[int, Shard | None] = {}

    def shard(self, k: int) -> Shard | None:
        if k not in self.shards:
            self.shards[k] = Shard(f"{self.meta['path']}/pairs-{k:06d}.bin") if self.meta["filled"][k] else None
        return self.shards[k]

    def log10(self, ids: np.ndarray, counts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        """log10 P of each token of the texts after the ones before it."""
        p1 = np.log10(self.vocabulary.unigram(counts))
        if not self.meta["tokens"]:
            return p1
        before = with_history(ids, sizes, self.end_id)
        seen = np.full(len(ids), 0, np.int64)
        seen[1:] = counts[:-1]
        seen[np.cumsum(sizes) - sizes] = self.vocabulary.count_of(np.array([self.end_id]))[0]
        mu = self.meta["mu"]
        out = p1 + np.where(before >= 0, np.log10(mu / (seen + mu)), 0.0)
        ask = np.flatnonzero((before >= 0) & (ids >= 0))
        keys, of = np.unique((before[ask].astype(np.uint64) << np.uint64(32)) | ids[ask].astype(np.uint64), return_inverse=True)
        history, word = halves(keys)
        place = shard_of(history, word, self.meta["shards"], self.hot)
        order = np.argsort(place, kind="stable")
        cuts = np.searchsorted(place[order], np.arange(self.meta["shards"] + 1))
        value, nodes = np.full(len(keys), np.nan), np.full(len(keys), -1, np.int64)
        for k in np.flatnonzero(np.diff(cuts)):
            at, shard = order[cuts[k] : cuts[k + 1]], self.shard(int(k))
            if shard is not None:
                node = shard.find(history[at], word[at])
                hit = node >= 0
                value[at[hit]] = shard.prob[node[hit]] / -STEP
                nodes[at] = node
        found = value[of]
        out[ask] = np.where(np.isnan(found), out[ask], found)
        if self.meta["order"] > 2:
            node, home = np.full(len(ids), -1, np.int64), np.zeros(len(ids), np.int64)
            node[ask], home[ask] = nodes[of], place[of]
            self.lengthen(out, ids, places(sizes), node, home)
        return out

    def lengthen(self, out: np.ndarray, ids: np.ndarray, at: np.ndarray, node: np.ndarray, home: np.ndarray) -> None:
        """Carries log10 P after one word on to longer contexts; ``node`` and ``home`` place the pair that ends at each token."""
        nu = self.meta["nu"]
        for n in range(3, self.meta["order"] + 1):
            ask = np.flatnonzero(at >= n - 2)
            ask = ask[node[ask - 1] >= 0]
            context, shard_at = node[ask - 1], home[ask - 1]
            node, home = np.full(len(ids), -1, np.int64), np.zeros(len(ids), np.int64)
            home[ask] = shard_at
            order = np.argsort(shard_at, kind="stable")
            cuts = np.searchsorted(shard_at[order], np.arange(self.meta["shards"] + 1))
            for k in np.flatnonzero(np.diff(cuts)):
                mine, shard = order[cuts[k] : cuts[k + 1]], self.shard(int(k))
                place, known = ask[mine], ids[ask[mine]] >= 0
                keys, of = np.unique(joined(context[mine][known], ids[place[known]]), return_inverse=True)
                found = np.full(len(mine), -1, np.int64)
                found[known] = shard.child(n, *halves(keys))[of]
                node[place] = found
                seen, hit = np.zeros(len(mine)), found >= 0
                seen[hit] = counts_of(shard.counts[n][found[hit]])
                total = counts_of(shard.counts[n - 1][context[mine]], up=True)  # so that sums stay below one
                out[place] = np.log10((seen + nu * 10.0 ** out[place]) / (total + nu))


_TRIES: dict[str, Trie] = {}


def opened(meta: dict) -> Trie:
    """The model, opened once a worker."""
    if meta["path"] not in _TRIES:
        _TRIES.clear()
        _TRIES[meta["path"]] = Trie(meta)
    return _TRIES[meta["path"]]


def by_part(blocks: DataFrame, parts: int, fn, names: list[str]) -> DataFrame:
    """``fn(part, blocks)`` on the packed blocks of each part, a task a part whatever the session's partitions."""

    def run(batches):
        part, held = None, []
        for batch in batches:
            held += map(unpack, batch.column("block").to_pylist())
            part = batch.column("part")[0].as_py() if batch.num_rows else part
        if held:
            yield pa.RecordBatch.from_arrays([pa.array([x], pa.int64()) for x in fn(part, held)], names=names)

    return blocks.repartitionById(parts, F.col("part")).mapInArrow(run, ", ".join(f"{n} bigint" for n in names))


def train(docs: DataFrame, text_col: str = "text", mu: float = MU, shard_tokens: int = SHARD_TOKENS, order: int = 2, nu: float = NU) -> dict:
    """Count words and n-grams of two to ``order`` words of all texts and write the model; returns where it is and its totals."""
    if order < 2:
        raise ValueError("the trie starts with pairs")
    spark = docs.sparkSession
    path = scratch(spark, "ngrams")
    docs = docs.select(F.col(text_col).alias("text"))
    buckets = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")), -(-(plan_bytes(docs) or 0) // BUCKET_BYTES))

    def count_words(batches):
        total: Counter = Counter()
        sent = False

        def blocks():
            hashes = hashes_of(list(total))
            counts = np.fromiter(total.values(), np.int64, len(total))
            order = np.argsort(hashes)
            hashes, counts = hashes[order], counts[order]
            at = np.searchsorted(bucket_of(hashes, buckets), np.arange(buckets + 1))
            some = np.flatnonzero(np.diff(at))
            data = [pack(hashes[at[b] : at[b + 1]], counts[at[b] : at[b + 1]].astype(np.uint32)) for b in some]
            total.clear()
            return pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(data, pa.binary())], names=["part", "block"])

        for batch in batches:
            for t in texts(batch.column("text")):
                total.update(t.lower().split())
                total[END] += 1
            if len(total) > 2_000_000:
                yield blocks()
        if total:
            yield blocks()

    def merge_words(bucket: int, blocks: list[list[np.ndarray]]) -> tuple[int, ...]:
        keys, counts = merge([b[0] for b in blocks], [b[1] for b in blocks])
        put_file(f"{path}/words-{bucket:05d}.bin", [dump({"hash": keys, "count": counts})])
        return bucket, len(keys), int(counts.sum()), int((counts == 1).sum()), int((counts == 2).sum())

    blocks = docs.mapInArrow(count_words, "part int, block binary")
    rows = by_part(blocks, buckets, merge_words, ["part", "types", "tokens", "ones", "twos"]).collect()  # a row a bucket
    sizes = [0] * buckets
    for r in rows:
        sizes[r["part"]] = r["types"]
    tokens, ones, twos = (sum(r[k] for r in rows) for k in ("tokens", "ones", "twos"))
    discount = min(0.95, max(0.05, ones / (ones + 2 * twos))) if ones else 0.5
    shards = max(1, -(-tokens // shard_tokens))
    meta = {"path": path, "buckets": buckets, "sizes": sizes, "tokens": tokens, "types": sum(sizes), "discount": discount, "shards": shards, "mu": mu, "order": order, "nu": nu, "filled": [False] * shards}
    if sum(sizes) >= 2**32:
        raise ValueError("word ids take 32 bits; use several models")

    def count_pairs(batches):
        vocabulary = Vocabulary(path, buckets, sizes, tokens, discount)
        sequences, hot = Sequences(vocabulary), vocabulary.hot(shards)
        end_id = int(vocabulary.ids(hashes_of([END]))[0][0])
        held: list[tuple[np.ndarray, np.ndarray]] = []

        def blocks():
            ids, sizes = (np.concatenate(x) for x in zip(*held))
            held.clear()
            for columns, count in count_ngrams(ids, sizes, end_id, order):
                place = shard_of(columns[0], columns[1], shards, hot)
                by = np.argsort(place, kind="stable")
                cuts = np.searchsorted(place[by], np.arange(shards + 1))
                some, data = np.flatnonzero(np.diff(cuts)), []
                for k in some:
                    at = by[cuts[k] : cuts[k + 1]]
                    c = count[at]
                    small = c < 255
                    data.append(pack(np.diff(columns[0][at], prepend=0).astype(np.uint32), *(x[at].astype(np.uint32) for x in columns[1:]), np.where(small, c, 255).astype(np.uint8), c[~small].astype(np.uint32)))
                yield pa.RecordBatch.from_arrays([pa.array(some, pa.int32()), pa.array(data, pa.binary())], names=["part", "block"])

        total = 0
        for batch in batches:
            for part in slices(batch, "text"):
                ids, _, token_counts = sequences.of(texts(part.column("text")))
                held.append((ids, token_counts))
                total += len(ids)
                if total > COUNT_TOKENS:
                    yield from blocks()
                    total = 0
        if held:
            yield from blocks()

    def merge_pairs(shard: int, blocks: list[list[np.ndarray]]) -> tuple[int, ...]:
        found: dict[int, list] = {n: [] for n in range(2, order + 1)}
        for *columns, c, large in blocks:
            c = c.astype(np.int64)
            c[c == 255] = large
            columns[0] = np.cumsum(columns[0].astype(np.uint64))
            found[len(columns)].append((columns, c))
        levels: list[tuple[np.ndarray, np.ndarray]] = []
        for n in range(2, order + 1):
            keys = [np.empty(0, np.uint64)]
            for columns, _ in found[n]:
                parent = columns[0]
                for (above, _), word in zip(levels, columns[1:]):
                    parent = np.searchsorted(above, joined(parent, word))
                keys.append(joined(parent, columns[-1]))
            levels.append(merge(keys, [np.empty(0, np.int64), *(c for _, c in found.pop(n))]))
        write_shard(f"{path}/pairs-{shard:06d}.bin", levels, Vocabulary(path, buckets, sizes, tokens, discount), mu)
        return shard, len(levels[0][0])

    if tokens:
        for r in by_part(docs.mapInArrow(count_pairs, "part int, block binary"), shards, merge_pairs, ["part", "pairs"]).collect():
            meta["filled"][r["part"]] = True
    return meta


def score(docs: DataFrame, meta: dict, text_col: str = "text", prefix: str = "") -> DataFrame:
    """Scores of each text: all columns but the text, and n_tokens, n_known, train_tokens, base_score, score."""
    others = [c for c in docs.columns if c != text_col]
    names = ["n_tokens", "n_known", "train_tokens", "base_score", "score"]
    if {prefix + n for n in names} & set(others):
        raise ValueError("a column has the name of a new one; give a prefix")
    kinds = [pa.int64()] * 3 + [pa.float64()] * 2
    schema = T.StructType([docs.schema[c] for c in others] + [T.StructField(prefix + n, T.LongType() if k == pa.int64() else T.DoubleType()) for n, k in zip(names, kinds)])

    def run(batches):
        trie = opened(meta)
        sequences = Sequences(trie.vocabulary)
        n, v = meta["tokens"], meta["types"]
        for batch in batches:
            for part in slices(batch, text_col):
                ids, counts, sizes = sequences.of(texts(part.column(text_col)))
                starts = np.cumsum(sizes) - sizes
                known = np.add.reduceat((counts > 0).astype(np.int64), starts)
                base = np.add.reduceat(np.log10((counts + 1) / (n + v + 1)), starts)
                value = np.add.reduceat(trie.log10(ids, counts, sizes), starts)
                made = [sizes, known, np.full(len(sizes), n, np.int64), base, value]
                yield pa.RecordBatch.from_arrays([part.column(c) for c in others] + [pa.array(x, k) for x, k in zip(made, kinds)], names=schema.names)

    return docs.mapInArrow(run, schema)


def query(docs: DataFrame, folds: int = 7, held: int = 2, order: int = QUERY_ORDER) -> DataFrame:
    docs = docs.select("doc_id", "text").withColumn("held_out", F.coalesce(remainder("doc_id", folds) == held, F.lit(False)))
    meta = train(docs.filter("not held_out"), order=order)
    return score(docs, meta).select("doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score")
