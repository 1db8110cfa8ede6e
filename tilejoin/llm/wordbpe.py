"""Exact encoding with a word-ended BPE vocabulary, a batch of distinct words at a time.

A text falls into chunks at white space, and no token spans one, so each distinct chunk is
encoded once and texts are joined from cached results.  A chunk is normalized and cut into
words as the vocabulary file says.  Words in the lexicon get their ids from the transducer;
all others are merged exactly, all at once: in each round every unfinished word applies its
lowest-ranked merge (the leftmost if several), on flat arrays.

Letters, marks, numbers and signs that Unicode has had since version 3.2 go this way, whatever their script; their
composition and classes can't change any more.  Chunks with younger characters (emoji and the like) or that may hold
special tokens are handed to the tokenizers library, as are whole texts with the separators 0x1C-0x1F, which are
white space to Python only.

Ids take two bytes where the vocabulary allows, else four.  Defined results: a null or empty text has no ids;
repeated rows repeat; an empty table gives an empty one; a column with a new column's name needs ``prefix``, else
``encode_decode`` raises.
"""

from __future__ import annotations

import gc
import hashlib
import json
import re
import unicodedata
from collections import Counter
from itertools import chain, groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import lexicon
from .common import map_file, put_file, scratch

#: Distinct chunks that a worker keeps; past it all are dropped and filled anew.
CACHE = 300_000
#: Words compiled into the transducer.
LEXICON_WORDS = 50_000
NONE = np.int32(2**31 - 1)


def settled_characters() -> list[tuple[int, int]]:
    """Ranges of visible characters that Unicode 3.2 had with the class that they have now."""

    def settled(code: int) -> bool:
        c = chr(code)
        old = unicodedata.ucd_3_2_0.category(c)
        return old[0] not in "CZ" and old[0] == unicodedata.category(c)[0]

    codes = [c for c in range(0x21, 0xFFF0) if settled(c)]
    runs = [[c for _, c in g] for _, g in groupby(enumerate(codes), lambda x: x[1] - x[0])]
    return [(r[0], r[-1]) for r in runs]


_PLAIN = re.compile("[" + "".join(f"{re.escape(chr(a))}-{re.escape(chr(b))}" for a, b in settled_characters()) + "]*")
_SEPARATORS = re.compile("[\x1c-\x1f]")


def byte_symbols() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    keep = [*range(33, 127), *range(161, 173), *range(174, 256)]
    spare = iter(range(256, 512))
    return [chr(b) if b in set(keep) else chr(next(spare)) for b in range(256)]


class PairTable:
    """Rank of a pair of symbols: open addressing, looked up by arrays.  Keys have 32 bits where symbols have 16, else 64."""

    def __init__(self, left: np.ndarray, right: np.ndarray):
        top = int(max(left.max(initial=0), right.max(initial=0)))
        self.kind, self.half = (np.uint32, 16) if top < 0xFFFF else (np.uint64, 32)
        self.free = np.iinfo(self.kind).max
        self.bits = max(19, (4 * len(left)).bit_length())
        self.keys = np.full((1 << self.bits) + 64, self.free, self.kind)
        self.rank = np.full(len(self.keys), NONE, np.int32)
        pairs = self.pair(left, right)
        for r, (k, h) in enumerate(zip(pairs.tolist(), self.slot(pairs).tolist())):
            while self.keys[h] not in (self.free, k):
                h += 1
            if self.keys[h] != k:
                self.keys[h], self.rank[h] = k, r

    def pair(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        return (left.astype(self.kind) << self.kind(self.half)) | right.astype(self.kind)

    def slot(self, pairs: np.ndarray) -> np.ndarray:
        if self.kind is np.uint32:
            return ((pairs * np.uint32(2654435761)) >> np.uint32(32 - self.bits)).astype(np.int64)
        return ((pairs * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def __call__(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        pairs = self.pair(left, right)
        at = self.slot(pairs)
        found = self.keys[at]
        out = np.where(found == pairs, self.rank[at], NONE)
        left_over = np.flatnonzero((found != pairs) & (found != self.free))
        while len(left_over):
            at[left_over] += 1
            found = self.keys[at[left_over]]
            hit = found == pairs[left_over]
            out[left_over[hit]] = self.rank[at[left_over[hit]]]
            left_over = left_over[~hit & (found != self.free)]
        return out


class WordBpe:
    def __init__(self, path: str, words: lexicon.Lexicon | None = None, view: str = "text"):
        """view: what is kept of a chunk - "text" (ids and tokens as joined text) or "bytes" (ids as ``kind``)."""
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.library, model = Tokenizer.from_file(path), spec["model"]
        self.library.no_truncation()
        self.library.no_padding()
        suffix, vocab = model["end_of_word_suffix"], model["vocab"]
        split = next(p["pattern"]["Regex"] for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
        self.pieces, self.special = regex.compile(split).findall, [t["content"] for t in spec["added_tokens"]]
        sym = byte_symbols()
        self.first = np.array([vocab.get(c, 0) for c in sym], np.int32)
        self.final = np.array([vocab.get(c + suffix, 0) for c in sym], np.int32)
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        self.product = np.array([vocab[a + b] for a, b in merges], np.int32)
        self.rank = PairTable(np.array([vocab[a] for a, _ in merges]), np.array([vocab[b] for _, b in merges]))
        size = self.library.get_vocab_size(with_added_tokens=True)
        self.kind = np.dtype("<u2" if size <= 1 << 16 else "<u4")
        self.token = [self.library.id_to_token(i) or "" for i in range(size)]
        self.number = [str(i) for i in range(size)]
        self.words, self.view = words, view
        self.cache: dict[str, object] = {}
        self.spelled: dict[str, str] = {}
        self.vocab, self.suffix, self.symbols = vocab, suffix, sym

    # -- words ------------------------------------------------------------------------
    def merge(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all words, one after the other, and the offsets of the words."""
        n = len(words)
        lengths = np.fromiter(map(len, words), np.int64, n)
        flat = np.frombuffer(b"".join(words), np.uint8)
        sym = self.first[flat]
        ends = np.cumsum(lengths) - 1
        sym[ends] = self.final[flat[ends]]
        word = np.repeat(np.arange(n, dtype=np.int64), lengths)
        rank = np.full(len(sym), NONE, np.int32)
        inner = np.flatnonzero(word[:-1] == word[1:])
        rank[inner] = self.rank(sym[inner], sym[inner + 1])
        done_sym, done_word = [], []
        while len(sym):
            starts = np.flatnonzero(np.concatenate([[True], word[1:] != word[:-1]]))
            best = np.minimum.reduceat((rank.astype(np.int64) << 32) | np.arange(len(rank)), starts)
            live = (best >> 32) < NONE
            if not live.all():
                size = np.diff(np.append(starts, len(sym)))
                stay = np.repeat(live, size)
                done_sym.append(sym[~stay])
                done_word.append(word[~stay])
                moved = np.cumsum(~stay)
                at = (best & 0xFFFFFFFF)[live]
                at = at - moved[at]
                sym, word, rank = sym[stay], word[stay], rank[stay]
            else:
                at = best & 0xFFFFFFFF
            if not len(sym):
                break
            sym[at] = self.product[rank[at]]
            keep = np.ones(len(sym), bool)
            keep[at + 1] = False
            sym, word, rank = sym[keep], word[keep], rank[keep]
            at = at - np.arange(len(at))
            rank[at] = NONE
            right = at[(at + 1 < len(sym))]
            right = right[word[right] == word[right + 1]]
            rank[right] = self.rank(sym[right], sym[right + 1])
            left = at[at > 0] - 1
            left = left[word[left] == word[left + 1]]
            rank[left] = self.rank(sym[left], sym[left + 1])
        sym, word = np.concatenate(done_sym or [sym]), np.concatenate(done_word or [word])
        order = np.argsort(word, kind="stable")
        counts = np.bincount(word, minlength=n)
        return sym[order], np.concatenate([[0], np.cumsum(counts)])

    def ids_of(self, words: list[bytes]) -> list[list[int]]:
        out: list = [None] * len(words)
        rest = range(len(words))
        if self.words is not None and words:
            ranks = self.words.ranks(words)
            ids, start = self.words.a["ids"], self.words.a["start"]
            hit = np.flatnonzero(ranks >= 0)
            for i, a, b in zip(hit.tolist(), start[ranks[hit]].tolist(), start[ranks[hit] + 1].tolist()):
                out[i] = ids[a:b].tolist()
            rest = np.flatnonzero(ranks < 0).tolist()
        if len(rest):
            flat, at = self.merge([words[i] for i in rest])
            flat, at = flat.tolist(), at.tolist()
            for k, i in enumerate(rest):
                out[i] = flat[at[k] : at[k + 1]]
        return out

    def cut(self, chunk: str) -> list[str] | None:
        """Words of a chunk; None if the library has to encode it."""
        if not _PLAIN.fullmatch(chunk) or "<" in chunk and any(s in chunk for s in self.special):
            return None
        if not chunk.isascii():
            # The library lowers each character by itself; only this one's small form depends on its place.
            chunk = unicodedata.normalize("NFC", chunk).replace("\u03a3", "\u03c3")
        low = chunk.lower()
        return [low] if low.isalpha() else self.pieces(low)

    # -- texts ------------------------------------------------------------------------
    def learn(self, chunks) -> None:
        """Put the results of chunks that aren't in the cache into it."""
        parts, need = [], {}
        for c in chunks:
            p = self.cut(c)
            parts.append((c, p))
            for w in p or ():
                need[w] = None
        names = list(need)
        need = dict(zip(names, self.ids_of([w.encode() for w in names])))
        for c, p in parts:
            if p is None:
                ids = self.library.encode(c, add_special_tokens=False).ids
            elif len(p) == 1:
                ids = need[p[0]]
            else:
                ids = [i for w in p for i in need[w]]
            if self.view == "text":
                self.spelled[c] = self.spell(ids)
            self.cache[c] = self.kept(ids)

    def kept(self, ids: list[int]):
        return np.array(ids, self.kind).tobytes() if self.view == "bytes" else " ".join([self.number[i] for i in ids])

    def spell(self, ids: list[int]) -> str:
        return " ".join([self.token[i] for i in ids])

    def encode(self, texts: list[str]) -> list:
        """By text: ("bytes") ids as little-endian ``kind``, or (joined ids, joined tokens)."""
        gc.disable()  # millions of small objects, none of them in cycles
        try:
            return self.encode_all(texts)
        finally:
            gc.enable()

    def encode_all(self, texts: list[str]) -> list:
        odd = [_SEPARATORS.search(t) is not None for t in texts]
        split = [[] if o else t.split() for t, o in zip(texts, odd)]
        if len(self.cache) > CACHE:
            self.cache.clear()
            self.spelled.clear()
        self.learn(set(chain.from_iterable(split)).difference(self.cache))
        get, spelled, out = self.cache.__getitem__, self.spelled.__getitem__, []
        for t, o, chunks in zip(texts, odd, split):
            if o:
                ids = self.library.encode(t, add_special_tokens=False).ids
                out.append(self.kept(ids) if self.view == "bytes" else (self.kept(ids), self.spell(ids)))
            elif self.view == "bytes":
                out.append(b"".join(map(get, chunks)))
            else:
                out.append((" ".join(map(get, chunks)), " ".join(map(spelled, chunks))))
        return out


_ENCODERS: dict = {}


def encoder(path: str, lexicon_uri: str | None, view: str) -> WordBpe:
    """One encoder a worker: the vocabulary is read once, and the cache serves all its tasks."""
    key = (path, lexicon_uri, view)
    if key not in _ENCODERS:
        _ENCODERS.clear()
        _ENCODERS[key] = WordBpe(path, lexicon.Lexicon(lexicon.load(map_file(lexicon_uri))) if lexicon_uri else None, view)
    return _ENCODERS[key]


def slices(batch: pa.RecordBatch, column: str, budget: int = 4 << 20):
    """Runs of rows (offset, texts) of bounded text size; a single text may exceed it."""
    col = batch.column(column)
    sizes = np.asarray(pc.fill_null(pc.binary_length(col), 0).to_numpy(zero_copy_only=False), np.int64)
    at, n = 0, len(sizes)
    total = np.concatenate([[0], np.cumsum(sizes)])
    while at < n:
        to = max(at + 1, int(np.searchsorted(total, total[at] + budget, side="right")) - 1)
        yield at, [t or "" for t in col.slice(at, to - at).to_pylist()]
        at = to


def frequent_words(docs: DataFrame, path: str, text_col: str = "text", limit: int = LEXICON_WORDS) -> dict[bytes, list[int]]:
    """The most frequent words of the corpus with their ids.

    Every text is counted; a task hands on its ``limit`` most frequent words, so the choice of
    the least frequent ones may differ from an exact count.  It never changes an encoding.
    """

    def count(batches):
        bpe, chunks = encoder(path, None, "bytes"), Counter()
        words: Counter = Counter()

        def settle():
            for c, n in chunks.items():
                for w in bpe.cut(c) or ():
                    words[w] += n
            chunks.clear()
            if len(words) > 4 * limit:
                for w, _ in words.most_common()[limit:]:
                    del words[w]

        for batch in batches:
            for _, part in slices(batch, text_col):
                for t in part:
                    if not _SEPARATORS.search(t):
                        chunks.update(t.split())
                if len(chunks) > 4 * limit:
                    settle()
        settle()
        top = words.most_common(limit)
        yield pa.RecordBatch.from_arrays([pa.array([w for w, _ in top], pa.string()), pa.array([n for _, n in top], pa.int64())], names=["word", "n"])

    counted = docs.select(text_col).mapInArrow(count, "word string, n bigint").groupBy("word").agg(F.sum("n").alias("n"))
    top = [r["word"].encode() for r in counted.orderBy(F.desc("n"), "word").limit(limit).collect()]
    return dict(zip(top, encoder(path, None, "bytes").ids_of(top)))


def compile_lexicon(docs: DataFrame, path: str, text_col: str = "text", limit: int = LEXICON_WORDS) -> str:
    """Build the transducer for the corpus and put it into the shared folder; its path."""
    uri = scratch(docs.sparkSession, "lexicon") + "/words.bin"
    put_file(uri, [lexicon.dump(lexicon.build(frequent_words(docs, path, text_col, limit)))])
    return uri


ENCODED = "ids string, decoded string, n_tokens bigint"


def encode_decode(docs: DataFrame, path: str, text_col: str = "text", lexicon_uri: str | None = None, digests: bool = False, prefix: str = "") -> DataFrame:
    """Encode and decode each text.

    Adds, in place of the text column: n_tokens and either ids (array<int>) and decoded (string),
    or with ``digests`` their sha256.  Null text counts as empty, an empty text has no ids; all other
    columns pass through.  ``prefix`` goes before the new names where the input holds such columns.
    """
    others = [c for c in docs.columns if c != text_col]
    made = [("n_tokens", T.LongType())] + ([("ids_sha256", T.StringType()), ("decoded_sha256", T.StringType())] if digests else [("ids", T.ArrayType(T.IntegerType())), ("decoded", T.StringType())])
    if {prefix + n for n, _ in made} & set(others):
        raise ValueError("a column has the name of a new one; give a prefix")
    schema = T.StructType([docs.schema[c] for c in others] + [T.StructField(prefix + n, t) for n, t in made])

    def run(batches):
        bpe = encoder(path, lexicon_uri, "text")
        for batch in batches:
            for at, part in slices(batch, text_col):
                n, a, b = [], [], []
                for ids, tokens in bpe.encode(part):
                    n.append(ids.count(" ") + 1 if ids else 0)
                    if digests:
                        a.append(hashlib.sha256(ids.encode()).hexdigest())
                        b.append(hashlib.sha256(tokens.encode()).hexdigest())
                    else:
                        a.append([int(i) for i in ids.split()])
                        b.append(tokens)
                kinds = (pa.string(), pa.string()) if digests else (pa.list_(pa.int32()), pa.string())
                yield pa.RecordBatch.from_arrays([batch.column(c).slice(at, len(part)) for c in others] + [pa.array(n, pa.int64()), pa.array(a, kinds[0]), pa.array(b, kinds[1])], names=schema.names)

    return docs.mapInArrow(run, schema)


def query(docs: DataFrame, path: str) -> DataFrame:
    docs = docs.select("doc_id", "text")
    return encode_decode(docs, path, lexicon_uri=compile_lexicon(docs, path), digests=True)
