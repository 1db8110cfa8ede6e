"""Toxicity by weak supervision: many voters, a generative label model, a linear classifier.

1. Evidence.  From a bounded sample of labelled training rows, words and word parts (prefixes and
   suffixes) that occur in toxic texts far more often than elsewhere become lexicons, one for each
   kind of part; a public list of insults is one more.
2. Votes.  Each lexicon and some writing patterns vote on a text: toxic, clean, or not at all.  The
   sampled label is one further voter, so a wrong label can be overruled.
3. Label model.  Expectation maximization over the table of distinct vote patterns estimates how each
   voter votes for either class.  Voters that stay dependent given the class (conditional mutual
   information) are tied in a maximum spanning tree, and each then votes given its parent's vote.
4. Classifier.  Logistic regression on the presence of evidence features, trained on the posteriors.

Only the text enters a score.  Scoring is one pass over whole texts, without a shuffle.

Bound: ``sample`` labelled rows (those of the smallest hash, so the choice is the same on every run and
spread evenly).  All their evidence features count.  Equal texts in the sample count once.

Defined results: null or empty text scores as a text without evidence; labels that are null, for unknown
documents, or absent altogether leave the public list and the patterns; repeated labels of a row all count; rows that
repeat an id are scored each by its own text; whole texts are read, however long; an empty table gives an empty one.
Columns of the input pass through ``scan``; one named like the new column needs ``prefix``, else ``scan`` raises.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import remainder

SAMPLE = 20_000
#: Evidence: least number of toxic texts (and share of them), least share of toxic among its texts.
MIN_TEXTS, MIN_SHARE, MIN_PRECISION = 4, 0.004, 0.8
PREFIX, SUFFIX = range(3, 8), range(4, 7)
#: A list of common insults.
INSULTS = """
idiot idiots idiotic moron morons moronic stupid stupidity dumb dumbass imbecile cretin fool loser losers pathetic worthless disgusting trash garbage scum
scumbag filth filthy vermin clown pig jerk bastard bitch whore slut asshole arsehole bullshit shit shitty fuck fucking fucker motherfucker crap dick prick
twat wanker retard retarded freak ugly creep coward liar parasite
idiota imbecil estupido estúpido basura asqueroso patetico patético inutil inútil mierda puta cabron cabrón gilipollas pendejo payaso escoria
idiote imbécile crétin stupide connard connasse salope merde ordure pathétique minable bouffon débile pourriture
idiotin dummkopf trottel depp blöd arschloch scheisse scheiße abschaum erbärmlich wertlos widerlich dreck versager missgeburt hure
""".split()
WORD = re.compile(r"[^\W\d_]+")
TOXIC, CLEAN, NONE = 1, 0, 2
_LEET = str.maketrans("013457@$", "oieastas")


def parts_of(word: str) -> list[str]:
    """A word and its parts as feature names."""
    return ["w:" + word] + [f"p{n}:{word[:n]}" for n in PREFIX if len(word) > n] + [f"s{n}:{word[-n:]}" for n in SUFFIX if len(word) > n]


def words_of(text: str) -> set[str]:
    return set(WORD.findall(text.lower()))


class Evidence:
    """Which known features a text has; the features of a word are found once."""

    LIMIT = 300_000

    def __init__(self, features: list[str]):
        self.index = {f: i for i, f in enumerate(features)}
        self.seen: dict[str, tuple[int, ...]] = {}

    def of_chunk(self, chunk: str) -> tuple[int, ...]:
        return tuple({self.index[p] for w in WORD.findall(chunk.lower()) for p in parts_of(w) if p in self.index})

    def of(self, text: str) -> list[int]:
        chunks = set(text.split())
        if len(self.seen) > self.LIMIT:
            self.seen.clear()
        for c in chunks.difference(self.seen):
            self.seen[c] = self.of_chunk(c)
        return sorted(set(chain.from_iterable(map(self.seen.__getitem__, chunks))))


def kinds_of(features: list[str]) -> list[str]:
    return sorted({f.partition(":")[0] for f in features})


def votes_of(text: str, found: list[int], features: list[str], kinds: list[str]) -> list[int]:
    """One vote for each mined lexicon, the public list, and each pattern."""
    names = [features[i] for i in found]
    have = Counter(n.partition(":")[0] for n in names)
    out = [TOXIC if have[k] else CLEAN for k in kinds]
    words = words_of(text)
    out.append(TOXIC if not words.isdisjoint(_INSULTS) else NONE)
    disguised = {w.translate(_LEET) for w in text.lower().split() if not w.isalpha()}
    out.append(TOXIC if not disguised.isdisjoint(_INSULTS) else NONE)
    out.append(TOXIC if len(names) >= 3 else CLEAN if not names else NONE)
    letters = sum(map(str.isupper, text))
    out.append(NONE if letters * 2 < len(text) or not text else TOXIC if names else CLEAN)
    return out


_INSULTS = frozenset(INSULTS)
_RULES = 4


def mine(sample: DataFrame) -> list[str]:
    """Features of the sample (text, y) that mark toxic texts; counts are summed in tasks, then by a shuffle."""
    y = sample.agg(F.sum("y").alias("pos")).first()["pos"] or 0
    if not y:
        return []
    least = max(MIN_TEXTS, math.ceil(MIN_SHARE * y))

    def count(batches):
        pos: Counter = Counter()
        neg: Counter = Counter()
        for batch in batches:
            for text, label in zip(batch.column("text").to_pylist(), batch.column("y").to_pylist()):
                (pos if label else neg).update({p for w in words_of(text or "") for p in parts_of(w)})
        names = list(pos | neg)
        for at in range(0, len(names), 50_000):
            part = names[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([pos[n] for n in part], pa.int64()), pa.array([neg[n] for n in part], pa.int64())], names=["feature", "pos", "neg"])

    counted = sample.mapInArrow(count, "feature string, pos bigint, neg bigint").groupBy("feature").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    good = counted.filter((F.col("pos") >= least) & (F.col("pos") >= MIN_PRECISION * (F.col("pos") + F.col("neg"))))
    return [r["feature"] for r in good.orderBy(F.desc(F.col("pos") - 4 * F.col("neg")), "feature").collect()]  # fewer than the parts of the sampled words


class LabelModel:
    """P(class | votes) with a tree of dependences between voters."""

    def __init__(self, voters: int, prior: float = 0.1):
        self.v, self.prior = voters, prior
        self.parent = [-1] * voters
        #: tables[j][y, parent vote or 0, vote]; at first a voter is right more often than wrong
        start = np.array([[0.02, 0.68, 0.30], [0.60, 0.10, 0.30]])[:, [1, 0, 2]]
        self.tables = [np.repeat(start[:, None, :], 3, axis=1) for _ in range(voters)]

    def _given(self, votes: np.ndarray, j: int) -> np.ndarray:
        return votes[:, self.parent[j]] if self.parent[j] >= 0 else np.zeros(len(votes), np.int64)

    def posterior(self, votes: np.ndarray) -> np.ndarray:
        log = np.log([1 - self.prior, self.prior])[:, None] + np.zeros((2, len(votes)))
        for j in range(self.v):
            log += np.log(self.tables[j][:, self._given(votes, j), votes[:, j]])
        log -= log.max(0)
        p = np.exp(log)
        return p[1] / p.sum(0)

    def _maximize(self, votes: np.ndarray, n: np.ndarray, p: np.ndarray) -> None:
        weight = np.stack([n * (1 - p), n * p])
        self.prior = float(np.clip(weight[1].sum() / max(n.sum(), 1), 1e-3, 0.5))
        for j in range(self.v):
            table = np.full((2, 3, 3), 0.2)
            given = self._given(votes, j)
            for y in range(2):
                np.add.at(table[y], (given, votes[:, j]), weight[y])
            self.tables[j] = table / table.sum(2, keepdims=True)

    def fit(self, votes: np.ndarray, n: np.ndarray, rounds: int = 30) -> "LabelModel":
        for stage in range(2):
            for _ in range(rounds):
                self._maximize(votes, n, self.posterior(votes))
            if stage == 0:
                p = self.posterior(votes)
                self._tie(votes, np.stack([n * (1 - p), n * p]))
                self._maximize(votes, n, p)
        return self

    def _tie(self, votes: np.ndarray, weight: np.ndarray, least: float = 0.005) -> None:
        """Maximum spanning tree over the conditional mutual information of voters."""
        info = np.zeros((self.v, self.v))
        total = weight.sum()
        for i in range(self.v):
            for j in range(i):
                for y in range(2):
                    joint = np.full((3, 3), 1e-6)
                    np.add.at(joint, (votes[:, i], votes[:, j]), weight[y])
                    joint /= joint.sum()
                    info[i, j] += weight[y].sum() / total * (joint * np.log(joint / np.outer(joint.sum(1), joint.sum(0)))).sum()
        info += info.T
        inside, self.parent = {0}, [-1] * self.v
        while len(inside) < self.v:
            i, j = max(((i, j) for i in inside for j in range(self.v) if j not in inside), key=lambda e: info[e])
            self.parent[j] = i if info[i, j] > least else -1
            inside.add(j)


def fit_logistic(rows: list[list[int]], target: np.ndarray, width: int, l2: float = 1e-4, rounds: int = 600) -> tuple[np.ndarray, float]:
    """Weights and bias by accelerated gradient descent on binary features and soft targets."""
    n = max(1, len(rows))
    at = np.repeat(np.arange(len(rows)), [len(r) for r in rows])
    col = np.fromiter(chain.from_iterable(rows), np.int64)
    w, b = np.zeros(width), -2.0
    vw, vb, step = w.copy(), b, 4.0
    for k in range(rounds):
        z = np.bincount(at, weights=vw[col], minlength=n)[:n] + vb
        g = (1 / (1 + np.exp(-np.clip(z, -30, 30))) - target) / n
        size = 1 + max(1.0, len(col) / n)
        nw = vw - step / size * (np.bincount(col, weights=g[at], minlength=width)[:width] + l2 * vw)
        nb = vb - step / size * g.sum()
        m = k / (k + 3)
        vw, vb, w, b = nw + m * (nw - w), nb + m * (nb - b), nw, nb
    return w, float(b)


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic", sample: int = SAMPLE) -> dict:
    """Learn from labelled rows; returns the features with their weights, the bias, and the label model."""
    chosen = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y")).filter("id is not null and y in (0, 1)")
    chosen = chosen.orderBy(F.xxhash64(F.col("id")), "y").limit(sample)
    rows = docs.select(F.col(id_col).alias("id"), F.coalesce(F.col(text_col), F.lit("")).alias("text")).join(F.broadcast(chosen), "id")
    rows = rows.dropDuplicates(["text", "y"]).select("text", "y").persist()
    try:
        features = mine(rows)
        kinds = kinds_of(features)
        width = len(kinds) + _RULES + 1

        def look(batches):
            evidence = Evidence(features)
            for batch in batches:
                found, votes = [], []
                for text, y in zip(batch.column("text").to_pylist(), batch.column("y").to_pylist()):
                    found.append(evidence.of(text))
                    votes.append([*votes_of(text, found[-1], features, kinds), y])
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.list_(pa.int32())), pa.array(votes, pa.list_(pa.int32()))], names=["found", "votes"])

        seen = rows.mapInArrow(look, "found array<int>, votes array<int>").collect()  # at most the sample, as small integers
    finally:
        rows.unpersist()
    features += ["w:" + w for w in INSULTS if "w:" + w not in set(features)]
    votes = np.array([r["votes"] for r in seen], np.int64).reshape(-1, width)
    model = LabelModel(width)
    if not len(votes):
        return {"features": features, "weights": [4.0] * len(features), "bias": -3.0, "model": model}
    patterns, of, n = np.unique(votes, axis=0, return_inverse=True, return_counts=True)
    # The annotator's table starts sharp, so that the classes mean what the labels mean.
    model.tables[-1] = np.repeat(np.array([[0.97, 0.02, 0.01], [0.10, 0.89, 0.01]])[:, None, :], 3, axis=1)
    model.fit(patterns, n.astype(float))
    target = model.posterior(patterns)[of.ravel()]
    learned, bias = fit_logistic([r["found"] for r in seen], target, len(features))
    # Public insults that the sample never showed keep a prior weight that alone decides for toxic.
    shown = np.bincount([i for r in seen for i in r["found"]], minlength=len(features))[: len(features)]
    prior = np.array([f.startswith("w:") and f[2:] in _INSULTS for f in features]) & (shown == 0)
    learned[prior] = 1.0 - bias
    return {"features": features, "weights": learned.tolist(), "bias": bias, "model": model}


def scan(docs: DataFrame, trained: dict, text_col: str = "text", keep=None, prefix: str = "") -> DataFrame:
    """Without ``keep``: the columns of ``docs`` but the text, plus score.  With it: rows whose score it accepts."""
    others = [c for c in docs.columns if c != text_col]
    if keep is None and prefix + "score" in others:
        raise ValueError("a column has the name of the new one; give a prefix")
    schema = docs.schema if keep is not None else T.StructType([docs.schema[c] for c in others] + [T.StructField(prefix + "score", T.DoubleType())])
    features, weights, bias = trained["features"], trained["weights"], trained["bias"]

    def run(batches):
        evidence = Evidence(features)
        w = np.array(weights)
        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500)
                z = np.array([w[evidence.of(t or "")].sum() + bias for t in part.column(text_col).to_pylist()])
                score = 1 / (1 + np.exp(-np.clip(z, -30, 30)))
                if keep is not None:
                    yield part.filter(pa.array([bool(keep(x)) for x in score], pa.bool_()))
                else:
                    yield pa.RecordBatch.from_arrays([part.column(c) for c in others] + [pa.array(score, pa.float64())], names=schema.names)

    return docs.mapInArrow(run, schema)


def learning_rows(labels: DataFrame, folds: int = 5) -> DataFrame:
    """Labels of the rows that may be learned from."""
    return labels.filter(remainder("doc_id", folds) != 0)


def clean(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that score below one half, all columns as they came."""
    return scan(docs, train(docs, learning_rows(labels)), keep=lambda s: s < 0.5)


def query(docs: DataFrame, labels: DataFrame, folds: int = 5) -> DataFrame:
    docs = docs.select("doc_id", "text")
    scored = scan(docs, train(docs, learning_rows(labels, folds)))
    held = F.coalesce(remainder("doc_id", folds) == 0, F.lit(False))
    return scored.select("doc_id", held.alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
