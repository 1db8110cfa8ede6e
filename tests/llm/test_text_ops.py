"""Operators over texts against brute force, and on awkward inputs."""

import hashlib
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilejoin.llm import decontaminate, lexicon, licenses, main_text, minhash, ngram_trie, queries, records, toxicity, wordbpe
from tilejoin.llm.components import connected_components
from tilejoin.llm.eliasfano import EliasFano, encode

TEXTS = [
    (1, "The quick brown fox jumps over the lazy dog"), (2, "the QUICK brown fox jumps over the lazy dog"), (3, None), (4, ""), (5, "one two"), (6, "one two"), (7, "é naïve <|endoftext|> İ ﬁ 中文 it's 12 don't a\x1cb"),
    (8, " ".join(f"w{i}" for i in range(3000))), (9, " ".join(f"w{i}" for i in range(3000)) + " tail"), (1, "The quick brown fox jumps over the lazy dog"), (None, "one two"), (10, "   \n\t "),
]


@pytest.fixture(scope="module")
def docs(spark):
    """Nulls, empties, long and repeated rows, and a column whose name an operator also makes."""
    return spark.createDataFrame(TEXTS, "doc_id bigint, text string").withColumn("n_words", F.lit("mine")).withColumn("score", F.lit("mine"))


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id bigint, text string")


def library():
    from tokenizers import Tokenizer

    return Tokenizer.from_file(queries.vocabulary())


def sha(s):
    return hashlib.sha256(s.encode()).hexdigest()


# -- 2 ------------------------------------------------------------------------------
def test_bpe_equals_the_library(docs):
    t = library()
    want = Counter()
    for d, x in TEXTS:
        ids = t.encode(x or "", add_special_tokens=False).ids
        want[(d, len(ids), sha(" ".join(map(str, ids))), sha(t.decode(ids, skip_special_tokens=False)))] += 1
    assert Counter(tuple(r) for r in wordbpe.query(docs, queries.vocabulary()).collect()) == want


def test_bpe_keeps_other_columns_and_returns_ids(docs):
    r = wordbpe.encode_decode(docs.filter("doc_id = 5"), queries.vocabulary()).first()
    assert r["n_words"] == "mine" and r["ids"] == library().encode("one two", add_special_tokens=False).ids and r["decoded"] == "one</w> two</w>"


def test_lexicon_is_minimal_and_exact():
    words = {w.encode(): [i, i + 1] for i, w in enumerate(["tap", "taps", "top", "tops", "stop", "stops", "é"])}
    arrays = lexicon.build(words)
    lex = lexicon.Lexicon(lexicon.load(memoryview(lexicon.dump(arrays))))
    assert len(arrays["final"]) == 8  # endings are shared
    ranks = lex.ranks([*words, b"to", b"", b"topsx"])
    assert [lex.ids(r).tolist() for r in ranks[:7]] == list(words.values()) and ranks[7:].tolist() == [-1, -1, -1]


# -- 4 ------------------------------------------------------------------------------
def brute_components(rows, percent=85):
    low = lambda s: s.translate({i: i + 32 for i in range(65, 91)})
    sets = {}
    for d, x in rows:
        w = re.findall(r"[^\x20\x09-\x0D]+", low(x or ""))
        sets[d] = frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    parent = {d: d for d in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {(d, len(s), find(d), find(d) == d) for d, s in sets.items()}


def test_components_equal_brute_force(spark, docs):
    rng = np.random.default_rng(3)
    base = [" ".join(f"t{x}" for x in rng.integers(0, 500, 80)) for _ in range(12)]
    rows = [(i, b) for i, b in enumerate(base)]
    for i in range(100, 260):  # near copies with one to four edits, of few originals
        w = base[i % 5].split()
        for _ in range(i % 4 + 1):
            w[int(rng.integers(len(w)))] = f"x{rng.integers(9)}"
        rows.append((i, " ".join(w)))
    got = minhash.query(spark.createDataFrame(rows, "doc_id bigint, text string"))
    assert {tuple(r) for r in got.collect()} == brute_components(rows)
    got = [tuple(r) for r in minhash.query(docs).collect()]
    assert len(got) == len(TEXTS)
    assert {g for g in got if g[0] is not None} == brute_components([r for r in TEXTS if r[0] is not None])
    assert [g for g in got if g[0] is None] == [(None, 1, None, True)]


def test_dedup_keeps_one_of_each_group_and_all_columns(docs, empty):
    kept = minhash.deduplicate(docs)
    assert kept.columns == docs.columns
    assert sorted((r["doc_id"] or -1) for r in kept.collect()) == [-1, 1, 3, 4, 5, 7, 8, 10]  # id 1 stands twice in the input
    assert minhash.query(empty).count() == 0


def test_star_components(spark):
    pairs = [(i, i + 1) for i in range(20)] + [(100, 101), (100, 102), (7, 7), (None, 3)] + [(500, 500 + i) for i in range(1, 60)]
    got = {(r["node"], r["component"]) for r in connected_components(spark.createDataFrame(pairs, "a bigint, b bigint")).collect()}
    assert got == {(i, 0) for i in range(21)} | {(100, 100), (101, 100), (102, 100)} | {(500 + i, 500) for i in range(60)}


# -- 7 ------------------------------------------------------------------------------
def test_records_round_trip(docs, empty):
    t = library()
    rows = sorted(TEXTS, key=lambda r: (r[0] is not None, r[0] or 0))
    start, want = 0, []
    for d, x in rows:
        ids = t.encode(x or "", add_special_tokens=False).ids + [2]
        want.append((d, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert sorted(map(tuple, records.query(docs, queries.vocabulary()).collect()), key=lambda r: r[1]) == want
    assert records.query(empty, queries.vocabulary()).count() == 0


def test_damaged_record_is_noticed():
    data = bytearray(records.frame(5, np.array([1, 2, 3], np.uint16)))
    assert records.unframe(bytes(data), 0)[1].tolist() == [1, 2, 3]
    data[-6] ^= 1
    with pytest.raises(ValueError):
        records.unframe(bytes(data), 0)


# -- 9 ------------------------------------------------------------------------------
def test_decontamination_equals_brute_force(spark, docs):
    passage = " ".join(f"b{i}" for i in range(40))
    bench = spark.createDataFrame([(1, passage), (2, "Quick brown FOX jumps"), (3, ""), (4, None), (5, "two"), (5, "w7-w8,w9"), (None, "naïve")], "item_id bigint, text string")
    rows = [*TEXTS, (20, "pre " + passage + " post"), (21, "b0 b1 b2 b3 b4 b5 b6 b7 b8 b9 b10 b11"), (22, passage[:60] + " x " + passage[30:])]
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda s: (s or "").translate({i: i + 32 for i in range(65, 91)})
    windows = {}
    for r in bench.collect():
        w = word.findall(low(r["text"]))
        n = min(13, len(w))
        for i in range(len(w) - n + 1 if w else 0):
            windows.setdefault(tuple(w[i : i + n]), set()).add("" if r["item_id"] is None else str(r["item_id"]))
    want = Counter()
    for d, x in rows:
        w, items = word.findall(low(x)), set()
        hit = [False] * len(w)
        for p, ids in windows.items():
            for i in range(len(w) - len(p) + 1):
                if tuple(w[i : i + len(p)]) == p:
                    hit[i : i + len(p)] = [True] * len(p)
                    items |= ids
        n = sum(hit)
        want[(d, len(w), n, len(items), sha(",".join(sorted(items))), n > 0 and 20 * n >= len(w))] += 1
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert Counter(tuple(r) for r in decontaminate.query(df, bench).collect()) == want
    assert {r["doc_id"] for r in decontaminate.clean(df, bench).collect()} == {w[0] for w in want if not w[-1]}
    assert decontaminate.query(df, bench.limit(0)).agg(F.sum("n_hit")).first()[0] == 0
    assert decontaminate.scan(docs, bench, prefix="found_").columns[:3] == ["doc_id", "n_words", "score"]


# -- 10 -----------------------------------------------------------------------------
def test_eliasfano_finds_what_searchsorted_finds():
    rng = np.random.default_rng(1)
    for n, top in [(0, 1), (1, 1), (1, 10**12), (1000, 50), (3000, 2**45)]:
        v = np.sort(rng.integers(0, top, n)).astype(np.uint64)
        e = EliasFano(encode(v))
        assert (e.get(np.arange(n)) == v).all()
        q = np.concatenate([rng.integers(0, top + 5, 500).astype(np.uint64), v, v + np.uint64(1)])
        assert (e.successor(q) == np.searchsorted(v, q)).all()
        assert ((e.find(q) >= 0) == np.isin(q, v)).all()


def test_language_model_equals_plain_counts(spark, docs):
    rows = [(i, f"a b c {'d e ' * (i % 3)}x{i % 7}") for i in range(40)] + [r for r in TEXTS if r[0] is not None]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    meta = ngram_trie.train(df.filter("doc_id % 3 <> 0"), shard_tokens=500)
    assert meta["shards"] > 1
    uni, bi = Counter(), Counter()
    for d, x in rows:
        if d % 3:
            w = (x or "").encode().lower().split() + [b""]
            uni.update(w)
            bi.update(zip([b"", *w[:-1]], w))
    n, v, disc, mu = sum(uni.values()), len(uni), meta["discount"], meta["mu"]
    assert (meta["tokens"], meta["types"]) == (n, v)
    p1 = lambda w: (uni[w] - disc) / n if w in uni else disc * v / n
    want = Counter()
    for d, x in rows:
        w = (x or "").encode().lower().split() + [b""]
        s = sum(np.log10((bi[h, x] + mu * p1(x)) / (uni[h] + mu)) if h in uni else np.log10(p1(x)) for h, x in zip([b"", *w[:-1]], w))
        base = sum(np.log10((uni[x] + 1) / (n + v + 1)) for x in w)
        want[(d, len(w), sum(x in uni for x in w), n, round(base, 6))] += 1
        want[("score", d, len(w), round(s / len(w), 2))] += 1
    got = Counter()
    for r in ngram_trie.score(df, meta).collect():
        got[(r["doc_id"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6))] += 1
        got[("score", r["doc_id"], r["n_tokens"], round(r["score"] / r["n_tokens"], 2))] += 1
    assert sum((want - got).values()) <= 2  # rounding of quantised scores at a border
    total = sum(p1(w) for w in uni) + disc * v / n
    assert abs(total - 1) < 1e-9


def test_language_model_without_training_text(spark, empty):
    df = spark.createDataFrame([(1, "a b")], "doc_id bigint, text string")
    r = ngram_trie.score(df, ngram_trie.train(empty)).first()
    assert (r["n_tokens"], r["n_known"], r["train_tokens"], r["base_score"], r["score"]) == (3, 0, 0, 0.0, 0.0)


# -- 3, 6, 8 ------------------------------------------------------------------------
@pytest.mark.parametrize(("page", "text"), [
    ("", ""), ("<p>tiny", ""), ("<article><h1>A &amp; B</h1><p>x  y\n z<p>q</article>", "A & B\nx y z\nq"), ("<nav><a>m</a></nav><article><p>keep</p><aside>no</aside></article><footer>f</footer>", "keep"),
    ("<article><p>in</p><section id='comments'><p>" + "c " * 90 + "</p></section></article>", "in"), ("<body><div class='menu'>x</div><p>" + "word " * 30 + "</p><p>end</p></body>", ("word " * 30).strip() + "\nend"),
    ("<script>var a = '<p>" + "x " * 90 + "</p>';</script>", ""), ("<article>cut <b>off", "cut off"), ("<nav>open " + "x " * 90, "open " + ("x " * 90).strip()),
])
def test_main_text(page, text):
    assert main_text.main_text(page) == text


def test_main_text_of_a_table(spark):
    df = spark.createDataFrame([(1, "u", None, "t"), (2, None, "<article>é</article>", "t")], "page_id bigint, url string, html string, text string")
    got = {r["page_id"]: (r["new_text"], r["new_n_chars"], r["text"]) for r in main_text.extract(df, prefix="new_").collect()}
    assert got == {1: ("", 0, "t"), 2: ("é", 1, "t")}


def test_licenses(spark):
    rows = [(1, "intro text\nLicensed under the Apache License, Version 2.0.\nmore"), (2, "released under the MIT license."), (3, None), (4, ""), (5, "die mit in mit der das mit"), (6, "This work is licensed under the Foo Bar License agreement copyright"), (7, "the city library is public")]
    got = {r["doc_id"]: (r["n_license"], r["families"]) for r in licenses.scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {1: (1, "Apache-2.0"), 2: (1, "MIT"), 3: (0, ""), 4: (0, ""), 5: (0, ""), 6: (1, "unknown"), 7: (0, "")}
    assert licenses.classifier().accuracy > 0.9


def test_toxicity_on_held_out_rows(spark):
    rng = np.random.default_rng(2)
    words = [f"{a}{b}" for a in ("ran", "tol", "mek", "sud", "pir") for b in ("a", "en", "or", "ist", "um")]
    rows, labels = [], []
    for i in range(600):
        w = list(rng.choice(words, int(rng.integers(3, 60))))
        toxic = i % 5 == 0
        if toxic:
            w.insert(int(rng.integers(len(w))), rng.choice(["idiot", "grelbax", "grelbun", "grelbor"]))
        rows.append((i, " ".join(w)))
        labels.append((i, int(toxic)))
    df = spark.createDataFrame([*rows, (None, None), (999, "")], "doc_id bigint, text string")
    lab = spark.createDataFrame([*labels, (None, 1), (77777, 1), (5, None)], "doc_id bigint, toxic int")
    got = toxicity.query(df, lab).collect()
    truth = dict(labels)
    held = [(r["predicted"], truth[r["doc_id"]]) for r in got if r["held_out"] and r["doc_id"] in truth]
    assert len(held) > 60 and all(a == b for a, b in held)
    assert len(got) == 602 and all(0 <= r["score"] <= 1 for r in got)
    kept = toxicity.clean(df, lab)
    assert kept.columns == df.columns and {r["doc_id"] for r in kept.collect()} >= {i for i, t in labels if not t} | {None, 999}


def test_toxicity_without_labels(spark, empty):
    df = spark.createDataFrame([(1, "what a stupid idiot"), (2, "a fine day")], "doc_id bigint, text string")
    got = {r["doc_id"]: r["predicted"] for r in toxicity.query(df, spark.createDataFrame([], "doc_id bigint, toxic int")).collect()}
    assert got == {1: 1, 2: 0}
    assert toxicity.query(empty, spark.createDataFrame([], "doc_id bigint, toxic int")).count() == 0


def test_blocks_of_a_bucket_find_all_links_between_clusters(spark, monkeypatch):
    monkeypatch.setattr(minhash, "BLOCK", 7)
    rng = np.random.default_rng(9)
    base = rng.integers(0, 1 << 40, 60).astype(np.uint64)
    sets = []
    for i in range(40):
        s = base.copy()
        s[rng.integers(0, 60, i % 9)] = rng.integers(0, 1 << 40, i % 9).astype(np.uint64)
        sets.append(np.unique(s))
    members = spark.createDataFrame([(1, i, i) for i in range(40)], "band bigint, doc_id bigint, cluster bigint")
    stored = spark.createDataFrame([(i, bytearray(s.tobytes())) for i, s in enumerate(sets)], "doc_id bigint, items binary")
    links = {(r["a"], r["b"]) for r in minhash.across(members, stored, 85).collect()}
    close = {(i, j) for i in range(40) for j in range(i + 1, 40) if 100 * len(np.intersect1d(sets[i], sets[j])) >= 85 * len(np.union1d(sets[i], sets[j]))}

    def groups(edges):
        root = {i: i for i in range(40)}
        for a, b in list(edges) * 40:
            root[a] = root[b] = min(root[a], root[b])
        return root

    assert links and links <= close and groups(sorted(links)) == groups(sorted(close))
