"""Nulls, empty and very long texts, repeated rows, empty tables, clashing names; and what replaced caps and bounds."""

import random
import re
import time
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilejoin.llm import decontaminate, licenses, main_text, ngram_trie, prefix_forest, queries, records, toxicity, wordbpe

DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def pages(sf):
    import pyarrow.parquet as pq

    return [x or "" for x in pq.read_table(f"{sf}/pages.parquet").column("html").to_pylist()]


# -- 3 ------------------------------------------------------------------------------
def test_letters_that_grow_in_lower_case_move_nothing():
    assert main_text.main_text("<article><p>" + "İ" * 30 + "</p><script>x</script><p>kept</p><p>also</p></article>") == "İ" * 30 + "\nkept\nalso"


@pytest.mark.parametrize("page", ['<a "' * 1_300_000, '<a b="' * 850_000, "<a b='>' c=\"" * 450_001, "<" * 5_000_000, "<!" * 2_500_000, "<title>" * 700_000, "<div class=ad>" * 350_000 + "</div>", "<p>" + "x " * 2_500_000])
def test_five_megabytes_of_anything_take_seconds(page):
    began = time.perf_counter()
    main_text.main_text(page)
    assert time.perf_counter() - began < 60


def plain_region(weight, window, surge):
    """First surge and last dive by looking at every window."""
    total = [sum(weight[i : i + window]) for i in range(len(weight))]
    kept, at = [], 0
    while at < len(weight):
        if weight[at] and total[at] >= surge:
            dive = next((k for k in range(at, len(weight)) if total[k] == 0), len(weight))
            kept.append((at, dive))
            at = dive
        else:
            at += 1
    return kept


def test_stretches_equal_the_plain_form():
    rng = random.Random(6)
    for _ in range(300):
        weight = [rng.choice([0, 0, 0, 5, 20, 60, 120]) for _ in range(rng.randrange(40))]
        assert main_text.stretches(weight) == plain_region(weight, main_text.WINDOW, main_text.SURGE)


def test_pages_keep_their_text_without_article_tags(pages):
    """The distribution finds what the tags mark: nearly all text stays and nothing comes in when they are taken out."""
    strip, kept, whole, more = re.compile(r"</?(?:article|main)\b[^>]*>", re.I), 0, 0, 0
    for page in pages:
        marked, bare = (set(main_text.main_text(x).split("\n")) for x in (page, strip.sub("<div>", page)))
        kept, whole, more = kept + sum(map(len, marked & bare)), whole + sum(map(len, marked)), more + sum(map(len, bare - marked))
    assert kept >= 0.99 * whole and more <= 0.01 * whole


def test_pages_repeat_and_empty_tables_stay_empty(spark):
    df = spark.createDataFrame([(1, "u", "<article>a</article>"), (1, "u", "<article>a</article>")], "page_id bigint, url string, html string")
    assert [r["text"] for r in main_text.query(df).collect()] == ["a", "a"] and main_text.query(df.limit(0)).count() == 0
    with pytest.raises(ValueError):
        main_text.extract(df.withColumn("text", F.lit("mine")))


# -- 1 ------------------------------------------------------------------------------
def test_vectors_of_each_length_are_searched_among_themselves(spark):
    rows = [(0, [1.0, 0.0, 0.0]), (1, [1.0, 0.0]), (2, [0.9, 0.1]), (50, [1.0, 0.05]), (100, [0.0, 1.0, 0.0]), (3, [])]
    got = {(r["query_id"], r["rank"]): r["vec_id"] for r in prefix_forest.query(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")).collect()}
    assert got == {(50, 1): 1, (50, 2): 2, (0, 1): 100, (100, 1): 0}


def test_a_query_looks_at_a_fifth_of_a_shard():
    rng = np.random.default_rng(3)
    unit = prefix_forest.scaled(rng.standard_normal((8000, 64)))
    forest = prefix_forest.Forest(prefix_forest.Forest.build(unit))
    near = prefix_forest.scaled(unit[:40] + 0.13 * rng.standard_normal((40, 64)))  # cosine of about 0.7
    found = list(forest.candidates(prefix_forest.strings(near, prefix_forest.planes(64))))
    assert max(map(len, found)) <= 0.23 * len(unit)
    assert sum(i in set(f.tolist()) for i, f in enumerate(found)) >= 39


# -- 2, 7 ---------------------------------------------------------------------------
def test_all_settled_scripts_equal_the_library():
    bpe, rng = wordbpe.WordBpe(queries.vocabulary()), random.Random(2)
    codes = [c for a, b in wordbpe.settled_characters() for c in range(a, b + 1)]
    texts = ["".join(chr(c) for c in codes[i::97]) for i in range(97)] + ["".join(chr(min(0xD7FF, max(0x21, base + rng.randrange(-50, 50)))) for _ in range(8)) for base in rng.choices(codes, k=4000)] + ["ΟΔΟΣ Σ ΑΣ.Σ", "й й Привет, МИР 中文字 한국어", "é ạ́"]
    for text, (ids, _) in zip(texts, bpe.encode(texts)):
        assert ids == " ".join(map(str, bpe.library.encode(text, add_special_tokens=False).ids))
    assert all(bpe.cut(w) is not None for w in ("Привет", "中文字", "한국어", "ελληνικά"))


def test_pairs_of_large_ids_are_told_apart():
    left, right = np.array([1, 65_536, 70_000, 1]), np.array([0, 0, 5, 65_536])
    table = wordbpe.PairTable(left, right)
    assert table(left, right).tolist() == [0, 1, 2, 3] and table(np.array([0]), np.array([65_536])).tolist() == [wordbpe.NONE]
    ids = np.array([3, 70_000], "<u4")
    assert records.unframe(records.frame(9, ids), 0)[1].tolist() == [3, 70_000]


def test_one_id_spreads_over_files(spark):
    rows = spark.range(400).select(F.when(F.col("id") < 200, F.lit(7)).cast("bigint").alias("doc_id"), F.concat(F.lit("text "), F.col("id").cast("string")).alias("text"))
    manifest = records.write(rows, queries.vocabulary(), parts=8)
    from tilejoin.llm.common import materialize

    manifest = materialize(manifest, "manifest")
    assert manifest.count() == 8 and manifest.agg(F.max("n_records")).first()[0] < 120
    got = sorted((r["start"], r["n_tokens"]) for r in records.read(manifest).collect())
    assert len(got) == 400 and all(a[0] + a[1] == b[0] for a, b in zip(got, got[1:]))


def test_encoding_of_empty_tables_and_clashing_names(spark):
    df = spark.createDataFrame([(1, "a b"), (1, "a b")], "doc_id bigint, text string")
    assert wordbpe.query(df.limit(0), queries.vocabulary()).count() == 0 and wordbpe.query(df, queries.vocabulary()).count() == 2
    with pytest.raises(ValueError):
        wordbpe.encode_decode(df.withColumn("ids", F.lit(1)), queries.vocabulary())
    assert wordbpe.encode_decode(df.withColumn("ids", F.lit(1)), queries.vocabulary(), prefix="new_").first()["ids"] == 1


# -- 9 ------------------------------------------------------------------------------
def test_benchmark_in_many_sets_equals_one(spark):
    rng = random.Random(8)
    items = [(i, " ".join(f"t{rng.randrange(60)}" for _ in range(rng.randrange(5, 40)))) for i in range(60)]
    docs = [(i, " ".join([f"t{rng.randrange(60)}" for _ in range(60)] + (items[i % 60][1].split() if i % 3 else []))) for i in range(80)]
    bench, df = spark.createDataFrame(items, "item_id bigint, text string"), spark.createDataFrame(docs, "doc_id bigint, text string")
    of = lambda **o: {r["doc_id"]: (r["n_words"], r["n_hit"], tuple(r["items"]), tuple(map(tuple, r["spans"]))) for r in decontaminate.scan(df, bench, **o).collect()}
    assert of() == of(table_bytes=300, chunk_bytes=2000) and any(v[1] for v in of().values())
    with pytest.raises(ValueError):
        decontaminate.scan(df.withColumn("n_hit", F.lit(0)), bench)


# -- 10 -----------------------------------------------------------------------------
def test_three_words_predict_held_out_text_better_than_two(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    score = lambda order: ngram_trie.query(docs, order=order).filter("held_out").agg(F.sum("score") / F.sum("n_tokens")).first()[0]
    assert score(3) > score(2)


def test_scoring_of_awkward_rows(spark):
    df = spark.createDataFrame([(None, "a b"), (1, "a " * 200_000), (1, "a b"), (2, None)], "doc_id bigint, text string")
    got = sorted((r["n_tokens"], r["held_out"]) for r in ngram_trie.query(df).collect())
    assert [n for n, _ in got] == [1, 3, 3, 200_001]
    assert ngram_trie.query(df.limit(0)).count() == 0
    with pytest.raises(ValueError):
        ngram_trie.score(df.withColumn("score", F.lit(0)), ngram_trie.train(df))


# -- 6, 8 ---------------------------------------------------------------------------
def test_licenses_in_awkward_rows(spark):
    line = "Licensed under the Apache License, Version 2.0."
    df = spark.createDataFrame([(1, f"{line}\n{line}"), (1, f"{line}\n{line}"), (2, "word " * 300_000 + "\n" + line)], "doc_id bigint, text string")
    assert sorted(r["n_license"] for r in licenses.scan(df).collect()) == [1, 2, 2] and licenses.scan(df.limit(0)).count() == 0
    with pytest.raises(ValueError):
        licenses.scan(df.withColumn("families", F.lit("mine")))
    assert licenses.scan(df.withColumn("families", F.lit("mine")), prefix="new_").first()["families"] == "mine"


def test_toxicity_of_awkward_rows(spark):
    rows = [(i, f"calm {i} words") for i in range(20)] + [(30, "calm " * 400_000 + "idiot"), (31, "you idiot"), (31, "you idiot")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(i, 0) for i in range(20)], "doc_id bigint, toxic int")
    got = Counter((r["doc_id"], r["predicted"]) for r in toxicity.query(df, labels).collect())
    assert got[30, 1] == 1 and got[31, 1] == 2 and sum(got.values()) == 23
    with pytest.raises(ValueError):
        toxicity.scan(df.withColumn("score", F.lit(0)), toxicity.train(df, labels))


# -- pipeline -----------------------------------------------------------------------
def stages_on(spark, folder, docs):
    import corpus_pipeline

    spark.createDataFrame(docs, DOC).write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([], "item_id bigint, text string").write.parquet(f"{folder}/benchmark.parquet")
    spark.createDataFrame([], "doc_id bigint, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
    return corpus_pipeline.run(spark, str(folder)).collect()


def test_pipeline_on_awkward_rows(spark, tmp_path):
    text = " ".join(f"w{i}" for i in range(40))
    rows = [(1, text), (1, text), (2, text), (3, None), (4, ""), (5, None), (None, "lone words"), (None, "lone words"), (6, "short"), (7, "long " * 100_000)]
    got = stages_on(spark, tmp_path, [(d, t, None, None, None) for d, t in rows])
    assert Counter(r["doc_id"] for r in got) == Counter([1, 3, 4, 5, None, 6, 7])


def test_pipeline_on_empty_tables(spark, tmp_path):
    assert stages_on(spark, tmp_path, []) == []
