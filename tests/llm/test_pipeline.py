"""The pipeline on a small corpus with planted cases."""

from pathlib import Path


def test_stages_take_effect(spark, tmp_path):
    import corpus_pipeline

    passage = " ".join(f"bench{i}" for i in range(30))
    clean = [(i, " ".join(f"word{(i * 37 + k * k) % 211}" for k in range(40 + i)), "en", "s", 0) for i in range(30)]
    docs = clean + [(100, clean[3][1], "en", "s", 0), (101, clean[4][1] + " extra", "en", "s", 0), (102, "x " + passage, "en", "s", 0), (103, clean[5][1] + " you stupid idiot moron", "en", "s", 0)]
    spark.createDataFrame(docs, "doc_id bigint, text string, lang string, source string, n_chars bigint").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, passage)], "item_id bigint, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.createDataFrame([(i, 1, 0) for i in range(30)], "doc_id bigint, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    out = corpus_pipeline.run(spark, str(tmp_path))
    assert {r["doc_id"] for r in out.collect()} == set(range(30))
    assert out.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "minhash", "decontamination", "encoding"] and Path(corpus_pipeline.__file__).name == "corpus_pipeline.py"
