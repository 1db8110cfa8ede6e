"""The thin queries over whole tables: each applies one operator and returns its whole result."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import chat_tree, decontaminate, licenses, main_text, minhash, ngram_trie, prefix_forest, records, toxicity, wordbpe
from .common import table

VOCABULARY = "word_bpe_49k.json"


def vocabulary() -> str:
    from tilejoin import _tokenizer_assets

    return _tokenizer_assets.path(VOCABULARY)


def op1_prefix_forest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return prefix_forest.query(table(spark, sf_dir, "embeddings"))


def op2_word_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return wordbpe.query(table(spark, sf_dir, "documents"), vocabulary())


def op3_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text.query(table(spark, sf_dir, "pages"))


def op4_minhash_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.query(table(spark, sf_dir, "documents"))


def op5_chat_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_tree.query(table(spark, sf_dir, "conversations"))


def op6_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.query(table(spark, sf_dir, "documents"))


def op7_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return records.query(table(spark, sf_dir, "documents"), vocabulary())


def op8_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op9_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.query(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op10_ngram_trie(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_trie.query(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {k: f for k, f in globals().items() if k.startswith("op") and callable(f)}


_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = f"regexp_extract_all(translate(coalesce(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"

#: Decontamination: all windows of all documents joined with those of the benchmark.
OP9_SQL = f"""
WITH b AS (SELECT coalesce(CAST(item_id AS VARCHAR), '') AS item, {_WORDS} AS w FROM benchmark),
bw AS (SELECT DISTINCT item, m, w[i:i + m - 1] AS win FROM (SELECT item, w, least(13, len(w)) AS m FROM b WHERE len(w) > 0) s, LATERAL (SELECT unnest(range(1, len(w) - m + 2)) AS i)),
d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
dw AS (SELECT doc_id, m, i, w[i:i + m - 1] AS win FROM (SELECT doc_id, w, m FROM d, (SELECT DISTINCT m FROM bw) WHERE len(w) >= m) s, LATERAL (SELECT unnest(range(1, len(w) - m + 2)) AS i)),
hits AS (SELECT DISTINCT doc_id, i, dw.m AS m, item FROM dw JOIN bw ON dw.m = bw.m AND dw.win = bw.win),
h AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM (SELECT DISTINCT doc_id, i, m FROM hits) s, LATERAL (SELECT unnest(range(m)) AS k) GROUP BY 1),
t AS (SELECT doc_id, count(*) AS n, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, item FROM hits) GROUP BY 1)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, coalesce(h.n, 0) AS n_hit, coalesce(t.n, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(h.n, 0) > 0 AND 20 * coalesce(h.n, 0) >= len(w) AS contaminated
FROM d LEFT JOIN h ON h.doc_id = d.doc_id LEFT JOIN t ON t.doc_id = d.doc_id"""

_TRAP = "\\### Assistant: </turn> ok"
_WRITTEN = lambda c: f"length({c}) + length(regexp_replace({c}, '[^<>\\\\]', '', 'g'))"  # noqa: E731  characters, and one more for each that is escaped

#: Chat formatting: digests over each conversation's turns, and the length of its escaped form.
OP5_SQL = f"""
WITH r AS (SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations WHERE conv_id IS NOT NULL UNION ALL SELECT -7, 0, 'user', '{_TRAP}' UNION ALL SELECT -7, 1, 'assistant', '{_TRAP}')
SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn NULLS FIRST, role, text)) AS turns_sha256,
CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars, sha256(coalesce(string_agg(text, '' ORDER BY turn NULLS FIRST, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
CAST(sum(14 + {_WRITTEN('role')} + {_WRITTEN('text')}) AS BIGINT) AS formatted_chars FROM r GROUP BY 1"""


def oracle_sql() -> dict[str, str]:
    return {"op5_chat_tree": OP5_SQL, "op9_decontamination": OP9_SQL}
