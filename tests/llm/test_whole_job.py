"""Operators do the whole job where they once did less."""

from collections import Counter

import numpy as np
import pytest

from tilejoin.llm import chat_tree, licenses, main_text, minhash, ngram_trie, toxicity


# -- 4 ------------------------------------------------------------------------------
def test_near_copies_from_four_fifths_on_are_dropped(spark):
    """One word changed in the middle of 55: 46 of 56 shingles are common (0.82)."""
    words = [f"w{i}" for i in range(55)]
    docs = spark.createDataFrame([(1, " ".join(words)), (2, " ".join([*words[:27], "x", *words[28:]])), (3, " ".join(words[::-1]))], "doc_id bigint, text string")
    assert {r["doc_id"] for r in minhash.deduplicate(docs).collect()} == {1, 3}
    assert {r["doc_id"] for r in minhash.query(docs).filter("kept").collect()} == {1, 2, 3}  # the query's own minimum is 85 %


def test_signature_test_follows_the_minimum():
    assert int(minhash.signature_share(85) * minhash.HASHES) == 49 and int(minhash.signature_share(80) * minhash.HASHES) == 43


# -- 3 ------------------------------------------------------------------------------
LONG = ("word " * 30).strip()


@pytest.mark.parametrize(("page", "text"), [
    (f"<p>{LONG}</p><ul><li>one</li><li>two</li></ul><p>{LONG}</p>", f"{LONG}\none\ntwo\n{LONG}"), (f"<p>{LONG}</p><blockquote>short</blockquote><p>end</p>", f"{LONG}\nshort\nend"),
    (f"<div><p>{LONG}</p></div><div><p>brief</p></div><div><p>{LONG}</p></div>", f"{LONG}\nbrief\n{LONG}"), (f"<div><p>{LONG}</p></div><nav>menu</nav><div><p>{LONG}</p></div>", f"{LONG}\n{LONG}"),
    (f"<article><p>teaser</p></article><div><p>{LONG}</p><p>{LONG}</p></div>", f"teaser\n{LONG}\n{LONG}"), (f"<div><p>{LONG}</p></div><article><p>{LONG}</p><p>short</p></article>", f"{LONG}\nshort"),
])
def test_region_from_first_surge_to_last_dive(page, text):
    assert main_text.main_text(page) == text


# -- 10 -----------------------------------------------------------------------------
@pytest.mark.parametrize("order", [3, 4])
def test_longer_ngrams_equal_plain_counts(spark, order):
    rows = [(i, f"a b c {'d e ' * (i % 3)}x{i % 7} a b") for i in range(60)] + [(60, "a new b c"), (61, ""), (62, None), (63, "b c d e d q")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    meta = ngram_trie.train(df.filter("doc_id % 3 <> 0"), shard_tokens=150, order=order)
    assert meta["shards"] > 1
    split = {d: (x or "").encode().split() + [b""] for d, x in rows}
    seen = Counter()
    for d, w in split.items():
        if d % 3:
            full = [b"", *w]  # contexts don't reach over the end token before the text
            seen.update((x,) for x in w)
            for n in range(2, order + 1):
                seen.update(tuple(full[i : i + n]) for i in range(len(full) - n + 1))
    total, types, disc, mu, nu = meta["tokens"], meta["types"], meta["discount"], meta["mu"], meta["nu"]

    def p(context, word):
        if not context:
            return (seen[word,] - disc) / total if seen[word,] else disc * types / total
        weight = mu if len(context) == 1 else nu
        short = p(context[1:], word)
        return (seen[*context, word] + weight * short) / (seen[context] + weight) if seen[context] else short

    for r in ngram_trie.score(df, meta).collect():
        full = [b"", *split[r["doc_id"]]]
        want = sum(np.log10(p(tuple(full[max(0, i - order + 1) : i]), full[i])) for i in range(1, len(full)))
        assert abs(r["score"] - want) < 0.001 * len(full)


def test_counts_in_sixteen_bits():
    c = np.array([0, 1, 32767, 32768, 100_000, 10**9])
    down, up = ngram_trie.counts_of(ngram_trie.code_counts(c)), ngram_trie.counts_of(ngram_trie.code_counts(c), up=True)
    assert (down[:4] == c[:4]).all() and (down <= c).all() and (up >= c).all() and (up <= down * 1.001).all()


# -- 8 ------------------------------------------------------------------------------
def test_capitals_vote_over_the_whole_text():
    late, early = "quiet " * 700 + "LOUD " * 2000, "LOUD " * 900 + "quiet " * 2000
    vote = lambda text: toxicity.votes_of(text, [0], ["word:x"], ["word"])[-1]
    assert vote(late) == toxicity.TOXIC and vote(early) == toxicity.NONE


# -- 5 ------------------------------------------------------------------------------
def test_turns_shared_beyond_sixteen_stand_once(spark):
    start = [f"turn {i}" for i in range(18)]
    rows = [(c, i, "user", x) for c in range(40) for i, x in enumerate([*start, f"branch {c % 4}", f"leaf {c}"])]
    packs, _ = chat_tree.format_conversations(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string"))
    text = "".join(r["text"] for r in packs.collect())
    assert [text.count(chat_tree.format_turn("user", f"branch {k}")) for k in range(4)] == [1] * 4


# -- 6 ------------------------------------------------------------------------------
def test_license_of_common_words_is_found():
    text = "You may use this software for any purpose"
    assert [x["family"] for x in licenses.inspect(text, licenses.classifier())[1]] == ["ISC"]
