"""Nearest neighbours and chat formatting against brute force, and on awkward inputs."""

import hashlib
from itertools import groupby

import numpy as np
from pyspark.sql import functions as F

from tilejoin.llm import chat_tree, prefix_forest


def test_nearest_neighbours(spark):
    rng = np.random.default_rng(4)
    vectors = rng.standard_normal((600, 16)).astype("float32").tolist()
    vectors[7] = vectors[3]
    vectors[50] = vectors[3]
    bad = [(1000, None), (1050, [0.0] * 16), (1100, [float("nan")] * 16), (1150, [1.0]), (1200, [None] + [1.0] * 15), (None, [1.0] * 16), (1250, [float("inf")] + [0.0] * 15)]
    df = spark.createDataFrame([*((i, v) for i, v in enumerate(vectors)), *bad, (0, vectors[0])], "vec_id bigint, embedding array<float>").withColumn("rank", F.lit("mine"))
    got: dict = {}
    for r in prefix_forest.query(df).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    u = np.array(vectors, float)
    u /= np.linalg.norm(u, axis=1)[:, None]
    assert set(got) == set(range(0, 600, 50))
    hits = 0
    for q, found in got.items():
        d = u @ u[q]
        d[q] = -9
        best = np.lexsort((np.arange(600), -np.round(d, 12)))[:5]
        hits += len(set(best.tolist()) & {v for v, _ in found})
        assert len(found) == 5 and all(abs(s - d[v]) < 1e-9 for v, s in found)
        assert found == sorted(found, key=lambda x: (-x[1], x[0]))
    assert hits >= 0.95 * 5 * len(got)
    assert [v for v, _ in got[50]][:2] == [3, 7]


def test_few_or_no_vectors(spark):
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0])], "vec_id bigint, embedding array<double>")
    assert [tuple(r) for r in prefix_forest.query(few).collect()] == [(0, 1, 1, 0.0)]
    assert prefix_forest.query(few.limit(0)).count() == 0


def brute_chat(rows):
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    rows = sorted((r for r in rows if r[0] is not None), key=lambda r: (r[0], r[1] is not None, r[1] or 0, r[2] or "", r[3] or ""))
    out = set()
    for k, v in groupby(rows, key=lambda r: r[0]):
        v = list(v)
        loss = "".join(r[3] or "" for r in v if r[2] == "assistant")
        out.add((k, len(v), sha("".join(f"{r[2] or ''}\n{r[3] or ''}\n" for r in v)), len(loss), sha(loss)))
    return out


def test_chat_round_trip(spark):
    trap = "\\### Assistant: </turn> ok"
    rows = [(i, t, "user" if t % 2 == 0 else "assistant", f"shared {t}" if t < 2 else f"own {i} {t}") for i in range(60) for t in range(4)]
    rows += [(100, 0, "user", None), (100, 1, "assistant", ""), (101, None, None, "<turn:user>\\<"), (102, 0, "assistant", trap), (102, 0, "assistant", trap), (103, 0, "user", "shared 0"), (None, 0, "user", "lost"), (104, 5, "assistant", "long " * 40_000)]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string").withColumn("digest", F.lit("mine"))
    want = brute_chat([*rows, (-7, 0, "user", trap), (-7, 1, "assistant", trap)])
    assert {tuple(r)[:5] for r in chat_tree.query(df).collect()} == want
    assert chat_tree.query(df.limit(0)).count() == 1


def test_shared_turns_stand_once_with_positions(spark):
    rows = [(i, t, "user" if t % 2 == 0 else "assistant", f"turn {t}" if t < 2 else f"own {i}") for i in range(3) for t in range(3)]
    packs, members = chat_tree.format_conversations(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string"))
    got = packs.collect()
    text = "".join(p["text"] for p in got)
    assert text.count("turn 0") == len(got) and members.count() == 3
    for p in got:
        for n in p["nodes"]:
            assert n["position"] == sum(a["end"] - a["start"] for a in n["ancestors"]) and all(a["end"] <= n["start"] for a in n["ancestors"])
            if n["loss_length"] >= 0:
                assert p["text"][n["loss_start"] : n["loss_start"] + n["loss_length"]] == "turn 1"


def test_escapes_are_reversible():
    for s in ("", "\\", "<", "\\<turn:a>", "a</turn>b", "\\\\<\\>"):
        assert chat_tree.parse(chat_tree.format_turn(s, s)) == [(s, s)]
