"""A minimal acyclic transducer over byte strings: words in, id sequences out.

States with equal futures are shared, so common endings are stored once.  Each transition
carries how many words of the lexicon sort before those behind it within its state; the
sum along a path is the word's rank, and the rank selects the word's ids.  All parts are
flat arrays in one file that readers memory-map.  Look-up walks many words at a time.
"""

from __future__ import annotations

import json
import struct

import numpy as np

MAGIC = b"TJLX0001"


def build(words: dict[bytes, list[int]]) -> dict[str, np.ndarray]:
    """Minimal automaton of the words, built from sorted input by merging equal states as they close."""
    registry: dict = {}
    edges: list[list[tuple[int, int]]] = []  # by closed state: (label, target)
    finals: list[bool] = []

    def close(node: list) -> int:
        key = (node[0], tuple(node[1]))
        if key not in registry:
            registry[key] = len(edges)
            edges.append(node[1])
            finals.append(node[0])
        return registry[key]

    path: list[list] = [[False, []]]  # open states of the last word: [final, edges]
    last = b""
    order = sorted(words)
    for w in order:
        common = 0
        while common < min(len(w), len(last)) and w[common] == last[common]:
            common += 1
        while len(path) > common + 1:
            node = path.pop()
            path[-1][1].append((last[len(path) - 1], close(node)))
        path += [[False, []] for _ in w[common:]]
        path[-1][0] = True
        last = w
    while len(path) > 1:
        node = path.pop()
        path[-1][1].append((last[len(path) - 1], close(node)))
    root = close(path[0])

    below = np.zeros(len(edges), np.int64)  # words accepted from a state
    for s, out in enumerate(edges):  # targets close before their sources
        below[s] = finals[s] + sum(below[t] for _, t in out)
    key, target, before = [], [], []
    for s, out in enumerate(edges):
        seen = int(finals[s])
        for label, t in out:
            key.append(s * 256 + label)
            target.append(t)
            before.append(seen)
            seen += int(below[t])
    lengths = [len(words[w]) for w in order]
    return {
        "root": np.array([root], np.int64), "key": np.array(key, np.int64), "target": np.array(target, np.int32), "before": np.array(before, np.int32),
        "final": np.array(finals, np.uint8), "start": np.concatenate([[0], np.cumsum(lengths)]).astype(np.int64), "ids": np.array([i for w in order for i in words[w]], np.int32),
    }


def dump(arrays: dict[str, np.ndarray]) -> bytes:
    head, body, at = {}, [], 0
    for name, a in arrays.items():
        raw = a.tobytes()
        raw += b"\0" * (-len(raw) % 8)
        head[name] = [a.dtype.str, len(a), at]
        body.append(raw)
        at += len(raw)
    text = json.dumps(head).encode()
    text += b" " * (-(len(text) + 12) % 8)
    return MAGIC + struct.pack("<I", len(text)) + text + b"".join(body)


def load(buffer) -> dict[str, np.ndarray]:
    """Arrays over the buffer, without a copy."""
    if bytes(buffer[:8]) != MAGIC:
        raise ValueError("not a packed array file")
    (size,) = struct.unpack("<I", bytes(buffer[8:12]))
    head, base = json.loads(bytes(buffer[12 : 12 + size])), 12 + size
    return {k: np.frombuffer(buffer, dtype=np.dtype(d), count=n, offset=base + at) for k, (d, n, at) in head.items()}


class Lexicon:
    def __init__(self, arrays: dict[str, np.ndarray]):
        self.a = arrays

    def __len__(self) -> int:
        return len(self.a["start"]) - 1

    def ranks(self, words: list[bytes]) -> np.ndarray:
        """Rank of each word in the lexicon, -1 if it isn't in it."""
        n, a = len(words), self.a
        out = np.full(n, -1, np.int64)
        if not n or not len(a["key"]):
            return out
        lengths = np.fromiter(map(len, words), np.int64, n)
        flat = np.frombuffer(b"".join(words), np.uint8)
        starts = np.cumsum(lengths) - lengths
        alive = np.flatnonzero(lengths > 0)
        state, rank, keys, pos = np.full(len(alive), a["root"][0], np.int64), np.zeros(len(alive), np.int64), a["key"], 0
        while len(alive):
            want = state * 256 + flat[starts[alive] + pos]
            at = np.minimum(np.searchsorted(keys, want), len(keys) - 1)
            ok = keys[at] == want
            alive, at = alive[ok], at[ok]
            state, rank = a["target"][at].astype(np.int64), rank[ok] + a["before"][at]
            pos += 1
            done = lengths[alive] == pos
            hit = done & (a["final"][state] == 1)
            out[alive[hit]] = rank[hit]
            alive, state, rank = alive[~done], state[~done], rank[~done]
        return out

    def ids(self, rank: int) -> np.ndarray:
        return self.a["ids"][self.a["start"][rank] : self.a["start"][rank + 1]]
