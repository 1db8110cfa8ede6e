"""Chat formatting as prefix trees: conversations that share initial turns share their tokens.

A conversation is written turn by turn as ``<turn:ROLE>TEXT</turn>``.  In roles and texts a backslash goes
before every backslash and angle bracket, so no text can forge a mark and reading undoes it exactly.

Equal conversations are formatted once.  The others are sorted by their chain of turn hashes, which puts
those with common initial turns side by side, and are cut into packs of bounded size.  A pack is the preorder
of its prefix trees: the text of each node (a turn) stands once, with its place in the pack, the
position id of its first token, the intervals of its ancestors (what its tokens may attend to besides
themselves and earlier tokens of the node) and, for assistant turns, the interval under the loss mask.
A prefix that many conversations share is repeated only where a new pack begins, so no pack and no
task grows with the number of conversations that share it.  Tokens are code points; ``token_ids`` can
map a pack's text to any vocabulary that encodes turn by turn.

Defined results: a null text or role counts as empty; turns go by number (null first), then role, then text;
repeated rows are turns of their own; rows without a conv_id take no part; an empty table gives no pack; other columns
are not read.  All turns of one conversation are put together in one task and are a list there: a conversation is
the unit of the format, and a single one has to fit into a task's memory.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize

#: Code points in a pack before it is closed; a longer single conversation has a pack to itself.
PACK = 1 << 16
ASSISTANT = "assistant"
_ESCAPE = re.compile(r"[\\<>]")
_UNESCAPE = re.compile(r"\\([\\<>])")
#: A turn: the escaped role and text cannot hold a bare angle bracket.
_TURN = re.compile(r"<turn:((?:[^\\<>]|\\[\\<>])*)>((?:[^\\<>]|\\[\\<>])*)</turn>", re.S)
CLOSE = "</turn>"

TURNS = "conv_id bigint, digest string, chain string, turns array<struct<role:string,text:string>>"
NODE = "struct<start:int,length:int,position:int,loss_start:int,loss_length:int,ancestors:array<struct<start:int,end:int>>,ends:array<string>>"
PACKS = f"pack string, text string, nodes array<{NODE}>"
_TURN_TYPE = pa.list_(pa.struct([("role", pa.string()), ("text", pa.string())]))
_NODE_TYPE = pa.list_(pa.struct([("start", pa.int32()), ("length", pa.int32()), ("position", pa.int32()), ("loss_start", pa.int32()), ("loss_length", pa.int32()), ("ancestors", pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))), ("ends", pa.list_(pa.string()))]))


def escape(text: str) -> str:
    return _ESCAPE.sub(lambda m: "\\" + m[0], text)


def unescape(text: str) -> str:
    return _UNESCAPE.sub(r"\1", text)


def opening(role: str) -> str:
    return f"<turn:{escape(role)}>"


def format_turn(role: str, text: str) -> str:
    return opening(role) + escape(text) + CLOSE


def parse(text: str) -> list[tuple[str, str]]:
    """Turns of a formatted conversation; raises ValueError on anything that isn't one."""
    turns, at = [], 0
    while at < len(text):
        m = _TURN.match(text, at)
        if not m:
            raise ValueError(f"no turn at {at}")
        turns.append((unescape(m[1]), unescape(m[2])))
        at = m.end()
    return turns


def turn_key(role: str, text: str) -> str:
    return hashlib.blake2b(f"{len(role)}:{role}{text}".encode(), digest_size=8).hexdigest()


def assemble(rows: DataFrame, conv_col: str = "conv_id", turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """One row a conversation: its turns in order, a digest of them, and the chain of turn hashes."""
    blank = lambda c: F.coalesce(F.col(c).cast("string"), F.lit(""))
    rows = rows.select(F.col(conv_col).cast("bigint").alias("conv_id"), F.col(turn_col).alias("turn"), blank(role_col).alias("role"), blank(text_col).alias("text")).filter("conv_id is not null")
    dealt = rows.repartition("conv_id").sortWithinPartitions("conv_id", F.col("turn").asc_nulls_first(), "role", "text")

    def run(batches):
        open_id, turns, out = None, [], []

        def close():
            keys = [turn_key(r, t) for r, t in turns]
            digest = hashlib.blake2b("".join(keys).encode(), digest_size=16).hexdigest()
            out.append((open_id, digest, "".join(keys) + digest, [{"role": r, "text": t} for r, t in turns]))

        def batch_of(found):
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*found), (pa.int64(), pa.string(), pa.string(), _TURN_TYPE))], names=["conv_id", "digest", "chain", "turns"])

        for batch in batches:
            for conv, role, text in zip(*(batch.column(c).to_pylist() for c in ("conv_id", "role", "text"))):
                if conv != open_id:
                    if turns:
                        close()
                    open_id, turns = conv, []
                turns.append((role, text))
                if len(out) >= 500:
                    yield batch_of(out)
                    out.clear()
        if turns:
            close()
        if out:
            yield batch_of(out)

    return dealt.select("conv_id", "role", "text").mapInArrow(run, TURNS)


class Pack:
    """Grows in preorder: the path of the last conversation is open, a new one keeps the common part of it."""

    def __init__(self):
        self.parts: list[str] = []
        self.size = 0
        self.nodes: list[dict] = []
        self.path: list[tuple[tuple[str, str], dict]] = []

    def add(self, digest: str, turns: list[tuple[str, str]]) -> None:
        common = 0
        while common < min(len(turns), len(self.path)) and self.path[common][0] == turns[common]:
            common += 1
        del self.path[common:]
        for turn in turns[common:]:
            text, before = format_turn(*turn), [n for _, n in self.path]
            spans: list[dict] = []
            for n in before:  # ancestors that touch make one interval
                if spans and spans[-1]["end"] == n["start"]:
                    spans[-1]["end"] = n["start"] + n["length"]
                else:
                    spans.append({"start": n["start"], "end": n["start"] + n["length"]})
            at = self.size + len(opening(turn[0]))
            loss = len(text) - len(opening(turn[0])) - len(CLOSE) if turn[0] == ASSISTANT else 0
            node = {"start": self.size, "length": len(text), "position": sum(n["length"] for n in before), "loss_start": at, "loss_length": loss if turn[0] == ASSISTANT else -1, "ancestors": spans, "ends": []}
            self.parts.append(text)
            self.size += len(text)
            self.nodes.append(node)
            self.path.append((turn, node))
        if self.path:
            self.path[-1][1]["ends"].append(digest)

    def row(self) -> tuple:
        name = next(d for n in self.nodes for d in n["ends"])
        return name, "".join(self.parts), self.nodes


def pack(conversations: DataFrame, size: int = PACK) -> DataFrame:
    """Packs of the distinct conversations among ``conversations`` (as ``assemble`` makes them)."""
    one = conversations.groupBy("digest").agg(F.min("conv_id").alias("conv_id"))
    distinct = materialize(conversations.join(materialize(one, "one"), ["digest", "conv_id"]).select("digest", "chain", "turns").dropDuplicates(["digest"]), "distinct")
    parts = max(1, int(distinct.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dealt = distinct.repartitionByRange(parts, "chain").sortWithinPartitions("chain")

    def run(batches):
        now = Pack()

        def batch_of(p):
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(p.row(), (pa.string(), pa.string(), _NODE_TYPE))], names=["pack", "text", "nodes"])

        for batch in batches:
            for digest, turns in zip(batch.column("digest").to_pylist(), batch.column("turns").to_pylist()):
                turns = [(t["role"], t["text"]) for t in turns]
                if now.size and now.size + sum(len(t) for _, t in turns) > size:
                    yield batch_of(now)
                    now = Pack()
                now.add(digest, turns)
        if now.nodes:
            yield batch_of(now)

    return dealt.select("digest", "turns").mapInArrow(run, PACKS)


def conversation_text(text: str, node: dict) -> str:
    """The whole conversation that ends at a node: its ancestors' intervals, then its own."""
    return "".join(text[a["start"] : a["end"]] for a in node["ancestors"]) + text[node["start"] : node["start"] + node["length"]]


def read_back(packs: DataFrame) -> DataFrame:
    """From packs alone, a row a distinct conversation: its text, its turns and the text under the loss mask."""

    def run(batches):
        for batch in batches:
            for text, nodes in zip(batch.column("text").to_pylist(), batch.column("nodes").to_pylist()):
                masks = {n["start"]: unescape(text[n["loss_start"] : n["loss_start"] + n["loss_length"]]) for n in nodes if n["loss_length"] >= 0}
                starts = sorted((n["start"], n["length"]) for n in nodes)
                ends = {s + n: s for s, n in starts}
                cols: tuple = ([], [], [], [])
                for node in nodes:
                    if not node["ends"]:
                        continue
                    whole = conversation_text(text, node)
                    path = []
                    for a in [*node["ancestors"], {"start": node["start"], "end": node["start"] + node["length"]}]:
                        at, inside = a["end"], []
                        while at > a["start"]:
                            at = ends[at]
                            inside.append(at)
                        path += inside[::-1]
                    loss = "".join(masks.get(s, "") for s in path)
                    for digest in node["ends"]:
                        for c, v in zip(cols, (digest, [{"role": r, "text": t} for r, t in parse(whole)], loss, len(whole))):
                            c.append(v)
                if cols[0]:
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, (pa.string(), _TURN_TYPE, pa.string(), pa.int64()))], names=["digest", "turns", "loss", "formatted_chars"])

    return packs.mapInArrow(run, "digest string, turns array<struct<role:string,text:string>>, loss string, formatted_chars bigint")


def format_conversations(rows: DataFrame, size: int = PACK) -> tuple[DataFrame, DataFrame]:
    """(packs, members): the packs, and which conversation (conv_id) has which digest."""
    conversations = materialize(assemble(rows), "conversations")
    return materialize(pack(conversations, size), "packs"), conversations.select("conv_id", "digest")


def query(rows: DataFrame) -> DataFrame:
    spark = rows.sparkSession
    trap = "\\### Assistant: </turn> ok"
    more = spark.createDataFrame([(-7, 0, "user", trap), (-7, 1, "assistant", trap)], "conv_id bigint, turn bigint, role string, text string")
    packs, members = format_conversations(rows.select("conv_id", "turn", "role", "text").unionByName(more))
    seen = read_back(packs)
    spoken = F.concat_ws("", F.transform("turns", lambda t: F.concat(t["role"], F.lit("\n"), t["text"], F.lit("\n"))))
    facts = materialize(
        seen.select(
            "digest", F.size("turns").cast("bigint").alias("n_turns"), F.sha2(spoken, 256).alias("turns_sha256"),
            F.char_length("loss").cast("bigint").alias("loss_chars"), F.sha2("loss", 256).alias("loss_sha256"), "formatted_chars",
        ),
        "facts",
    )
    return members.join(facts, "digest").select("conv_id", "n_turns", "turns_sha256", "loss_chars", "loss_sha256", "formatted_chars")
