"""Connected components of an edge list by alternating large-star and small-star.

Each round is two grouped minima and two joins over the edges; no component is gathered
anywhere.  Minima of few edges (counted each round) are broadcast.  Otherwise they are written before they are
joined back, so that a node with very many neighbours is a skewed join that Spark splits.  Rounds end when neither step changes an edge; every node then points at the
smallest id of its component.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialize


#: Edges up to which the minima of a round (16 bytes a node) are broadcast instead of written and joined.
BROADCAST_EDGES = 500_000


def large_star(edges: DataFrame, small: bool) -> DataFrame:
    """Every neighbour larger than a node is linked to the smallest of the node's neighbourhood."""
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.min("b").alias("b")).select("a", F.least("a", "b").alias("m"))
    least = F.broadcast(least) if small else materialize(least, "least")
    return both.join(least, "a").filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def small_star(edges: DataFrame, small: bool) -> DataFrame:
    """A node and its smaller neighbours are linked to the smallest of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a > b")
    least = down.groupBy("a").agg(F.min("b").alias("m"))
    least = least if small else materialize(least, "least")
    moved = down.join(F.broadcast(least) if small else least, "a")
    return moved.select(F.col("b").alias("a"), F.col("m").alias("b")).union(least.select("a", F.col("m").alias("b"))).filter("a > b").distinct()


def fingerprint(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.hash("b", "a").cast("bigint"))).first())


def connected_components(edges: DataFrame, limit: int = 60) -> DataFrame:
    """(node, component) for every node of an edge list (a, b); component: smallest node reachable.

    Loops and repeated edges are harmless; rows with a null end are ignored; no edges, no rows.
    """
    now = materialize(edges.select("a", "b").dropna().filter("a <> b").distinct(), "edges")
    mark = fingerprint(now)
    for _ in range(limit):
        small = mark[0] <= BROADCAST_EDGES
        wide = large_star(now, small)
        wide = wide if small else materialize(wide, "edges")
        new = materialize(small_star(wide, small), "edges")
        discard(wide)
        discard(now)
        now, before, mark = new, mark, fingerprint(new)
        if mark == before:
            break
    else:
        raise RuntimeError(f"components did not settle within {limit} rounds")
    out = now.select(F.col("a").alias("node"), F.col("b").alias("component"))
    return out.union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
