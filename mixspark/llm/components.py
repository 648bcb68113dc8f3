"""Connected components of an edge table by alternating star contractions; nothing is gathered at the driver but two numbers a round."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import common
from .common import cut


def _state(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count("*"), F.bit_xor(F.xxhash64("lo", "hi"))).first())


#: Edges of a node from which its row is broadcast where the others are shuffled: at most one node in that many edges has them.
HEAVY = 1000


def _beside(e: DataFrame, least: DataFrame, key: str, edges: int) -> DataFrame:
    """e joined with least (key, m, c) without a task for a node with most edges: all of least is broadcast where it must be small
    as there are few edges, else the rows of nodes with many edges are, and the others meet by key."""
    if 2 * edges <= common.FEW:
        return e.join(F.broadcast(least), key).drop("c")
    heavy = common.cut_narrow(least.filter(F.col("c") >= HEAVY).select(key, "m"))
    marked = common.join_few(e, heavy, key, "left")
    light = marked.filter("m is null").drop("m").join(least.filter(F.col("c") < HEAVY).drop("c"), key)
    return light.unionByName(marked.filter("m is not null"))


def components(edges: DataFrame) -> DataFrame:
    """node, root for every node of an edge (a, b): root is the smallest node reachable. Self-loops and null ends are ignored.

    A round points every larger neighbour of a node at the node's smallest neighbour, then every node's smaller neighbours
    at the smallest of them. Minima are pre-aggregated before the shuffle and joined apart for nodes with many edges, so a node
    with a third of all edges is no hot spot. Every round is cut to the shared folder. Rounds grow with the logarithm of the
    longest path.
    """
    e = edges.filter("a <> b").select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).distinct()
    e = common.cut_narrow(e)
    state = _state(e)
    while state[0]:
        both = e.select(F.col("lo").alias("u"), F.col("hi").alias("v")).union(e.select("hi", "lo"))
        least = both.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("c")).select("u", F.least("u", "m").alias("m"), "c")
        large = _beside(both.filter("v > u"), least, "u", state[0]).select(F.col("m").alias("lo"), F.col("v").alias("hi")).distinct()
        small = large.groupBy("hi").agg(F.min("lo").alias("m"), F.count("*").alias("c"))
        e2 = _beside(large, small, "hi", state[0]).select("m", F.explode(F.array("lo", "hi")).alias("hi")).filter("m <> hi").select(F.col("m").alias("lo"), "hi").distinct()
        e = cut(e2.coalesce(max(1, state[0] // 200_000)))
        before, state = state, _state(e)
        if state == before:
            break
    return e.groupBy("hi").agg(F.min("lo").alias("root")).select(F.col("hi").alias("node"), "root").union(e.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())
