"""Connected components of an edge table by alternating star contractions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from planar.llm.common import durable


def components(edges: DataFrame) -> DataFrame:
    """node, component (smallest node reachable) for every node with an edge. edges: a, b of one orderable type.

    Each round hangs the larger neighbours of every node, then the smaller ones, on its smallest neighbour; stars
    are reached after about log(nodes) rounds, and the loop ends when a round changes nothing. The edge table is cut
    off from its past each round.
    """
    now = durable(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    state = _state(now)
    last = None
    while state != last:
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        smallest = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(smallest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        now = durable(small.unionByName(smallest.select("a", F.col("m").alias("b"))).distinct())
        last, state = state, _state(now)
    found = now.groupBy("a").agg(F.min("b").alias("component"))
    return found.select(F.col("a").alias("node"), "component").unionByName(found.select(F.col("component").alias("node"), "component").distinct())


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first())
