"""Connected components over pairs, by alternating large and small stars; nothing but a count and a checksum reaches the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


EDGES = 20_000


def connected(edges: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """edges (a, b) of longs -> node, comp (least node of its component) for every node of an edge.

    Each round hangs every larger neighbour of a node, then every node's smaller neighbours, on the least one seen. A node's
    least neighbour is pre-aggregated before the shuffle, and its neighbours meet it in a join that Spark can split, so a
    node with a third of all edges does not end in one task. Rounds grow with the logarithm of the longest path. Few edges
    are written by few tasks (EDGES each).
    """
    now = scratch.cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), f"{name}0")
    seen, step = None, 0
    while True:
        state = now.agg(F.count("*").alias("n"), F.expr("bit_xor(xxhash64(a, b))").alias("x")).first()
        if state["n"] == 0 or state == seen:
            return now.select(F.col("a").alias("node"), F.col("b").alias("comp")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("comp")).distinct())
        seen = state
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        large = both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(low.select("a", F.col("m").alias("b")))
        step += 1
        now = scratch.cut(small.distinct().coalesce(-(-state["n"] // EDGES)), f"{name}{step}")
        scratch.drop(f"{name}{step - 1}")
