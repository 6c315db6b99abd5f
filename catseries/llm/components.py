"""Connected components of a distributed list of links, by repeated contraction to the smallest neighbour."""

from __future__ import annotations

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from catseries.llm.rows import BROADCAST_ROWS
from catseries.session import stage, unstage


def components(links: DataFrame) -> DataFrame:
    """``links`` (a, b) of longs -> (node, label), one row for each node of a link; label is its component's smallest node.

    Each round links every neighbour of a node, and the node, to the smallest of them;
    components shrink to stars in a number of rounds that grows with the logarithm of
    their diameter. Only a count and a sum come to the driver. Nulls are left out.
    """
    oriented = links.where("a IS NOT NULL AND b IS NOT NULL AND a != b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    now, state = _written(oriented.distinct())
    while state[0]:
        both = now.union(now.select("b", "a"))
        # staged, so that it is broadcast if small, and a node with very many links can be split by Spark if not
        least, (nodes, _) = _written(both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("b")))
        near = least.select("a", F.col("b").alias("m"))
        moved = both.join(F.broadcast(near) if nodes <= BROADCAST_ROWS else near, "a").select(F.col("b").alias("x"), "m").union(near.select(F.col("a").alias("x"), "m"))
        following, after = _written(moved.where("x != m").select(F.greatest("x", "m").alias("a"), F.least("x", "m").alias("b")).distinct())
        unstage(least)
        unstage(now)
        now = following
        if after == state:
            break
        state = after
    # stars: every node but the centre stands once on the greater side
    return now.select(F.col("a").alias("node"), F.col("b").alias("label")).union(now.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())


def _written(links: DataFrame) -> tuple[DataFrame, tuple]:
    """The links, staged, with their count and a sum of hashes that the write itself observes."""
    seen = Observation()
    out = stage(links.observe(seen, F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("hash")), "links")
    return out, (seen.get["n"], seen.get["hash"])
