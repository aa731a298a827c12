"""Connected components of links between nodes, by alternating star contractions, each round a pair of joins.

A node may have a third of all links. Minima by node are combined before the shuffle and written as tables, so each join
has a plain scan on both sides: Catalyst broadcasts a table of minima while its size on disk is within the session's
bound, and beyond it AQE can split the partition of a node with many links, which it can't where an aggregate lies
between the shuffle and the join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _large(edges: DataFrame) -> DataFrame:
    """Each node's larger neighbours are linked to the smallest of its neighbourhood."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = written(both.groupBy("a").agg(F.least("a", F.min("b")).alias("m")), "least")
    return both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small(edges: DataFrame) -> DataFrame:
    """Each node and its smaller neighbours are linked to the smallest of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = written(down.groupBy("a").agg(F.min("b").alias("m")), "least")
    return down.join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root): the smallest node reachable, for every node that has a link. links: (a, b) of one orderable type.

    A null end or a link of a node with itself is ignored. Rounds are logarithmic in the longest chain.
    """
    tidy = lambda e: e.where("a <> b").distinct()
    edges = written(tidy(links.select("a", "b")), "links")
    before = None
    for _ in range(rounds):
        edges = written(tidy(_small(written(tidy(_large(edges)), "large"))), "stars")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before:
            return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())
        before = now
    raise RuntimeError(f"components have not settled after {rounds} rounds")
