"""Connected components of an undirected graph given as (a, b) long pairs, in joins and aggregates only."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, scratch


def _large_star(edges: DataFrame) -> DataFrame:
    """Every larger neighbour of a node is hung on the node's smallest neighbour (or the node)."""
    both = edges.select("a", "b").union(edges.select(F.col("b"), F.col("a")))
    least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    """Edges point from the larger to the smaller end; a node and its smaller neighbours are hung on the smallest."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    hung = edges.join(least, "a").where("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return hung.union(least.select(F.col("a"), F.col("m").alias("b")))


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node that has an edge; root is the smallest node of its component.

    Two alternating star steps shorten paths until nothing moves, in a number of rounds that grows with the
    logarithm of the graph's diameter. Each round is written to the shared folder; only a row of two numbers
    comes to the driver. Self-loops and repeated edges are allowed; no edges give an empty table.
    """
    at = scratch(
        edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges"
    )
    mark = None
    while True:
        seen = at.agg(F.count("*"), F.bit_xor(F.xxhash64("a", "b"))).first()
        if seen[0] == 0 or seen == mark:
            return at.select(F.col("a").alias("node"), F.col("b").alias("root")).union(
                at.select(F.col("b"), F.col("b")).distinct()
            )
        mark = seen
        following = scratch(_small_star(_large_star(at).where("a <> b")).distinct(), "stars")
        discard(at)
        at = following
