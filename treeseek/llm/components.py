"""Connected components over links between nodes, as DataFrame rounds.

Links are rewired by alternating star contractions (each node's larger, then
its smaller neighbours move to its least neighbour) until nothing changes;
then every node links to the least node it can reach. Least neighbours and
least names are written before they are joined, so that the join can split a hub's part. The number of rounds
grows with the logarithm of the longest path.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .cluster import cut


def _large_star(links: DataFrame) -> DataFrame:
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v")).union(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = cut(both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))).hint("merge")
    return both.where("v > u").join(least, "u").select(F.col("m").alias("a"), F.col("v").alias("b")).where("a != b").distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = cut(links.groupBy(F.col("b").alias("u")).agg(F.min("a").alias("m"))).hint("merge")
    moved = links.select(F.col("b").alias("u"), F.col("a").alias("v")).join(least, "u")
    return moved.select(F.col("m").alias("a"), F.col("v").alias("b")).where("a != b").union(least.select(F.col("m").alias("a"), F.col("u").alias("b"))).distinct()


def _mark(links: DataFrame) -> tuple:
    return tuple(links.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(20,0)"))).first())


def stars(links: DataFrame, most_rounds: int = 100) -> DataFrame:
    """``a, b``: each node b that isn't the least of its component, with that least node a. Links need a < b."""
    now, before = links, None
    for _ in range(most_rounds):
        now = cut(_small_star(cut(_large_star(now))))
        mark = _mark(now)
        if mark == before:
            return now
        before = mark
    raise RuntimeError("components did not settle")


def smallest_reachable(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """``nodes(node, name)`` with the smallest name in each node's component (nulls aside) in place of its own."""
    ordered = links.where("a != b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    root = stars(ordered)
    rooted = cut(nodes.join(root.select(F.col("b").alias("node"), F.col("a").alias("root")), "node", "left").withColumn("root", F.coalesce("root", "node")))
    least = cut(rooted.groupBy("root").agg(F.min("name").alias("least"))).hint("merge")
    return rooted.join(least, "root").select("node", F.col("least").alias("name"))
