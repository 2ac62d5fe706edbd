"""Connected components of a link table, as DataFrames all the way.

Links are contracted by alternating large-star and small-star steps: each step
hangs nodes on the smallest neighbour, and a few rounds turn every component
into a star around its smallest node.  The smallest neighbour of a node is a
plain aggregate (combined before the shuffle) joined back, so a node with very
many links is split by the engine's skew handling and no group of neighbours is
ever gathered.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .scratch import Scratch


def _both_ways(links: DataFrame) -> DataFrame:
    return links.union(links.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large_star(links: DataFrame) -> DataFrame:
    two = _both_ways(links)
    least = two.groupBy(F.col("a").alias("n")).agg(F.min("b").alias("m")).select("n", F.least("n", "m").alias("m"))
    return two.where("b > a").join(least, F.col("a") == F.col("n")).select(F.col("b").alias("x"), F.col("m").alias("y"))


def _small_star(links: DataFrame) -> DataFrame:
    """Links point from the larger node x to the smaller node y."""
    least = links.groupBy(F.col("x").alias("n")).agg(F.min("y").alias("m"))
    hung = links.join(least, F.col("x") == F.col("n")).where("y <> m").select(F.col("y").alias("x"), F.col("m").alias("y"))
    return hung.union(least.select(F.col("n").alias("x"), F.col("m").alias("y"))).distinct()


def connected_components(links: DataFrame, scratch: Scratch, max_rounds: int = 60) -> DataFrame:
    """(node, component) for every node of ``links`` (columns a, b); component is the smallest node reachable."""
    now = scratch.keep(links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "cc-links")
    for k in range(max_rounds):
        big = _large_star(now.select("a", "b")).where("x <> y").distinct()
        small = _small_star(big)
        nxt = scratch.keep(small.select(F.col("x").alias("a"), F.col("y").alias("b")), f"cc-{k}")
        # a forest of stars: no centre is itself hung on another node, no node hangs on two
        left = nxt.join(nxt.select(F.col("a").alias("c")).distinct(), F.col("b") == F.col("c"), "left_semi").limit(1).count()
        twice = 0 if left else nxt.groupBy("a").count().where("count > 1").limit(1).count()
        scratch.drop("cc-links", f"cc-{k - 1}")
        now = nxt
        if not left and not twice:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).union(now.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct())
