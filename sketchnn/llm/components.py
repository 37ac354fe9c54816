"""Connected components of an edge table, by alternating star contractions.

Each round points every node at the least node near it (first over its larger, then its
smaller neighbours) until all edges are stars around their component's least node. A round
is a few grouped minima and joins; nothing is gathered in one place, and each round's
edges are written to the shared folder, so a lost executor costs one round at most.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sketchnn.plans.storage import materialize


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy(F.col("a").alias("c")).agg(F.min("b").alias("m")).select("c", F.least("c", "m").alias("m"))
    return both.filter("b > a").join(least, F.col("a") == F.col("c")).select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    least = down.groupBy(F.col("a").alias("c")).agg(F.min("b").alias("m"))
    siblings = down.join(least, F.col("a") == F.col("c")).filter("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return siblings.union(least.select(F.col("c").alias("a"), F.col("m").alias("b"))).distinct()


def _are_stars(edges: DataFrame) -> bool:
    """Whether each node of ``edges`` (a > b, distinct) points at one other, which points at none: one grouped count."""
    ends = edges.select(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down"))
    ends = ends.union(edges.select("b", F.lit(0), F.lit(1)))
    sums = ends.groupBy("node").agg(F.sum("up").alias("up"), F.max("down").alias("down"))
    return sums.filter((F.col("up") > 1) | ((F.col("up") > 0) & (F.col("down") > 0))).isEmpty()


def component_roots(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) for every node of ``edges(a long, b long)``; the root is the least node reachable.

    Loops and repeated edges change nothing; an empty table gives an empty result. Raises
    if ``max_rounds`` rounds are not enough (rounds grow with the logarithm of the nodes).
    """
    loops = edges.filter("a = b").select(F.col("a").alias("node"))
    now = materialize(edges.filter("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    for _ in range(max_rounds):
        if _are_stars(now):
            break
        now = materialize(_small_star(_large_star(now)), "edges")
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = now.select(F.col("a").alias("node"), F.col("b").alias("root"))
    ends = roots.select("node").union(roots.select("root"))
    alone = ends.union(loops).distinct().join(roots.select("node"), "node", "left_anti")
    return roots.union(alone.select("node", F.col("node").alias("root")))
