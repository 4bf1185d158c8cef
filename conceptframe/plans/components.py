"""Connected components by alternating star contractions, all state in DataFrames."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from conceptframe.functions.runtime import discard, materialize


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
    return both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b")
    low = down.groupBy("a").agg(F.min("b").alias("m"))
    moved = down.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.union(low.select("a", F.col("m").alias("b"))).where("a <> b")


def _is_stars(edges: DataFrame) -> bool:
    """No node has two smaller neighbours or lies between a smaller and a larger one."""
    ends = edges.select(F.col("a").alias("node"), F.lit(1).alias("up"), F.lit(0).alias("down")).union(edges.select("b", F.lit(0), F.lit(1)))
    roles = ends.groupBy("node").agg(F.sum("up").alias("up"), F.sum("down").alias("down"))
    return roles.where("up > 1 or up > 0 and down > 0").isEmpty()


def connected_components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """edges(a, b) of any orderable type -> (node, component) for every node of a non-loop edge.

    component is the smallest node reachable. Each round is two aggregations with map-side
    combination and two joins that adaptive execution can split on a hot node; the edge list is
    written between rounds, so the number of rounds grows with log of the diameter only."""
    current = materialize(
        edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "edges"
    )
    for _ in range(max_rounds):
        if _is_stars(current):
            return current.select(F.col("a").alias("node"), F.col("b").alias("component")).union(current.select("b", "b").distinct())
        # a large star keeps one row an edge, so its repeats can wait for the end of the round
        last, current = current, materialize(_small_star(_large_star(current)).distinct(), "edges")
        discard(last)
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")
