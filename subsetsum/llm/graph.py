"""Distributed union-find: connected components by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, delete


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Hang each node's larger (or smaller) neighbours on the least node around it."""
    if large:
        seen = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = seen.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
        out = seen.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        seen = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        least = seen.groupBy("a").agg(F.min("b").alias("m"))
        out = seen.join(least, "a").select("b", "m").unionByName(least.select(F.col("a").alias("b"), "m"))
        out = out.select(F.col("b").alias("a"), F.col("m").alias("b"))
    return out.where("a <> b").distinct()


def _settled(edges: DataFrame) -> bool:
    """Whether each edge (a, b) hangs a node on a smaller one that itself hangs on none; one row comes to the driver."""
    ends = edges.select(F.col("a").alias("node"), F.lit(1).alias("hangs"), (F.col("a") < F.col("b")).cast("int").alias("wrong"))
    ends = ends.unionByName(edges.select(F.col("b").alias("node"), F.lit(0).alias("hangs"), F.lit(0).alias("wrong")))
    nodes = ends.groupBy("node").agg(F.sum("hangs").alias("up"), F.count(F.lit(1)).alias("all"), F.max("wrong").alias("wrong"))
    return nodes.where("wrong = 1 or up > 1 or (up = 1 and all > 1)").isEmpty()


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, component): the least node reachable from each node that has an edge.

    Each round moves every node nearer to its component's least node, with min-aggregations that
    combine before their exchange; no neighbour list is ever gathered.  The number of rounds grows
    with the logarithm of the longest path.  Driver loop: it fetches one row a round, and ends as soon as
    every component is a star around its least node, without a round that would only show that nothing moves.
    """
    spark = edges.sparkSession
    current = cut(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    for _ in range(max_rounds):
        if _settled(current):
            break
        before, current = current, cut(_star(_star(current, True), False))
        for target in {x.rsplit("/", 1)[0] for x in before.inputFiles()}:  # a round reads the last one only
            delete(spark, target)
    else:
        raise RuntimeError("components did not settle")
    return current.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(
        current.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
    )
