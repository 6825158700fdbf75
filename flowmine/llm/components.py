"""Connected components by alternating large and small stars; only minima and joins, no neighbour lists."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch


def _star(edges: DataFrame, large: bool) -> DataFrame:
    both = edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    if not large:
        both = both.where("b < a")
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    joined = both.join(least, "a")
    out = joined.where("b > a").select(F.col("b").alias("x"), F.col("m").alias("y")) if large else joined.select(F.col("b").alias("x"), F.col("m").alias("y")).unionByName(least.select(F.col("a").alias("x"), F.col("m").alias("y")))
    return out.where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of edges (a, b); component is the smallest node it reaches.

    Rounds go on until the edges no longer change: every edge then leads to its component's smallest node.
    """
    now = scratch.materialise(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct(), "edges")
    count = lambda: tuple(now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())
    state, seen = count(), None
    while state[0] and state != seen:
        now = scratch.materialise(_star(_star(now, True), False), "stars")
        state, seen = count(), state
    return now.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("component"))
