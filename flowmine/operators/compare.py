"""Comparison of graphs, edge by edge and path by path."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine.operators import graph

KEY = ["process", "u", "uo", "v", "vo"]


def edge_diff(mined: DataFrame, purported: DataFrame) -> DataFrame:
    """(process, u, uo, v, vo, status): common, missing (only purported) or extra (only mined)."""
    a = graph.full(mined).select(*KEY).distinct().withColumn("m", F.lit(True))
    b = graph.full(purported).select(*KEY).distinct().withColumn("p", F.lit(True))
    status = F.when(F.col("m") & F.col("p"), "common").when(F.col("p"), "missing").otherwise("extra")
    return a.join(b, KEY, "full_outer").select(*KEY, status.alias("status"))


def edge_counts(mined: DataFrame, purported: DataFrame) -> DataFrame:
    """(process, present, found, common, missing, extra)."""
    n = lambda *s: F.count_if(F.col("status").isin(*s))
    return edge_diff(mined, purported).groupBy("process").agg(
        n("common", "missing").alias("present"), n("common", "extra").alias("found"), n("common").alias("common"), n("missing").alias("missing"), n("extra").alias("extra")
    )


def edge_scores(mined: DataFrame, purported: DataFrame) -> DataFrame:
    """edge_counts with precision, recall, f1 and a verdict: equal, supergraph, subgraph or neither."""
    share = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b)).otherwise(0.0)
    verdict = F.when((F.col("missing") == 0) & (F.col("extra") == 0), "equal").when(F.col("missing") == 0, "supergraph").when(F.col("extra") == 0, "subgraph").otherwise("neither")
    counts = edge_counts(mined, purported).withColumns({"precision": share("common", "found"), "recall": share("common", "present"), "verdict": verdict})
    return counts.withColumn("f1", F.when(F.col("common") > 0, 2 * F.col("precision") * F.col("recall") / (F.col("precision") + F.col("recall"))).otherwise(0.0))


def closure_scores(mined: DataFrame, purported: DataFrame) -> DataFrame:
    """The same over paths in place of edges."""
    return edge_scores(graph.closure(mined), graph.closure(purported))


def same_edges(a: DataFrame, b: DataFrame) -> bool:
    return edge_diff(a, b).where("status <> 'common'").limit(1).count() == 0


def same_closure(a: DataFrame, b: DataFrame) -> bool:
    """Whether two graphs stand for the same dependencies."""
    return same_edges(graph.closure(a), graph.closure(b))
