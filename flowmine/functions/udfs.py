"""Functions for SQL and DataFrames that graphs need and Spark lacks."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType

from flowmine import shipping
from flowmine.operators import kernel, log, mine, relations


@F.pandas_udf(BooleanType())
def graph_path_exists(edges: pd.Series, u: pd.Series, v: pd.Series) -> pd.Series:
    """Whether an array of struct<u, v> edges has a path from u to v."""
    known: dict = {}
    out = []
    for arcs, a, b in zip(edges, u, v):
        key = tuple((e["u"], e["v"]) for e in arcs)
        if key not in known:
            names, succ = kernel.numbered(key)
            known[key] = ({x: k for k, x in enumerate(names)}, kernel.reach(succ))
        at, reach = known[key]
        out.append(a in at and b in at and bool(reach[at[a]] >> at[b] & 1))
    return pd.Series(out, dtype=bool)


class OrderedPairs:
    """Every ordered pair of an array of activities."""

    def eval(self, acts):
        for i, a in enumerate(acts or []):
            for b in acts[i + 1 :]:
                yield a, b


class ReducedEdges:
    """The transitive reduction of an array of 'u->v' edges."""

    def eval(self, edges):
        pairs = [tuple(e.split("->")) for e in edges or []]
        names, succ = kernel.in_order(*kernel.numbered(pairs))
        for v, x in enumerate(kernel.reduce(succ)):
            for w in kernel.bits(x):
                yield names[v], names[w]


ordered_pairs = F.udtf(OrderedPairs, returnType="u: string, v: string")
reduce_edges = F.udtf(ReducedEdges, returnType="u: string, v: string")


def register(spark: SparkSession, runs: DataFrame | None = None) -> None:
    """SQL names: ordered_pairs, reduce_edges, path_exists; with runs also the views log, variants, pairs and edges."""
    shipping.ensure(spark)
    spark.udtf.register("ordered_pairs", ordered_pairs)
    spark.udtf.register("reduce_edges", reduce_edges)
    spark.udf.register("path_exists", graph_path_exists)
    if runs is not None:
        v = log.variants(runs)
        runs.createOrReplaceTempView("log")
        v.createOrReplaceTempView("variants")
        relations.pair_stats(v).createOrReplaceTempView("pairs")
        mine.general_dag(v, check=False).createOrReplaceTempView("edges")
