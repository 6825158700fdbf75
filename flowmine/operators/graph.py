"""Graph operators over EDGES frames; each process is a graph of its own.

backend="group" hands each process's graph to one task (a graph has at most the square of its number of
activities as edges); backend="spark" computes closures and components of graphs too large for that with
joins, doubling the path length each round and writing each round to the shared folder.
"""

from __future__ import annotations

import re
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch, shipping
from flowmine.operators import kernel

KEY = ["process", "u", "uo", "v", "vo"]
_PAIR = "process string, u string, uo int, v string, vo int"


def edges_frame(spark, edges: list[str] | list[tuple[str, str]], process: str = "log") -> DataFrame:
    """EDGES of literal pairs, such as "AB"."""
    return spark.createDataFrame([(process, e[0], 1, e[1], 1, 1) for e in edges], _PAIR + ", support long")


def full(edges: DataFrame) -> DataFrame:
    """Adds the columns that plain (process, u, v) edges leave out."""
    for name, value in (("process", F.lit("log")), ("uo", F.lit(1).cast("int")), ("vo", F.lit(1).cast("int"))):
        if name not in edges.columns:
            edges = edges.withColumn(name, value)
    return edges


def plain(edges: DataFrame) -> DataFrame:
    """(process, u, v[, support])."""
    return edges.select("process", "u", "v", *(["support"] if "support" in edges.columns else []))


def _pairs(pdf: pd.DataFrame) -> list:
    return [((a, int(b)), (c, int(d))) for a, b, c, d in zip(pdf["u"], pdf["uo"], pdf["v"], pdf["vo"])]


def beside_graph(rows: DataFrame, edges: DataFrame, fn: Callable[[pd.DataFrame, list, dict], pd.DataFrame], schema: str) -> DataFrame:
    """fn(rows, edges, support by edge) for parts of the rows, each part beside the whole graph of its process.

    The rows of a process are dealt to as many parts as a shuffle has partitions, and its graph is copied
    once to each part (at most the square of its activities times the parts), so neither a large process
    nor a large graph rests on one task, and nothing passes through the driver.
    """
    spark = rows.sparkSession
    shipping.ensure(spark)
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    salted = rows.withColumn("_part", F.pmod(F.xxhash64(*[c for c, kind in rows.dtypes if not kind.startswith("map")]), F.lit(parts)).cast("int"))
    e = full(edges)
    support = F.col("support") if "support" in e.columns else F.lit(1).cast("long").alias("support")
    copies = e.select(*KEY, support, F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("_part"))

    def run(left: pd.DataFrame, right: pd.DataFrame) -> pd.DataFrame:
        if not len(left):
            return pd.DataFrame(columns=[c.split()[0] for c in re.split(r", (?![^<]*>)", schema)])
        pairs = _pairs(right)
        return fn(left.drop(columns="_part"), pairs, dict(zip(pairs, right["support"].tolist())))

    return salted.groupBy("process", "_part").cogroup(copies.groupBy("process", "_part")).applyInPandas(run, schema)


def _by_process(edges: DataFrame, fn: Callable[[list], list[tuple]], schema: str) -> DataFrame:
    shipping.ensure(edges.sparkSession)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        process = pdf["process"].iloc[0]
        pairs = _pairs(pdf)
        return pd.DataFrame([(process, *row) for row in fn(pairs)], columns=[c.split()[0] for c in schema.split(", ")])

    return full(edges).select(*KEY).groupBy("process").applyInPandas(run, schema)


def closure(edges: DataFrame, backend: str = "group") -> DataFrame:
    """(process, u, uo, v, vo): v is reachable from u by at least one edge."""
    if backend == "group":

        def run(pairs):
            names, succ = kernel.numbered(pairs)
            return [(*names[v], *names[w]) for v, x in enumerate(kernel.reach(succ)) for w in kernel.bits(x)]

        return _by_process(edges, run, _PAIR)
    now = scratch.materialise(full(edges).select(*KEY).distinct(), "closure")
    size = -1
    while (count := now.count()) != size:
        size = count
        left = now.select("process", "u", "uo", F.col("v").alias("m"), F.col("vo").alias("mo"))
        right = now.select("process", F.col("u").alias("m"), F.col("uo").alias("mo"), "v", "vo")
        now = scratch.materialise(now.unionByName(left.join(right, ["process", "m", "mo"]).select(*KEY)).distinct(), "closure")
    return now


def scc(edges: DataFrame, backend: str = "group") -> DataFrame:
    """(process, node, occ, component, component_occ): the component is named by its smallest node."""
    if backend == "group":

        def run(pairs):
            names, succ = kernel.numbered(pairs)
            comp = kernel.strong_components(succ)
            first: dict[int, tuple] = {}
            for v, c in enumerate(comp):
                first.setdefault(c, names[v])
            return [(*names[v], *first[c]) for v, c in enumerate(comp)]

        return _by_process(edges, run, "process string, node string, occ int, component string, component_occ int")
    paths = closure(edges, "spark")
    back = paths.select("process", F.col("v").alias("u"), F.col("vo").alias("uo"), F.col("u").alias("v"), F.col("uo").alias("vo"))
    both = paths.join(back, KEY)
    e = full(edges)
    own = e.select("process", F.col("u").alias("node"), F.col("uo").alias("occ")).union(e.select("process", "v", "vo")).distinct()
    least = both.groupBy("process", F.col("u").alias("node"), F.col("uo").alias("occ")).agg(F.min(F.struct("v", "vo")).alias("m"))
    return own.join(least, ["process", "node", "occ"], "left").select("process", "node", "occ", F.coalesce("m.v", "node").alias("component"), F.coalesce("m.vo", "occ").alias("component_occ"))


def drop_intra_scc(edges: DataFrame, components: DataFrame | None = None) -> DataFrame:
    """Edges whose ends lie in different strong components, with their support.

    Without given components each process's edges are read once and handled in one step.
    """
    edges = full(edges)
    if components is None:
        shipping.ensure(edges.sparkSession)
        columns = [*KEY, *(["support"] if "support" in edges.columns else [])]

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            pairs = _pairs(pdf)
            names, succ = kernel.numbered(pairs)
            comp = dict(zip(names, kernel.strong_components(succ)))
            return pdf[[comp[x] != comp[y] for x, y in pairs]]

        return edges.select(*columns).groupBy("process").applyInPandas(run, edges.select(*columns).schema)
    side = lambda a, b, c: components.select("process", F.col("node").alias(a), F.col("occ").alias(b), F.struct("component", "component_occ").alias(c))
    return edges.join(side("u", "uo", "cu"), ["process", "u", "uo"]).join(side("v", "vo", "cv"), ["process", "v", "vo"]).where("cu <> cv").select(edges.columns)


def topological_order(edges: DataFrame) -> DataFrame:
    """(process, node, occ, level): the longest path that ends at a node; raises on a cycle."""

    def run(pairs):
        names, succ = kernel.numbered(pairs)
        level = [0] * len(names)
        for v in kernel.topological(succ):
            for w in kernel.bits(succ[v]):
                level[w] = max(level[w], level[v] + 1)
        return [(*names[v], level[v]) for v in range(len(names))]

    return _by_process(edges, run, "process string, node string, occ int, level int")


def transitive_reduction(edges: DataFrame) -> DataFrame:
    """The smallest subgraph with the same closure; raises on a cycle."""

    def run(pairs):
        names, succ = kernel.in_order(*kernel.numbered(pairs))
        left = kernel.reduce(succ)
        return [(*names[v], *names[w]) for v, x in enumerate(left) for w in kernel.bits(x)]

    if "support" not in edges.columns:
        return _by_process(edges, run, _PAIR)
    shipping.ensure(edges.sparkSession)

    def with_support(pdf: pd.DataFrame) -> pd.DataFrame:
        pairs = _pairs(pdf)
        left = set(run(pairs))
        return pdf[[(*x, *y) in left for x, y in pairs]]

    whole = full(edges).select(*KEY, "support")
    return whole.groupBy("process").applyInPandas(with_support, whole.schema)


def reduce_by_definition(edges: DataFrame) -> DataFrame:
    """The edges that no other path replaces: an edge goes if another successor reaches its end."""
    e = full(edges).select(*KEY)
    paths = closure(e)
    through = e.select("process", "u", "uo", F.col("v").alias("m"), F.col("vo").alias("mo")).join(paths.select("process", F.col("u").alias("m"), F.col("uo").alias("mo"), "v", "vo"), ["process", "m", "mo"])
    return e.join(through.select(*KEY), KEY, "left_anti")
