"""Synthetic processes: random graphs, random runs of a graph, and the execution of a model."""

from __future__ import annotations

import hashlib
import random

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine import shipping
from flowmine.operators import graph, kernel
from flowmine.schema import BEGIN, FINISH

_RUNS = "process string, case_id long, steps array<struct<activity:string, occ:int, s:int, e:int>>"


def _draw(*keys) -> F.Column:
    return F.conv(F.substring(F.md5(F.concat_ws(":", *keys)), 1, 7), 16, 10).cast("long")


def random_dag(vertices: DataFrame, density: float | None = None, seed: int = 42, name: str = "name", edges: int | None = None) -> DataFrame:
    """(process, u, v) over a small vertex table with columns (i, name): edges from i to j > i, drawn by a hash of both.

    Either about `density` of the possible edges or exactly `edges`. The graph has a single source, the
    first vertex, and a single sink, the last: with a density, vertices without a predecessor get one from
    the first, and those without a successor one to the last; with a number, the edge of the smallest hash
    into each vertex and out of each vertex come first, and the smallest hashes of all others fill up.
    """
    if (density is None) == (edges is None):
        raise ValueError("give either a density or a number of edges")
    a, b = vertices.select(F.col("i").alias("i"), F.col(name).cast("string").alias("u")), vertices.select(F.col("i").alias("j"), F.col(name).cast("string").alias("v"))
    pairs = a.join(b, F.col("i") < F.col("j")).withColumn("h", _draw("i", "j", F.lit(str(seed))))
    if edges is not None:
        into, out = Window.partitionBy("j").orderBy("h", "i"), Window.partitionBy("i").orderBy("h", "j")
        must = pairs.withColumn("must", (F.row_number().over(into) == 1) | (F.row_number().over(out) == 1))
        place = F.row_number().over(Window.partitionBy(F.lit(0)).orderBy(F.desc("must"), "h", "i", "j"))  # the square of the vertices
        return must.withColumn("place", place).where(F.col("place") <= edges).select(F.lit("synthetic").alias("process"), "u", "v")
    arcs = pairs.where(F.col("h") < F.lit(int(density * 16**7))).select("i", "u", "j", "v")
    ends = vertices.agg(F.min(F.struct("i", F.col(name).cast("string").alias("n"))).alias("first"), F.max(F.struct("i", F.col(name).cast("string").alias("n"))).alias("last"))
    lonely_in = b.join(arcs.select("j").distinct(), "j", "left_anti").join(ends, F.col("j") > F.col("first.i")).select(F.col("first.i").alias("i"), F.col("first.n").alias("u"), "j", "v")
    lonely_out = a.join(arcs.select("i").distinct(), "i", "left_anti").join(ends, F.col("i") < F.col("last.i")).select("i", "u", F.col("last.i").alias("j"), F.col("last.n").alias("v"))
    return arcs.unionByName(lonely_in).unionByName(lonely_out).distinct().select(F.lit("synthetic").alias("process"), "u", "v")


def simulate(edges: DataFrame, m: int, seed: int = 1, add: str = "successors") -> DataFrame:
    """SEQUENCE of m random runs of an acyclic graph.

    A list starts with the source. Each step takes a member out, drops listed members that it must come
    after and so can't run any more, and adds its successors, or with add="descendants" all that it leads
    to; the run ends with the sink. Whatever is listed leads to nothing that has run, so runs keep every
    order of the graph. The choice is a hash of process, case and step, so neither the partitioning nor the
    language changes a run.
    """
    if add not in ("successors", "descendants"):
        raise ValueError(f"add: {add!r}")
    spark = edges.sparkSession
    shipping.ensure(spark)
    models: dict[str, list] = {}
    for r in graph.full(edges).select("process", "u", "v").distinct().collect():  # the graphs to run, which are given
        models.setdefault(r.process, []).append((r.u, r.v))
    cases = spark.range(m).select(F.explode(F.array(*(F.lit(p) for p in sorted(models)))).alias("process"), F.col("id").alias("case_id"))

    def run(batches):
        prepared: dict = {}
        for process, pairs in models.items():
            names, succ = kernel.numbered(pairs)
            targets = {v for _, v in pairs}
            below = kernel.reach(succ)
            prepared[process] = (names, succ if add == "successors" else below, below, [k for k, x in enumerate(names) if x not in targets], {k for k in range(len(names)) if not succ[k]})
        for pdf in batches:
            rows = []
            for process, case in zip(pdf["process"], pdf["case_id"]):
                names, adds, below, sources, sinks = prepared[process]
                ready, order = list(sources), []
                while ready:
                    draw = int(hashlib.md5(f"{process}:{case}:{len(order) + 1}:{seed}".encode()).hexdigest()[:7], 16)
                    k = ready[draw % len(ready)]
                    order.append(k)
                    if k in sinks:
                        break
                    ready = sorted({w for w in ready if w != k and not below[w] >> k & 1} | set(kernel.bits(adds[k])))
                rows.append((process, case, [(names[k], 1, i + 1, i + 1) for i, k in enumerate(order)]))
            yield pd.DataFrame(rows, columns=["process", "case_id", "steps"])

    return cases.mapInPandas(run, _RUNS)


def execute(edges: DataFrame, conditions: dict[tuple[str, str], str], cases: DataFrame, join: str = "any", seed: int = 1) -> DataFrame:
    """SEQUENCE of runs of a model: outputs decide the edges, incoming edges decide whether an activity runs.

    conditions gives SQL predicates over the columns of cases (process, case_id, ...) for edges; others are
    always taken. With join="any" one taken incoming edge is enough, with "all" every edge from an activity
    that ran must be taken. Activities that are ready wait in a queue and are taken at random.
    """
    if join not in ("any", "all"):
        raise ValueError(f"join: {join!r}")
    shipping.ensure(edges.sparkSession)
    arcs = [(r.u, r.v) for r in edges.select("u", "v").distinct().collect()]  # one model
    taken = F.array(*(F.coalesce(F.expr(conditions.get(e, "true")), F.lit(False)) for e in arcs))
    names, succ = kernel.numbered(arcs)
    order = kernel.topological(succ)
    at = {x: k for k, x in enumerate(names)}
    pairs = [(at[u], at[v]) for u, v in arcs]
    incoming = [[e for e, (_, v) in enumerate(pairs) if v == k] for k in range(len(names))]

    def run(batches):
        for pdf in batches:
            rows = []
            for process, case, flags in zip(pdf["process"], pdf["case_id"], pdf["taken"]):
                runs = [False] * len(names)
                for k in order:
                    if not incoming[k]:
                        runs[k] = True
                        continue
                    live = [bool(flags[e]) for e in incoming[k] if runs[pairs[e][0]]]
                    runs[k] = bool(live) and (any(live) if join == "any" else all(live))
                rng = random.Random(f"{seed}:{case}")
                waits = [sum(runs[pairs[e][0]] for e in incoming[k]) for k in range(len(names))]
                ready = [k for k in order if runs[k] and not waits[k]]
                done = []
                while ready:
                    k = ready.pop(rng.randrange(len(ready)))
                    done.append(k)
                    for w in kernel.bits(succ[k]):
                        waits[w] -= 1
                        if runs[w] and not waits[w]:
                            ready.append(w)
                rows.append((process, case, [(names[k], 1, i + 1, i + 1) for i, k in enumerate(done)]))
            yield pd.DataFrame(rows, columns=["process", "case_id", "steps"])

    return cases.select("process", "case_id", taken.alias("taken")).mapInPandas(run, _RUNS)


def vertex_table(spark: SparkSession, n: int) -> DataFrame:
    """(i, name) of n vertices named a0, a1, ..."""
    return spark.range(n).select(F.col("id").alias("i"), F.concat(F.lit("a"), F.col("id")).alias("name"))


__all__ = ["BEGIN", "FINISH", "execute", "random_dag", "simulate", "vertex_table"]
