"""The miners. Each takes runs (SEQUENCE or VARIANT) and gives EDGES per process."""

from __future__ import annotations

from fractions import Fraction

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch
from flowmine.operators import graph, kernel, log, relations
from flowmine.schema import EDGE_COLUMNS

Threshold = int | Fraction | float


def _refuse_repeats(runs: DataFrame) -> None:
    if runs.where(log.repeats()).limit(1).count():
        raise ValueError("a run holds an activity more than once; use cyclic()")


def held(runs: DataFrame) -> DataFrame:
    """VARIANT of runs; made from SEQUENCE it is written to the shared folder, for miners read it twice and the log only once."""
    return runs if "n_cases" in runs.columns else scratch.materialise(log.variants(runs), "variants")


def special_dag(runs: DataFrame, *, check: bool = True, threshold: Threshold = 1, overlap: str = "refute") -> DataFrame:
    """The unique minimal graph of runs that hold every activity exactly once: one pass over the runs."""
    runs = held(runs) if check else log.variants(runs)
    if check and not log.is_complete(runs):
        raise ValueError("not every run holds each activity exactly once; use general_dag()")
    kept = relations.cancel_two_way(relations.pair_stats(runs), threshold, overlap)
    return graph.transitive_reduction(kept)


def dependency_graph(runs: DataFrame, *, threshold: Threshold = 1, overlap: str = "refute", labelled: bool = False, scc: bool = True) -> DataFrame:
    """EDGES with a path exactly where one activity depends on another (before any edge is saved)."""
    kept = relations.cancel_two_way(relations.pair_stats(runs, labelled), threshold, overlap)
    return graph.drop_intra_scc(kept) if scc else kept


def mark_edges(runs: DataFrame, edges: DataFrame, *, induced: str = "membership", labelled: bool = False) -> DataFrame:
    """The edges, with their support, that the transitive reduction of some run's induced subgraph needs.

    With induced="membership" a run induces the edges between its activities, so one row for each set of
    activities is enough; with "order" also the run must have them in order, and one row a variant is
    needed. A part of the sets stands beside the whole graph of its process; it stops once all edges are
    marked.
    """
    if induced not in ("membership", "order"):
        raise ValueError(f"induced: {induced!r}")
    occ = lambda s: s["occ"] if labelled else F.lit(1).cast("int")
    arrays = [F.transform("steps", lambda s: s["activity"]).alias("names"), F.transform("steps", occ).alias("occs")]
    if induced == "membership":
        node = F.array_sort(F.array_distinct(F.transform("steps", lambda s: F.struct(s["activity"].alias("a"), occ(s).alias("o")))))
        keys = runs.select("process", node.alias("x")).distinct().select("process", F.col("x.a").alias("names"), F.col("x.o").alias("occs"))
    else:
        keys = runs.select("process", *arrays, F.transform("steps", lambda s: s["s"]).alias("begins"), F.transform("steps", lambda s: s["e"]).alias("ends")).distinct()

    def run(rows, pairs, support):
        names, succ = kernel.in_order(*kernel.numbered(pairs))
        at = {x: k for k, x in enumerate(names)}
        got = [0] * len(names)
        times = zip(rows["begins"], rows["ends"]) if induced == "order" else ((None, None) for _ in range(len(rows)))
        for acts, occs, (begins, ends) in zip(rows["names"], rows["occs"], times):
            if got == succ:
                break
            here = [(at[a, o], k) for k, (a, o) in enumerate(zip(acts, occs)) if (a, o) in at]
            keep = 0
            for v, _ in here:
                keep |= 1 << v
            own = succ
            if begins is not None:
                own = [0] * len(succ)
                for v, i in here:
                    for w, j in here:
                        if succ[v] >> w & 1 and ends[i] < begins[j]:
                            own[v] |= 1 << w
            for v, x in enumerate(kernel.reduce(own, keep)):
                got[v] |= x
        process = rows["process"].iloc[0]
        found = [(process, *names[v], *names[w], support[names[v], names[w]]) for v, x in enumerate(got) for w in kernel.bits(x)]
        return pd.DataFrame(found, columns=[*EDGE_COLUMNS, "support"])

    return graph.beside_graph(keys, edges, run, "process string, u string, uo int, v string, vo int, support long").distinct()


def general_dag(
    runs: DataFrame, *, threshold: Threshold = 1, overlap: str = "refute", induced: str = "membership", labelled: bool = False, scc: bool = True, mark: bool = True, first_only: bool = False, check: bool = True
) -> DataFrame:
    """A conformal graph of acyclic runs that may leave activities out.

    scc=False, mark=False and first_only=True are the ablations: without the components' edges removed,
    with one global reduction in place of marking, and with later repeats of an activity ignored.
    """
    runs = held(runs)
    if first_only:
        runs = runs.withColumn("steps", F.filter("steps", lambda s: s["occ"] == 1))
    elif check and not labelled:
        _refuse_repeats(runs)
    edges = dependency_graph(runs, threshold=threshold, overlap=overlap, labelled=labelled, scc=scc)
    if not scc:
        return reduce_possibly_cyclic(edges, runs, mark)
    if not mark:
        return graph.transitive_reduction(edges)
    return mark_edges(runs, edges, induced=induced, labelled=labelled)


def reduce_possibly_cyclic(edges: DataFrame, runs: DataFrame, mark: bool) -> DataFrame:
    """Ablation: marks per activity set although components may be left; within a run every edge that another path replaces goes."""
    if not mark:
        return edges.join(graph.reduce_by_definition(edges), EDGE_COLUMNS, "left_semi")
    keys = runs.select("process", F.array_sort(F.array_distinct(log.acts())).alias("nodes")).distinct()

    def run(rows, pairs, support):
        found = set()
        for nodes in rows["nodes"]:
            inside = set(nodes)
            own = [(u, v) for (u, _), (v, _) in pairs if u in inside and v in inside]
            for u, v in own:
                rest, todo, seen = [p for p in own if p != (u, v)], [u], {u}
                while todo:
                    x = todo.pop()
                    for a, b in rest:
                        if a == x and b not in seen:
                            seen.add(b)
                            todo.append(b)
                if v not in seen:
                    found.add((rows["process"].iloc[0], u, 1, v, 1, support[(u, 1), (v, 1)]))
        return pd.DataFrame(sorted(found), columns=[*EDGE_COLUMNS, "support"])

    return graph.beside_graph(keys, edges, run, "process string, u string, uo int, v string, vo int, support long").distinct()


def merge_instances(edges: DataFrame, self_loops: bool = False) -> DataFrame:
    """Labelled edges as edges between activities; support is the sum over their occurrences."""
    out = edges.groupBy("process", "u", "v").agg(F.sum("support").alias("support")) if "support" in edges.columns else edges.select("process", "u", "v").distinct().withColumn("support", F.lit(1).cast("long"))
    out = out if self_loops else out.where("u <> v")
    return out.select("process", "u", F.lit(1).cast("int").alias("uo"), "v", F.lit(1).cast("int").alias("vo"), "support")


def cyclic_labelled(runs: DataFrame, *, threshold: Threshold = 1, overlap: str = "refute", max_repeat: int | None = None) -> DataFrame:
    """The graph over numbered occurrences, before they are merged."""
    runs = held(runs)
    if max_repeat is not None and runs.where(F.exists("steps", lambda s: s["occ"] > max_repeat)).limit(1).count():
        raise ValueError(f"a run holds an activity more than {max_repeat} times")
    return general_dag(runs, threshold=threshold, overlap=overlap, labelled=True)


def cyclic(runs: DataFrame, *, threshold: Threshold = 1, overlap: str = "refute", max_repeat: int | None = None, self_loops: bool = False) -> DataFrame:
    """A graph, possibly with cycles, of runs that may repeat activities."""
    return merge_instances(cyclic_labelled(runs, threshold=threshold, overlap=overlap, max_repeat=max_repeat), self_loops)


def mine(runs: DataFrame, method: str = "auto", **options) -> DataFrame:
    """special, general or cyclic; "auto" takes the cheapest that the runs allow."""
    runs = held(runs)
    if method == "auto":
        method = "special" if log.is_complete(runs) else "cyclic" if runs.where(log.repeats()).limit(1).count() else "general"
    return {"special": special_dag, "general": general_dag, "cyclic": cyclic}[method](runs, **options)
