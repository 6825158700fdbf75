"""Consistency of runs with a graph, and the conformance of a graph with a log."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch, shipping
from flowmine.operators import graph, kernel, log, relations

KEY = ["process", "u", "uo", "v", "vo"]


def run_problem(steps: list[tuple], succ: dict, nodes: set, first: set, last: set, paths: dict | None = None) -> str:
    """Why a run, as (node, s, e) in order, can't be a run of the graph; "" if it can.

    paths gives each node's descendants in the whole graph, for the strict order test; without it only
    paths within the run count.
    """
    own = [x for x, _, _ in steps]
    if not own:
        return "empty"
    if len(set(own)) < len(own):
        return "repeated activity"
    inside = set(own)
    if not inside <= nodes:
        return "unknown activity"
    if own[0] not in first or own[-1] not in last:
        return "wrong first or last activity"
    arcs = {x: succ.get(x, set()) & inside for x in own}
    joined, todo = {own[0]}, [own[0]]
    back: dict = {x: set() for x in own}
    for x, ws in arcs.items():
        for w in ws:
            back[w].add(x)
    while todo:
        x = todo.pop()
        for w in (arcs[x] | back[x]) - joined:
            joined.add(w)
            todo.append(w)
    if joined != inside:
        return "not connected"
    reached, todo = {own[0]}, [own[0]]
    while todo:
        for w in arcs[todo.pop()] - reached:
            reached.add(w)
            todo.append(w)
    if reached != inside:
        return "unreachable activity"
    time = {x: (s, e) for x, s, e in steps}
    for x in own:
        if paths is None:
            below, todo = set(), [x]
            while todo:
                for w in arcs[todo.pop()] - below:
                    below.add(w)
                    todo.append(w)
        else:
            below = paths.get(x, set()) & inside
        if any(time[w][0] <= time[x][1] for w in below if w != x):
            return "violated dependency"
    return ""


def check_runs(runs: DataFrame, edges: DataFrame, order_scope: str = "induced", first: list[str] | None = None, last: list[str] | None = None, labelled: bool = False, vertices: DataFrame | None = None) -> DataFrame:
    """VARIANT with ok and reason. Initiating and terminating activities are the graph's sources and sinks unless given.

    vertices (process, activity[, occ]) are the graph's vertices beside the ends of its edges: a graph may have
    vertices without any edge. order_scope: "induced" counts paths within the run's activities, "global" all paths of the graph.
    """
    if order_scope not in ("induced", "global"):
        raise ValueError(f"order_scope: {order_scope!r}")
    runs = log.variants(runs)
    flat = runs.select("process", "n_cases", *(F.col("steps").getField(c).alias(c) for c in ("activity", "occ", "s", "e")))

    if vertices is not None:  # as edges to nothing, whose occurrence is 0
        alone = vertices.select("process", F.col("activity").alias("u"), (F.col("occ") if "occ" in vertices.columns else F.lit(1)).cast("int").alias("uo"), F.lit("").alias("v"), F.lit(0).cast("int").alias("vo")).distinct()
        edges = graph.full(edges).select(*KEY).unionByName(alone)

    def run(rows, pairs, support):
        pairs, alone = [p for p in pairs if p[1][1]], [u for u, v in pairs if not v[1]]
        names, succ = kernel.numbered(pairs, alone)
        targets = {v for _, v in pairs}
        sources = {x for x in names if x not in targets} if first is None else {(a, 1) for a in first}
        sinks = {x for k, x in enumerate(names) if not succ[k]} if last is None else {(a, 1) for a in last}
        named = {x: {names[w] for w in kernel.bits(succ[k])} for k, x in enumerate(names)}
        paths = {names[k]: {names[w] for w in kernel.bits(r)} for k, r in enumerate(kernel.reach(succ))} if order_scope == "global" else None
        reasons = [
            run_problem([((a, int(o) if labelled else 1), s, e) for a, o, s, e in zip(*step)], named, set(names), sources, sinks, paths)
            for step in zip(rows["activity"], rows["occ"], rows["s"], rows["e"])
        ]
        return rows.assign(ok=[not x for x in reasons], reason=reasons)[["process", "activity", "occ", "s", "e", "n_cases", "ok", "reason"]]

    checked = graph.beside_graph(flat, edges, run, "process string, activity array<string>, occ array<int>, s array<int>, e array<int>, n_cases long, ok boolean, reason string")
    return checked.select("process", F.arrays_zip("activity", "occ", "s", "e").alias("steps"), "n_cases", "ok", "reason")


def dependencies(runs: DataFrame, how: str = "surviving", labelled: bool = False) -> DataFrame:
    """(process, u, uo, v, vo): v depends on u.

    "definition": v follows u, directly or through others, and not the other way round. "surviving": paths
    of followings after those within a strong component are gone, for which mined graphs are complete.
    """
    return _dependencies(relations.pair_stats(runs, labelled), how)


def _dependencies(pairs: DataFrame, how: str) -> DataFrame:
    if how == "surviving":
        return graph.closure(graph.drop_intra_scc(relations.cancel_two_way(pairs)))
    if how != "definition":
        raise ValueError(f"dependence: {how!r}")
    f = relations.follows(pairs)
    back = f.select("process", F.col("v").alias("u"), F.col("vo").alias("uo"), F.col("u").alias("v"), F.col("uo").alias("vo"))
    return f.join(back, KEY, "left_anti")


def report(runs: DataFrame, edges: DataFrame, dependence: str = "surviving", scope: str = "closure", order_scope: str = "induced", labelled: bool = False, vertices: DataFrame | None = None) -> DataFrame:
    """One row a process: the three flags of conformance and the counts behind them.

    The graph's vertices are the log's activities unless given. scope tells what counts as independent for spurious paths: "closure" (no dependency) or "pairwise"
    (seen in both orders).
    """
    if scope not in ("closure", "pairwise"):
        raise ValueError(f"scope: {scope!r}")
    runs = log.variants(runs)
    if vertices is None:
        vertices = log.vertices(runs, labelled)
    # every reading starts from the pair counts, which are made once
    pairs = scratch.materialise(relations.pair_stats(runs, labelled), "pairs")
    paths, wanted = graph.closure(edges), _dependencies(pairs, dependence)
    lost = wanted.join(paths, KEY, "left_anti").groupBy("process").agg(F.count("*").alias("lost"))
    if scope == "closure":
        wrong = paths.join(_dependencies(pairs, "definition").unionByName(wanted).distinct(), KEY, "left_anti")
    else:
        both = relations.two_way(pairs).select(*KEY)
        wrong = paths.join(both.unionByName(both.select("process", F.col("v").alias("u"), F.col("vo").alias("uo"), F.col("u").alias("v"), F.col("uo").alias("vo"))), KEY, "left_semi")
    spurious = wrong.groupBy("process").agg(F.count("*").alias("spurious"))
    checked = check_runs(runs, edges, order_scope, labelled=labelled, vertices=vertices).groupBy("process").agg(
        F.sum("n_cases").alias("n_cases"), F.coalesce(F.sum(F.when(~F.col("ok"), F.col("n_cases"))), F.lit(0)).alias("inconsistent")
    )
    zero = lambda c: F.coalesce(c, F.lit(0)).alias(c)
    return checked.join(lost, "process", "left").join(spurious, "process", "left").select("process", "n_cases", "inconsistent", zero("lost"), zero("spurious")).withColumns(
        {"complete": F.col("lost") == 0, "irredundant": F.col("spurious") == 0, "executable": F.col("inconsistent") == 0}
    ).withColumn("conformal", F.col("complete") & F.col("irredundant") & F.col("executable"))


def dependency_graph_check(runs: DataFrame, edges: DataFrame, dependence: str = "definition") -> DataFrame:
    """(process, missing, extra, ok): whether each graph has a path exactly where there is a dependency."""
    from flowmine.operators.compare import edge_counts

    counts = edge_counts(graph.closure(edges), dependencies(runs, dependence)).select("process", "missing", "extra")
    every = log.variants(runs).select("process").distinct()
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return every.join(counts, "process", "left").select("process", zero("missing"), zero("extra")).withColumn("ok", (F.col("missing") == 0) & (F.col("extra") == 0))


def is_dependency_graph(runs: DataFrame, edges: DataFrame, dependence: str = "definition") -> bool:
    """Whether that holds for every process."""
    return dependency_graph_check(runs, edges, dependence).where("not ok").limit(1).count() == 0


def merged_report(runs: DataFrame, labelled_edges: DataFrame, merged: DataFrame) -> DataFrame:
    """(process, n_labelled, missing): every labelled edge between different activities is an edge of the merged graph."""
    projected = labelled_edges.where("u <> v").select("process", "u", "v").distinct()
    missing = projected.join(merged.select("process", "u", "v"), ["process", "u", "v"], "left_anti")
    return projected.groupBy("process").agg(F.count("*").alias("n_labelled")).join(missing.groupBy("process").agg(F.count("*").alias("missing")), "process", "left").fillna(0, ["missing"])


def extraneous(edges: DataFrame, runs: DataFrame, max_len: int = 12, limit: int = 1000) -> DataFrame:
    """(process, run, truncated): activity lists that the graph allows and the log lacks; for small graphs.

    Runs over the same activities count once, by one of their orders. At most `limit` lists of a process, of
    at most max_len activities, are told; truncated says on each row that a process has or may have more. A
    process of which none is told for that reason has one row with a null run.
    """
    shipping.ensure(edges.sparkSession)
    seen = log.variants(runs).select("process", F.array_sort(F.array_distinct(log.acts())).alias("nodes")).distinct().groupBy("process").agg(F.collect_list("nodes").alias("seen"))
    whole = graph.full(edges).groupBy("process").agg(F.collect_list(F.struct("u", "v")).alias("edges"))

    def unseen(names, succ, sources, sinks, had):
        """Allowed sets, small ones first; None where some were not looked at."""
        frontier, done = {frozenset([k]) for k in sources}, set()
        while frontier:
            nxt = set()
            for chosen in sorted(frontier, key=sorted):
                done.add(chosen)
                if len(chosen & sinks) == 1 and tuple(sorted(names[k] for k in chosen)) not in had:
                    yield chosen
                grown = {chosen | {w} for k in chosen for w in kernel.bits(succ[k]) if w not in chosen}
                if grown and len(chosen) >= max_len:
                    yield None
                else:
                    nxt |= grown
            frontier = nxt - done

    def run(batches):
        for pdf in batches:
            rows = []
            for process, arcs, known in zip(pdf["process"], pdf["edges"], pdf["seen"]):
                pairs = [(e["u"], e["v"]) for e in arcs]
                names, succ = kernel.numbered(pairs)
                order = kernel.topological(succ)
                targets = {v for _, v in pairs}
                sources = [k for k, x in enumerate(names) if x not in targets]
                sinks = {k for k in range(len(names)) if not succ[k]}
                found, cut = [], False
                for chosen in unseen(names, succ, sources, sinks, {tuple(x) for x in (known if known is not None else [])}):
                    if chosen is None or len(found) == limit:
                        cut = True
                        if len(found) == limit:
                            break
                    else:
                        found.append([names[k] for k in order if k in chosen])
                rows += [(process, x, cut) for x in found or [None] * cut]
            yield pd.DataFrame(rows, columns=["process", "run", "truncated"])

    return whole.join(seen, "process", "left").mapInPandas(run, "process string, run array<string>, truncated boolean")
