"""Models and ablations that the miners are compared with."""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch
from flowmine.operators import kernel, log, mine
from flowmine.operators.conform import run_problem


def directly_follows(runs: DataFrame, min_support: int = 1) -> DataFrame:
    """(process, u, v, support): v stands right after u."""
    v = log.variants(runs).withColumn("a", log.acts())
    pairs = F.transform(F.slice("a", 2, F.greatest(F.size("a") - 1, F.lit(0))), lambda x, i: F.struct(F.element_at("a", i + 1).alias("u"), x.alias("v")))
    return v.where("size(a) > 1").select("process", "n_cases", F.explode(pairs).alias("p")).groupBy("process", "p.u", "p.v").agg(F.sum("n_cases").alias("support")).where(F.col("support") >= min_support)


def prefix_automaton(runs: DataFrame, k_future: int | None = None) -> DataFrame:
    """(process, source, activity, target, support): transitions between prefixes of runs.

    With k_future, prefixes whose sets of next k activities are equal are one state; a large k_future
    merges prefixes with equal complete futures.
    """
    v = log.variants(runs).select("process", log.acts().alias("a"), "n_cases")
    steps = v.select("process", "n_cases", "a", F.posexplode("a").alias("i", "activity")).select(
        "process", "n_cases", F.slice("a", 1, F.col("i")).alias("source"), "activity", F.slice("a", 1, F.col("i") + 1).alias("target")
    )
    if k_future is None:
        return steps.groupBy("process", "source", "activity", "target").agg(F.sum("n_cases").alias("support"))
    ahead = v.select("process", "a", F.explode(F.sequence(F.lit(0), F.size("a"))).alias("i")).select("process", F.slice("a", 1, F.col("i")).alias("prefix"), F.slice("a", F.col("i") + 1, k_future).alias("future"))
    states = ahead.groupBy("process", "prefix").agg(F.array_sort(F.collect_set("future")).alias("state"))
    at = lambda c: states.select("process", F.col("prefix").alias(c), F.col("state").alias(f"{c}_state"))
    return steps.join(at("source"), ["process", "source"]).join(at("target"), ["process", "target"]).groupBy("process", F.col("source_state").alias("source"), "activity", F.col("target_state").alias("target")).agg(F.sum("n_cases").alias("support"))


def model_size(automaton: DataFrame) -> DataFrame:
    """(process, n_states, n_transitions)."""
    states = automaton.select("process", F.col("source").alias("s")).union(automaton.select("process", "target")).distinct()
    return states.groupBy("process").agg(F.count("*").alias("n_states")).join(automaton.groupBy("process").agg(F.count("*").alias("n_transitions")), "process")


def frequent_sequences(runs: DataFrame, min_support: float = 0.1, max_len: int = 5) -> DataFrame:
    """(process, pattern, freq): sequential patterns that at least min_support of a process's runs hold.

    Patterns grow by one activity a round. A variant carries for each of its frequent patterns where its
    first occurrence ends, so a round is one pass over those and one aggregate, weighted by the variants'
    counts; runs are never multiplied out.
    """
    v = log.variants(runs).select("process", "n_cases", log.acts().alias("acts"))
    least = v.groupBy("process").agg((F.sum("n_cases") * min_support).alias("least"))
    now = scratch.materialise(v.withColumns({"pattern": F.array().cast("array<string>"), "at": F.lit(0)}), "patterns")
    out = None
    for _ in range(max_len):
        rest = F.slice("acts", F.col("at") + 1, F.size("acts"))
        ahead = now.withColumn("rest", rest).select("process", "n_cases", "acts", "pattern", "at", "rest", F.explode(F.array_distinct("rest")).alias("a"))
        grown = ahead.select("process", "n_cases", "acts", F.concat("pattern", F.array("a")).alias("pattern"), (F.col("at") + F.array_position("rest", F.col("a")).cast("int")).alias("at"))
        grown = scratch.materialise(grown, "grown")
        often = grown.groupBy("process", "pattern").agg(F.sum("n_cases").alias("freq")).join(least, "process").where(F.col("freq") >= F.col("least")).select("process", "pattern", "freq")
        often = scratch.materialise(often, "often")
        out = often if out is None else out.unionByName(often)
        now = grown.join(often.select("process", "pattern"), ["process", "pattern"], "left_semi")
        if not often.limit(1).count():
            break
    return out


def exact_minimum(runs: list[str]) -> list[tuple[str, str]]:
    """A smallest conformal graph by enumeration, for at most five activities."""
    nodes = sorted({a for r in runs for a in r})
    if len(nodes) > 5:
        raise ValueError("at most five activities")
    before = {(a, b) for r in runs for i, a in enumerate(r) for b in r[i + 1 :]}
    direct = {(a, b) for a, b in before if (b, a) not in before}
    names, succ = kernel.numbered(direct, nodes)
    comp = kernel.strong_components(succ)
    at = {x: k for k, x in enumerate(names)}
    kept = {(a, b) for a, b in direct if comp[at[a]] != comp[at[b]]}
    wanted = kernel.reach(kernel.numbered(kept, nodes)[1])
    possible = [(names[v], names[w]) for v, r in enumerate(wanted) for w in kernel.bits(r)]
    firsts, lasts = {r[0] for r in runs}, {r[-1] for r in runs}
    for size in range(len(possible) + 1):
        for chosen in itertools.combinations(possible, size):
            if kernel.reach(kernel.numbered(chosen, nodes)[1]) != wanted:
                continue
            named = {x: {b for a, b in chosen if a == x} for x in nodes}
            if all(not run_problem([(a, i, i) for i, a in enumerate(r)], named, set(nodes), firsts, lasts) for r in runs):
                return list(chosen)
    return []


def special_on_partial(runs: DataFrame) -> DataFrame:
    """The miner for complete runs where activities are missing: it may refuse runs of the log."""
    return mine.special_dag(runs, check=False)


def without_components(runs: DataFrame) -> DataFrame:
    return mine.general_dag(runs, scc=False)


def without_marking(runs: DataFrame) -> DataFrame:
    return mine.general_dag(runs, mark=False)


def without_threshold(runs: DataFrame) -> DataFrame:
    return mine.general_dag(runs, threshold=1)


def first_occurrences(runs: DataFrame) -> DataFrame:
    """The acyclic miner on runs with repeats: cycles are lost."""
    return mine.general_dag(runs, first_only=True)
