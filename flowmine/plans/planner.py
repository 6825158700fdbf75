"""Choices made while a mining plan is built."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch
from flowmine.operators import log, mine


def prepare(instances: DataFrame, *, ties: str = "order", compress: bool | str = "auto", max_case_len: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(VARIANT, quarantined cases). Cases with more than max_case_len steps are set aside and told, not cut."""
    if max_case_len is None:
        return log.variants(log.sequences(instances, ties), compress), instances.sparkSession.createDataFrame([], "process string, case_id long, n long")
    size = instances.groupBy("process", "case_id").agg(F.count("*").alias("n"))
    long = size.where(F.col("n") > max_case_len)
    fit = instances.join(long, ["process", "case_id"], "left_anti")
    return log.variants(log.sequences(fit, ties), compress), long


def choose(runs: DataFrame) -> str:
    """special, general or cyclic, from one aggregate over the variants."""
    v = log.variants(runs)
    row = v.agg(F.coalesce(F.bool_or(log.repeats()), F.lit(False)).alias("r")).first()
    return "cyclic" if row.r else "special" if log.is_complete(v) else "general"


def run(instances: DataFrame, **options) -> DataFrame:
    """Instances to a model; the variants are written once, so the two passes read the log only once."""
    v = scratch.materialise(prepare(instances)[0], "variants")
    return mine.mine(v, choose(v), **options)


def passes(df: DataFrame, path: str) -> int:
    """How often the plan of df reads files below path, with reads that Spark shares counted once."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return sum(1 for line in text.splitlines() if "FileScan" in line and path in line)


def timed(fn: Callable[[], object]) -> tuple[object, float]:
    start = time.perf_counter()
    out = fn()
    return out, time.perf_counter() - start


def scaling(rows: list[tuple[int, int, float]]) -> list[tuple[int, float]]:
    """(n, exponent) of time in the number of runs, from (n, m, seconds) of a grid; 1 is linear."""
    import math

    out = []
    for n in sorted({r[0] for r in rows}):
        own = sorted((m, s) for k, m, s in rows if k == n)
        (m0, s0), (m1, s1) = own[0], own[-1]
        if m1 > m0:
            out.append((n, math.log(s1 / s0) / math.log(m1 / m0)))
    return out


def counters(runs: DataFrame) -> DataFrame:
    """(process, pairs, sets): work behind the stated bounds: pairs enumerated, and runs reduced in marking."""
    v = log.variants(runs)
    return v.groupBy("process").agg(F.sum(F.size("steps") * (F.size("steps") - 1) / 2).cast("long").alias("pairs"), F.count_distinct(F.array_sort(F.array_distinct(log.acts()))).alias("sets"))
