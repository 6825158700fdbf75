"""Noise: error bounds, the threshold that balances them, rate estimation and error injection.

m runs hold both of two activities; a pair is kept when at least T of them have that order; eps is the rate
at which a run reports a wrong order.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _check_eps(eps: float) -> None:
    if not 0 < eps < 0.5:
        raise ValueError("eps must lie between 0 and 1/2")


def _check_t(m: int, t: int) -> None:
    if not 0 < t <= m:
        raise ValueError("the threshold must lie between 1 and the number of runs")


def _tail(m: int, least: int, p: float) -> float:
    """Chance of at least `least` of m independent events of probability p."""
    logs = [math.lgamma(m + 1) - math.lgamma(i + 1) - math.lgamma(m - i + 1) + i * math.log(p) + (m - i) * math.log1p(-p) for i in range(least, m + 1)]
    return math.fsum(math.exp(x) for x in logs)


def p_false_break(m: int, t: int, eps: float, exact: bool = False) -> float:
    """Chance that errors alone reach the threshold against a real dependency: a bound, or the exact tail."""
    _check_eps(eps)
    _check_t(m, t)
    return _tail(m, t, eps) if exact else math.exp(math.lgamma(m + 1) - math.lgamma(t + 1) - math.lgamma(m - t + 1) + t * math.log(eps))


def p_false_edge(m: int, t: int, exact: bool = False) -> float:
    """Chance that two independent activities look ordered because one order stays below the threshold.

    The bound is for one order of runs; exactly, one order occurs at least m - t times.
    """
    _check_t(m, t)
    return _tail(m, m - t, 0.5) if exact else math.exp(math.lgamma(m + 1) - math.lgamma(t + 1) - math.lgamma(m - t + 1) - (m - t) * math.log(2))


def success_prob(m: int, t: int, eps: float, combine: str = "max") -> float:
    """Chance that neither error happens: one minus the larger chance, or minus their sum ("union")."""
    a, b = min(1.0, p_false_break(m, t, eps)), min(1.0, p_false_edge(m, t))
    return 1 - max(a, b) if combine == "max" else max(0.0, 1 - a - b)


def best_threshold(m: float, eps: float) -> float:
    """The threshold at which both bounds are equal; it always exceeds the expected number of errors."""
    _check_eps(eps)
    t = m * math.log(2) / (math.log(2) - math.log(eps))
    if t <= eps * m:
        raise ValueError("no threshold above the expected number of errors")
    return t


def best_threshold_column(m: Column, eps: Column) -> Column:
    """The same as a column; null where eps is out of range."""
    return F.when((eps > 0) & (eps < 0.5), m * math.log(2) / (math.log(2) - F.log(eps)))


def log_choose(m: Column, t: Column) -> Column:
    """Natural log of the binomial coefficient, as a sum over the smaller side."""
    k = F.least(t, m - t)
    return F.when(k == 0, F.lit(0.0)).otherwise(F.aggregate(F.sequence(F.lit(1).cast("long"), k.cast("long")), F.lit(0.0), lambda acc, i: acc + F.log((m - k + i) / i.cast("double"))))


def error_bounds(df: DataFrame, m: str = "m", t: str = "t", eps: str = "eps") -> DataFrame:
    """Adds log_false_break and log_false_edge, the natural logs of both bounds."""
    c = log_choose(F.col(m), F.col(t))
    return df.withColumns({"log_false_break": c + F.col(t) * F.log(F.col(eps)), "log_false_edge": c - (F.col(m) - F.col(t)) * math.log(2)})


def success_column(df: DataFrame, m: str = "m", t: str = "t", eps: str = "eps", combine: str = "max") -> DataFrame:
    """Adds success: one minus the larger bound, or minus their sum ("union"), each bound one at most."""
    if combine not in ("max", "union"):
        raise ValueError(f"combine: {combine!r}")
    b = error_bounds(df, m, t, eps)
    x, y = (F.least(F.lit(1.0), F.exp(c)) for c in ("log_false_break", "log_false_edge"))
    return b.withColumn("success", 1 - F.greatest(x, y) if combine == "max" else F.greatest(F.lit(0.0), 1 - x - y))


def estimate_eps(pairs: DataFrame, most: float = 0.2) -> DataFrame:
    """(process, eps): minority share over pairs whose minority is small enough to be noise."""
    minority = F.least("n_before", "n_after")
    return pairs.where((minority > 0) & (minority <= most * F.col("n_together"))).groupBy("process").agg((F.sum(minority) / F.sum("n_together")).alias("eps"))


def _chance(seed: int, *keys: Column) -> Column:
    """A number in [0, 1) from a hash of the keys, the same however the rows are partitioned."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", *(k.cast("string") for k in keys), F.lit(str(seed)))), 1, 7), 16, 10).cast("double") / F.lit(float(16**7))


def inject(runs: DataFrame, kind: str, eps: float, seed: int = 1, name: str = "noise") -> DataFrame:
    """SEQUENCE with errors: "insert" a foreign activity, "drop" an inner step, or "swap" two neighbours.

    A run is hit with chance eps; where within the run follows from a second hash.
    """
    hit = (_chance(seed, F.col("process"), F.col("case_id")) < eps) & (F.size("steps") >= 4)
    inner = F.size("steps") - (3 if kind == "swap" else 2)
    at = (F.floor(_chance(seed + 1, F.col("process"), F.col("case_id")) * inner) + 2).cast("int")  # from 1, never first or last
    steps = F.col("steps")
    one = lambda i: F.element_at(steps, i)
    if kind == "drop":
        changed = F.filter(steps, lambda s, i: i + 1 != at)
    elif kind == "insert":
        extra = F.struct(F.lit(name).alias("activity"), F.lit(1).cast("int").alias("occ"), at.alias("s"), at.alias("e"))
        changed = F.concat(F.slice(steps, 1, at - 1), F.array(extra), F.slice(steps, at, F.size(steps)))
    elif kind == "swap":
        changed = F.transform(steps, lambda s, i: F.when(i + 1 == at, one(at + 1)).when(i == at, one(at)).otherwise(s))
    else:
        raise ValueError(f"kind: {kind!r}")
    ranked = F.transform(changed, lambda s, i: F.struct(s["activity"].alias("activity"), s["occ"].alias("occ"), (i + 1).cast("int").alias("s"), (i + 1).cast("int").alias("e")))
    return runs.withColumn("steps", F.when(hit, ranked).otherwise(steps))
