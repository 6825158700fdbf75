"""Order relations between activities: pair counts, two-way cancellation, following and dependence."""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowmine.operators.log import variants

KEY = ["process", "u", "uo", "v", "vo"]


def pair_stats(log: DataFrame, labelled: bool = False) -> DataFrame:
    """PAIRS: for every two activities of a run, in how many runs which one ended before the other began.

    The pairs of a run are built one step at a time, so a row never holds more than a run's length of them,
    and counted by a partial aggregate, so at most one row a pair and task is shuffled. Unlabelled repeats of an activity count a run once for each pair of
    occurrences; miners that can't take repeats refuse them before.
    """
    node = lambda s: (s["activity"], s["occ"] if labelled else F.lit(1).cast("int"))

    def pairs_of(x: Column, i: Column) -> Column:
        def pair(y: Column) -> Column:
            (a, ao), (b, bo) = node(x), node(y)
            first = (a < b) | ((a == b) & (ao < bo))
            order = F.when(x["e"] < y["s"], 1).when(y["e"] < x["s"], -1).otherwise(0)
            kind = F.when(first, order).otherwise(-order)
            return F.struct(
                F.when(first, a).otherwise(b).alias("u"), F.when(first, ao).otherwise(bo).alias("uo"), F.when(first, b).otherwise(a).alias("v"), F.when(first, bo).otherwise(ao).alias("vo"), kind.cast("int").alias("kind")
            )

        return F.transform(F.slice("steps", i + 2, F.size("steps")), pair)

    runs = variants(log).select("process", "n_cases", "steps", F.posexplode("steps").alias("i", "x"))
    pairs = runs.select("process", "n_cases", F.explode(pairs_of(F.col("x"), F.col("i"))).alias("p")).select("process", "n_cases", "p.*").where("u <> v or uo <> vo")
    count = lambda k: F.coalesce(F.sum(F.when(F.col("kind") == k, F.col("n_cases"))), F.lit(0)).alias
    return pairs.groupBy(*KEY).agg(count(1)("n_before"), count(-1)("n_after"), count(0)("n_overlap"), F.sum("n_cases").alias("n_together"))


def directed(pairs: DataFrame) -> DataFrame:
    """Both directions of PAIRS: (process, u, uo, v, vo, support, against, n_overlap, n_together)."""
    side = lambda u, uo, v, vo, support, against: F.struct(*(F.col(c).alias(n) for c, n in ((u, "u"), (uo, "uo"), (v, "v"), (vo, "vo"), (support, "support"), (against, "against"))))
    both = F.array(side("u", "uo", "v", "vo", "n_before", "n_after"), side("v", "vo", "u", "uo", "n_after", "n_before"))
    # from one row, so the pairs are made once
    return pairs.select("process", F.explode(both).alias("x"), "n_overlap", "n_together").select("process", "x.*", "n_overlap", "n_together")


def enough(count: Column, threshold: int | Fraction | float) -> Column:
    """Whether a count reaches the threshold; a fraction is a share of the runs that hold both activities."""
    if isinstance(threshold, int):
        return count >= max(1, threshold)
    return (count >= 1) & (count >= F.lit(float(threshold)) * F.col("n_together"))


def surviving(pairs: DataFrame, threshold: int | Fraction | float = 1) -> DataFrame:
    """Edges (process, u, uo, v, vo, support) whose count reaches the threshold, both directions still there."""
    return directed(pairs).where(enough(F.col("support"), threshold)).select(*KEY, "support")


def cancel_two_way(pairs: DataFrame, threshold: int | Fraction | float = 1, overlap: str = "refute") -> DataFrame:
    """EDGES left when pairs seen in both orders go; with overlap="refute" overlapping pairs go as well.

    One pass over PAIRS: both directions of a pair are in one row, so nothing is joined.
    """
    if overlap not in ("refute", "ignore"):
        raise ValueError(f"overlap: {overlap!r}")
    keep = enough(F.col("support"), threshold) & ~enough(F.col("against"), threshold)
    if overlap == "refute":
        keep &= ~enough(F.col("n_overlap"), threshold)
    return directed(pairs).where(keep).select(*KEY, "support")


def two_way(pairs: DataFrame, threshold: int | Fraction | float = 1) -> DataFrame:
    """The pairs that go."""
    return pairs.where(enough(F.col("n_before"), threshold) & enough(F.col("n_after"), threshold)).select(*KEY, "n_before", "n_after")


def follows(pairs: DataFrame, transitive: bool = True) -> DataFrame:
    """(process, u, uo, v, vo): v follows u, directly or through others."""
    direct = directed(pairs).where("support > 0 and against = 0 and n_overlap = 0").select(*KEY)
    if not transitive:
        return direct
    from flowmine.operators.graph import closure

    return closure(direct)


def dependence(pairs: DataFrame) -> DataFrame:
    """(process, u, uo, v, vo, relation) for all pairs of vertices that occur together or follow, (u, uo) < (v, vo).

    relation: "v after u", "u after v", "independent both ways" or "independent".
    """
    f = follows(pairs).withColumn("forth", F.lit(True))
    ordered = F.struct("u", "uo") < F.struct("v", "vo")
    forth = f.where(ordered)
    back = f.where(~ordered & ((F.col("u") != F.col("v")) | (F.col("uo") != F.col("vo")))).select("process", F.col("v").alias("u"), F.col("vo").alias("uo"), F.col("u").alias("v"), F.col("uo").alias("vo"), F.lit(True).alias("back"))
    all_pairs = pairs.select(*KEY).unionByName(forth.select(*KEY)).unionByName(back.select(*KEY)).distinct()
    relation = F.when(F.col("forth") & F.col("back"), "independent both ways").when(F.col("forth"), "v after u").when(F.col("back"), "u after v").otherwise("independent")
    return all_pairs.join(forth, KEY, "left").join(back, KEY, "left").select(*KEY, relation.alias("relation"))
