"""From rows of any table to runs, and from runs to their variants.

Only ``sequences`` moves the whole log, once, by case; everything after ``variants`` is as small as the
number of different runs.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine.schema import BEGIN, FINISH


def _col(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def normalize(
    df: DataFrame,
    case: str | Column,
    activity: str | Column,
    ts: str | Column,
    *,
    process: str | Column | None = None,
    event_type: str | Column | None = None,
    end_ts: str | Column | None = None,
    tie: str | Column | None = None,
    outputs: str | Column | None = None,
    unmatched: str = "point",
) -> DataFrame:
    """Rows as INSTANCE. Without event_type a row is a whole activity from ts to end_ts (or ts).

    With event_type, rows are START or END records, and the k-th START of an activity in a case belongs
    to its k-th END. A record without its partner is an instant ("point"), left out ("drop") or an error
    ("fail"). Rows without an activity or a case are left out.
    """
    if unmatched not in ("point", "drop", "fail"):
        raise ValueError(f"unmatched: {unmatched!r}")
    base = df.select(
        (F.lit("log") if process is None else _col(process)).cast("string").alias("process"),
        _col(case).cast("long").alias("case_id"),
        _col(activity).cast("string").alias("activity"),
        _col(ts).alias("t_start"),
        (_col(ts) if end_ts is None else _col(end_ts)).alias("t_end"),
        (F.lit(0) if tie is None else _col(tie)).cast("long").alias("tie"),
        (F.lit(None) if outputs is None else _col(outputs)).cast("array<double>").alias("outputs"),
        *([] if event_type is None else [F.upper(_col(event_type)).alias("kind")]),
    ).where("case_id is not null and activity is not null").repartition("case_id")  # serves the numbering below and the assembly of cases, with one process or many
    key = ["process", "case_id", "activity"]
    if event_type is None:
        return base.withColumn("occ", F.row_number().over(Window.partitionBy(*key).orderBy("t_start", "tie")))
    numbered = base.withColumn("occ", F.row_number().over(Window.partitionBy(*key, "kind").orderBy("t_start", "tie")))
    start, end = F.col("kind") == "START", F.col("kind") == "END"
    paired = numbered.groupBy(*key, "occ").agg(
        F.min(F.when(start, F.col("t_start"))).alias("a"),
        F.max(F.when(end, F.col("t_start"))).alias("b"),
        F.min("tie").alias("tie"),
        F.max_by("outputs", F.when(end, F.col("tie"))).alias("outputs"),
    )
    whole = F.col("a").isNotNull() & F.col("b").isNotNull()
    if unmatched == "drop":
        paired = paired.where(whole)
    elif unmatched == "fail":
        paired = paired.where(F.coalesce(F.when(whole, F.lit(True)), F.raise_error("a START or END record has no partner").cast("boolean")))
    return paired.select("process", "case_id", "activity", F.coalesce("a", "b").alias("t_start"), F.coalesce("b", "a").alias("t_end"), "tie", "outputs", "occ")


def instantaneous(instances: DataFrame, at: str = "start") -> DataFrame:
    """Activities as instants: their start or their end."""
    point = F.col("t_start" if at == "start" else "t_end")
    return instances.withColumns({"t_start": point, "t_end": point})


def first_only(instances: DataFrame) -> DataFrame:
    """The first occurrence of each activity in a case."""
    return instances.where("occ = 1")


def sequences(instances: DataFrame, ties: str = "order") -> DataFrame:
    """SEQUENCE: one row a case.

    A step's s and e are the ranks of its start and end among the case's times. With ties="order" equal
    times are told apart by `tie`; with "concurrent" they are one time, so the steps overlap. Durations are
    closed: an activity that starts when another ends overlaps it. The log moves once, by case.
    """
    if ties not in ("order", "concurrent"):
        raise ValueError(f"ties: {ties!r}")
    point = lambda t: F.struct(F.col(t).alias("t"), (F.col("tie") if ties == "order" else F.lit(0).cast("long")).alias("k"))
    end = F.when(F.col("t_end") > F.col("t_start"), F.struct(F.col("t_end").alias("t"), F.lit((1 << 63) - 1).cast("long").alias("k"))).otherwise(point("t_start"))
    both = instances.select("process", "case_id", "activity", F.col("occ").cast("int").alias("occ"), point("t_start").alias("p"), end.alias("q"))
    # a row for each time of a case, one for an instant: the ranks come from a sort that can spill
    side = lambda k, t: F.struct(F.lit(k).alias("side"), F.col(t).alias("at"))
    times = both.select("process", "case_id", "activity", "occ", F.explode(F.when(F.col("p") == F.col("q"), F.array(side(2, "p"))).otherwise(F.array(side(0, "p"), side(1, "q")))).alias("x")).select("process", "case_id", "activity", "occ", "x.*")
    ranked = times.withColumn("rank", F.dense_rank().over(Window.partitionBy("process", "case_id").orderBy("at")))
    grouped = ranked.groupBy("process", "case_id").agg(F.collect_list(F.struct("activity", "occ", "rank", "side")).alias("x"))
    instants = F.transform(F.array_sort(F.transform("x", lambda r: F.struct(r["rank"].alias("s"), r["activity"].alias("activity"), r["occ"].alias("occ")))), lambda r: _step(r["activity"], r["occ"], r["s"], r["s"]))
    # starts and ends in the same order, then put together
    of = lambda k: F.array_sort(F.filter("x", lambda r: r["side"] != k))
    pairs = F.zip_with(of(1), of(0), lambda a, b: F.struct(a["rank"].alias("s"), b["rank"].alias("e"), a["activity"].alias("activity"), a["occ"].alias("occ")))
    lasting = F.transform(F.array_sort(pairs), lambda r: _step(r["activity"], r["occ"], r["s"], r["e"]))
    return grouped.select("process", "case_id", F.when(F.forall("x", lambda r: r["side"] == 2), instants).otherwise(lasting).alias("steps"))


def _step(activity: Column, occ: Column, s: Column, e: Column) -> Column:
    return F.struct(activity.alias("activity"), occ.alias("occ"), s.cast("int").alias("s"), e.cast("int").alias("e"))


def from_lists(spark, runs: dict[str, int] | list[str], process: str = "log") -> DataFrame:
    """VARIANT of runs written as strings of one-letter activities, with their counts."""
    counts = runs if isinstance(runs, dict) else {r: runs.count(r) for r in runs}
    rows = []
    for run, n in counts.items():
        seen: dict[str, int] = {}
        steps = []
        for i, a in enumerate(run):
            seen[a] = seen.get(a, 0) + 1
            steps.append((a, seen[a], i + 1, i + 1))
        rows.append((process, steps, n))
    from flowmine.schema import STEPS

    return spark.createDataFrame(rows, f"process string, steps {STEPS}, n_cases long")


def variants(log: DataFrame, compress: bool | str = True) -> DataFrame:
    """VARIANT of a SEQUENCE or VARIANT frame; with compress=False every run stays a row of count one.

    compress="auto" compresses unless an approximate count finds nearly as many different runs as runs.
    """
    if "n_cases" in log.columns:
        return log
    if compress == "auto":
        n, different = log.agg(F.count("*"), F.approx_count_distinct(F.xxhash64("process", "steps"))).first()
        compress = different < 0.8 * n
    if not compress:
        return log.select("process", "steps", F.lit(1).cast("long").alias("n_cases"))
    return log.groupBy("process", "steps").agg(F.count("*").alias("n_cases"))


def acts(steps: str | Column = "steps") -> Column:
    """Activity names of a run in order."""
    return F.transform(_col(steps), lambda s: s["activity"])


def add_terminals(runs: DataFrame, start: str = BEGIN, end: str = FINISH) -> DataFrame:
    """Every run with an artificial first and last activity."""
    last = F.greatest(F.array_max(F.transform("steps", lambda s: s["e"])), F.lit(0)) + 2
    first = F.struct(F.lit(start).alias("activity"), F.lit(1).cast("int").alias("occ"), F.lit(1).cast("int").alias("s"), F.lit(1).cast("int").alias("e"))
    final = F.struct(F.lit(end).alias("activity"), F.lit(1).cast("int").alias("occ"), last.cast("int").alias("s"), last.cast("int").alias("e"))
    moved = F.transform("steps", lambda s: F.struct(s["activity"].alias("activity"), s["occ"].alias("occ"), (s["s"] + 1).cast("int").alias("s"), (s["e"] + 1).cast("int").alias("e")))
    return runs.withColumn("steps", F.concat(F.array(first), moved, F.array(final)))


def label_instances(runs: DataFrame) -> DataFrame:
    """Numbers the occurrences of each activity within its run, from the order of the steps alone.

    The steps are sorted by activity; an occurrence's number is how far it stands behind the activity's
    first. So a run of n activities costs its length times n, not its length squared.
    """
    sorted_ = F.array_sort(F.transform("steps", lambda s, i: F.struct(s["activity"].alias("a"), i.alias("i"))))
    out = runs.withColumn("_x", sorted_).withColumn("_a", F.transform("_x", lambda x: x["a"])).withColumn("_d", F.array_distinct("_a"))
    out = out.withColumn("_first", F.map_from_arrays("_d", F.transform("_d", lambda d: F.array_position("_a", d))))
    out = out.withColumn("_n", F.array_sort(F.transform("_x", lambda x, k: F.struct(x["i"].alias("i"), (k + 2 - F.element_at("_first", x["a"])).cast("int").alias("occ")))))
    numbered = F.zip_with("steps", "_n", lambda s, n: F.struct(s["activity"].alias("activity"), n["occ"].alias("occ"), s["s"].alias("s"), s["e"].alias("e")))
    return out.withColumn("steps", numbered).drop("_x", "_a", "_d", "_first", "_n")


def repeats(steps: str = "steps") -> Column:
    """Whether a run holds an activity more than once."""
    return F.size(F.array_distinct(acts(steps))) < F.size(steps)


def is_complete(runs: DataFrame) -> bool:
    """Whether every run of a process holds each of its activities exactly once."""
    per = runs.select("process", F.array_sort(acts()).alias("a")).groupBy("process").agg(F.count_distinct("a").alias("n"), F.bool_or(F.size(F.array_distinct("a")) < F.size("a")).alias("r"))
    return per.where("n > 1 or r").limit(1).count() == 0


def vertices(runs: DataFrame, labelled: bool = False) -> DataFrame:
    """(process, activity[, occ]) of all runs: the vertices of every graph mined from them, with edges or without."""
    each = runs.select("process", F.explode("steps").alias("s"))
    return each.select("process", "s.activity", *(["s.occ"] if labelled else [])).distinct()


def profile(log: DataFrame) -> DataFrame:
    """Per process: runs, variants, activity sets, vertices, events, longest run and most repeats."""
    v = variants(log).withColumn("set", F.array_sort(F.array_distinct(acts())))
    names = v.select("process", F.explode("set").alias("activity")).groupBy("process").agg(F.count_distinct("activity").alias("n_vertices"))
    return v.groupBy("process").agg(
        F.sum("n_cases").alias("n_cases"),
        F.count("*").alias("n_variants"),
        F.count_distinct("set").alias("n_sets"),
        F.sum(F.size("steps") * F.col("n_cases")).alias("n_events"),
        F.max(F.size("steps")).cast("long").alias("longest"),
        F.max(F.array_max(F.transform("steps", lambda s: s["occ"]))).cast("long").alias("max_repeat"),
    ).join(names, "process", "left")
