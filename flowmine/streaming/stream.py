"""Mining from a stream: cases are assembled with state, closed after a gap, and merged as variant counts.

A model is a function of the variant summary, and summaries add up, so each micro-batch costs its own
cases and one small mining run. Batches are recorded by number: a replayed one changes nothing.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowmine.operators import log, mine

EVENTS = "process string, case_id long, activity string, ts timestamp, tie long"
#: columns of a buffered record
BUFFER = ["case_id", "lone", "at", "tie", "activity"]
SUMMARY = "process string, acts array<string>, n_cases long"


def read(spark: SparkSession, path: str, schema: str, max_files: int = 1) -> DataFrame:
    """Parquet files as they arrive, a few at a time."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", max_files).parquet(path)


def as_events(events: DataFrame) -> DataFrame:
    """The events table as a stream of log records; times become zoned, which watermarks need."""
    day = F.col("user_id") * 100_000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))
    return events.select(F.lit("events").alias("process"), day.alias("case_id"), F.col("event_type").alias("activity"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_id").alias("tie"))


def rates(events: DataFrame, length: str = "1 day", slide: str | None = None, delay: str = "1 hour") -> DataFrame:
    """(start, activity, n): activities per tumbling or sliding window."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", delay).groupBy(w.alias("w"), "activity").agg(F.count("*").alias("n")).select(F.col("w.start").alias("start"), "activity", "n")


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each record once, within the delay."""
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["tie"])


def session_cases(events: DataFrame, gap: str = "12 hours", delay: str = "1 hour") -> DataFrame:
    """Closed cases (process, case_id, acts) by session windows: a case ends after a gap without records."""
    grouped = events.withWatermark("ts", delay).groupBy("process", "case_id", F.session_window("ts", gap)).agg(F.array_sort(F.collect_list(F.struct("ts", "tie", "activity"))).alias("x"))
    return grouped.select("process", "case_id", F.transform("x", lambda r: r["activity"]).alias("acts"))


def assemble_cases(events: DataFrame, gap_ms: int = 12 * 3600 * 1000, delay: str = "1 hour", buckets: int = 1024) -> DataFrame:
    """The same with explicit state: buffered records, given out when the watermark passes a case's last one by the gap.

    A buffer that spans a gap gives several cases. Records of a case that come after it was closed start a
    new one; `late` marks closed cases whose records arrived out of order within the buffer. A state holds
    the open cases of a bucket, which are closed together: Python is called once a bucket and batch, not
    once a case.
    """

    def update(key, batches, state):
        now = state.getCurrentWatermarkMs()
        parts = [pa.ipc.open_stream(state.get[0]).read_pandas()] if state.exists else []
        n_old = len(parts[0]) if parts else 0
        if not state.hasTimedOut:
            parts += [pdf[BUFFER] for pdf in batches]
        x = pd.concat(parts, ignore_index=True)  # in the order of arrival
        order = np.lexsort((x["tie"], x["at"], x["case_id"], x["lone"]))
        case, lone, at = (x[c].to_numpy()[order] for c in ("case_id", "lone", "at"))
        first = np.r_[True, (case[1:] != case[:-1]) | (lone[1:] != lone[:-1])]
        starts, of = np.flatnonzero(first), np.cumsum(first) - 1
        due = at[np.r_[starts[1:], len(at)] - 1] // 1000 + gap_ms
        # a case with records in this batch stays open, as one that Spark lets time out has none
        closed = (due < now) & ~np.logical_or.reduceat(order >= n_old, starts)
        rest = np.sort(order[~closed[of]])
        if len(rest):
            sink = pa.BufferOutputStream()
            table = pa.Table.from_pandas(x.iloc[rest], preserve_index=False)
            with pa.ipc.new_stream(sink, table.schema) as out:
                out.write_table(table)
            state.update((sink.getvalue().to_pybytes(),))
            # never before the watermark, which Spark refuses
            state.setTimeoutTimestamp(int(max(due[~closed].min(), now + 1)))
        else:
            state.remove()
        done = closed[of]
        if done.any():
            order, case, lone, at, first = order[done], case[done], lone[done], at[done], first[done]
            cut = np.flatnonzero(first | np.r_[True, at[1:] - at[:-1] >= 1000 * gap_ms])
            names = x["activity"].to_numpy()[order].tolist()
            back = np.r_[False, order[1:] < order[:-1]]
            back[cut] = False
            yield pd.DataFrame(
                {
                    "process": key[0],
                    "case_id": pd.arrays.IntegerArray(case[cut].astype("int64"), lone[cut].astype(bool)),
                    "acts": [names[a:b] for a, b in zip(cut, [*cut[1:], len(names)])],
                    "late": np.logical_or.reduceat(back, cut),
                }
            )

    # numbers without nulls stay whole in pandas
    missing = F.lit(-(1 << 63) // 1000)
    columns = [F.coalesce("case_id", F.lit(0)).alias("case_id"), F.col("case_id").isNull().alias("lone"), F.coalesce(F.unix_micros("ts"), missing).alias("at"), F.coalesce("tie", F.lit((1 << 63) - 1)).alias("tie"), "activity"]
    dealt = events.withWatermark("ts", delay).select("process", F.pmod(F.xxhash64("case_id"), F.lit(buckets)).alias("bucket"), "ts", *columns)
    return dealt.groupBy("process", "bucket").applyInPandasWithState(update, "process string, case_id long, acts array<string>, late boolean", "open binary", "append", "EventTimeTimeout")


def summarise(cases: DataFrame) -> DataFrame:
    """SUMMARY of closed cases."""
    return cases.groupBy("process", "acts").agg(F.count("*").alias("n_cases"))


def merge_summaries(*parts: DataFrame) -> DataFrame:
    """The summary of all cases together: counts of equal runs add up, in any order and grouping."""
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out.groupBy("process", "acts").agg(F.sum("n_cases").alias("n_cases"))


def as_variants(summary: DataFrame) -> DataFrame:
    """VARIANT of a summary; occurrences are numbered again."""
    steps = F.transform("acts", lambda a, i: F.struct(a.alias("activity"), F.lit(1).cast("int").alias("occ"), (i + 1).cast("int").alias("s"), (i + 1).cast("int").alias("e")))
    return log.label_instances(summary.select("process", steps.alias("steps"), "n_cases"))


def refresh(summary: DataFrame, method: str = "auto", **options) -> DataFrame:
    """The model of a summary."""
    return mine.mine(as_variants(summary), method, **options)


class SummaryStore:
    """Summaries by batch number below a folder that all executors share."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def write(self, cases: DataFrame, batch: int) -> None:
        """foreachBatch sink; a batch that is written again replaces itself."""
        summarise(cases).write.mode("overwrite").parquet(f"{self.path}/batch={batch}")

    def read(self) -> DataFrame:
        parts = self.spark.read.schema(SUMMARY + ", batch long").option("basePath", self.path).parquet(f"{self.path}/batch=*")
        return merge_summaries(parts.select("process", "acts", "n_cases"))


def run_to_end(cases: DataFrame, store: SummaryStore, checkpoint: str, partitions: int | None = None) -> None:
    """Processes everything that is there and stops; starting again continues after it.

    State is dealt to that many partitions, which a checkpoint keeps; by default two a core and no more than a
    shuffle has, for each of them costs a task and a commit a batch, however little it holds.
    """
    spark, key = cases.sparkSession, "spark.sql.shuffle.partitions"
    usual = spark.conf.get(key)
    spark.conf.set(key, str(partitions or min(int(usual), max(8, 2 * spark.sparkContext.defaultParallelism))))
    try:  # a stream takes a copy of the settings when it starts
        query = cases.writeStream.foreachBatch(store.write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    finally:
        spark.conf.set(key, usual)
    query.awaitTermination()
    if query.exception():
        raise query.exception()
