"""A stated query set against all vectors, in blocks: a nested-loop join whose both sides are bounded.

Queries and candidates are dealt into blocks by a hash of their row. A task gets one block of queries and
the candidate parts of one slice; each query block meets every slice once. Nothing is broadcast, and every
group has a bounded size at any scale.

``usable_vectors`` prepares the rows: of equal vectors only the k + 1 with the smallest ids can be among
the k best of any query (its own row is none of them), so a group of copies, however large, shrinks to
these before anything is compared; Spark cuts it in each partition before the shuffle.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from flowmine import scratch

#: rows of a query block and of a slice; both grow with the table between these bounds, so that small
#: tables fill the cores and large ones copy little
QUERY_BLOCK = (512, 4096)
SLICE = (8192, 65536)
#: rows handed over at once within a slice
PART = 4096


def usable_vectors(vectors: DataFrame, k: int, every: int, id_column: str, vector_column: str, zero: bool) -> tuple[DataFrame, DataFrame, int, int]:
    """(candidates: row, vec_id, v; queries: vec_id, v; and how many of both).

    v are arrays of doubles, without nulls and non-finite components, not empty, and not zero unless `zero`.
    Queries with one id are asked once, by the smallest of their vectors.
    """
    v = F.col("v")
    whole = v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    source = vectors.select(F.col(id_column).cast("long").alias("vec_id"), F.col(vector_column).cast("array<double>").alias("v")).where(F.col("vec_id").isNotNull() & F.coalesce(whole, F.lit(False)))
    if not zero:
        source = source.where(F.exists(v, lambda x: x != 0))
    equal = Window.partitionBy(F.xxhash64("v"), "v").orderBy("vec_id")
    few = source.withColumn("copy", F.row_number().over(equal)).where(F.col("copy") <= k + 1).drop("copy")
    rows = scratch.materialise(few.withColumn("row", F.monotonically_increasing_id()), "vectors")
    asked = scratch.materialise(source.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("v").alias("v")), "queries")
    return rows, asked, rows.count(), asked.count()


def matrices(batch: pa.RecordBatch, column: str = "v") -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(positions, matrix) per length of a batch's vectors."""
    x = batch.column(column)
    length = x.value_lengths().to_numpy(zero_copy_only=False)
    for dim in np.unique(length):
        pick = np.flatnonzero(length == dim)
        yield pick, x.take(pa.array(pick)).flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(pick), int(dim))


def between(n: float, bounds: tuple[int, int]) -> int:
    return int(min(max(n, bounds[0]), bounds[1]))


def shape(n_queries: int, n: int) -> tuple[int, int]:
    """Numbers of query blocks and of slices."""
    return max(1, math.ceil(n_queries / between(n_queries / 4, QUERY_BLOCK))), max(1, math.ceil(n / between(n / 64, SLICE)))


def spread(rows: np.ndarray, groups: int) -> np.ndarray:
    return ((rows.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(33)) % np.uint64(groups)).astype(np.int64)


Part = dict[str, np.ndarray]


def to_parts(df: DataFrame, make: Callable[[pa.RecordBatch], Iterator[Part]], own: str, groups: int) -> DataFrame:
    """(own, part): what make gives for the batches of df, dealt to groups by its first array, a few thousand rows in a part."""

    def run(batches):
        for batch in batches:
            at, parts = [], []
            for x in make(batch):
                names = list(x)
                group = spread(x[names[0]], groups)
                order = np.argsort(group, kind="stable")
                for now in np.split(order, np.flatnonzero(np.diff(group[order])) + 1):
                    for cut in range(0, len(now), PART):
                        pick = now[cut : cut + PART]
                        at.append(int(group[pick[0]]))
                        parts.append(packed({c: a[pick] for c, a in x.items()}))
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int32()), pa.array(parts, pa.binary())], names=[own, "part"])

    return df.mapInArrow(run, f"{own} int, part binary")


def packed(x: Part) -> bytes:
    """Arrays with as many rows each, as bytes."""
    fields = [pa.array([a.tobytes()], pa.binary()) for a in x.values()] + [pa.array([f"{a.dtype.str}:{','.join(map(str, a.shape))}"]) for a in x.values()]
    batch = pa.RecordBatch.from_arrays(fields, names=[*x, *(f"{c} shape" for c in x)])
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema) as out:
        out.write_batch(batch)
    return sink.getvalue().to_pybytes()


def unpacked(data: bytes) -> Part:
    row = pa.ipc.open_stream(data).read_all().to_pylist()[0]
    out = {}
    for c in row:
        if not c.endswith(" shape"):
            kind, dims = row[f"{c} shape"].split(":")
            out[c] = np.frombuffer(row[c], kind).reshape([int(d) for d in dims.split(",")])
    return out


def meet(queries: DataFrame, candidates: DataFrame, blocks: int, slices: int, fn: Callable[[list[Part], list[Part]], dict[str, np.ndarray]], schema: str) -> DataFrame:
    """fn(query parts, candidate parts) of every block (block, part) with every slice (slice, part)."""
    return together(to_slices(queries, slices), candidates.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))), lambda _, q, c: fn(q, c), schema)


def to_slices(queries: DataFrame, slices: int) -> DataFrame:
    """Query blocks, once for every slice."""
    return queries.withColumn("slice", F.explode(F.sequence(F.lit(0), F.lit(slices - 1))))


def together(left: DataFrame, right: DataFrame, fn: Callable[[tuple[int, int], list[Part], list[Part]], dict[str, np.ndarray]], schema: str) -> DataFrame:
    """fn((block, slice), left parts, right parts) where both sides (block, slice, part) have some."""
    kinds = {"long": pa.int64(), "double": pa.float64(), "int": pa.int32(), "binary": pa.binary()}
    fields = [x.split() for x in schema.split(", ")]

    def run(key: tuple, q: pa.Table, c: pa.Table) -> pa.Table:
        found = fn(tuple(x.as_py() for x in key), [unpacked(x.as_py()) for x in q.column("part")], [unpacked(x.as_py()) for x in c.column("part")]) if q.num_rows and c.num_rows else {}
        return pa.table({name: pa.array(found.get(name, []), kinds[kind]) for name, kind in fields})

    return left.groupBy("block", "slice").cogroup(right.groupBy("block", "slice")).applyInArrow(run, schema)


def joined_by_length(queries: list[Part], candidates: list[Part]) -> Iterator[tuple[Part, list[Part]]]:
    """Queries of one length together, with the candidate parts of that length; `v` of queries and `dim` of candidates tell it."""
    for dim in sorted({p["v"].shape[1] for p in queries}):
        own = [p for p in queries if p["v"].shape[1] == dim]
        mine = {c: np.concatenate([p[c] for p in own]) for c in own[0]}
        others = [p for p in candidates if int(p["dim"][0]) == dim]
        if others:
            yield mine, others


def ranked(found: DataFrame, k: int) -> DataFrame:
    """The k best of each query: query_id, rank, vec_id, score."""
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order).cast(T.IntegerType())).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def best(ids: np.ndarray, scores: np.ndarray, k: int) -> np.ndarray:
    """Positions of the k highest, ties to smaller ids, ordered."""
    keep = np.arange(len(ids))
    if len(ids) > 4 * k:
        keep = np.flatnonzero(scores >= np.partition(scores, len(scores) - k)[len(scores) - k])
    return keep[np.lexsort((ids[keep], -scores[keep]))[:k]]
