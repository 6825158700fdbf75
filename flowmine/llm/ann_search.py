"""Approximate nearest neighbours by randomly rotated one-bit codes.

The index is a table that holds of each vector the signs of its residual from the centroid under a few
random rotations (BITS signs or more), packed into bytes, and two correction scalars: the factor that
makes the decoded signs an unbiased estimate of the residual, and the norm of what that estimate misses.
Vectors are encoded once; only packed bits and scalars meet the queries. The estimate of an inner product
is the query's product with the decoded signs; its error is bounded by `sigmas` deviations of a random
direction of the missed norm.

Two passes over the index: the first finds each query's k best estimates, whose exact products give the
k-th score to beat; the second takes every candidate whose estimate plus bound reaches it. The original
vectors of these alone travel, once to each block of queries that has use for them, and are reranked in
double precision, the components added in order, so equal vectors have equal scores.

The centroid is the mean of all vectors; the rotations come from a seed. Every vector is indexed. Vectors
null, empty, zero, or with null or non-finite components take no part; only vectors of equal length are
compared; a query is never its own candidate; ties go to the smaller id; equal vectors are candidates like
others, of which at most k + 1 can count; queries that share an id are asked once, by the smallest of their
vectors; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine import scratch, shipping
from flowmine.llm import vectorblocks as vb

#: signs of a code, at least
BITS = 512


def rotations(dim: int, seed: int, bits: int = BITS) -> np.ndarray:
    """Random rotations side by side: a row for each component, a column for each sign."""
    out = []
    for k in range(-(-bits // dim)):
        q, r = np.linalg.qr(np.random.Generator(np.random.PCG64([seed, dim, k])).standard_normal((dim, dim)))
        out.append(q * np.sign(np.diag(r)))
    return np.concatenate(out, axis=1)


def encode(x: np.ndarray, center: np.ndarray, turn: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(packed signs, factor, missed norm)."""
    rest = x - center
    turned = rest @ turn
    signs = turned > 0
    square, match = (rest * rest).sum(1), np.abs(turned).sum(1)
    factor = np.where(match > 0, square / np.where(match > 0, match, 1), 0)
    missed = np.sqrt((np.square(rest - factor[:, None] * ((2.0 * signs - 1) @ turn.T))).sum(1))
    # what single precision may add
    return np.packbits(signs, axis=1), factor.astype(np.float32), (missed + 1e-5 * np.sqrt(square)).astype(np.float32)


def decode(words: np.ndarray, factor: np.ndarray, center: np.ndarray, turn: np.ndarray) -> np.ndarray:
    """Estimates of the vectors from their codes."""
    signs = np.unpackbits(words, axis=1, count=turn.shape[1]).astype(np.float32) * 2 - 1
    return (signs @ turn.T.astype(np.float32)) * factor[:, None] + center.astype(np.float32)


def product(a: str | Column, b: str | Column) -> Column:
    """Inner product of two arrays of doubles, added in the order of the components."""
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)


def ann_search(vectors: DataFrame, k: int = 20, every: int = 20, seed: int = 7, sigmas: float = 2.5, bits: int = BITS, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score (double) for queries whose id is divisible by `every`.

    sigmas sets the error bounds: more of them mean more reranking and a higher recall.
    """
    rows, asked, left, pairs = candidate_pairs(vectors, k, every, seed, sigmas, bits, id_column, vector_column)
    return vb.ranked(_reranked(rows, left, pairs, k), k)


def _reranked(rows: DataFrame, left: DataFrame, pairs: DataFrame, k: int) -> DataFrame:
    """(query_id, vec_id, score) of the k best pairs of each block and slice, from the original vectors."""

    def wanted(batches):
        for batch in batches:
            for block, piece, part in zip(*(c.to_pylist() for c in batch.columns)):
                own = np.unique(vb.unpacked(part)["row"])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(own), block), pa.int32()), pa.array(np.full(len(own), piece), pa.int32()), pa.array(own)], names=["block", "slice", "row"])

    def parts(batches):
        for batch in batches:
            where = np.stack([batch.column(c).to_numpy(zero_copy_only=False) for c in ("block", "slice")], axis=1)
            for pick, m in vb.matrices(batch):
                groups, at = np.unique(where[pick], axis=0, return_inverse=True)
                for g, (block, piece) in enumerate(groups):
                    mine = at.ravel() == g
                    own = {c: batch.column(c).to_numpy(zero_copy_only=False)[pick[mine]] for c in ("row", "vec_id")}
                    yield pa.RecordBatch.from_arrays([pa.array([block], pa.int32()), pa.array([piece], pa.int32()), pa.array([vb.packed({**own, "v": m[mine]})], pa.binary())], names=["block", "slice", "part"])

    shape = "block int, slice int, part binary"
    vectors = pairs.mapInArrow(wanted, "block int, slice int, row long").join(rows, "row").select("block", "slice", "row", "vec_id", "v").mapInArrow(parts, shape)

    def exact(key, asked, held):
        got: list[tuple] = []
        found = [p for p in asked if "row" in p]
        queries = [p for p in asked if "row" not in p]
        for dim in sorted({p["v"].shape[1] for p in held}):
            x = {c: np.concatenate([p[c] for p in held if p["v"].shape[1] == dim]) for c in ("row", "vec_id", "v")}
            q = [p for p in queries if p["v"].shape[1] == dim]
            ids, v = np.concatenate([p["id"] for p in q]), np.concatenate([p["v"] for p in q])
            by_row, by_id = np.argsort(x["row"]), np.argsort(ids)
            for p in found:
                for lo in range(0, len(p["row"]), 1 << 16):
                    row, one = p["row"][lo : lo + (1 << 16)], p["query"][lo : lo + (1 << 16)]
                    at = np.searchsorted(x["row"], row, sorter=by_row).clip(max=len(by_row) - 1)
                    own = x["row"][by_row[at]] == row  # of this length
                    c, r = by_row[at[own]], by_id[np.searchsorted(ids, one[own], sorter=by_id)]
                    score = np.zeros(len(c))
                    for d in range(dim):  # in order, as `product` adds
                        score += v[r, d] * x["v"][c, d]
                    got.append((one[own], x["vec_id"][c], score))
        if not got:
            return {}
        query, vec, score = (np.concatenate(g) for g in zip(*got))
        order = np.lexsort((vec, -score, query))
        first = np.flatnonzero(np.concatenate([[True], query[order][1:] != query[order][:-1]]))
        place = np.arange(len(order)) - np.repeat(first, np.diff(np.concatenate([first, [len(order)]])))
        order = order[place < k]
        return {"query_id": query[order], "vec_id": vec[order], "score": score[order]}

    return vb.together(left.unionByName(pairs), vectors, exact, "query_id long, vec_id long, score double")


def _scored(pairs: DataFrame, rows: DataFrame, asked: DataFrame) -> DataFrame:
    """(query_id, vec_id, score) of the pairs (query_id, row), from the original vectors."""
    return pairs.join(rows, "row").join(asked.select(F.col("vec_id").alias("query_id"), F.col("v").alias("q")), "query_id").select("query_id", "vec_id", product("q", "v").alias("score"))


def candidate_pairs(vectors: DataFrame, k: int, every: int, seed: int, sigmas: float, bits: int, id_column: str, vector_column: str) -> tuple[DataFrame, DataFrame, DataFrame, DataFrame]:
    """(candidates, queries, the queries in blocks for each slice, pairs to rerank of each block and slice)."""
    shipping.ensure(vectors.sparkSession)
    rows, asked, n, n_queries = vb.usable_vectors(vectors, k, every, id_column, vector_column, zero=False)
    blocks, slices = vb.shape(n_queries, n)

    def sums(batches):
        for batch in batches:
            for pick, m in vb.matrices(batch):
                dim = m.shape[1]
                yield pa.RecordBatch.from_arrays([pa.array([dim] * dim, pa.int32()), pa.array(range(dim), pa.int32()), pa.array(m.sum(0)), pa.array([len(pick)] * dim, pa.int64())], names=["dim", "at", "total", "n"])

    means = rows.mapInArrow(sums, "dim int, at int, total double, n long").groupBy("dim", "at").agg((F.sum("total") / F.sum("n")).alias("mean"))
    centers: dict[int, np.ndarray] = {}
    for dim, at, mean in means.collect():  # one row per component
        centers.setdefault(dim, np.zeros(dim))[at] = mean

    def codes(batch):
        for pick, m in vb.matrices(batch):
            words, factor, missed = encode(m, centers[m.shape[1]], rotations(m.shape[1], seed, bits))
            own = {c: batch.column(c).to_numpy(zero_copy_only=False)[pick] for c in ("row", "vec_id")}
            yield {**own, "dim": np.full(len(pick), m.shape[1]), "words": words, "factor": factor, "missed": missed}

    index = scratch.materialise(vb.to_parts(rows, codes, "slice", slices), "codes")

    def queries(batch):
        for pick, m in vb.matrices(batch):
            ids = batch.column("vec_id").to_numpy(zero_copy_only=False)[pick]
            bar = batch.column("bar").to_numpy(zero_copy_only=False)[pick].astype(np.float64) if "bar" in batch.schema.names else np.zeros(len(ids))
            yield {"id": ids, "v": m, "bar": bar}

    def estimates(mine, part):
        """(estimates, deviations of their errors), queries by candidates."""
        dim = mine["v"].shape[1]
        x = decode(part["words"], part["factor"], centers[dim], rotations(dim, seed, bits))
        size = np.sqrt((mine["v"] ** 2).sum(1)) / np.sqrt(max(dim - 1, 1))
        return mine["v"].astype(np.float32) @ x.T, size.astype(np.float32)[:, None] * part["missed"]

    def joined(parts):
        return {c: np.concatenate([p[c] for p in parts]) for c in parts[0]}

    def in_steps(queries, candidates):
        for mine, parts in vb.joined_by_length(queries, candidates):
            part = joined(parts)
            for lo in range(0, len(part["row"]), vb.PART):
                now = {c: a[lo : lo + vb.PART] for c, a in part.items()}
                for at in range(0, len(mine["id"]), 1024):
                    asks = {c: a[at : at + 1024] for c, a in mine.items()}
                    est, error = estimates(asks, now)
                    est[asks["id"][:, None] == now["vec_id"]] = -np.inf
                    yield asks, now, est, error

    def nearest(queries, candidates):
        """Each query's k best estimates of the slice."""
        held: dict[int, list] = {}
        for asks, now, est, _ in in_steps(queries, candidates):
            few = min(k, est.shape[1])
            top = np.argpartition(-est, few - 1, axis=1)[:, :few]
            for r, q in enumerate(asks["id"].tolist()):
                old = held.get(q)
                e, i = est[r, top[r]], now["row"][top[r]]
                if old is not None:
                    e, i = np.concatenate([old[0], e]), np.concatenate([old[1], i])
                pick = np.argsort(-e, kind="stable")[:k]
                held[q] = [e[pick], i[pick]]
        found = [(q, e[np.isfinite(e)], i[np.isfinite(e)]) for q, (e, i) in held.items()]
        return {"query_id": np.repeat([q for q, _, _ in found], [len(i) for _, _, i in found]).astype(np.int64), "row": np.concatenate([i for _, _, i in found] or [np.zeros(0, np.int64)]), "estimate": np.concatenate([e for _, e, _ in found] or [np.zeros(0)]).astype(np.float64)}

    def reaching(key, queries, candidates):
        """Every pair whose estimate and error bound reach the query's bar."""
        got_q, got_r = [], []
        for asks, now, est, error in in_steps(queries, candidates):
            error *= sigmas
            error += est
            q, c = np.nonzero((error >= asks["bar"][:, None]) & np.isfinite(est))
            got_q.append(asks["id"][q])
            got_r.append(now["row"][c])
        if not sum(map(len, got_q)):
            return {}
        return {"block": [key[0]], "slice": [key[1]], "part": [vb.packed({"row": np.concatenate(got_r), "query": np.concatenate(got_q)})]}

    best = Window.partitionBy("query_id").orderBy(F.desc("estimate"), "row")
    first = vb.meet(vb.to_parts(asked, queries, "block", blocks), index, blocks, slices, nearest, "query_id long, row long, estimate double")
    first = first.withColumn("place", F.row_number().over(best)).where(F.col("place") <= k).select("query_id", "row")
    # with fewer than k candidates all of them count
    bars = _scored(first, rows, asked).groupBy("query_id").agg(F.min("score").alias("bar"), F.count("*").alias("n"))
    told = asked.join(bars, F.col("vec_id") == F.col("query_id"), "left").select("vec_id", "v", F.when(F.col("n") >= k, F.col("bar") - 1e-9 * F.abs("bar")).otherwise(F.lit(float("-inf"))).alias("bar"))
    again = vb.to_slices(scratch.materialise(vb.to_parts(told, queries, "block", blocks), "asked"), slices)
    held = index.withColumn("block", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    pairs = scratch.materialise(vb.together(again, held, reaching, "block int, slice int, part binary"), "pairs")
    return rows, asked, again, pairs
