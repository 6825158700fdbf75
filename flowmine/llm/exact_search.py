"""Exact top-k search with multi-resolution segment statistics.

A vector is described at each resolution by the mean and the deviation of equal segments. For two
vectors, each segment's inner product is at most ``length * mean * mean + deviation * deviation``
(deviation: the norm of what is left without the mean), which is the lower bound of their distance turned
around. Resolutions go from one segment to many; a candidate leaves as soon as its bound is below the
query's k-th score so far, and only what is left is computed exactly.

Components x become floor(scale * x); scores are 64-bit integer inner products. Vectors null, empty or
with null or non-finite components take no part; only vectors of equal length are compared; a query is
never its own candidate; ties go to the smaller id; equal vectors are candidates like others, of which at
most k + 1 can count; queries that share an id are asked once, by the smallest of their vectors; an empty
table gives an empty result; other columns are ignored. Scores beyond 64 bits are outside the operator's
range.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame

from flowmine import shipping
from flowmine.llm import vectorblocks as vb

RESOLUTIONS = (1, 4, 16)


def statistics(x: np.ndarray, segments: int) -> np.ndarray:
    """Features whose inner product bounds that of the vectors from above."""
    dim = x.shape[1]
    edges = np.linspace(0, dim, min(segments, dim) + 1).astype(int)
    length = np.diff(edges)
    mean = np.add.reduceat(x, edges[:-1], axis=1) / length
    square = np.add.reduceat(x * x, edges[:-1], axis=1)
    deviation = np.sqrt(np.maximum(square - length * mean * mean, 0) * (1 + 1e-9) + 1e-6 * (square > 0))
    return np.concatenate([mean * np.sqrt(length), deviation], axis=1)


def exact_top_k(vectors: DataFrame, k: int = 10, every: int = 100, scale: float = 1024.0, id_column: str = "vec_id", vector_column: str = "embedding") -> DataFrame:
    """query_id, rank, vec_id, score (long) for queries whose id is divisible by `every`."""
    shipping.ensure(vectors.sparkSession)
    rows, asked, n, n_queries = vb.usable_vectors(vectors, k, every, id_column, vector_column, zero=True)
    blocks, slices = vb.shape(n_queries, n)

    def whole(batch):
        for pick, m in vb.matrices(batch):
            ids = batch.column("vec_id").to_numpy(zero_copy_only=False)[pick]
            yield {"id": ids, "dim": np.full(len(ids), m.shape[1]), "v": np.floor(m * scale)}

    def compare(queries, candidates):
        got_q, got_c, got_s = [], [], []
        for mine, parts in vb.joined_by_length(queries, candidates):
            ids, x = (np.concatenate([p[c] for p in parts]) for c in ("id", "v"))
            ints = x.astype(np.int64)
            levels = [statistics(x, s) for s in RESOLUTIONS]
            asks = [statistics(mine["v"], s) for s in RESOLUTIONS]
            for r, q in enumerate(mine["id"]):
                own = mine["v"][r].astype(np.int64)
                alive = np.flatnonzero(ids != q)
                if len(alive) > 2 * k:
                    bound = levels[0][alive] @ asks[0][r]
                    # the most promising ones give a first k-th score
                    first = alive[np.argpartition(-bound, k - 1)[:k]]
                    least = int((ints[first] @ own).min())
                    slack = 1 + 1e-9 * abs(least)
                    alive = alive[bound >= least - slack]
                    for features, ask in zip(levels[1:], asks[1:]):
                        bound = features[alive] @ ask[r]
                        alive, bound = alive[bound >= least - slack], bound[bound >= least - slack]
                        if len(alive) > 2 * k:
                            first = alive[np.argpartition(-bound, k - 1)[:k]]
                            least = max(least, int((ints[first] @ own).min()))
                scores = ints[alive] @ own
                top = vb.best(ids[alive], scores, k)
                got_q.append(np.full(len(top), q))
                got_c.append(ids[alive][top])
                got_s.append(scores[top])
        cat = lambda x: np.concatenate(x) if x else np.zeros(0, np.int64)
        return {"query_id": cat(got_q), "vec_id": cat(got_c), "score": cat(got_s)}

    found = vb.meet(vb.to_parts(asked, whole, "block", blocks), vb.to_parts(rows, whole, "slice", slices), blocks, slices, compare, "query_id long, vec_id long, score long")
    return vb.ranked(found, k)
