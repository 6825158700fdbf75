"""N-gram Jaccard self-join by a prefix tree over globally ordered shingle sets.

Two documents link when the Jaccard similarity of their sets of distinct word shingles reaches the
threshold.  Steps:

1. ``chunks.repeat_counts`` tells for every shingle whether another document holds it.  A set with a
   partner has at least ``threshold * n`` such shingles, so most documents leave here, exactly.
2. The sets that remain are ordered globally, rarest shingle first.  A set's shingles that no other
   document holds count as misses beforehand; with r repeated ones, two linked sets share one of the
   first ``r - need + 1`` of each (the prefix filter), need being ``ceil(threshold * n)``.
3. Equal sets collapse to the smallest doc_id.  Each remaining set is compared with a few hubs of its
   prefix shingles, the earliest and some by hash, so that a group of near copies hangs together
   whichever of them its copies were made from; the links join sets to classes, and after that every pair of sets from different
   classes that the prefix and the remaining-length bound leave is compared.  Pairs within a class can't
   change the result, so no group is expanded into all its pairs.
4. A comparison runs over a prefix tree: partners of a hub in lexicographic order share their common
   beginnings, whose overlap with the hub is counted once; a branch ends as soon as the overlap so far
   plus what remains is below the need.

Rows are told apart by their place in the chunk table, so rows that share an id but not a text keep their
own sets and links.  Nulls and texts without words give an empty set, linked with nothing.  Repeated rows
and ties link as any equal sets do; the class id is the smallest doc_id; a row without an id links like
others, counts as the largest id, and a class of such rows only has no id.  An empty table gives an empty
result.  Other columns of the input are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowmine import scratch
from flowmine.llm import chunks as ck
from flowmine.llm import textkernel as tk
from flowmine.llm.components import components

SET_SCHEMA = "chunk_id long, at int, doc_id long, n long, s1 long, s2 long, repeated long, ordered binary"
#: sets that every set is compared with before the rest
HUBS = 4
#: tree nodes are compared in steps of so many shingles
STEP = 32


def tree_overlaps(hub: np.ndarray, partners: list[np.ndarray], needs: list[int]) -> list[int]:
    """Overlap of hub with each ordered partner set, or -1 where it can't reach the need.

    Visits the partners depth-first as leaves of the prefix tree they span: `path` holds the overlap
    at every depth of the current branch, so a shared beginning is compared only once.
    """
    out = [-1] * len(partners)
    order = sorted(range(len(partners)), key=lambda k: partners[k].astype(">u8").tobytes())
    path = np.zeros(1, np.int64)
    before = np.zeros(0, np.uint64)
    for k in order:
        mine, need = partners[k], needs[k]
        m = min(len(before), len(mine))
        differ = np.flatnonzero(before[:m] != mine[:m])
        shared = min(int(differ[0]) if len(differ) else m, len(path) - 1)
        grown = [path[: shared + 1]]
        depth, overlap = shared, int(path[shared])
        while depth < len(mine):
            # what is left of the partner, and of the hub beyond the last key seen, bounds the overlap
            left_hub = len(hub) - int(np.searchsorted(hub, mine[depth]))
            if overlap + min(len(mine) - depth, left_hub) < need:
                break
            part = mine[depth : depth + STEP]
            at = np.searchsorted(hub, part)
            hit = hub[np.minimum(at, len(hub) - 1)] == part if len(hub) else np.zeros(len(part), bool)
            sums = overlap + np.cumsum(hit)
            grown.append(sums)
            depth += len(part)
            overlap = int(sums[-1])
        path = np.concatenate(grown)
        before = mine[: len(path) - 1]
        if depth >= len(mine) and overlap >= need:
            out[k] = overlap
    return out


def _sets(table: DataFrame, width: int, num: int, den: int) -> DataFrame:
    """SET_SCHEMA: every row of a chunk table with its set's size and signature; `ordered` holds the repeated shingles in global order, for the first of equal sets of a chunk that may have a partner."""
    counts = ck.repeat_counts(table, lambda raw, offs: [s for _, s in tk.document_sets(raw, offs, width)], 1 / 6)
    names = [x.split()[0] for x in SET_SCHEMA.split(", ")]

    def build(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                ck.release()
                ids, raw, offs = ck.opened(row)
                sets = [s for _, s in tk.document_sets(raw, offs, width)]
                keys, _ = ck.with_counts(sets)
                df = ck.chunk_counts(row["answers0"], len(keys))
                seen: dict = {}
                out = []
                for d in np.argsort(ids, kind="stable"):
                    mine = sets[d]
                    own = df[np.searchsorted(keys, mine)]
                    repeated = own > 1
                    r, n = int(repeated.sum()), len(mine)
                    sig = tk.fingerprint(mine) if n else (0, 0)
                    ordered = None
                    if n and den * r >= num * n and sig not in seen:
                        seen[sig] = True
                        ordered = np.sort((own[repeated].astype(np.uint64) << np.uint64(56)) | (mine[repeated] >> np.uint64(8))).tobytes()
                    out.append((row["chunk_id"], int(d), int(ids[d]), n, *sig, r, ordered))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), [pa.int64(), pa.int32()] + [pa.int64()] * 5 + [pa.binary()])], names=names)

    joined = ck.join_counts(table, counts).select("chunk_id", "doc_ids", "offsets", "data", "answers0")
    return scratch.materialise(joined.mapInArrow(build, SET_SCHEMA), "sets")


def _postings(reps: DataFrame, num: int, den: int) -> DataFrame:
    """(token, node, n, repeated, at): the prefix shingles of each set."""

    def build(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                keys = np.frombuffer(row["ordered"], np.uint64)
                p = row["repeated"] - -(-num * row["n"] // den) + 1
                rows = len(keys[:p])
                yield pa.RecordBatch.from_arrays(
                    [pa.array(keys[:p].astype(np.int64))] + [pa.array(np.full(rows, row[c], np.int64)) for c in ("node", "n", "repeated")] + [pa.array(np.arange(rows, dtype=np.int64))],
                    names=["token", "node", "n", "repeated", "at"],
                )

    return reps.select("node", "n", "repeated", "ordered").mapInArrow(build, "token long, node long, n long, repeated long, at long")


def _bounded(num: int, den: int, a: str, b: str):
    """What two postings of a token must satisfy if it is the first one that their sets share."""
    left = F.least(F.col(f"{a}repeated") - F.col(f"{a}at"), F.col(f"{b}repeated") - F.col(f"{b}at"))
    return (left * (num + den) >= num * (F.col(f"{a}n") + F.col(f"{b}n"))) & (F.least(f"{a}n", f"{b}n") * den >= F.greatest(f"{a}n", f"{b}n") * num)


def _linked(pairs: DataFrame, reps: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) that link; a is the hub."""

    def compare(batches):
        for batch in batches:
            t = pa.Table.from_batches([batch])
            a, b = np.asarray(t.column("a")), np.asarray(t.column("b"))
            na, nb = np.asarray(t.column("na")), np.asarray(t.column("nb"))
            hubs, partners = t.column("ka"), t.column("kb")
            found: list[int] = []
            order = np.argsort(a, kind="stable")
            for group in np.split(order, np.flatnonzero(np.diff(a[order])) + 1) if len(order) else []:
                hub = np.frombuffer(hubs[int(group[0])].as_py(), np.uint64)
                sets = [np.frombuffer(partners[int(k)].as_py(), np.uint64) for k in group]
                needs = [-(-num * int(na[k] + nb[k]) // (num + den)) for k in group]
                found += [int(k) for k, n in zip(group, tree_overlaps(hub, sets, needs)) if n >= 0]
            yield pa.RecordBatch.from_arrays([pa.array(a[found]), pa.array(b[found])], names=["a", "b"])

    side = reps.select("node", "n", "ordered")
    right = side.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("ordered").alias("kb"))
    left = side.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("ordered").alias("ka"))
    return pairs.select("a", "b").join(right, "b").join(left, "a").select("a", "b", "na", "nb", "ka", "kb").mapInArrow(compare, "a long, b long")


def ngram_join(docs: DataFrame, width: int = 5, threshold: tuple[int, int] = (3, 4), id_column: str = "doc_id", text_column: str = "text", as_documents: bool = False) -> DataFrame:
    """(doc_id, n_shingles, component_id) per row of docs, for the Jaccard threshold num / den.

    With as_documents=True the rows of docs themselves, one of each class: the one with the smallest id.
    Rows without words all stay. Texts travel with the chunks, so nothing is joined back.
    """
    num, den = threshold
    table = ck.chunk_table(docs, id_column, text_column, [c for c in docs.columns if c != text_column] if as_documents else None)
    sets = _sets(table, width, num, den)
    held = sets.where("ordered is not null")
    place = ["doc_id", "chunk_id", "at"]
    firsts = held.groupBy("s1", "s2").agg(F.min(F.struct(*place)).alias("x")).select("x.*")
    # numbered in the order of the ids and written once, so the numbers stay: a token's first hub is its earliest document,
    # of which later ones are often copies
    ordered = held.join(firsts, place).repartitionByRange("doc_id").sortWithinPartitions(*place)
    reps = scratch.materialise(ordered.withColumn("node", F.monotonically_increasing_id()), "reps")
    all_postings = _postings(reps, num, den)
    tokens = all_postings.groupBy("token").agg(F.array(F.min("node"), *(F.min_by("node", F.xxhash64("node", F.lit(k))) for k in range(1, HUBS))).alias("hubs"), F.count("*").alias("c")).where("c > 1")
    postings = scratch.materialise(all_postings.join(tokens.select("token", "hubs"), "token"), "postings")

    own = F.array_position("hubs", F.col("node")) > 0
    hub = postings.where(own).select("token", F.col("node").alias("hub"), F.posexplode("hubs").alias("k", "x"), *(F.col(c).alias(f"h_{c}") for c in ("n", "repeated", "at"))).where("hub = x").drop("x")
    stars = postings.select("token", "node", *(F.col(c).alias(f"d_{c}") for c in ("n", "repeated", "at"))).join(hub, "token").where("node <> hub")
    chosen = F.min_by("hub", F.when(F.col("k") == 0, F.col("hub")).otherwise(F.xxhash64("hub", "k")))
    first = stars.where(_bounded(num, den, "d_", "h_")).groupBy("node", "k").agg(chosen.alias("a")).select("a", F.col("node").alias("b")).distinct()
    links = scratch.materialise(_linked(first, reps, num, den), "links")

    classes = scratch.materialise(components(links), "classes")
    of = lambda c: F.coalesce("component", c).alias("class")
    labelled = postings.join(classes.withColumnRenamed("node", "x"), F.col("node") == F.col("x"), "left").select("token", "node", "n", "repeated", "at", of("node"))
    mixed = labelled.groupBy("token").agg(F.min("class").alias("lo"), F.max("class").alias("hi")).where("lo < hi").select("token")
    rest = scratch.materialise(labelled.join(mixed, "token"), "rest")
    x, y = (rest.select("token", *(F.col(c).alias(f"{s}_{c}") for c in ("node", "n", "repeated", "at", "class"))) for s in "xy")
    pairs = x.join(y, "token").where((F.col("x_class") < F.col("y_class")) & _bounded(num, den, "x_", "y_")).select(F.col("x_node").alias("a"), F.col("y_node").alias("b")).distinct()
    more = _linked(pairs, reps, num, den)
    # the second round of components joins classes, not sets
    label = lambda c: classes.select(F.col("node").alias(c), F.col("component").alias(f"class_{c}"))
    between = more.join(label("a"), "a", "left").join(label("b"), "b", "left").select(F.coalesce("class_a", "a").alias("a"), F.coalesce("class_b", "b").alias("b"))
    joined = components(between).select(F.col("node").alias("class"), F.col("component").alias("whole"))

    numbered = reps.select("node", "s1", "s2", *place).join(classes, "node", "left").withColumn("class", of("node")).join(joined, "class", "left").withColumn("whole", F.coalesce("whole", "class"))
    least = numbered.groupBy("whole").agg(F.min(F.struct(*place)).alias("kept"))
    linked = numbered.select("s1", "s2", "whole").join(least, "whole").select("s1", "s2", "kept")
    # sets without any repeated run of shingles keep their own id and need no partner
    found = sets.where("n > 0").join(linked, ["s1", "s2"], "left")
    if as_documents:
        alone = F.col("kept").isNull() | ((F.col("kept.chunk_id") == F.col("chunk_id")) & (F.col("kept.at") == F.col("at")))
        stay = found.where(alone).select("chunk_id", "at").unionByName(sets.where("n = 0").select("chunk_id", "at"))
        return _rows_at(table, stay, docs, text_column)
    id_of = lambda c: F.when(c != ck.NO_ID, c)
    return found.select(id_of(F.col("doc_id")).alias("doc_id"), F.col("n").alias("n_shingles"), id_of(F.coalesce("kept.doc_id", "doc_id")).alias("component_id")).unionByName(
        sets.where("n = 0").select(id_of(F.col("doc_id")).alias("doc_id"), F.col("n").alias("n_shingles"), id_of(F.col("doc_id")).alias("component_id"))
    )


def _rows_at(table: DataFrame, stay: DataFrame, docs: DataFrame, text_column: str) -> DataFrame:
    """The rows of docs at the given places of their chunk table."""
    columns = docs.columns

    def take(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                if row["places"] is None:
                    continue
                at = np.sort(np.array(row["places"], np.int64))
                _, raw, offs = ck.opened(row)
                rest = ck.from_stream(ck.expand(row["carried"]).tobytes()).take(pa.array(at)).combine_chunks()
                texts = pa.array([raw[offs[d] : offs[d + 1]].tobytes() for d in at], pa.binary()).cast(pa.string())
                others = iter(rest.columns)
                yield pa.RecordBatch.from_arrays([texts if c == text_column else next(others).combine_chunks() for c in columns], names=columns)

    places = stay.groupBy("chunk_id").agg(F.collect_list("at").alias("places"))  # as many as a chunk has rows
    shape = T.StructType([T.StructField(f.name, T.StringType() if f.name == text_column else f.dataType) for f in docs.schema.fields])
    return table.join(places, "chunk_id", "left").select("offsets", "doc_ids", "data", "carried", "places").mapInArrow(take, shape)
