"""Chunk tables and the count exchange that the n-gram join and the suffix dedup share.

A chunk table holds the documents' texts in rows of a few MB, compressed, each with a stable chunk_id.
``repeat_counts`` tells every chunk, for each of its distinct keys (64-bit hashes of shingles or of
byte grams), in how many documents of the whole corpus the key occurs.  Only 4 bytes a key travel, in
binary columns; the answer is one byte a key, mostly ones.  A key is counted by 32 of its bits and its
bucket; two keys that fall together only raise each other's count, which is safe for every caller: a
count of one is always true.

Work follows the keys at every size. A bucket holds about BUCKET_KEYS of them, so there are more buckets
as the corpus grows; a chunk sends at most 2**FAN_BITS rows all the same. Beyond that many buckets keys go
in two steps (``in_two_steps``): by their first bits to groups of chunks, which merge them and send each distinct key
once to its bucket; answers come back the same way. With K keys in all, a chunk sends at most 4,096 rows,
a group K / (groups * 4,096) = BUCKET_KEYS keys in at most K / (4,096 * BUCKET_KEYS) rows.
"""

from __future__ import annotations

import ctypes
import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch, shipping
from flowmine.llm import textkernel as tk

CHUNK_BYTES = 4 << 20
#: keys counted by one group of the exchange
BUCKET_KEYS = 1_500_000
#: bits of a key that deal a chunk's keys at once
FAN_BITS = 12
#: stands for a missing id inside the operators: larger than any other
NO_ID = (1 << 63) - 1
CHUNK_SCHEMA = "chunk_id long, n_docs long, n_bytes long, doc_ids binary, offsets binary, data binary"


def squeeze(x: np.ndarray | bytes) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(x.tobytes() if isinstance(x, np.ndarray) else x)


def expand(x: bytes, dtype=np.uint8) -> np.ndarray:
    return np.frombuffer(zstandard.ZstdDecompressor().decompress(x), dtype)


def release() -> None:
    """Gives freed memory back to the system, for a worker's peaks add up with its neighbours'."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def to_stream(batches: list[pa.RecordBatch]) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batches[0].schema) as out:
        for b in batches:
            out.write_batch(b)
    return sink.getvalue().to_pybytes()


def from_stream(data: bytes) -> pa.Table:
    return pa.ipc.open_stream(data).read_all().combine_chunks()


def chunk_table(docs: DataFrame, id_column: str = "doc_id", text_column: str = "text", carry: list[str] | None = None) -> DataFrame:
    """Writes the chunk table of docs, bucketed by chunk_id so that joins with answers move only the answers.

    Null texts are empty ones; rows without an id get NO_ID. Columns to carry travel with their rows'
    chunk, as an Arrow stream in column `carried`.
    """

    schema = CHUNK_SCHEMA + ", carried binary" * bool(carry)

    def build(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        base, k = TaskContext.get().partitionId() << 32, 0
        ids: list[np.ndarray] = []
        sizes: list[np.ndarray] = []
        data: list[bytes] = []
        more: list[pa.RecordBatch] = []
        held = 0

        def flush():
            nonlocal k, ids, sizes, data, held, more
            all_ids, lens = np.concatenate(ids), np.concatenate(sizes)
            row = [base + k, len(all_ids), held, squeeze(all_ids), squeeze(np.concatenate([[0], np.cumsum(lens)]).astype(np.int64)), squeeze(b"".join(data))]
            if carry:
                row.append(squeeze(to_stream(more)))
            k, ids, sizes, data, held, more = k + 1, [], [], [], 0, []
            return pa.RecordBatch.from_arrays([pa.array([x], t) for x, t in zip(row, [pa.int64()] * 3 + [pa.binary()] * 4)], names=[x.split()[0] for x in schema.split(", ")])

        for batch in batches:
            raw, offs = tk.string_buffers(batch.column(1))
            own = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            for i, j in tk.blocks(offs, CHUNK_BYTES // 4):
                ids.append(own[i:j].copy())
                sizes.append(np.diff(offs[i : j + 1]))
                data.append(raw[offs[i] : offs[j]].tobytes())
                if carry:
                    more.append(pa.RecordBatch.from_arrays([c.slice(i, j - i) for c in batch.columns[2:]], names=carry))
                held += len(data[-1])
                if held >= CHUNK_BYTES or sum(map(len, ids)) >= 40_000:
                    yield flush()
        if ids:
            yield flush()

    shipping.ensure(docs.sparkSession)
    source = docs.select(F.coalesce(F.col(id_column).cast("long"), F.lit(NO_ID)).alias("doc_id"), F.col(text_column).cast("string").alias("text"), *(F.col(c).alias(f"_{n}") for n, c in enumerate(carry or [])))
    return scratch.materialise(source.mapInArrow(build, schema), "chunks", bucket_by="chunk_id")


def rows_of(batch: pa.RecordBatch) -> Iterator[dict]:
    for i in range(batch.num_rows):
        yield {name: batch.column(c)[i].as_py() for c, name in enumerate(batch.schema.names)}


def opened(row: dict) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc ids, bytes, offsets) of a chunk row."""
    return expand(row["doc_ids"], np.int64), expand(row["data"]), expand(row["offsets"], np.int64)


def id_array(ids) -> pa.Array:
    """Ids as an Arrow column, null where a row has none."""
    ids = np.asarray(ids, np.int64)
    return pa.array(ids, pa.int64(), mask=ids == NO_ID)


def with_counts(keys: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys of a chunk in ascending order, and in how many of its documents each occurs."""
    if not keys:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    flat = np.sort(np.concatenate(keys))
    first = np.flatnonzero(np.concatenate([[True], flat[1:] != flat[:-1]])) if len(flat) else np.zeros(0, np.int64)
    return flat[first], np.diff(np.concatenate([first, [len(flat)]]))


def power_of_two(least: float) -> int:
    """The smallest power of two that reaches least, four or more."""
    return 1 << max(2, math.ceil(math.log2(max(1, least))))


def cut_by_bucket(keys: np.ndarray, buckets: int) -> list[tuple[int, int, int]]:
    """(bucket, begin, end) of the buckets that ascending keys fall into; a bucket is the keys' first bits.

    The work follows the keys, whatever the number of buckets.
    """
    if not len(keys):
        return []
    own = (keys >> np.uint64(65 - buckets.bit_length())).astype(np.int64)
    begins = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
    ends = np.concatenate([begins[1:], [len(keys)]])
    return list(zip(own[begins].tolist(), begins.tolist(), ends.tolist()))


Extract = Callable[[np.ndarray, np.ndarray], list[np.ndarray]]
Keyed = Callable[[dict], tuple[np.ndarray, np.ndarray]]
#: makes the two columns of a bucket's row from ascending keys and their counts
Columns = Callable[[np.ndarray, np.ndarray], tuple[bytes, bytes]]


def sent_keys(chunks: DataFrame, keyed: Keyed, columns: Columns, names: tuple[str, str], buckets: int) -> DataFrame:
    """(chunk_id, bucket, two named columns) of each chunk's ascending keys and counts."""

    def send(batches):
        for batch in batches:
            for row in rows_of(batch):
                release()
                keys, counts = keyed(row)
                yield _bucket_rows(row["chunk_id"], keys, counts, columns, names, buckets)

    return chunks.select("chunk_id", "doc_ids", "offsets", "data").mapInArrow(send, f"chunk_id long, bucket int, {names[0]} binary, {names[1]} binary")


def _bucket_rows(owner: int, keys: np.ndarray, counts: np.ndarray, columns: Columns, names: tuple[str, str], buckets: int) -> pa.RecordBatch:
    used = cut_by_bucket(keys, buckets)
    made = [columns(keys[i:j], counts[i:j]) for _, i, j in used]
    return pa.RecordBatch.from_arrays(
        [pa.array([owner] * len(used), pa.int64()), pa.array([b for b, _, _ in used], pa.int32())] + [pa.array([m[k] for m in made], pa.binary()) for k in (0, 1)], names=["chunk_id", "bucket", *names]
    )


def in_two_steps(chunks: DataFrame, keyed: Keyed, columns: Columns, names: tuple[str, str], settle: Callable[[DataFrame], DataFrame], total_keys: float, bucket_keys: int, fan_bits: int, dtype, most: int) -> tuple[DataFrame, DataFrame]:
    """(answers per chunk: chunk_id, bucket, counts; what settle gave).

    settle gets rows as sent_keys makes them, of groups of chunks in place of chunks, and gives chunk_id,
    bucket and counts, of that dtype, and what else it likes.
    """
    bits, coarse = power_of_two(total_keys / bucket_keys).bit_length() - 1, 1 << fan_bits
    groups = max(1, math.ceil(total_keys / (bucket_keys << fan_bits)))
    plain = lambda keys, counts: (keys.tobytes(), squeeze(np.minimum(counts, most).astype(np.int32)))
    sent = sent_keys(chunks, keyed, plain, ("keys", "own"), coarse)
    grouped = scratch.materialise(sent.withColumn("part", F.pmod(F.xxhash64("chunk_id"), F.lit(groups))), "keys")

    def merged(t: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        keys = np.concatenate([np.frombuffer(x.as_py(), np.uint64) for x in t.column("keys")])
        own = np.concatenate([expand(x.as_py(), np.int32) for x in t.column("own")]).astype(np.int64)
        order = np.argsort(keys, kind="stable")
        keys, own = keys[order], own[order]
        first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
        return keys[first], np.add.reduceat(own, first)

    def forward(key: tuple, t: pa.Table) -> pa.Table:
        keys, sums = merged(t)
        release()
        return pa.Table.from_batches([_bucket_rows(key[0].as_py(), keys, sums, columns, names, 1 << bits)])

    settled = scratch.materialise(settle(grouped.groupBy("part", "bucket").applyInArrow(forward, f"chunk_id long, bucket int, {names[0]} binary, {names[1]} binary")), "settled")
    back = settled.select(F.col("chunk_id").alias("part"), F.shiftright("bucket", bits - fan_bits).alias("bucket"), F.col("bucket").alias("fine"), "counts")

    def answer(t: pa.Table, told: pa.Table) -> pa.Table:
        keys, _ = merged(t)
        order = np.argsort(told.column("fine").to_numpy())
        counts = np.concatenate([expand(told.column("counts")[int(k)].as_py(), dtype) for k in order])
        mine = [squeeze(counts[np.searchsorted(keys, np.frombuffer(x.as_py(), np.uint64))]) for x in t.column("keys")]
        release()
        return pa.table({"chunk_id": t.column("chunk_id"), "bucket": t.column("bucket"), "counts": pa.array(mine, pa.binary())})

    return grouped.groupBy("part", "bucket").cogroup(back.groupBy("part", "bucket")).applyInArrow(answer, "chunk_id long, bucket int, counts binary"), settled


def repeat_counts(chunks: DataFrame, extract: Extract, keys_a_byte: float, bucket_keys: int = BUCKET_KEYS, fan_bits: int = FAN_BITS) -> DataFrame:
    """(chunk_id, bucket, counts).

    extract gives each document's distinct keys from a chunk's bytes and offsets. counts holds, for the
    chunk's distinct keys of that bucket in ascending order, min(255, documents with the key).
    keys_a_byte only sizes the buckets.
    """
    total = (chunks.agg(F.sum("n_bytes")).first()[0] or 0) * keys_a_byte
    buckets = power_of_two(total / bucket_keys)

    def keyed(row):
        _, raw, offs = opened(row)
        return with_counts(extract(raw, offs))

    def columns(keys, counts):
        return keys.astype(np.uint32).tobytes(), squeeze(np.minimum(counts, 255).astype(np.uint8))

    def count(table: pa.Table) -> pa.Table:
        low = [np.frombuffer(x.as_py(), np.uint32) for x in table.column("low")]
        few = np.concatenate([expand(x.as_py()) for x in table.column("few")])
        ends = np.cumsum([len(x) for x in low])
        flat = np.concatenate(low)
        order = np.argsort(flat, kind="stable")
        ordered = flat[order]
        first = np.concatenate([[True], ordered[1:] != ordered[:-1]])
        group = np.cumsum(first) - 1
        sums = np.minimum(np.bincount(group, weights=few[order]), 255).astype(np.uint8)
        out = np.empty(len(flat), np.uint8)
        out[order] = sums[group]
        parts = np.split(out, ends[:-1])
        release()
        return pa.table({"chunk_id": table.column("chunk_id"), "bucket": table.column("bucket"), "counts": pa.array([squeeze(x) for x in parts], pa.binary())})

    def settle(sent):
        return sent.groupBy("bucket").applyInArrow(count, "chunk_id long, bucket int, counts binary")

    if buckets > 1 << fan_bits:
        return in_two_steps(chunks, keyed, columns, ("low", "few"), settle, total, bucket_keys, fan_bits, np.uint8, 255)[0]
    return settle(sent_keys(chunks, keyed, columns, ("low", "few"), buckets))


def join_counts(chunks: DataFrame, counts: DataFrame, *more: DataFrame) -> DataFrame:
    """The chunk table with the answers of each chunk as one array column for each given frame."""
    out = chunks
    for k, answers in enumerate((counts, *more)):
        cols = [c for c in answers.columns if c != "chunk_id"]
        gathered = answers.groupBy("chunk_id").agg(F.collect_list(F.struct(*cols)).alias(f"answers{k}"))
        out = out.join(gathered, "chunk_id", "left")
    return out


def chunk_counts(answers: list[dict] | None, n_keys: int) -> np.ndarray:
    """Counts of a chunk's distinct keys in ascending order."""
    if not answers:
        return np.zeros(n_keys, np.uint8)
    return np.concatenate([expand(x["counts"]) for x in sorted(answers, key=lambda x: x["bucket"])])
