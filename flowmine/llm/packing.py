"""Packing of tokenised documents into fixed windows: bounded-space online best fit.

Each partition keeps a fixed number of open windows.  A document's whole windows are sequences of their
own; the rest goes to the open window that it leaves fullest.  Where none fits, a new window opens while
there is room for one; else the fullest is topped up with the head of the rest, emitted, and the
remainder placed again.  At the end of a partition the leftover windows are merged, the emptiest into
the gaps of the fullest, and the last one is cut at powers of two, which need no padding.  Nothing is
shuffled, and memory holds the open windows alone.

Null texts are empty ones: just the end id.  Equal rows are packed once each; ids need not be unique.
An empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import shipping
from flowmine.llm import textkernel as tk
from flowmine.llm.wordtokens import word_tokens

_COLUMNS = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Packer:
    """Windows of one partition; `emit` gets (pieces) of each finished sequence."""

    def __init__(self, window: int, open_windows: int):
        self.window, self.most = window, open_windows
        self.open: list[list] = []  # [tokens held, pieces]
        self.done: list[list[tuple]] = []

    def add(self, doc_id: int, ids: bytes) -> None:
        n, at = len(ids) // 4, 0
        while n - at >= self.window:
            self.done.append([(doc_id, at, ids[4 * at : 4 * (at + self.window)], n)])
            at += self.window
        while at < n:
            rest = n - at
            fits = [w for w in self.open if self.window - w[0] >= rest]
            if fits:
                w = max(fits, key=lambda w: w[0])
            elif len(self.open) < self.most:
                w = [0, []]
                self.open.append(w)
            else:
                w = max(self.open, key=lambda w: w[0])
                rest = self.window - w[0]
            w[1].append((doc_id, at, ids[4 * at : 4 * (at + rest)], n))
            w[0] += rest
            at += rest
            if w[0] == self.window:
                self.open.remove(w)
                self.done.append(w[1])

    def finish(self) -> None:
        left = sorted(self.open, key=lambda w: -w[0])
        self.open = []
        while len(left) > 1:
            full, low = left[0], left[-1]
            gap = self.window - full[0]
            doc_id, at, ids, n = low[1].pop()
            take = min(gap, len(ids) // 4)
            full[1].append((doc_id, at, ids[: 4 * take], n))
            full[0] += take
            low[0] -= take
            if 4 * take < len(ids):
                low[1].append((doc_id, at + take, ids[4 * take :], n))
            if not low[1]:
                left.pop()
            if full[0] == self.window:
                self.done.append(left.pop(0)[1])
        for total, pieces in left:
            queue = pieces[::-1]
            while total:
                size = 1 << (total.bit_length() - 1)
                total -= size
                now = []
                while size:
                    doc_id, at, ids, n = queue.pop()
                    take = min(size, len(ids) // 4)
                    now.append((doc_id, at, ids[: 4 * take], n))
                    if 4 * take < len(ids):
                        queue.append((doc_id, at + take, ids[4 * take :], n))
                    size -= take
                self.done.append(now)


def pack(docs: DataFrame, tokenizer_path: str, window: int = 4096, open_windows: int = 32, end_id: int = 2, id_column: str = "doc_id", text_column: str = "text", with_ids: bool = False) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset[, ids binary]."""
    shipping.ensure(docs.sparkSession)
    end = np.asarray([end_id], "<u4").tobytes()

    def run(batches):
        from pyspark import TaskContext

        number = TaskContext.get().partitionId() << 33
        tok, packer = word_tokens(tokenizer_path), Packer(window, open_windows)

        def taken():
            nonlocal number
            cols: list[list] = [[] for _ in range(7 + with_ids)]
            for pieces in packer.done:
                offset = 0
                for doc_id, at, ids, n in pieces:
                    for col, x in zip(cols, (doc_id, at, len(ids) // 4, zlib.crc32(ids), n, number, offset, ids)):
                        col.append(x)
                    offset += len(ids) // 4
                number += 1
            packer.done = []
            return pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols[:7]] + [pa.array(c, pa.binary()) for c in cols[7:]], names=[x.split()[0] for x in _COLUMNS.split(", ")] + ["ids"] * with_ids)

        for batch in batches:
            raw, offs = tk.string_buffers(batch.column(1))
            doc_ids = batch.column(0).to_pylist()
            for i, j in tk.blocks(offs):
                for doc_id, ids in zip(doc_ids[i:j], tok.block(raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i])):
                    packer.add(doc_id, ids.astype("<u4").tobytes() + end)
                if len(packer.done) > 4000:
                    yield taken()
        packer.finish()
        yield taken()

    source = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))
    return source.mapInArrow(run, _COLUMNS + ", ids binary" * with_ids)
