"""Removal of repeated byte strings by a distributed merge sort of suffixes.

A byte goes if it lies in a string of `window` bytes that also starts in a document with a smaller id.
Sorting every suffix of a large corpus would move it fifty-fold, so the sort takes the suffixes that can
matter, chosen without losing any:

1. Anchors.  In every window the byte gram of GRAM bytes with the smallest hash is an anchor; equal
   windows have equal anchors.  About one position in eighteen is one.  ``chunks.repeat_counts`` tells
   which anchor grams occur in more than one document; only windows around those can repeat.
2. Suffix runs.  Each chunk sorts the suffixes that start at its repeated anchors (with what precedes the
   anchor as the last part of the key), collapses equal ones to the smallest doc_id and cuts the sorted
   run into ranges of the global order.  Runs travel front-coded: the length of the prefix shared with
   the entry before, and the rest.  The order takes a keyed permutation of the gram first, then the
   bytes after it, so ranges of equal width hold about equal numbers without any sampling.  A gram of
   HOT documents or more would fill one range with all its contexts: its suffixes travel twice, once
   ordered by the gram with the bytes that follow, for windows that begin in the nearer half before it,
   and once by the gram with the bytes before, for the others.  Equal windows stay together in both.
3. Merge.  Each range merges its runs in a loser tree whose players carry the prefix length that they
   share with the last winner: different lengths decide a match at once, equal ones compare only what
   lies beyond.  The merge gives the order with the shared prefixes of neighbours.
4. A window is some bytes before a gram, the gram, and some bytes after it.  Neighbours of the merged
   order whose shared prefix is long enough agree on what follows the gram; a second order, of the bytes
   before it read backwards, tells the same of what precedes it.  So two numbers, of intervals in the two
   orders, name a window exactly; it goes where the smallest id in it is smaller than the entry's own.
5. The found windows return to their chunk, where their union is cut out.

Copies within a chunk collapse before the exchange, so a group of copies costs a range one entry per
chunk and anchor.  Matches never cross documents.  Null and empty texts have nothing to remove; texts
shorter than the window stay whole; rows with equal ids never remove each other's bytes; a row without an
id counts as the largest id; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from flowmine.llm import chunks as ck
from flowmine.llm import textkernel as tk

GRAM = 16
#: documents of a gram from which on its suffixes are dealt by their contexts; the most that counts tell
HOT = 255
#: suffixes merged by one task if every anchor is a repeated one
RANGE_ENTRIES = 200_000
_RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


def _sliding(x: np.ndarray, width: int, pick) -> np.ndarray:
    """pick over every width neighbours, by doubling."""
    have = 1
    while have * 2 <= width:
        x = pick(x[:-have], x[have:])
        have *= 2
    return pick(x[: len(x) - (width - have)], x[width - have :]) if have < width else x


def anchors(raw: np.ndarray, offs: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """Ascending positions of the anchors in raw, and their grams' hashes.

    A long document is worked on in parts that overlap by what an anchor depends on, so memory follows the
    part.
    """
    spots, values = [], []
    for i, j in tk.blocks(offs):
        base, n = offs[i], offs[j] - offs[i]
        if n <= 4 * tk.BLOCK_BYTES:
            at, h = _anchors(raw[base : offs[j]], offs[i : j + 1] - base, window)
            spots.append(at + base)
            values.append(h)
            continue
        for lo in range(0, n, tk.BLOCK_BYTES):
            hi = min(n, lo + tk.BLOCK_BYTES)
            a, b = max(0, lo - window), min(n, hi + window)
            at, h = _anchors(raw[base + a : base + b], np.array([0, b - a]), window)
            own = (at + a >= lo) & (at + a < hi)
            spots.append(at[own] + base + a)
            values.append(h[own])
    if not spots:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(spots), np.concatenate(values)


def _anchors(part: np.ndarray, own: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
    """The same for a block; own are the documents' bounds in it."""
    n, span = len(part), window - GRAM + 1
    if n < window:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64)
    with np.errstate(over="ignore"):
        up, down = tk._POWERS.upto(n + 1)
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        np.cumsum(tk._BYTE[part] * up[:n], out=total[1:])
        h = tk.mix((total[GRAM:] - total[:-GRAM]) * down[: n - GRAM + 1]) | np.uint64(1)
        low = _sliding(h, span, np.minimum)  # of the window starting there
        for end in own[1:]:  # windows must not leave their document
            low[max(0, end - window + 1) : min(end, len(low))] = 0
        padded = np.concatenate([np.zeros(span - 1, np.uint64), low, np.zeros(span - 1, np.uint64)])
        at = np.flatnonzero(_sliding(padded, span, np.maximum) == h)
        return at, tk.mix(h[at] ^ tk._SHINGLE[4])  # minima lie low; mixed again, they spread evenly


def document_grams(offs: np.ndarray, at: np.ndarray, h: np.ndarray) -> list[np.ndarray]:
    """Each document's distinct anchor grams."""
    cut = np.searchsorted(at, offs)
    return [np.unique(h[cut[d] : cut[d + 1]]) for d in range(len(offs) - 1)]


def entries(raw: np.ndarray, offs: np.ndarray, at: np.ndarray, h: np.ndarray, window: int, hot: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Key rows of the anchors, and each row's anchor.

    A row holds the key, the bytes after the gram, the bytes before it backwards, the row's form, and how
    many bytes there are on both sides. The key of form 0 is the gram. A hot gram has a row of form 1,
    keyed by the gram and the first bytes after it, and one of form 2, keyed by it and the first bytes before.
    """
    side = window - GRAM
    half = side // 2
    doc = np.searchsorted(offs, at, side="right") - 1
    left, right = np.minimum(side, at - offs[doc]), np.minimum(side, offs[doc + 1] - at - GRAM)
    hot = np.zeros(len(at), bool) if hot is None else hot
    of = [np.flatnonzero(~hot), np.flatnonzero(hot & (right >= side - half)), np.flatnonzero(hot & (left > half))]
    which = np.concatenate(of)
    form = np.repeat(np.arange(3), [len(x) for x in of])
    at, key = at[which], h[which].copy()
    left, right = np.where(form == 1, np.minimum(left[which], half), left[which]), np.where(form == 2, np.minimum(right[which], side - half - 1), right[which])
    padded = np.concatenate([np.zeros(side, np.uint8), raw, np.zeros(side, np.uint8)])
    steps = np.arange(side)
    rows = np.empty((len(at), 11 + 2 * side), np.uint8)
    after, before = rows[:, 8 : 8 + side], rows[:, 8 + side : 8 + 2 * side]
    after[:] = np.where(steps < right[:, None], padded[at[:, None] + side + GRAM + steps], 0)
    before[:] = np.where(steps < left[:, None], padded[at[:, None] + side - 1 - steps], 0)
    up, _ = tk._POWERS.upto(side)
    with np.errstate(over="ignore"):
        for k, context, n in ((1, after, side - half), (2, before, half + 1)):
            own = form == k
            key[own] = tk.mix(tk.mix((tk._BYTE[context[own, :n]] * up[:n]).sum(1, dtype=np.uint64)) * np.uint64(2 * k + 1) ^ key[own])
    rows[:, :8] = key.astype(">u8").view(np.uint8).reshape(-1, 8)
    rows[:, -3], rows[:, -2], rows[:, -1] = form, right, left
    return rows, which


def possible(rows: np.ndarray, window: int) -> np.ndarray:
    """Per row and offset, whether there is a window that begins so many bytes before the gram."""
    side = window - GRAM
    half, o = side // 2, np.arange(side + 1)
    fits = (o <= rows[:, -1:]) & (side - o <= rows[:, -2:-1])
    form = rows[:, -3:-2]
    return fits & ((form == 0) | ((form == 1) == (o <= half)))


def sort_rows(rows: np.ndarray) -> np.ndarray:
    """Order of the rows: by eight bytes at a time, later ones only within ties of the earlier."""
    wide = np.zeros((len(rows), -(-rows.shape[1] // 8) * 8), np.uint8)
    wide[:, : rows.shape[1]] = rows
    words = wide.view(">u8").astype(np.uint64)
    order = np.argsort(words[:, 0], kind="stable")
    tied = np.zeros(len(rows), bool)
    if len(rows) > 1:
        same = words[order[1:], 0] == words[order[:-1], 0]
        tied[1:] |= same
        tied[:-1] |= same
    again = order[tied]
    if len(again):
        order[tied] = again[np.lexsort(words[again][:, ::-1].T)]
    return order


def front_code(rows: np.ndarray) -> tuple[np.ndarray, bytes]:
    """Shared prefix lengths with the row before, and the bytes beyond them."""
    n, w = rows.shape
    shared = np.zeros(n, np.uint8)
    if n > 1:
        differ = rows[1:] != rows[:-1]
        shared[1:] = np.where(differ.any(1), differ.argmax(1), w)
    return shared, rows[np.arange(w) >= shared[:, None]].tobytes()


def front_decode(shared: np.ndarray, rest: np.ndarray, width: int) -> np.ndarray:
    n = len(shared)
    own = np.arange(width) >= shared[:, None]
    rows = np.zeros((n, width), np.uint8)
    rows[own] = rest
    source = np.maximum.accumulate(np.where(own, np.arange(n, dtype=np.int32)[:, None], 0), axis=0)
    return np.take_along_axis(rows, source, axis=0)


def merge_runs(runs: list[list[bytes]], shared: list[list[int]]) -> tuple[list[int], list[int]]:
    """Merges sorted runs of strings of one length. Gives the run of each output and the prefix length that it shares with the output before.

    shared holds each entry's prefix length with the entry before it in its own run.
    """
    k = 1
    while k < len(runs):
        k *= 2
    ends = [len(r) for r in runs] + [0] * (k - len(runs))
    heads = [r[0] if r else b"" for r in runs] + [b""] * (k - len(runs))
    after = [1] * k
    # a player's shared length; -1 once its run is used up, which loses against all
    prefix = [0 if ends[p] else -1 for p in range(k)]
    loser = [-1] * k
    read = int.from_bytes

    def play(a: int, b: int) -> int:
        """The winner; the loser's prefix becomes the one that it shares with the winner."""
        pa_, pb = prefix[a], prefix[b]
        if pa_ != pb:
            return a if pa_ > pb else b
        if pa_ < 0:
            return a
        x, y = heads[a], heads[b]
        u, v = read(x[pa_:], "big"), read(y[pa_:], "big")
        if u == v:
            if a < b:
                prefix[b] = len(x)
                return a
            prefix[a] = len(x)
            return b
        same = len(x) - ((u ^ v).bit_length() + 7) // 8
        if u < v:
            prefix[b] = same
            return a
        prefix[a] = same
        return b

    level = list(range(k))
    node = k
    while len(level) > 1:
        node //= 2
        above = []
        for i in range(0, len(level), 2):
            w = play(level[i], level[i + 1])
            loser[node + i // 2] = level[i + 1] if w == level[i] else level[i]
            above.append(w)
        level = above
    winner = level[0]
    out_run, out_shared = [], []
    for _ in range(sum(ends)):
        out_run.append(winner)
        out_shared.append(prefix[winner])
        p = after[winner]
        if p < ends[winner]:
            heads[winner], prefix[winner], after[winner] = runs[winner][p], shared[winner][p], p + 1
        else:
            prefix[winner] = -1
        node = (k + winner) // 2
        while node:
            other = loser[node]
            pw, po = prefix[winner], prefix[other]
            if po > pw or (po == pw and play(winner, other) == other):
                loser[node], winner = winner, other
            node //= 2
    return out_run, out_shared


def window_hits(rows: np.ndarray, docs: np.ndarray, shared: np.ndarray, window: int) -> np.ndarray:
    """Per distinct entry and offset, the smallest id that holds the window; the largest long where there is no such window.

    rows are distinct and ordered; shared holds each row's prefix length with the row before.
    """
    side = window - GRAM
    out = np.full((len(rows), side + 1), np.iinfo(np.int64).max, np.int64)
    new_key = shared < 8
    new_key[:1] = True
    starts = np.flatnonzero(new_key)
    edges = np.concatenate([starts, [len(rows)]])
    o = np.arange(side + 1)
    i = 0
    while i < len(starts):
        j = max(i + 1, int(np.searchsorted(edges, edges[i] + 20_000, side="right")) - 1)
        lo, hi = int(edges[i]), int(edges[j])
        i = j
        part, n = rows[lo:hi], hi - lo
        # intervals that agree on the key and on side - o bytes after the gram
        after = np.cumsum(shared[lo:hi, None] < 8 + side - o, axis=0) * 1
        # the second order: within a key by the bytes before the gram
        backwards = np.zeros((n, -(-side // 8) * 8), np.uint8)
        backwards[:, :side] = part[:, 8 + side : 8 + 2 * side]
        number = np.cumsum(new_key[lo:hi])
        order = np.lexsort((*backwards.view(">u8").astype(np.uint64).T[::-1], number))
        ordered = backwards[order, :side]
        differ = ordered[1:] != ordered[:-1]
        same = np.where(differ.any(1), differ.argmax(1), side)
        same[number[order[1:]] != number[order[:-1]]] = -1
        before = np.empty((n, side + 1), np.int64)
        before[order] = np.cumsum(np.concatenate([[-1], same])[:, None] < o, axis=0)
        key = (o * (n + 1) + after) * (n + 1) + before
        valid = possible(part, window)
        flat, owner = key[valid], np.broadcast_to(docs[lo:hi, None], key.shape)[valid]
        if not len(flat):
            continue
        order = np.argsort(flat)
        ordered = flat[order]
        first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
        least = np.minimum.reduceat(owner[order], first)
        got = np.empty(len(flat), np.int64)
        got[order] = np.repeat(least, np.diff(np.concatenate([first, [len(flat)]])))
        block = out[lo:hi]
        block[valid] = got
    return out


def suffix_dedup(docs: DataFrame, window: int = 50, id_column: str = "doc_id", text_column: str = "text", as_documents: bool = False) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256) per row of docs.

    With as_documents=True the rows of docs themselves, each with its remaining text; characters that the
    removal cut apart are left out. Their other columns travel with the chunks, so nothing is joined back.
    """
    width = 11 + 2 * (window - GRAM)
    carry = [c for c in docs.columns if c != text_column] if as_documents else None
    table = ck.chunk_table(docs, id_column, text_column, carry)

    counts = ck.repeat_counts(table, lambda raw, offs: document_grams(offs, *anchors(raw, offs, window)), 1 / 18)
    total = table.agg(F.sum("n_bytes")).first()[0] or 0
    ranges = ck.power_of_two(total / 18 / RANGE_ENTRIES)
    names = ["chunk_id", "range", "shared", "rest", "docs", "spots", "owner", "items"]
    kinds = [pa.int64(), pa.int32()] + [pa.binary()] * 6

    def send(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                ck.release()
                ids, raw, offs = ck.opened(row)
                at, h = anchors(raw, offs, window)
                keys, _ = ck.with_counts(document_grams(offs, at, h))
                df = ck.chunk_counts(row["answers0"], len(keys))
                held_by = df[np.searchsorted(keys, h)] if len(h) else np.zeros(0, np.uint8)
                again = held_by > 1
                at, h = at[again], h[again]
                rows, which = entries(raw, offs, at, h, window, held_by[again] >= HOT)
                if not len(rows):
                    continue
                order = sort_rows(rows)
                rows, at = rows[order], at[which[order]]
                doc = ids[np.searchsorted(offs, at, side="right") - 1]
                new = np.concatenate([[True], (rows[1:] != rows[:-1]).any(1)])
                item, first = np.cumsum(new) - 1, np.flatnonzero(new)
                least, distinct = np.minimum.reduceat(doc, first), rows[first]
                out = []
                for b, lo, hi in ck.cut_by_bucket(distinct[:, :8].copy().view(">u8")[:, 0].astype(np.uint64), ranges):
                    shared, rest = front_code(distinct[lo:hi])
                    s, e = np.searchsorted(item, [lo, hi])
                    out.append((row["chunk_id"], b, ck.squeeze(shared), ck.squeeze(rest), ck.squeeze(least[lo:hi]), ck.squeeze(at[s:e].astype(np.int32)), ck.squeeze((doc[s:e] > least[item[s:e]])), ck.squeeze((item[s:e] - lo).astype(np.int32))))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), kinds)], names=names)

    def merge(t: pa.Table) -> pa.Table:
        cols = {c: t.column(c).to_pylist() for c in t.column_names}
        shared = [ck.expand(x) for x in cols["shared"]]
        rows = [front_decode(s, ck.expand(x), width) for s, x in zip(shared, cols["rest"])]
        docs_ = [ck.expand(x, np.int64) for x in cols["docs"]]
        as_bytes = []
        for r in rows:
            flat = r.tobytes()
            as_bytes.append([flat[k : k + width] for k in range(0, len(flat), width)])
        run, lcp = merge_runs(as_bytes, [s.tolist() for s in shared])
        del as_bytes
        run, lcp = np.asarray(run, np.int64), np.asarray(lcp, np.int64)
        base = np.concatenate([[0], np.cumsum([len(r) for r in rows])])
        # the outputs of a run come in its own order
        by_run = np.argsort(run, kind="stable")
        place = np.empty(len(run), np.int64)
        place[by_run] = np.arange(len(run))
        all_rows, all_docs = np.concatenate(rows)[place], np.concatenate(docs_)[place]
        new = lcp < width
        new[0] = True
        number, first = np.cumsum(new) - 1, np.flatnonzero(new)
        hits = window_hits(all_rows[first], np.minimum.reduceat(all_docs, first), lcp[first], window)
        got = hits[number] < all_docs[:, None]
        valid = possible(all_rows, window)
        merged = np.empty((len(run), 2, valid.shape[1]), bool)
        merged[place, 0], merged[place, 1] = got, valid
        found = []
        for k in range(len(rows)):
            mine = merged[base[k] : base[k + 1]]
            item, spot, larger = ck.expand(cols["items"][k], np.int32), ck.expand(cols["spots"][k], np.int32), ck.expand(cols["owner"][k], bool)
            pick = np.where(larger[:, None], mine[item, 1], mine[item, 0])
            p, off = np.nonzero(pick)
            starts = np.unique(spot[p] - off).astype(np.int32)
            # neighbouring windows make one run, told by its first start and the steps to its last
            head = np.concatenate([[True], np.diff(starts) > 1]) if len(starts) else np.zeros(0, bool)
            first = np.flatnonzero(head)
            found.append(ck.squeeze(np.concatenate([starts[first], np.diff(np.concatenate([first, [len(starts)]])) - 1]).astype(np.int32)))
        answer = pa.table({"chunk_id": t.column("chunk_id"), "found": pa.array(found, pa.binary())})
        del hits, got, valid, merged, all_rows, rows
        ck.release()
        return answer

    docs_columns = docs.columns

    def cut_out(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                ids, raw, offs = ck.opened(row)
                change = np.zeros(len(raw) + 1, np.int32)
                runs = [ck.expand(x["found"], np.int32).reshape(2, -1) for x in row["answers0"] or []]
                if runs:
                    starts, steps = np.concatenate(runs, axis=1)
                    np.add.at(change, starts, 1)
                    np.add.at(change, starts + steps + window, -1)
                gone = np.cumsum(change[:-1]) > 0
                if as_documents:
                    keep = ~gone
                    texts = [raw[offs[d] : offs[d + 1]][keep[offs[d] : offs[d + 1]]].tobytes().decode("utf-8", "ignore") for d in range(len(ids))]
                    rest = ck.from_stream(ck.expand(row["carried"]).tobytes())
                    columns = [pa.array(texts, pa.string()) if c == text_column else rest.column(c).combine_chunks() for c in docs_columns]
                    yield pa.RecordBatch.from_arrays(columns, names=docs_columns)
                    continue
                out = []
                for d in range(len(ids)):
                    mine, lost = raw[offs[d] : offs[d + 1]], gone[offs[d] : offs[d + 1]]
                    kept = mine[~lost].tobytes()
                    spans = int(lost[0]) + int((lost[1:] & ~lost[:-1]).sum()) if len(lost) else 0
                    out.append((len(mine), len(mine) - len(kept), spans, hashlib.sha256(kept).hexdigest()))
                yield pa.RecordBatch.from_arrays(
                    [ck.id_array(ids)] + [pa.array(c, t) for c, t in zip(zip(*out), [pa.int64()] * 3 + [pa.string()])],
                    names=[x.split()[0] for x in _RESULT.split(", ")],
                )

    sent = ck.join_counts(table, counts).select("chunk_id", "doc_ids", "offsets", "data", "answers0").mapInArrow(
        send, "chunk_id long, range int, shared binary, rest binary, docs binary, spots binary, owner binary, items binary"
    )
    found = sent.groupBy("range").applyInArrow(merge, "chunk_id long, found binary")
    joined = ck.join_counts(table, found)
    if as_documents:
        shape = T.StructType([T.StructField(f.name, T.StringType() if f.name == text_column else f.dataType) for f in docs.schema.fields])
        return joined.select("doc_ids", "offsets", "data", "answers0", "carried").mapInArrow(cut_out, shape)
    return joined.select("doc_ids", "offsets", "data", "answers0").mapInArrow(cut_out, _RESULT)
