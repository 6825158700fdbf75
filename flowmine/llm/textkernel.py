"""Vectorised text kernels on Arrow string buffers: word bounds, word and shingle hashes.

Everything here works on one block of whole documents at a time (numpy only, no Spark).  Hashes are
64-bit: a polynomial over keyed byte values modulo 2**64, finalised with a bit mixer.  Two different
texts collide with a chance of about 2**-64 a pair.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

_RNG = np.random.Generator(np.random.PCG64(20240607))
_BYTE = _RNG.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: the same key for A-Z and a-z
_FOLDED = _BYTE.copy()
_FOLDED[65:91] = _BYTE[97:123]
_STEP = np.uint64(0x9E3779B97F4A7C15)
_STEP_BACK = np.uint64(pow(0x9E3779B97F4A7C15, -1, 2**64))
_SHINGLE = _RNG.integers(1, 2**63, 6, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: white space of the word pattern [^\x20\x09-\x0D]+
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[32, 9, 10, 11, 12, 13]] = True
#: documents are worked on in blocks of about so many bytes, which stay in the processor's cache
BLOCK_BYTES = 1 << 19


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(33))
    x = x * np.uint64(0xFF51AFD7ED558CCD)
    x ^= x >> np.uint64(33)
    x *= np.uint64(0xC4CEB9FE1A85EC53)
    x ^= x >> np.uint64(33)
    return x


class _Powers:
    """Powers of the step and of its inverse, grown on demand."""

    def __init__(self):
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def upto(self, n: int):
        if len(self.up) < n:
            size = max(n, 1 << 16)
            with np.errstate(over="ignore"):
                self.up = np.cumprod(np.concatenate([[np.uint64(1)], np.full(size - 1, _STEP)]), dtype=np.uint64)
                self.down = np.cumprod(np.concatenate([[np.uint64(1)], np.full(size - 1, _STEP_BACK)]), dtype=np.uint64)
        return self.up[:n], self.down[:n]


_POWERS = _Powers()


def string_buffers(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, n+1 offsets) of an Arrow string column; nulls count as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = column.chunk(0) if column.num_chunks else pa.array([], pa.large_string())
    if column.null_count:
        column = column.fill_null("" if not pa.types.is_binary(column.type) and not pa.types.is_large_binary(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    _, offsets, data = column.buffers()
    if len(column) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    offs = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    raw = np.frombuffer(data, np.uint8)[offs[0] : offs[-1]] if data is not None else np.zeros(0, np.uint8)
    return raw, offs - offs[0]


def blocks(offs: np.ndarray, size: int = BLOCK_BYTES):
    """Ranges of whole documents of about size bytes."""
    i, n = 0, len(offs) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offs, offs[i] + size, side="right")) - 1)
        yield i, min(j, n)
        i = min(j, n)


def words(raw: np.ndarray, offs: np.ndarray, fold: bool = True, space: np.ndarray = _SPACE):
    """Word hashes of a block of documents, with word bounds and each document's range of words.

    offs are the documents' bounds in raw, starting at 0. A single long document is worked on in parts cut
    at white space, so memory follows the part.
    """
    n = len(raw)
    if len(offs) == 2 and n > 4 * BLOCK_BYTES:
        cuts = [0]
        while n - cuts[-1] > 2 * BLOCK_BYTES:
            ahead = np.flatnonzero(space[raw[cuts[-1] + BLOCK_BYTES : cuts[-1] + 2 * BLOCK_BYTES]])
            if not len(ahead):
                break
            cuts.append(cuts[-1] + BLOCK_BYTES + int(ahead[0]))
        if len(cuts) > 1:
            parts = [words(raw[a:b], np.array([0, b - a]), fold, space) for a, b in zip(cuts, [*cuts[1:], n])]
            hashes, begins, ends = (np.concatenate([p[k] + (a if k else np.uint64(0)) for p, a in zip(parts, cuts)]) for k in range(3))
            return hashes, begins, ends, np.array([0, len(hashes)])
    edge = np.zeros(n + 1, dtype=bool)
    edge[offs] = True
    word = ~space[raw]
    first = word.copy()
    first[1:] &= ~word[:-1] | edge[1:n]
    last = word.copy()
    last[:-1] &= ~word[1:] | edge[1:n]
    begins, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = _POWERS.upto(n + 1)
    total = np.empty(n + 1, dtype=np.uint64)
    total[0] = 0
    np.cumsum((_FOLDED if fold else _BYTE)[raw] * up[:n], out=total[1:])
    hashes = mix((total[ends] - total[begins]) * down[begins])
    return hashes, begins, ends, np.searchsorted(begins, offs)


def shingles(hashes: np.ndarray, bounds: np.ndarray, width: int = 5):
    """Shingle hashes (with repeats) of a block and each document's range of them.

    A document with fewer than width words, but at least one, has its whole sequence as one shingle.
    """
    count = np.diff(bounds)
    m = len(hashes)
    if m >= width:
        mixed = hashes[: m - width + 1] * _SHINGLE[0]
        for j in range(1, width):
            mixed = mixed + hashes[j : m - width + 1 + j] * _SHINGLE[j % 6]
        mixed = mix(mixed)
    else:
        mixed = np.zeros(0, np.uint64)
    of_doc = np.where(count >= width, count - width + 1, np.minimum(count, 1))
    out_bounds = np.concatenate([[0], np.cumsum(of_doc)])
    out = np.empty(out_bounds[-1], np.uint64)
    short = np.flatnonzero((count > 0) & (count < width))
    for d in short:
        value = np.uint64(count[d]) * _SHINGLE[5]
        for j in range(count[d]):
            value = value + hashes[bounds[d] + j] * _SHINGLE[j]
        out[out_bounds[d]] = mix(np.array([value], np.uint64))[0]
    keep = np.ones(m, dtype=bool)
    for j in range(1, width):  # no shingle starts at the last width-1 words of a document
        at = bounds[1:] - j
        keep[at[(at >= 0) & (at >= bounds[:-1])]] = False
    full = np.ones(out_bounds[-1], dtype=bool)
    full[out_bounds[short]] = False
    out[full] = mixed[np.flatnonzero(keep[: len(mixed)])]
    return out, out_bounds


def document_sets(raw: np.ndarray, offs: np.ndarray, width: int = 5):
    """Yields (document number, sorted distinct shingle hashes) for every document."""
    with np.errstate(over="ignore"):
        for i, j in blocks(offs):
            base = offs[i]
            h, _, _, bounds = words(raw[base : offs[j]], offs[i : j + 1] - base)
            s, sb = shingles(h, bounds, width)
            for d in range(j - i):
                mine = np.sort(s[sb[d] : sb[d + 1]])
                if len(mine) > 1:
                    mine = mine[np.concatenate([[True], mine[1:] != mine[:-1]])]
                yield i + d, mine


def fingerprint(values: np.ndarray) -> tuple[int, int]:
    """128-bit signature of a sorted set of hashes, as two signed 64-bit integers."""
    with np.errstate(over="ignore"):
        a = mix(values * _SHINGLE[1]).sum(dtype=np.uint64) + np.uint64(len(values))
        b = mix(values ^ _SHINGLE[2]).sum(dtype=np.uint64)
    return int(a.astype(np.int64)), int(b.astype(np.int64))
