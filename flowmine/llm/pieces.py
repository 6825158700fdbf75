"""SentencePiece encoding and decoding by suffix-array matching.

For a batch, the distinct units of its texts (a unit is a run of spaces with the word after it, or a line
break; no piece crosses from a word into the next space or holds a line break) are concatenated and indexed by a suffix array. Every piece of
the vocabulary is found by binary search, which gives the range of all its occurrences; these are the
edges, sorted by position. Relaxation then runs per unit over its edges alone:

* unigram models: the best path from each position to the next ones;
* BPE models: neighbouring symbols whose union is an edge join, the best-scored union first and the
  leftmost among equals, until no union is an edge.

Characters that no piece covers become the unknown piece, or their bytes where the model has byte pieces.
Decoding turns ids back into pieces, bytes into text, and drops the space that encoding put first, so
decode(encode(x)) is x for every text without the space sign U+2581 itself.

Null texts have null ids and null decodings; empty texts have no ids. Repeated rows get equal ids; an
empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import shipping
from flowmine.llm import textkernel as tk

SPACE = "▁"
_SPACE_BYTES = SPACE.encode()
_UNIT = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n")
#: units that a worker remembers, and characters indexed at once
#: texts encoded together: the more, the fewer indexes
ENCODE_BYTES = 3 << 20
CACHE_UNITS = 1_200_000
INDEX_CHARS = 600_000


def suffix_array(codes: np.ndarray, depth: int) -> np.ndarray:
    """Suffixes in the order of their first `depth` characters at least, by prefix doubling."""
    n = len(codes)
    rank = np.unique(codes, return_inverse=True)[1].astype(np.int64)
    step = 1
    while True:
        key = rank * (n + 1)
        key[: n - step] += rank[step:] + 1
        order = np.argsort(key)
        ordered = key[order]
        new = np.empty(n, np.int64)
        new[order] = np.concatenate([[0], np.cumsum(ordered[1:] != ordered[:-1])])
        rank = new
        step *= 2
        if step >= min(n, depth) or rank[order[-1]] == n - 1:
            return order


class Vocabulary:
    """Pieces, scores and kinds of a model file."""

    def __init__(self, path: str):
        import sentencepiece
        from sentencepiece import sentencepiece_model_pb2 as pb

        model = pb.ModelProto()
        with open(path, "rb") as f:
            model.ParseFromString(f.read())
        del sentencepiece
        self.bpe = model.trainer_spec.model_type == 2
        self.prefix = model.normalizer_spec.add_dummy_prefix
        if model.normalizer_spec.remove_extra_whitespaces or model.normalizer_spec.name not in ("identity", ""):
            raise ValueError("only models that keep white space and characters as they are")
        self.pieces = [p.piece for p in model.pieces]
        self.scores = [p.score for p in model.pieces]
        kinds = [p.type for p in model.pieces]
        self.unknown = kinds.index(2)
        self.bytes = {int(p[3:5], 16): k for k, (p, t) in enumerate(zip(self.pieces, kinds)) if t == 6}
        self.normal = [k for k, t in enumerate(kinds) if t in (1, 4)]
        self.raw = [bytes([int(p[3:5], 16)]) if t == 6 else None if t in (2, 3) else p.encode() for p, t in zip(self.pieces, kinds)]
        if any(re.search(f"[^{SPACE}]{SPACE}|\n", self.pieces[k]) for k in self.normal):
            raise ValueError("a piece crosses from a word into a space or line")


class Encoder:
    """Encodes blocks of texts. Units are found in the bytes and looked up by hash; new ones are learnt together."""

    def __init__(self, path: str):
        self.v = Vocabulary(path)
        order = sorted(self.v.normal, key=lambda k: self.v.pieces[k])
        names = [self.v.pieces[k] for k in order]
        self.piece_ids = np.array(order)
        self.lengths = np.array([len(p) for p in names])
        self.longest = int(self.lengths.max())
        self.table = np.full((len(names), self.longest), -1, np.int64)
        for k, p in enumerate(names):
            self.table[k, : len(p)] = np.frombuffer(p.encode("utf-32-le"), np.uint32)
        self.score = np.array(self.v.scores)
        raw = [x if x is not None else (b" \xe2\x81\x87 " if k == self.v.unknown else b"") for k, x in enumerate(self.v.raw)]
        raw = [x.replace(_SPACE_BYTES, b" ") for x in raw]
        self.out_bytes = np.frombuffer(b"".join(raw), np.uint8)
        self.out_begin = np.concatenate([[0], np.cumsum([len(x) for x in raw])])
        self._forget()

    def _forget(self) -> None:
        self.hashes, self.slot = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        self.begin, self.ids = np.zeros(1, np.int64), np.zeros(0, np.int32)

    def edges(self, codes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(positions, lengths, piece ids) of all occurrences of all pieces, by position and length.

        Binary search over the suffix array for all pieces together, one character at a time.
        """
        order = suffix_array(codes, self.longest)
        n = len(codes)
        padded = np.concatenate([codes, np.full(self.longest, -1)])
        low, high = np.zeros(len(self.table), np.int64), np.full(len(self.table), n)
        for depth in range(self.longest):
            active = np.flatnonzero((self.lengths > depth) & (low < high))
            if not len(active):
                break
            want = self.table[active, depth]
            bounds = []
            for right in (False, True):
                a, b = low[active].copy(), high[active].copy()
                while (going := a < b).any():
                    mid = (a + b) // 2
                    seen = padded[order[np.minimum(mid, n - 1)] + depth]
                    below = (seen <= want) if right else (seen < want)
                    a = np.where(going & below, mid + 1, a)
                    b = np.where(going & ~below, mid, b)
                bounds.append(a)
            low[active], high[active] = bounds
        found = np.maximum(high - low, 0)
        which = np.repeat(np.arange(len(self.table)), found)
        first = np.cumsum(found) - found
        at = order[np.repeat(low, found) + np.arange(found.sum()) - np.repeat(first, found)]
        by = np.argsort(at * (self.longest + 1) + self.lengths[which])
        return at[by], self.lengths[which[by]], self.piece_ids[which[by]]

    def split(self, units: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all units in a row and how many each has, by one index over all of them. Units hold no line break, which marks their borders."""
        if not units:
            return np.zeros(0, np.int32), np.zeros(0, np.int64)
        codes = np.frombuffer("\n".join(units).encode("utf-32-le"), np.uint32).astype(np.int64)
        at, size, piece = self.edges(codes)
        if not self.v.bpe:
            return self._best_paths(units, at, size, piece)
        # piece of every (position, length): a union of neighbours is one look-up
        grid = np.full((len(codes), self.longest + 1), -1, np.int32)
        grid[at, size] = piece
        starts = np.flatnonzero(codes != 10)
        lens = np.array([len(u) for u in units])
        owner = np.repeat(np.arange(len(units)), lens)
        ends = starts + 1
        done_s, done_e, done_o = [], [], []
        while len(starts):
            # the best union of each unit, the leftmost among equals; one a round, for each changes the next
            length = ends[1:] - starts[:-1]
            fits = (owner[1:] == owner[:-1]) & (length <= self.longest)
            union = np.where(fits, grid[starts[:-1], np.where(fits, length, 0)], -1)
            value = np.where(union >= 0, self.score[union], -np.inf)
            head = np.flatnonzero(np.concatenate([[True], owner[1:] != owner[:-1]]))
            best = np.maximum.reduceat(np.concatenate([value, [-np.inf]]), head)
            number = np.cumsum(np.concatenate([[0], (owner[1:] != owner[:-1]).astype(np.int64)]))
            join = np.flatnonzero((value == best[number[:-1]]) & (value > -np.inf))
            _, one = np.unique(number[join], return_index=True)
            join = join[one]
            ends[join] = ends[join + 1]
            keep = np.ones(len(starts), bool)
            keep[join + 1] = False
            going = (best > -np.inf)[number]
            still = ~going
            done_s.append(starts[still])
            done_e.append(ends[still])
            done_o.append(owner[still])
            keep &= going
            starts, ends, owner = starts[keep], ends[keep], owner[keep]
        s, e, o = (np.concatenate(x) for x in (done_s, done_e, done_o))
        order = np.argsort(s)
        s, e, o = s[order], e[order], o[order]
        ids = grid[s, e - s]
        plain = np.flatnonzero(ids < 0)
        counts = np.ones(len(ids), np.int64)
        extra = [self._plain(chr(codes[s[k]])) for k in plain]
        counts[plain] = [len(x) for x in extra]
        flat = np.repeat(ids, counts)
        begin = np.cumsum(counts) - counts
        for k, x in zip(plain, extra):
            flat[begin[k] : begin[k] + len(x)] = x
        per_unit = np.bincount(o, weights=counts, minlength=len(units)).astype(np.int64)
        return flat, per_unit

    def _plain(self, c: str) -> list[int]:
        data = c.encode()
        return [self.v.bytes[b] for b in data] if all(b in self.v.bytes for b in data) else [self.v.unknown]

    def _best_paths(self, units: list[str], at, size, piece) -> tuple[np.ndarray, np.ndarray]:
        score = self.v.scores
        worst = min(score[k] for k in self.v.normal) - 10
        out, start = [], 0
        cut = np.searchsorted(at, np.cumsum([0] + [len(u) + 1 for u in units]))
        for number, unit in enumerate(units):
            n = len(unit)
            best: list[tuple[float, int, int]] = [(0.0, -1, -1)] + [(-1e300, -1, -1)] * n
            by_start: dict[int, list[tuple[int, int]]] = {}
            for k in range(cut[number], cut[number + 1]):
                by_start.setdefault(int(at[k]) - start, []).append((int(at[k]) - start + int(size[k]), int(piece[k])))
            for i in range(n):
                nexts = by_start.get(i, [])
                if not any(j == i + 1 for j, _ in nexts):
                    nexts = [*nexts, (i + 1, -1)]
                for j, k in nexts:
                    total = best[i][0] + (score[k] if k >= 0 else worst)
                    if total > best[j][0]:
                        best[j] = (total, i, k)
            parts, j = [], n
            while j:
                _, i, k = best[j]
                parts.append([k] if k >= 0 else self._plain(unit[i:j]))
                j = i
            out.append(np.array([x for p in reversed(parts) for x in p], np.int32))
            start += n + 1
        return np.concatenate(out), np.array([len(x) for x in out])

    def _learn(self, hashes: np.ndarray, units: list[str]) -> None:
        parts, counts = [], []
        lo = held = 0
        for k, u in enumerate(units):
            held += len(u) + 1
            if held > INDEX_CHARS or k == len(units) - 1:
                ids, each = self.split(units[lo : k + 1])
                parts.append(ids)
                counts.append(each)
                lo, held = k + 1, 0
        slots = len(self.begin) - 1 + np.arange(len(units))
        self.begin = np.concatenate([self.begin, self.begin[-1] + np.cumsum(np.concatenate(counts))])
        self.ids = np.concatenate([self.ids, *parts]).astype(np.int32)
        at = np.searchsorted(self.hashes, hashes)
        self.hashes, self.slot = np.insert(self.hashes, at, hashes), np.insert(self.slot, at, slots)

    def whole(self, text: str) -> np.ndarray:
        """Ids of one text without the blocks' look-up."""
        if not text:
            return np.zeros(0, np.int32)
        units = _UNIT.findall((SPACE if self.v.prefix else "") + text.replace(" ", SPACE))
        flat, counts = self.split([u for u in units if u != "\n"])
        ids = iter(np.split(flat, np.cumsum(counts)[:-1]))
        return np.concatenate([np.array(self._plain("\n"), np.int32) if u == "\n" else next(ids) for u in units])

    def block(self, raw: np.ndarray, offs: np.ndarray) -> list[np.ndarray]:
        """Ids of each document of a block of UTF-8 bytes."""
        docs = len(offs) - 1
        full = np.flatnonzero(np.diff(offs) > 0)
        out = [np.zeros(0, np.int32)] * docs
        if not len(full):
            return out
        if self.v.prefix:  # a space before each document that has text
            raw = np.insert(raw, offs[full], 32)
            offs = offs + np.concatenate([[0], np.cumsum(np.diff(offs) > 0)])
        n = len(raw)
        sign = np.flatnonzero((raw[:-2] == 0xE2) & (raw[1:-1] == 0x96) & (raw[2:] == 0x81)) if n > 2 else np.zeros(0, np.int64)
        strange = np.unique(np.searchsorted(offs, sign, side="right") - 1)
        space, line = raw == 32, raw == 10
        start = np.zeros(n, bool)
        start[offs[:-1][np.diff(offs) > 0]] = True
        start[1:] |= (space[1:] & ~space[:-1]) | line[1:] | line[:-1]
        begins = np.flatnonzero(start)
        ends = np.concatenate([begins[1:], [n]])
        up, down = tk._POWERS.upto(n + 1)
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        with np.errstate(over="ignore"):
            np.cumsum(tk._BYTE[raw] * up[:n], out=total[1:])
            h = tk.mix((total[ends] - total[begins]) * down[begins])
        bound = np.searchsorted(begins, offs)
        distinct, first, back = np.unique(h, return_index=True, return_inverse=True)
        at = np.searchsorted(self.hashes, distinct)
        known = at < len(self.hashes)
        known[known] = self.hashes[at[known]] == distinct[known]
        if not known.all():
            if len(self.hashes) + int((~known).sum()) > CACHE_UNITS:
                self._forget()
                known[:] = False
            new = np.flatnonzero(~known)
            flat = raw.tobytes()
            texts = [flat[begins[first[k]] : ends[first[k]]].decode().replace(" ", SPACE) for k in new]
            lines = [k for k, t in zip(new, texts) if t == "\n"]
            plain = [(k, t) for k, t in zip(new, texts) if t != "\n"]
            if plain:
                self._learn(distinct[[k for k, _ in plain]], [t for _, t in plain])
            if lines:
                self._add(distinct[lines[0]], self._plain("\n"))
            at = np.searchsorted(self.hashes, distinct)
        slot = self.slot[at][back]
        size = self.begin[slot + 1] - self.begin[slot]
        sums = np.concatenate([[0], np.cumsum(size)])
        flat_ids = self.ids[np.repeat(self.begin[slot] - sums[:-1], size) + np.arange(sums[-1])]
        for d in range(docs):
            out[d] = flat_ids[sums[bound[d]] : sums[bound[d + 1]]]
        for d in strange:
            text = raw[offs[d] : offs[d + 1]].tobytes().decode()
            out[d] = self.whole(text[1:] if self.v.prefix else text)
        return out

    def _add(self, h: np.uint64, ids: list[int]) -> None:
        self.begin = np.append(self.begin, self.begin[-1] + len(ids))
        self.ids = np.concatenate([self.ids, np.array(ids, np.int32)])
        at = np.searchsorted(self.hashes, h)
        self.hashes, self.slot = np.insert(self.hashes, at, h), np.insert(self.slot, at, len(self.begin) - 2)

    def encode(self, texts: list[str | None]) -> list[np.ndarray | None]:
        raw, offs = tk.string_buffers(pa.array(texts, pa.large_string()))
        out: list[np.ndarray | None] = []
        for i, j in tk.blocks(offs, ENCODE_BYTES):
            out += self.block(raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i])
        return [None if t is None else x for t, x in zip(texts, out)]

    def decode_bytes(self, ids: np.ndarray) -> bytes:
        """UTF-8 bytes of a text, without the space that encoding put first."""
        size = self.out_begin[ids + 1] - self.out_begin[ids]
        sums = np.cumsum(size)
        flat = self.out_bytes[np.repeat(self.out_begin[ids] - (sums - size), size) + np.arange(sums[-1] if len(sums) else 0)].tobytes()
        return flat[1:] if self.v.prefix and flat[:1] == b" " else flat

    def decode(self, ids: list[int]) -> str:
        return self.decode_bytes(np.asarray(ids, np.int64)).decode("utf-8", "replace")


_held: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    if path not in _held:
        _held[path] = Encoder(path)
    return _held[path]


def _batches(batches, enc: Encoder):
    """(ids column, texts' bytes, document ids or None for null texts) of each block of whole documents."""
    for batch in batches:
        column = batch.column(1)
        raw, offs = tk.string_buffers(column)
        valid = np.asarray(column.is_valid())
        for i, j in tk.blocks(offs, ENCODE_BYTES):
            part, own = raw[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
            yield batch.column(0).slice(i, j - i), part, own, enc.block(part, own), valid[i:j]


def encode(docs: DataFrame, model_path: str, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(doc_id, ids array<int>) per row of docs."""

    shipping.ensure(docs.sparkSession)

    def run(batches):
        for doc_ids, _, _, ids, valid in _batches(batches, encoder(model_path)):
            yield pa.RecordBatch.from_arrays([doc_ids, pa.array([x if ok else None for x, ok in zip(ids, valid)], pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text")).mapInArrow(run, "doc_id long, ids array<int>")


def decode(encoded: DataFrame, model_path: str) -> DataFrame:
    """(doc_id, text) per row of (doc_id, ids)."""

    shipping.ensure(encoded.sparkSession)

    def run(batches):
        enc = encoder(model_path)
        for batch in batches:
            texts = [None if x is None else enc.decode(x) for x in batch.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "ids").mapInArrow(run, "doc_id long, text string")


def round_trip(docs: DataFrame, model_path: str, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(doc_id, n_pieces, ids_crc32, same) per row: the encoding's size and checksum (little-endian 32-bit ids), and whether decoding gives the text back."""
    import zlib

    shipping.ensure(docs.sparkSession)

    def run(batches):
        enc = encoder(model_path)
        for doc_ids, part, own, ids, valid in _batches(batches, enc):
            same = [enc.decode_bytes(x) == part[own[d] : own[d + 1]].tobytes() for d, x in enumerate(ids)]
            cols = [[len(x) for x in ids], [zlib.crc32(x.astype("<u4").tobytes()) for x in ids], same]
            arrays = [pa.array([x if ok else None for x, ok in zip(c, valid)], t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.bool_()))]
            yield pa.RecordBatch.from_arrays([doc_ids, *arrays], names=["doc_id", "n_pieces", "ids_crc32", "same"])

    return docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text")).mapInArrow(run, "doc_id long, n_pieces long, ids_crc32 long, same boolean")
