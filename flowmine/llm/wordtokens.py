"""Whole-text ids of a lower-casing word tokenizer, a block of documents at a time.

The tokenizer cuts a text into words (letter runs, single digits, runs of other signs, a few
contractions) and encodes each word by itself.  So words are found in the bytes with numpy, looked up by
a 64-bit hash, and only words not seen before go to the tokenizer.  Documents with characters beyond
ASCII and the letters U+00C0-U+00FF, control characters or the mark of special tokens are given to the
tokenizer whole.
"""

from __future__ import annotations

import os

import numpy as np

from flowmine.llm import textkernel as tk

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
#: endings that stay with their apostrophe (fixed values)
_ENDINGS = ("s", "t", "re", "ve", "m", "ll", "d")
_SPACE, _LETTER, _DIGIT, _SIGN, _OTHER = range(5)
_CLASS = np.full(256, _SIGN, np.uint8)
_CLASS[[9, 10, 11, 12, 13, 32]] = _SPACE
_CLASS[48:58] = _DIGIT
_CLASS[65:91] = _CLASS[97:123] = _CLASS[128:192] = _LETTER
_CLASS[0xC3] = _LETTER
_CLASS[192:256] = np.where(np.arange(192, 256) == 0xC3, _LETTER, _OTHER)
_CLASS[[*range(0, 9), *range(14, 32), 127]] = _OTHER
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: words that a worker remembers
CACHE_WORDS = 600_000


class WordTokens:
    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.base = Tokenizer.from_file(path)
        self._forget()

    def _forget(self):
        self.hashes = np.zeros(0, np.uint64)
        self.slot = np.zeros(0, np.int64)
        self.begin = np.zeros(1, np.int64)
        self.ids = np.zeros(0, np.uint32)

    def _learn(self, hashes: np.ndarray, words: list[str]):
        if len(self.hashes) + len(words) > CACHE_WORDS:
            self._forget()
        # one text of many words costs less than many texts; the words come back by their numbers
        e = self.base.encode(" ".join(words), add_special_tokens=False)
        number = np.asarray(e.word_ids, np.int64)
        new = np.asarray(e.ids, np.uint32)
        if (number[-1] + 1 if len(number) else 0) != len(words):
            each = [np.asarray(x.ids, np.uint32) for x in self.base.encode_batch(words, add_special_tokens=False)]
            new, counts = np.concatenate(each), np.array([len(x) for x in each])
        else:
            counts = np.bincount(number, minlength=len(words))
        slots = len(self.begin) - 1 + np.arange(len(words))
        self.begin = np.concatenate([self.begin, self.begin[-1] + np.cumsum(counts)])
        self.ids = np.concatenate([self.ids, new])
        at = np.searchsorted(self.hashes, hashes)
        self.hashes, self.slot = np.insert(self.hashes, at, hashes), np.insert(self.slot, at, slots)

    def whole(self, text: str) -> np.ndarray:
        return np.asarray(self.base.encode(text, add_special_tokens=False).ids, np.uint32)

    def block(self, raw: np.ndarray, offs: np.ndarray) -> list[np.ndarray]:
        """Ids of each document of a block; offs start at 0."""
        n, docs = len(raw), len(offs) - 1
        if not n:
            return [np.zeros(0, np.uint32)] * docs
        kind = _CLASS[raw]
        odd = kind == _OTHER
        accent = raw == 0xC3
        after = np.zeros(n, bool)
        after[1:] = accent[:-1]
        odd |= after & ((raw == 0x97) | (raw == 0xB7))
        odd[:-1] |= (raw[:-1] == 60) & (raw[1:] == 124)
        # a second byte belongs to C3 alone here, for other leading bytes are odd themselves
        low = _LOWER[raw]
        low[after & (raw < 0x9F)] += 32
        edge = np.zeros(n + 1, bool)
        edge[offs] = True
        start = edge[:n].copy()
        start[1:] |= kind[1:] != kind[:-1]
        start |= kind == _DIGIT
        for q in np.flatnonzero((raw == 39) & start).tolist():
            if q + 1 >= n or edge[q + 1] or kind[q + 1] != _LETTER:
                continue
            stop = offs[np.searchsorted(offs, q, side="right")]
            tail = bytes(low[q + 1 : min(q + 3, stop)])
            size = next((len(x) for x in _ENDINGS if tail.startswith(x.encode())), 0)
            if size:
                start[q + 1] = False
                if q + 1 + size < n and not edge[q + 1 + size] and kind[q + 1 + size] == _LETTER:
                    start[q + 1 + size] = True
        begins = np.flatnonzero(start)
        ends = np.concatenate([begins[1:], [n]])
        word = kind[begins] != _SPACE
        begins, ends = begins[word], ends[word]
        up, down = tk._POWERS.upto(n + 1)
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        with np.errstate(over="ignore"):
            np.cumsum(tk._BYTE[low] * up[:n], out=total[1:])
            h = tk.mix((total[ends] - total[begins]) * down[begins])
        bound = np.searchsorted(begins, offs)
        owner = np.add.reduceat(np.concatenate([odd, [False]]), offs[:-1])
        strange = np.flatnonzero((owner > 0) & (np.diff(offs) > 0))
        if len(strange):
            usual = np.ones(len(begins), bool)
            for d in strange:
                usual[bound[d] : bound[d + 1]] = False
            begins, ends, h = begins[usual], ends[usual], h[usual]
            bound = np.searchsorted(begins, offs)
        distinct, first, back = np.unique(h, return_index=True, return_inverse=True)
        at = np.searchsorted(self.hashes, distinct)
        known = at < len(self.hashes)
        known[known] = self.hashes[at[known]] == distinct[known]
        if not known.all():
            flat = low.tobytes()
            if len(self.hashes) + int((~known).sum()) > CACHE_WORDS:
                self._forget()
                known[:] = False
            new = np.flatnonzero(~known)
            self._learn(distinct[new], [flat[begins[first[k]] : ends[first[k]]].decode() for k in new])
            at = np.searchsorted(self.hashes, distinct)
        slot = self.slot[at][back]
        size = self.begin[slot + 1] - self.begin[slot]
        total_ids = np.concatenate([[0], np.cumsum(size)])
        flat_ids = self.ids[np.repeat(self.begin[slot] - total_ids[:-1], size) + np.arange(total_ids[-1])]
        out = [flat_ids[total_ids[bound[d]] : total_ids[bound[d + 1]]] for d in range(docs)]
        for d in strange:
            out[d] = self.whole(raw[offs[d] : offs[d + 1]].tobytes().decode())
        return out


_held: dict[str, WordTokens] = {}


def word_tokens(path: str) -> WordTokens:
    if path not in _held:
        _held[path] = WordTokens(path)
    return _held[path]
