"""Toxicity scores from a lexicon that catches misspellings and reads the context of its terms.

The lexicon is learnt: words that labelled toxic documents hold far more often than others, in varied
surroundings, joined to a few seeds. A trie of its terms is intersected with Levenshtein automata of one
edit (longer terms only); the product automaton is made deterministic as words run through it, so a word
costs one table step a character and ends at once where no term is near. Each hit is read in a window of
words: within quotation marks or beside a reporting word it counts as quotation, else as abuse. A
logistic regression on the sums of both, on misspelt hits, distinct terms and density gives the score.

The lexicon and the regression are fitted on at most `fit_rows` labelled rows, taken by a hash of their
ids; every document is scored whole. Nulls and empty texts have no hits and get the score of none.
Repeated rows get equal scores; an empty table gives an empty result. Without labelled rows the seeds
and a fixed regression apply. Labels of rows without a document, and null labels, are ignored.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowmine import scratch
from flowmine.llm import textkernel as tk

#: terms known without labels (fixed values)
SEEDS = ("idiot", "moron", "stupid", "loser", "scum", "trash", "worthless", "pathetic", "disgusting", "imbecile", "bastard", "cretin", "dumbass", "scumbag", "filth", "vermin")
#: words that report what others said (fixed values)
REPORTING = ("said", "says", "called", "wrote", "quote", "quoted", "quotes", "quoting", "word", "term", "slur", "insult", "dit", "sagte", "dijo")
WINDOW = 6
FIT_ROWS = 40_000
#: states and words that a task remembers before it starts anew
REMEMBERED = 1_000_000
#: signs within words, which spelling tricks use; other punctuation ends a word
_INNER = b"@$*'-"
_ENDS = np.ones(256, bool)
_ENDS[128:] = False
_ENDS[[*range(48, 58), *range(65, 91), *range(97, 123), *_INNER]] = False
_SIGNS = re.compile(r"[^\w@$*'-]+")
_QUOTES = re.compile('["“”«»„]')
FEATURES = 7


class TermAutomaton:
    """Product of the terms' trie and the one-edit automata, made deterministic step by step."""

    def __init__(self, terms: list[str], fuzzy_from: int = 5):
        self.children: list[dict[str, int]] = [{}]
        self.term = [-1]
        self.longest = [0]  # of the terms below a node
        for k, t in enumerate(terms):
            node = 0
            self.longest[0] = max(self.longest[0], len(t))
            for c in t:
                if c not in self.children[node]:
                    self.children[node][c] = len(self.children)
                    self.children.append({})
                    self.term.append(-1)
                    self.longest.append(0)
                node = self.children[node][c]
                self.longest[node] = max(self.longest[node], len(t))
            self.term[node] = k
        self.size = [len(t) for t in terms]
        self.fuzzy_from = fuzzy_from
        self.forget()

    def forget(self) -> None:
        """Drops the states made so far; they are made again as words need them."""
        self.states: dict[frozenset, int] = {}
        self.members: list[frozenset] = []
        self.steps: list[dict[str, int]] = []
        self.ends: list[tuple[int, int]] = []
        self.start = self._state(self._closed({(0, 0)}))

    def _closed(self, pairs: set[tuple[int, int]]) -> frozenset:
        """With the states that skip one character of a term; an edit only where a long enough term lies below."""
        out = set(pairs)
        for node, edits in pairs:
            if edits == 0:
                out.update((x, 1) for x in self.children[node].values() if self.longest[x] >= self.fuzzy_from)
        return frozenset((n, e) for n, e in out if e == 0 or (n, 0) not in out)

    def _state(self, members: frozenset) -> int:
        if members not in self.states:
            self.states[members] = len(self.members)
            self.members.append(members)
            self.steps.append({})
            found = [(e, self.term[n]) for n, e in members if self.term[n] >= 0 and (e == 0 or self.size[self.term[n]] >= self.fuzzy_from)]
            self.ends.append(min(found)[::-1] if found else (-1, 0))
        return self.states[members]

    def _step(self, state: int, c: str) -> int:
        out = set()
        for node, edits in self.members[state]:
            child = self.children[node].get(c)
            if child is not None:
                out.add((child, edits))
            if edits == 0:
                if self.longest[node] >= self.fuzzy_from:
                    out.add((node, 1))  # an extra character
                out.update((x, 1) for x in self.children[node].values() if self.longest[x] >= self.fuzzy_from)
        new = self._state(self._closed(out)) if out else -1
        self.steps[state][c] = new
        return new

    def match(self, word: str) -> tuple[int, int]:
        """(term, edits), or (-1, 0)."""
        state = self.start
        for c in word:
            nxt = self.steps[state].get(c)
            state = self._step(state, c) if nxt is None else nxt
            if state < 0:
                return -1, 0
        return self.ends[state]


class Matcher:
    """Hits of a block of documents; words are remembered by their hash."""

    def __init__(self, terms: list[str]):
        self.automaton = TermAutomaton(terms)
        self.reporting = frozenset(REPORTING)
        self.hashes, self.codes = np.zeros(0, np.uint64), np.zeros(0, np.int32)

    def _code(self, word: str) -> int:
        """0: nothing, -1: reporting word, else 1 + 2 * term + (misspelt).

        Signs outside ASCII (typographic quotes, dashes, wide spaces) end a word like others do; of several
        words so joined the first that says something counts.
        """
        for part in _SIGNS.split(word.lower()):
            part = part.strip("@$*'-")
            if part in self.reporting:
                return -1
            term, edits = self.automaton.match(part) if part else (-1, 0)
            if term >= 0:
                return 1 + 2 * term + (edits > 0)
        return 0

    def features(self, raw: np.ndarray, offs: np.ndarray, weights: np.ndarray) -> np.ndarray:
        out = np.zeros((len(offs) - 1, FEATURES))
        with np.errstate(over="ignore"):
            for i, j in tk.blocks(offs):
                base = offs[i]
                part, own = raw[base : offs[j]], offs[i : j + 1] - base
                if not len(part):
                    continue
                h, begins, ends, bounds = tk.words(part, own, True, _ENDS)
                distinct, first, back = np.unique(h, return_index=True, return_inverse=True)
                at = np.searchsorted(self.hashes, distinct)
                known = at < len(self.hashes)
                known[known] = self.hashes[at[known]] == distinct[known]
                if not known.all():
                    if len(self.automaton.states) > REMEMBERED:
                        self.automaton.forget()
                    if len(self.hashes) > REMEMBERED:
                        self.hashes, self.codes, known = np.zeros(0, np.uint64), np.zeros(0, np.int32), np.zeros(len(distinct), bool)
                    new = np.flatnonzero(~known)
                    flat = part.tobytes()
                    codes = np.array([self._code(flat[begins[first[k]] : ends[first[k]]].decode("utf-8", "replace")) for k in new], np.int32)
                    place = np.searchsorted(self.hashes, distinct[new])
                    self.hashes, self.codes = np.insert(self.hashes, place, distinct[new]), np.insert(self.codes, place, codes)
                    at = np.searchsorted(self.hashes, distinct)
                code = self.codes[at][back]
                hits = np.flatnonzero(code > 0)
                if not len(hits):
                    continue
                reports = np.flatnonzero(code < 0)
                doc = np.searchsorted(bounds, hits, side="right") - 1
                for d in np.unique(doc):
                    mine = hits[doc == d]
                    out[i + d] = self._document(part[own[d] : own[d + 1]].tobytes().decode("utf-8", "replace"), mine, code, begins - own[d], reports, int(bounds[d]), int(bounds[d + 1]), weights)
        return out

    def _document(self, text, hits, code, begins, reports, first, after, weights):
        """Features of one document, whose words are those from first to after - 1 of its block."""
        quoted_at = []
        if _QUOTES.search(text):
            data = text.encode()
            for line in re.finditer(rb"[^\n]+", data):
                marks = [line.start() + m.start() for m in re.finditer("\"|“|”|«|»|„".encode(), line[0])]
                quoted_at += list(zip(marks[::2], marks[1::2]))
        abuse = quote = fuzzy = top = 0.0
        terms = set()
        for k in hits.tolist():
            term, misspelt = divmod(int(code[k]) - 1, 2)
            w = float(weights[term])
            terms.add(term)
            near = np.searchsorted(reports, [max(first, k - WINDOW), min(after, k + WINDOW + 1)])
            inside = any(a < begins[k] < b for a, b in quoted_at) or near[1] > near[0]
            if misspelt:
                fuzzy += w
            elif inside:
                quote += w
            else:
                abuse += w
                top = max(top, w)
        return [np.log1p(abuse), np.log1p(quote), np.log1p(fuzzy), np.log1p(len(terms)), min(1.0, len(hits) / max(after - first, 1) * 10), top, float(abuse > 0)]


def bucket_of(id_column: str, parts: int) -> Column:
    """crc32 of the id as text, modulo parts."""
    return F.crc32(F.col(id_column).cast("string").cast("binary")) % parts


def _word_counts(sample: DataFrame) -> DataFrame:
    """(word, around, toxic documents, others): around is a hash of the word before, for toxic documents only."""
    find = re.compile(r"[^\W\d_]{3,}")

    def run(batches):
        for batch in batches:
            counts: dict[tuple[str, int], list[int]] = {}
            for text, label in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                before, seen = 0, {}
                for w in find.findall((text or "").lower()):
                    seen.setdefault(w, before if label else 0)
                    before = len(w) * 31 + ord(w[0]) * 7 + ord(w[-1]) * 1009 + ord(w[len(w) // 2]) * 131071
                for w, around in seen.items():
                    x = counts.setdefault((w, around), [0, 0])
                    x[0 if label else 1] += 1
            yield pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in counts], pa.string()), pa.array([k[1] for k in counts], pa.int64()), pa.array([v[0] for v in counts.values()], pa.int64()), pa.array([v[1] for v in counts.values()], pa.int64())],
                names=["word", "around", "toxic", "other"],
            )

    return sample.select("text", "toxic").mapInArrow(run, "word string, around long, toxic long, other long").groupBy("word", "around").agg(F.sum("toxic").alias("toxic"), F.sum("other").alias("other"))


def learn_lexicon(sample: DataFrame) -> tuple[list[str], np.ndarray]:
    """Terms and weights, the strongest first; every term with enough evidence, so the bounded sample bounds the lexicon."""
    n_toxic, n = sample.agg(F.sum("toxic"), F.count("*")).first()
    terms: dict[str, float] = {}
    if n and n_toxic and n_toxic < n:
        words = _word_counts(sample).groupBy("word").agg(F.sum("toxic").alias("p"), F.sum("other").alias("q"), F.count_if(F.col("toxic") > 0).alias("settings"))
        ratio = (F.col("p") + 0.5) / (n_toxic + 1) / ((F.col("q") + 0.5) / (n - n_toxic + 1))
        strong = words.where("settings >= 4 and p >= 5").withColumn("lift", F.log(ratio)).where(F.col("lift") > 2.5)
        # five of the at most 2 * fit_rows toxic documents hold each
        terms = {r.word: float(r.lift) for r in strong.orderBy(F.desc(F.col("lift") * F.log(F.col("p"))), "word").collect()}
    for s in SEEDS:
        terms.setdefault(s, 3.0)
    return list(terms), np.array(list(terms.values()))


def fit_regression(x: np.ndarray, y: np.ndarray, ridge: float = 1.0, rounds: int = 40) -> np.ndarray:
    """Weights of a logistic regression with a bias first, by damped Newton steps."""
    x = np.hstack([np.ones((len(x), 1)), x])
    w = np.zeros(x.shape[1])
    keep = np.full(x.shape[1], ridge)
    keep[0] = 1e-3
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (p - y) + keep * w
        hessian = (x * (p * (1 - p))[:, None]).T @ x + np.diag(keep) + 1e-9 * np.eye(len(w))
        step = np.linalg.solve(hessian, gradient)
        w -= step * min(1.0, 4 / max(np.abs(step).max(), 1e-12))
        if np.abs(step).max() < 1e-6:
            break
    return w


#: used where there are no labels: bias, then the features' weights
FALLBACK = np.array([-3.0, 1.5, 0.3, 1.0, 0.5, 1.0, 0.3, 1.0])


def _features(docs: DataFrame, extra: list[str], terms: list[str], weights: np.ndarray, finish, schema: str) -> DataFrame:
    """mapInArrow over (text, *extra); finish(features, extra columns) gives the columns of schema."""
    names = [x.split()[0] for x in schema.split(", ")]

    def run(batches):
        matcher = Matcher(terms)
        for batch in batches:
            raw, offs = tk.string_buffers(batch.column(0))
            yield pa.RecordBatch.from_arrays(finish(matcher.features(raw, offs, weights), batch.columns[1:]), names=names)

    return docs.select(F.col("text"), *extra).mapInArrow(run, schema)


class ToxicityModel:
    """A fitted lexicon and regression."""

    def __init__(self, terms: list[str], weights: np.ndarray, regression: np.ndarray):
        self.terms, self.weights, self.regression = terms, weights, regression

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.regression[0] + x @ self.regression[1:], -30, 30)))


def fit(docs: DataFrame, labels: DataFrame, held_out_parts: int = 5, fit_rows: int = FIT_ROWS, id_column: str = "doc_id", text_column: str = "text") -> ToxicityModel:
    """Learns from labelled rows whose crc32 of the id modulo held_out_parts is not 0."""
    source = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))
    usable = labels.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("toxic").cast("int").alias("toxic")).where("toxic in (0, 1)").where(bucket_of("doc_id", held_out_parts) != 0).dropDuplicates(["doc_id"])
    n = usable.count()
    share = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) < int((1 << 30) * min(1.0, fit_rows / max(n, 1)))
    chosen = usable.where(share).limit(2 * fit_rows)
    # at most 2 * fit_rows rows of two numbers
    sample = scratch.materialise(source.join(F.broadcast(chosen), "doc_id").select("text", "toxic"), "labelled")
    terms, weights = learn_lexicon(sample)
    fitted = FALLBACK
    rows = _features(sample, ["toxic"], terms, weights, lambda x, more: [pa.array(list(x), pa.list_(pa.float64())), more[0].cast(pa.int32())], "x array<double>, y int").collect()
    if rows and 0 < sum(r.y for r in rows) < len(rows):
        fitted = fit_regression(np.array([r.x for r in rows]), np.array([r.y for r in rows], float))
    return ToxicityModel(terms, weights, fitted)


def score(docs: DataFrame, labels: DataFrame, held_out_parts: int = 5, fit_rows: int = FIT_ROWS, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(doc_id, held_out, score, predicted) per row of docs."""
    model = fit(docs, labels, held_out_parts, fit_rows, id_column, text_column)
    source = docs.select(F.col(id_column).cast("long").alias("doc_id"), F.col(text_column).cast("string").alias("text"))

    def finish(x, more):
        p = model.probabilities(x)
        return [more[0], more[1], pa.array(p), pa.array((p >= 0.5).astype(np.int32))]

    return _features(source.withColumn("held_out", bucket_of("doc_id", held_out_parts) == 0), ["doc_id", "held_out"], model.terms, model.weights, finish, "doc_id long, held_out boolean, score double, predicted int")


def keep_clean(docs: DataFrame, labels: DataFrame, threshold: float = 0.5, **fitting) -> DataFrame:
    """The rows of docs that score below the threshold, all columns as they are."""
    text_column = fitting.get("text_column", "text")
    model = fit(docs, labels, **fitting)
    at = docs.columns.index(text_column)

    def run(batches):
        matcher = Matcher(model.terms)
        for batch in batches:
            raw, offs = tk.string_buffers(batch.column(at))
            yield batch.filter(pa.array(model.probabilities(matcher.features(raw, offs, model.weights)) < threshold))

    return docs.mapInArrow(run, docs.schema)
