"""Language-model scores from a log-bilinear model trained by noise-contrastive estimation.

Counts come first: every chunk of texts asks a hashed exchange how often each of its distinct words
occurs in the training documents, exactly, with 8 bytes a distinct word going out and a small number
coming back. The most frequent words, 10,000 or more, are the vocabulary, and so is the end of a text; all
other words fall into groups by their last letter and whether a sign follows it.

The model predicts a word from the two before it, of which each has vectors of its own:
``(A[u] + B[v]) . R[w] + b[w]``. So that it can be normalised, words have two levels: the commonest words,
the end and the groups of rare words are classes; the other words of the vocabulary are classed by their
ending and rank, about the square root of the vocabulary in a class, and then told apart within it. Both
levels are trained in numpy against noise drawn from the unigrams of the classes and of the words in each
class. A task trains on all its chunks, every token of the training documents once in each round; between
rounds the rows of the models are averaged, weighted by the tokens that moved them, in two steps so that no
task holds more than the root of the number of models. The averages depend on how chunks were dealt to tasks.

Scores are normalised: batched matrix products give the partition function of every different context over
the classes, and within the class of each word. The vocabulary grows with the corpus to the power 0.4
(``vocabulary_for``); the model, which the driver and each task hold, has 200 bytes a word. A word outside
the vocabulary adds its own share of its group, ``(c + 1) / (N + V + 1)`` over the group's words.

Null and empty texts are the end token alone. Very long texts are scored whole. Rows with equal texts get
equal scores; rows without an id are scored, never learnt from, and neither held out nor not (null); an empty
table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from flowmine import scratch
from flowmine.llm import chunks as ck
from flowmine.llm import textkernel as tk

#: words by their endings; a word's hash holds this class in its last bits
ENDINGS = 64
_LETTER = np.full(256, 28, np.uint64)
_LETTER[97:123] = np.arange(26)
_LETTER[65:91] = np.arange(26)
_LETTER[128:] = 26
_LETTER[48:58] = 27
#: the end of a text among the words' hashes
END = np.uint64(0xE0D0E0D0E0D0E0FF)
#: words of a small corpus that have vectors, and how many of them are classes of their own
VOCABULARY = 10_000
SINGLES = 63
DIM = 16
#: noise words of a batch for the classes, and for each class's own words
NOISE = 32
INNER_NOISE = 8
BATCH = 8192
#: tokens of a step where a chunk is small
LEAST_BATCH = 256
WORDS_A_BUCKET = 400_000
#: rows of a model that travel together
PIECE = 4096


def held_out(ids: np.ndarray, parts: int, part: int) -> np.ndarray:
    return np.array([zlib.crc32(str(int(i)).encode()) % parts == part for i in ids], bool)


def learnt(ids: np.ndarray, parts: int, part: int) -> np.ndarray:
    return ~held_out(ids, parts, part) & (ids != ck.NO_ID)


def chunk_words(raw: np.ndarray, offs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Word hashes of a chunk with an end after each document, and the documents' bounds."""
    parts, bounds = [], [0]
    with np.errstate(over="ignore"):
        for i, j in tk.blocks(offs):
            part = raw[offs[i] : offs[j]]
            h, first, after, b = tk.words(part, offs[i : j + 1] - offs[i])
            if len(h):
                last = _LETTER[part[after - 1]]
                sign = (last == 28) & (after - first > 1)
                ending = np.where(sign, _LETTER[part[after - 2]] + np.uint64(32), last)
                h = h // np.uint64(ENDINGS) * np.uint64(ENDINGS) + ending
            parts.append(np.insert(h, b[1:], END))
            bounds += (bounds[-1] + b[1:] + np.arange(1, j - i + 1)).tolist()
    return (np.concatenate(parts) if parts else np.zeros(0, np.uint64)), np.array(bounds)


def vocabulary_for(n_bytes: int) -> int:
    return max(VOCABULARY, math.ceil(n_bytes**0.4))


class Layout:
    """Numbers of words, classes and a class's own words.

    Codes: the vocabulary by falling frequency, the end, the groups of rare words, and as a context only
    the beginning. Slots number the words that share a class, class by class.
    """

    def __init__(self, keys: np.ndarray, counts: np.ndarray, ends: int, others: np.ndarray):
        k = len(keys)
        self.keys, self.order = np.sort(keys), np.argsort(keys).astype(np.int32)
        self.end, self.other, self.begin, self.n = k, k + 1, k + 1 + ENDINGS, k + 2 + ENDINGS
        singles = min(k, SINGLES)
        ending = (keys[singles:] % np.uint64(ENDINGS)).astype(np.int64)
        width = max(1, math.isqrt(max(0, k - singles - 1)) + 1)
        by_ending = np.argsort(ending, kind="stable")  # ranks stay in order
        first = np.searchsorted(ending[by_ending], np.arange(ENDINGS))
        place = np.arange(len(by_ending)) - first[ending[by_ending]]
        pairs, own = np.unique(np.stack([ending[by_ending], place // width], axis=1), axis=0, return_inverse=True)
        shared = singles + 1 + ENDINGS  # the first class with words of its own
        self.cls, self.slot = np.empty(self.begin, np.int32), np.full(self.begin, -1, np.int32)
        self.cls[:singles] = np.arange(singles)
        self.cls[k:] = singles + np.arange(1 + ENDINGS)
        self.cls[singles + by_ending], self.slot[singles + by_ending] = shared + own.ravel(), np.arange(len(by_ending))
        self.shared, self.classes, self.slots = shared, shared + len(pairs), len(by_ending)
        self.low = np.concatenate([np.searchsorted(own.ravel(), np.arange(len(pairs))), [len(by_ending)]])
        mass = np.concatenate([counts, [ends], others]) + 1.0
        of_class = np.bincount(self.cls, weights=mass, minlength=self.classes)
        self.log_class = np.log(of_class / of_class.sum()).astype(np.float32)
        self.log_slot = np.log(mass[singles + by_ending] / of_class[self.cls[singles + by_ending]]).astype(np.float32)

    def codes_of(self, h: np.ndarray) -> np.ndarray:
        out = (h % np.uint64(ENDINGS)).astype(np.int32) + self.other
        if len(self.keys):
            at = np.minimum(np.searchsorted(self.keys, h), len(self.keys) - 1)
            hit = self.keys[at] == h
            out[hit] = self.order[at[hit]]
        out[h == END] = self.end
        return out

    def contexts(self, c: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Codes of the second word before each word, and of the one before."""
        one, two = np.empty_like(c), np.empty_like(c)
        one[1:], two[2:] = c[:-1], c[:-2]
        two[:2] = self.begin
        starts = bounds[:-1]
        one[starts] = two[starts] = self.begin
        second = starts + 1
        two[second[second < bounds[1:]]] = self.begin
        return two, one


def summed(at: np.ndarray, x: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct numbers of at, all below n, and the sums of their rows of x."""
    distinct = np.flatnonzero(np.bincount(at, minlength=n))
    place = np.empty(n, np.int64)
    place[distinct] = np.arange(len(distinct))
    at = place[at]
    out = np.empty((len(distinct), x.shape[1]), np.float32)
    for k in range(x.shape[1]):
        out[:, k] = np.bincount(at, weights=x[:, k], minlength=len(distinct))
    return distinct, out


class Model:
    """All parameters as the rows of one matrix: A, B, the classes and the slots, whose last column is the bias."""

    def __init__(self, layout: Layout, rows: np.ndarray | None = None, seed: int = 11):
        self.layout = x = layout
        self.b, self.r, self.inner = x.n, 2 * x.n, 2 * x.n + x.classes
        if rows is None:
            rng = np.random.Generator(np.random.PCG64(seed))
            rows = np.zeros((self.inner + x.slots, DIM + 1), np.float32)
            rows[: self.r, :DIM] = rng.normal(0, 0.1, (self.r, DIM))
            rows[self.r :, :DIM] = rng.normal(0, 0.01, (len(rows) - self.r, DIM))
            rows[self.r :, DIM] = np.concatenate([x.log_class, x.log_slot])
        self.rows = rows

    def log_probabilities(self, two: np.ndarray, one: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """Normalised log probability of every code in its context; rare words' is that of their group."""
        x, d = self.layout, DIM
        a, b, classes = self.rows[: x.n, :d], self.rows[self.b : self.r, :d], self.rows[self.r : self.inner]
        different, back = np.unique(two.astype(np.int64) * x.n + one, return_inverse=True)
        context = a[different // x.n] + b[different % x.n]
        log_z = np.empty(len(different), np.float32)
        for lo in range(0, len(different), BATCH):
            log_z[lo : lo + BATCH] = log_sum(context[lo : lo + BATCH] @ classes[:, :d].T + classes[:, d])
        cls = x.cls[codes]
        out = np.empty(len(codes), np.float64)
        for lo in range(0, len(codes), 1 << 16):
            s = slice(lo, lo + (1 << 16))
            out[s] = (context[back[s]] * classes[cls[s], :d]).sum(1) + classes[cls[s], d] - log_z[back[s]]
        within = np.flatnonzero(cls >= x.shared)
        within = within[np.argsort(cls[within], kind="stable")]
        edges = np.searchsorted(cls[within], np.arange(x.shared, x.classes + 1))
        for k in range(x.classes - x.shared):
            words = self.rows[self.inner + x.low[k] : self.inner + x.low[k + 1]]
            for lo in range(edges[k], edges[k + 1], BATCH):
                at = within[lo : min(lo + BATCH, edges[k + 1])]
                logits = context[back[at]] @ words[:, :d].T + words[:, d]
                out[at] += logits[np.arange(len(at)), x.slot[codes[at]] - x.low[k]]
                out[at] -= log_sum(logits)
        return out


def log_sum(x: np.ndarray) -> np.ndarray:
    """Log of the sum of exponentials of each row; overwrites x."""
    top = max(0.0, float(x.max())) if x.size else 0.0
    if top > 60:  # seldom: one shift for all rows would lose the small ones
        own = x.max(1, keepdims=True)
        return own[:, 0] + np.log(np.exp(x - own).sum(1))
    return np.log(np.exp(x, out=x).sum(1))


class Learner:
    """Noise-contrastive steps on a copy of a model, with adaptive rates."""

    def __init__(self, model: Model, rate: float, seed: int):
        x = model.layout
        self.model, self.start, self.rate = Model(x, model.rows.copy()), model.rows, rate
        self.rng = np.random.Generator(np.random.PCG64(seed))
        self.squares = np.full(model.rows.shape, 1e-4, np.float32)
        self.moved = np.zeros(len(model.rows))
        self.noise = np.cumsum(np.exp(x.log_class.astype(np.float64)))
        # of each class's own words, from the class's number to the next
        share = np.exp(x.log_slot.astype(np.float64))
        own = np.repeat(np.arange(x.classes - x.shared), np.diff(x.low))
        total = np.concatenate([[0.0], np.cumsum(share)])
        self.inner_noise = own + (total[1:] - total[x.low[own]]) / (total[x.low[own + 1]] - total[x.low[own]]) if x.slots else np.zeros(0)

    def learn(self, two: np.ndarray, one: np.ndarray, codes: np.ndarray) -> None:
        """Every token once, in random order, in 32 steps or more."""
        order = self.rng.permutation(len(codes))
        size = min(BATCH, max(LEAST_BATCH, len(codes) // 32))
        for lo in range(0, len(order), size):
            at = order[lo : lo + size]
            self.step(two[at], one[at], codes[at])

    def step(self, two: np.ndarray, one: np.ndarray, codes: np.ndarray) -> None:
        m, x = self.model, self.model.layout
        rows = m.rows
        context = rows[two] + rows[m.b + one]
        context[:, DIM] = 1  # meets the bias
        cls = x.cls[codes]
        noise = np.searchsorted(self.noise, self.rng.random(NOISE) * self.noise[-1], side="right").clip(0, x.classes - 1)
        real_rows, noise_rows = rows[m.r + cls], rows[m.r + noise]
        shift = np.float32(math.log(NOISE))
        # slope of the objective: 1 - sigmoid for real words, -sigmoid for each noise word
        up = expit(x.log_class[cls] + shift - np.einsum("bd,bd->b", context, real_rows))[:, None]
        down = expit(context @ noise_rows.T - (x.log_class[noise] + shift))
        slope = up * real_rows - down @ noise_rows
        at, grads = [m.r + cls, m.r + noise], [up * context, -(down.T @ context)]
        inside = np.flatnonzero(cls >= x.shared)
        if len(inside):
            inside = inside[np.argsort(cls[inside], kind="stable")]
            slot, own, near = x.slot[codes[inside]], cls[inside] - x.shared, context[inside]
            first = np.flatnonzero(np.concatenate([[True], own[1:] != own[:-1]]))
            ends = np.concatenate([first[1:], [len(own)]])
            drawn = own[first, None] + self.rng.random((len(first), INNER_NOISE))
            fake = np.searchsorted(self.inner_noise, drawn, side="right").clip(x.low[own[first], None], x.low[own[first] + 1, None] - 1)
            real_rows, noise_rows = rows[m.inner + slot], rows[m.inner + fake]
            shift = np.float32(math.log(INNER_NOISE))
            up = expit(x.log_slot[slot] + shift - np.einsum("bd,bd->b", near, real_rows))[:, None]
            group = np.repeat(np.arange(len(first)), ends - first)
            spread, base = noise_rows[group], (x.log_slot[fake] + shift)[group]
            down = expit(np.einsum("bd,bkd->bk", near, spread) - base)
            slope[inside] += up * real_rows - np.einsum("bk,bkd->bd", down, spread)
            pushed = np.stack([down[i:j].T @ near[i:j] for i, j in zip(first, ends)])
            at += [m.inner + slot, (m.inner + fake).ravel()]
            grads += [up * near, -pushed.reshape(-1, DIM + 1)]
        slope[:, DIM] = 0  # contexts have no bias
        touched, g = summed(np.concatenate([two, m.b + one, *at]), np.concatenate([slope, slope, *grads]), len(rows))
        g /= len(codes)
        squares = self.squares[touched] + g * g
        self.squares[touched] = squares
        rows[touched] += np.float32(self.rate) * g / np.sqrt(squares)
        self.moved += np.bincount(np.concatenate([two, m.b + one, m.r + cls, *at[2:3]]), minlength=len(rows))

    def pieces(self, part: int) -> pa.RecordBatch:
        """What the steps changed, weighted by the tokens that moved each row: (piece, part, weights, sums)."""
        weight = (self.moved + 1).astype(np.float32)
        change = (self.model.rows - self.start) * weight[:, None]
        cuts = range(0, len(weight), PIECE)
        columns = [pa.array(range(len(cuts)), pa.int32()), pa.array([part] * len(cuts), pa.int32())] + [pa.array([ck.squeeze(a[lo : lo + PIECE]) for lo in cuts], pa.binary()) for a in (weight, change)]
        return pa.RecordBatch.from_arrays(columns, names=["piece", "part", "weights", "sums"])


def expit(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def blend(t: pa.Table) -> pa.Table:
    """Sums of a piece's weights and changes."""
    weights, sums = (sum(ck.expand(x.as_py(), np.float32) for x in t.column(c)) for c in ("weights", "sums"))
    return pa.table({"piece": t.column("piece")[:1], "part": t.column("part")[:1], "weights": pa.array([ck.squeeze(weights)], pa.binary()), "sums": pa.array([ck.squeeze(sums)], pa.binary())})


def _counts(table: DataFrame, parts: int, part: int, total: int, bucket_words: int = WORDS_A_BUCKET, fan_bits: int = ck.FAN_BITS) -> tuple[DataFrame, DataFrame]:
    """(chunk_id, bucket, counts): exact training counts of each chunk's distinct words in ascending order; (n, v, top): a bucket's totals by ending and most frequent words, on one of its rows."""
    vocabulary = vocabulary_for(total)
    buckets = ck.power_of_two(total / 40 / bucket_words)

    def keyed(row):
        ids, raw, offs = ck.opened(row)
        h, bounds = chunk_words(raw, offs)
        learn = np.repeat(learnt(ids, parts, part), np.diff(bounds))
        keys, back = np.unique(h, return_inverse=True)
        return keys, np.bincount(back, weights=learn, minlength=len(keys)).astype(np.int64)

    def columns(keys, counts):
        return keys.tobytes(), ck.squeeze(counts.astype(np.int64))

    def add(t: pa.Table) -> pa.Table:
        keys = [np.frombuffer(x.as_py(), np.uint64) for x in t.column("keys")]
        own = np.concatenate([ck.expand(x.as_py(), np.int64) for x in t.column("own")]).astype(np.float64)
        distinct, back = np.unique(np.concatenate(keys), return_inverse=True)
        sums = np.bincount(back, weights=own).astype(np.int64)
        out = np.split(sums[back], np.cumsum([len(k) for k in keys])[:-1])
        ending = (distinct % np.uint64(ENDINGS)).astype(np.int64)
        by_ending = lambda x: np.bincount(ending, weights=x, minlength=ENDINGS).astype(np.int64).tolist()
        top = np.lexsort((distinct, -sums))[: vocabulary + 1]
        end = int(np.searchsorted(distinct, END))
        if end < len(distinct) and distinct[end] == END and end not in top:  # its count is always told
            top = np.append(top, end)
        top = top[sums[top] > 0]
        first = [k == 0 for k in range(len(keys))]
        return pa.table(
            {
                "chunk_id": t.column("chunk_id"),
                "bucket": t.column("bucket"),
                "counts": pa.array([ck.squeeze(x) for x in out], pa.binary()),
                "n": pa.array([by_ending(sums) if f else [] for f in first], pa.list_(pa.int64())),
                "v": pa.array([by_ending(sums > 0) if f else [] for f in first], pa.list_(pa.int64())),
                "top": pa.array([[{"key": int(distinct[k].astype(np.int64)), "c": int(sums[k])} for k in top] if f else [] for f in first], pa.list_(pa.struct([("key", pa.int64()), ("c", pa.int64())]))),
            }
        )

    def settle(sent):
        return sent.groupBy("bucket").applyInArrow(add, "chunk_id long, bucket int, counts binary, n array<long>, v array<long>, top array<struct<key long, c long>>")

    if buckets > 1 << fan_bits:
        most = np.iinfo(np.int32).max  # of one word in one chunk
        answers, settled = ck.in_two_steps(table, keyed, columns, ("keys", "own"), settle, total / 40, bucket_words, fan_bits, np.int64, most)
        return answers, settled.select("n", "v", "top")
    settled = scratch.materialise(settle(ck.sent_keys(table, keyed, columns, ("keys", "own"), buckets)), "counts")
    return settled.select("chunk_id", "bucket", "counts"), settled.select("n", "v", "top")


def lm_score(docs: DataFrame, parts: int = 7, part: int = 2, rounds: int = 2, id_column: str = "doc_id", text_column: str = "text") -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) per row of docs; the scores are sums of log10 probabilities.

    Documents whose crc32 of the id modulo `parts` is `part` are held out from all counts and training.
    """
    coded, model, n = fit(docs, parts, part, rounds, id_column, text_column)
    return scores(coded, model, n, parts, part)


def fit(docs: DataFrame, parts: int, part: int, rounds: int, id_column: str = "doc_id", text_column: str = "text") -> tuple[DataFrame, Model, int]:
    """(the documents as codes, a row a chunk; the model; the number of training tokens)."""
    table = ck.chunk_table(docs, id_column, text_column)
    total = table.agg(F.sum("n_bytes")).first()[0] or 0
    answers, told = _counts(table, parts, part, total)
    n_of, v_of = np.zeros(ENDINGS, np.int64), np.zeros(ENDINGS, np.int64)
    for at, a, b in told.select(F.posexplode(F.arrays_zip("n", "v"))).groupBy("pos").agg(F.sum("col.n"), F.sum("col.v")).collect():  # one row per ending
        n_of[at], v_of[at] = a, b
    n, v = int(n_of.sum()), int(v_of.sum())
    top = vocabulary_for(total)
    frequent = told.select(F.explode("top").alias("t")).select("t.key", "t.c").orderBy(F.desc("c"), "key").limit(top + 1).collect()
    end_key = int(END.astype(np.int64))
    ends = next((r.c for r in frequent if r.key == end_key), None)
    if ends is None:
        found = told.select(F.explode("top").alias("t")).where(F.col("t.key") == end_key).select("t.c").first()
        ends = found[0] if found else 0  # no training document
    words = [r for r in frequent if r.key != end_key][:top]
    keys, own = np.array([r.key for r in words], np.int64).view(np.uint64), np.array([r.c for r in words], np.float64)
    ending = (keys % np.uint64(ENDINGS)).astype(np.int64)
    n_of[ENDINGS - 1] -= ends
    v_of[ENDINGS - 1] -= ends > 0
    n_other, v_other = n_of - np.bincount(ending, weights=own, minlength=ENDINGS).astype(np.int64), v_of - np.bincount(ending, minlength=ENDINGS)
    layout = Layout(keys, own, ends, n_other)

    def number(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                ck.release()
                ids, raw, offs = ck.opened(row)
                h, bounds = chunk_words(raw, offs)
                distinct, back = np.unique(h, return_inverse=True)
                counts = np.concatenate([ck.expand(x["counts"], np.int64) for x in sorted(row["answers0"], key=lambda x: x["bucket"])])
                c, codes = counts[back], layout.codes_of(distinct)[back]
                rare = codes >= layout.other
                inside = np.zeros(len(c))
                inside[rare] = np.log((c[rare] + 1) / (n_other + v_other + 1)[codes[rare] - layout.other])
                sums = [np.add.reduceat(x, bounds[:-1]) for x in (np.log10((c + 1) / (n + v + 1)), (c > 0).astype(np.int64), inside)]
                yield pa.RecordBatch.from_arrays([pa.array([x], pa.binary()) for x in (row["doc_ids"], ck.squeeze(bounds.astype(np.int64)), ck.squeeze(codes), *map(ck.squeeze, sums))], names=names)

    names = ["doc_ids", "bounds", "codes", "base", "known", "inside"]
    joined = ck.join_counts(table, answers).select("doc_ids", "offsets", "data", "answers0")
    coded = scratch.materialise(joined.mapInArrow(number, ", ".join(f"{c} binary" for c in names)), "codes")

    model = Model(layout)
    for turn in range(rounds if n else 0):

        def train(batches, now=model.rows, turn=turn):
            from pyspark import TaskContext

            task = TaskContext.get().partitionId()
            learner = None
            for batch in batches:
                for row in ck.rows_of(batch):
                    ck.release()
                    ids, bounds, codes, two, one = opened(row, layout)
                    learn = np.repeat(learnt(ids, parts, part), np.diff(bounds))
                    learner = learner or Learner(Model(layout, now), 0.2 / (1 + turn), 100_003 * turn + task)
                    learner.learn(two[learn], one[learn], codes[learn])
            if learner is not None:
                yield learner.pieces(task)

        shape = "piece int, part int, weights binary, sums binary"
        changes = coded.select("doc_ids", "bounds", "codes").mapInArrow(train, shape)
        salts = max(1, math.isqrt(coded.rdd.getNumPartitions()))
        some = changes.groupBy("piece", F.pmod("part", F.lit(salts)).alias("salt")).applyInArrow(blend, shape)
        rows = model.rows.copy()
        for r in some.groupBy("piece").applyInArrow(blend, shape).collect():  # the model once
            weights, sums = np.frombuffer(ck.expand(r.weights, np.float32), np.float32), ck.expand(r.sums, np.float32).reshape(-1, DIM + 1)
            rows[r.piece * PIECE : r.piece * PIECE + len(weights)] += sums / weights[:, None]
        model = Model(layout, rows)
    return coded, model, n


def opened(row: dict, layout: Layout):
    """(ids, bounds, codes, codes two before, codes one before) of a chunk."""
    bounds, codes = ck.expand(row["bounds"], np.int64), ck.expand(row["codes"], np.int32)
    return ck.expand(row["doc_ids"], np.int64), bounds, codes, *layout.contexts(codes, bounds)


def scores(coded: DataFrame, model: Model, n: int, parts: int, part: int) -> DataFrame:
    def score(batches):
        for batch in batches:
            for row in ck.rows_of(batch):
                ck.release()
                ids, bounds, codes, two, one = opened(row, model.layout)
                got = np.add.reduceat(model.log_probabilities(two, one, codes), bounds[:-1]) + ck.expand(row["inside"], np.float64)
                yield pa.RecordBatch.from_arrays(
                    [ck.id_array(ids), pa.array(held_out(ids, parts, part), mask=ids == ck.NO_ID), pa.array(np.diff(bounds)), pa.array(ck.expand(row["known"], np.int64)), pa.array(np.full(len(ids), n, np.int64)), pa.array(ck.expand(row["base"], np.float64)), pa.array(got / np.log(10))],
                    names=["doc_id", "held_out", "n_tokens", "n_known", "train_tokens", "base_score", "score"],
                )

    return coded.mapInArrow(score, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")
