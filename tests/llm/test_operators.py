"""The training-data operators against brute force, with nulls, empty and long texts, ties, repeats and clashing names."""

import hashlib
import math
import random
import re
import zlib
from collections import Counter, defaultdict
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from flowmine.llm import ann_search, exact_search, licenses, lm_score, ngram_join, packing, pieces, pseudonyms, suffix_dedup, toxicity
from flowmine.llm.wordtokens import WordTokens

tokenizers = pytest.importorskip("flowmine._tokenizer_assets")
LONG = " ".join(f"w{k % 977}" for k in range(60_000))


def frame(spark, texts, first=1):
    rows = [(first + k, t, k % 2, "x") for k, t in enumerate(texts)]
    return spark.createDataFrame(rows, "doc_id long, text string, n int, pii_found string")


def sample_texts(seed=5):
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice(["th", "er", "é", "on", "ß", "a"]) for _ in range(rng.randint(1, 4)))
    doc = lambda n: " ".join(word() for _ in range(n))
    base = [doc(rng.choice([3, 30, 120])) for _ in range(40)]
    passage = doc(60)
    texts = list(base)
    for t in base[:20]:  # near copies, at all distances
        w = t.split()
        for _ in range(rng.randint(0, max(1, len(w) // 15))):
            w[rng.randrange(len(w))] = word()
        texts.append(" ".join(w))
    texts += [doc(40) + "\n" + passage + "\n" + doc(20) for _ in range(8)]
    texts += [base[3]] * 5 + [base[3].upper(), None, "", "   ", "a", "A", "a b c d", "a  b\tc\nd", "x" * 300, "x" * 49, "x" * 50, "y" + "x" * 50, LONG, LONG]
    rng.shuffle(texts)
    return texts


def shingle_set(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    return {tuple(w)} if 0 < len(w) < 5 else {tuple(w[i : i + 5]) for i in range(len(w) - 4)}


def near_duplicate_classes(texts):
    sets = {k + 1: shingle_set(t) for k, t in enumerate(texts)}
    root = {k: k for k in sets}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in sets:
        for b in sets:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 75 * len(sets[a] | sets[b]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return {k: (len(s), find(k)) for k, s in sets.items()}


def cut_repeats(texts, width=50):
    seen, out = {}, {}
    for k, t in enumerate(texts, 1):
        b = (t or "").encode()
        gone = bytearray(len(b))
        for p in range(len(b) - width + 1):
            w = b[p : p + width]
            if seen.setdefault(w, k) < k:
                gone[p : p + width] = b"\1" * width
        spans = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        out[k] = (len(b), sum(gone), spans, bytes(c for c, g in zip(b, gone) if not g))
    return out


def test_ngram_join(spark):
    texts = sample_texts()
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.ngram_join(frame(spark, texts).repartition(3)).collect()}
    assert got == near_duplicate_classes(texts)


def test_tree_overlaps():
    rng = np.random.default_rng(1)
    for _ in range(50):
        hub = np.unique(rng.integers(0, 60, 40)).astype(np.uint64)
        sets = [np.unique(rng.integers(0, 60, rng.integers(1, 50))).astype(np.uint64) for _ in range(12)]
        needs = [int(rng.integers(0, 25)) for _ in sets]
        want = [n if (n := len(np.intersect1d(hub, s))) >= need else -1 for s, need in zip(sets, needs)]
        assert ngram_join.tree_overlaps(hub, sets, needs) == want


def test_ngram_join_empty_and_null_ids(spark):
    assert ngram_join.ngram_join(frame(spark, ["a"]).where("false")).count() == 0
    text = "a b c d e f"
    odd = frame(spark, [text, text, "", text + " g", "u v w x y z", "u v w x y z"]).withColumn("doc_id", F.when(F.col("doc_id").isin(1, 4), F.col("doc_id")))
    rows = sorted(((r.doc_id, r.n_shingles, r.component_id) for r in ngram_join.ngram_join(odd).collect()), key=repr)
    assert rows == sorted([(1, 2, 1), (None, 2, 1), (None, 0, None), (4, 3, 4), (None, 2, None), (None, 2, None)], key=repr)
    assert ngram_join.ngram_join(odd, as_documents=True).count() == 4


def test_ngram_join_repeated_ids(spark):
    a, b = ("a%d " * 40 % tuple(range(40))).strip(), ("b%d " * 40 % tuple(range(40))).strip()
    rows = [(5, a), (5, b), (7, a + " x"), (9, b + " y"), (5, a), (11, "p q r s t u")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted((r.doc_id, r.component_id) for r in ngram_join.ngram_join(docs.repartition(3)).collect())
    assert got == [(5, 5), (5, 5), (5, 5), (7, 5), (9, 5), (11, 11)]
    kept = sorted((r.doc_id, r.text) for r in ngram_join.ngram_join(docs.repartition(3), as_documents=True).collect())
    assert kept == sorted([(5, a), (5, b), (11, "p q r s t u")])


def test_components_of_a_long_chain(spark):
    from flowmine.llm.components import components

    n = 400
    names = [(37 * k) % n for k in range(n)]
    chain = spark.createDataFrame(list(zip(names, names[1:])), "a long, b long")
    assert {(r.node, r.component) for r in components(chain).collect()} == {(k, 0) for k in range(1, n)}


def test_suffix_dedup(spark):
    texts = sample_texts(8)
    want = {k: (*v[:3], hashlib.sha256(v[3]).hexdigest()) for k, v in cut_repeats(texts).items()}
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.suffix_dedup(frame(spark, texts).repartition(3)).collect()}
    assert got == want
    assert suffix_dedup.suffix_dedup(frame(spark, ["a"]).where("false")).count() == 0


def test_counts_in_two_steps(spark):
    """More buckets than a chunk may send rows: the same counts through groups of chunks."""
    from flowmine.llm import chunks as ck
    from flowmine.llm import textkernel as tk

    docs = frame(spark, sample_texts(13) * 2).repartition(5)
    table = ck.chunk_table(docs)
    extract = lambda raw, offs: [x for _, x in tk.document_sets(raw, offs, 3)]
    whole = lambda df: {r.chunk_id: ck.chunk_counts([x.asDict() for x in r.answers], 0).tolist() for r in df.groupBy("chunk_id").agg(F.collect_list(F.struct("bucket", "counts")).alias("answers")).collect()}
    want = whole(ck.repeat_counts(table, extract, 1 / 6))
    two = ck.repeat_counts(table, extract, 1 / 6, bucket_keys=800, fan_bits=2)
    assert two.select("bucket").distinct().count() == 4 and whole(two) == want and any(c > 1 for x in want.values() for c in x)

    total = table.agg(F.sum("n_bytes")).first()[0]
    assert total / 40 / 300 > 8
    for a, b in [(lm_score._counts(table, 7, 2, total), lm_score._counts(table, 7, 2, total, bucket_words=300, fan_bits=2))]:
        sums = lambda t: t.select(F.posexplode(F.arrays_zip("n", "v"))).groupBy("pos").agg(F.sum("col.n"), F.sum("col.v")).orderBy("pos").collect()
        top = lambda t: t.select(F.explode("top").alias("t")).select("t.key", "t.c").orderBy(F.desc("c"), "key").collect()
        counts = lambda df: {r.chunk_id: np.concatenate([ck.expand(x["counts"], np.int64) for x in sorted(r.answers, key=lambda x: x["bucket"])]).tolist() for r in df.groupBy("chunk_id").agg(F.collect_list(F.struct("bucket", "counts")).alias("answers")).collect()}
        assert sums(a[1]) == sums(b[1]) and top(a[1]) == top(b[1]) and counts(a[0]) == counts(b[0])


def test_suffix_dedup_of_frequent_grams_and_odd_ids(spark):
    rng = random.Random(12)
    word = lambda: "".join(rng.choice("abcdefgh") for _ in range(6))
    rule, passage = "-" * 24, " ".join(word() for _ in range(12))
    pool = [" ".join(word() for _ in range(rng.randint(1, 8))) for _ in range(6)]
    texts = [rng.choice(pool) + rng.choice([rule, rule[:17], rule + passage]) + rng.choice(pool) + (word() if rng.random() < 0.5 else "") for _ in range(420)]
    want = {k: (*v[:3], hashlib.sha256(v[3]).hexdigest()) for k, v in cut_repeats(texts).items()}
    got = {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in suffix_dedup.suffix_dedup(frame(spark, texts).repartition(3)).collect()}
    assert got == want
    long = "y" * 30 + passage
    rows = [(None, long), (3, long), (3, long), (None, long), (8, long + "z")]
    odd = suffix_dedup.suffix_dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    assert sorted(((r.doc_id, r.n_removed) for r in odd), key=repr) == sorted([(None, len(long)), (None, len(long)), (3, 0), (3, 0), (8, len(long))], key=repr)


def test_long_documents_in_parts(monkeypatch):
    from flowmine.llm import textkernel as tk

    raw = np.frombuffer(" ".join(sample_texts(4)[k] or "" for k in range(60)).encode()[:60_000], np.uint8)
    whole = tk.words(raw, np.array([0, len(raw)])), suffix_dedup.anchors(raw, np.array([0, len(raw)]), 50)
    monkeypatch.setattr(tk, "BLOCK_BYTES", 700)
    parts = tk.words(raw, np.array([0, len(raw)])), suffix_dedup.anchors(raw, np.array([0, len(raw)]), 50)
    for a, b in zip(whole, parts):
        assert all(np.array_equal(x, y) for x, y in zip(a, b))


def test_loser_tree():
    rng = random.Random(2)
    for _ in range(30):
        runs = [sorted("".join(rng.choice("ab") for _ in range(6)).encode() for _ in range(rng.randint(0, 9))) for _ in range(rng.randint(1, 6))]
        common = lambda a, b: next((i for i in range(6) if a[i] != b[i]), 6)
        shared = [[0] + [common(a, b) for a, b in zip(r, r[1:])] for r in runs]
        order, lcp = suffix_dedup.merge_runs(runs, shared)
        its = [iter(r) for r in runs]
        out = [next(its[k]) for k in order]
        assert out == sorted(x for r in runs for x in r)
        assert lcp[1:] == [common(a, b) for a, b in zip(out, out[1:])]


def test_front_coding():
    rng = np.random.default_rng(3)
    rows = rng.integers(0, 2, (200, 12)).astype(np.uint8)
    rows = rows[suffix_dedup.sort_rows(rows)]
    assert [bytes(r) for r in rows] == sorted(bytes(r) for r in rows)
    shared, rest = suffix_dedup.front_code(rows)
    assert (suffix_dedup.front_decode(shared, np.frombuffer(rest, np.uint8), 12) == rows).all()


def test_pseudonyms(spark):
    p = pseudonyms.Pseudonyms(b"k" * 16)
    for n in (1, 2, 3, 10, 97, 1000):
        assert sorted(p.feistel.permute("t", i, n) for i in range(n)) == list(range(n))
    text = "card 4111 1111 1111 1111, mail ann.lee@example.org, ip 10.1.2.3, on 2024-02-29, tel +1 (988) 555-2485, GB82 WEST 1234 5698 7654 32, password=ab12cd34ef"
    new, found = p.apply(text)
    assert found == {"card": 1, "email": 1, "ip": 1, "date": 1, "phone": 1, "iban": 1, "secret": 1}
    assert re.sub(r"\d", "9", new).startswith("card 9999 9999 9999 9999, mail ")
    card = re.search(r"card ([\d ]+),", new)[1].replace(" ", "")
    assert pseudonyms.luhn_digit(card[:-1]) == card[-1] and card != "4111111111111111"
    assert p.apply(text)[0] == new and pseudonyms.Pseudonyms(b"j" * 16).apply(text)[0] != new
    for clean in ("4111 1111 1111 1112", "300.1.2.3", "2024-02-30", "version 4.0 of 12", "000-12-1234", ""):
        assert p.apply(clean) == (clean, {})
    docs = frame(spark, [text, None, "", "nothing here", text])
    rows = pseudonyms.pseudonymise(docs, b"k" * 16).orderBy("doc_id").collect()
    assert [r.pii_found for r in rows] == [7, 0, 0, 0, 7] and rows[0].text == rows[4].text == new and rows[1].text is None
    assert pseudonyms.pseudonymise(docs.where("false"), b"k" * 16).count() == 0


def test_pseudonyms_inside_failed_matches():
    p = pseudonyms.Pseudonyms(b"k" * 16)
    assert tuple(p.ALONE) == p.kinds
    card, iban, mail = "4111 1111 1111 1111", "NO93 8601 1117 947", "alexander@example.com"
    for text, value, kind in (
        (card + " 12/27", card, "card"),
        ("4111111111111111 123", "4111111111111111", "card"),
        ("ID42 " + card, card, "card"),
        ("+44 " + card, card, "card"),
        ("BE68 5390 0754 7034 2024", "BE68 5390 0754 7034", "iban"),
        (iban + " 2024", iban, "iban"),
        ("password: " + mail, mail, "email"),
        ("+1 988 555 2485 2024 1234", "+1 988 555 2485", "phone"),
    ):
        new, found = p.apply("see " + text + " there")
        assert value not in new and found == {kind: 1}, text
        assert new.startswith("see ") and new.endswith(" there")


def test_pseudonyms_link_layouts():
    p = pseudonyms.Pseudonyms(b"k" * 16)
    digits = lambda x: re.sub(r"\D", "", x)
    groups = [
        ["+44 20 7946 0958", "+442079460958", "+44 (20) 7946 0958", "+44-20-7946-0958"],
        ["+1 988 555 2485", "+19885552485", "+1 (988) 555-2485"],
        ["+421 2 5932 0000".replace(" 2 ", " 22 "), "+4212259320000"],
        ["4111 1111 1111 1111", "4111111111111111", "4111-1111-1111-1111"],
        ["GB82 WEST 1234 5698 7654 32", "GB82WEST12345698765432"],
    ]
    for group in groups:
        new = [p.apply(f"see {x} now")[0] for x in group]
        assert len({digits(x) for x in new}) == 1, group
        for x, y in zip(group, new):
            assert f"see {x} now" != y and re.sub(r"[0-9A-Z]", "9", f"see {x} now") == re.sub(r"[0-9A-Z]", "9", y)
    trunk = p.apply("call +44 (0)20 7946 0958 now")[0]
    assert digits(trunk) == "440" + digits(p.apply("call +442079460958 now")[0])[2:]
    assert p.apply("(988) 555-2485")[0].replace("(", "").replace(") ", "-") == p.apply("988-555-2485")[0] and digits(p.apply("+1 988 555 2485")[0])[1:] == digits(p.apply("988-555-2485")[0])
    mails = [p.apply(f"to {x} .")[0] for x in ("bob@x.com", "Bob@x.com", "BOB@X.COM")]
    assert len({m.lower() for m in mails}) == 1 and mails[1][3].isupper() and mails[0] != "to bob@x.com ."
    days = [p.apply(x)[0] for x in ("2024-02-29", "29.02.2024")]
    assert days[0].split("-") == days[1].split(".")[::-1]


def test_pseudonyms_query_against_brute_force(spark, sf):
    """Every row on its own, with the values found by the patterns one by one."""
    from flowmine.llm import queries

    p = pseudonyms.Pseudonyms(queries.PSEUDONYM_KEY)
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    rows = queries.op3_pseudonyms(spark, sf).collect()
    assert len(rows) == len(texts)
    for r in rows:
        text, at, out, found = texts[r.doc_id], 0, [], Counter()
        while at < len(text):  # no search: every position is tried
            hit = p.first_valid(text, at) if any(p.ALONE[k].match(text, at) for k in p.kinds) else None
            if hit is None:
                out.append(text[at])
                at += 1
            else:
                out += [text[at : hit[1]], hit[3]]
                at = hit[2]
                found[hit[0]] += 1
        assert r.text == "".join(out) and r.pii_found == sum(found.values()) and r.pii_kinds == ",".join(f"{k}:{n}" for k, n in sorted(found.items()))


def test_pieces_equal_the_library(spark):
    sentencepiece = pytest.importorskip("sentencepiece")
    path = tokenizers.path("piece_bpe_32k.model")
    lib = sentencepiece.SentencePieceProcessor(model_file=path)
    rng = random.Random(4)
    texts = [t for t in sample_texts(3) if t] + ["".join(rng.choice(list("abcé ÉthE1  \n\t中😀ﬁ.,") + ["▁"]) for _ in range(rng.randrange(25))) for _ in range(200)]
    enc = pieces.Encoder(path)
    for t, ids in zip(texts, enc.encode(texts)):
        assert ids.tolist() == lib.encode(t), t
        assert "▁" in t or enc.decode(ids) == t
    rows = {r.doc_id: r for r in pieces.round_trip(frame(spark, ["a b", None, "", LONG]), path).collect()}
    assert rows[1].same and rows[4].same and rows[2].n_pieces is None and rows[3].n_pieces == 0
    docs = frame(spark, ["Hello  world\n", None, ""])
    back = {r.doc_id: r.text for r in pieces.decode(pieces.encode(docs, path), path).collect()}
    assert back == {1: "Hello  world\n", 2: None, 3: ""}


def test_suffix_array():
    rng = np.random.default_rng(5)
    for _ in range(20):
        codes = rng.integers(0, 3, rng.integers(1, 60))
        order = pieces.suffix_array(codes, len(codes))
        assert [tuple(codes[k:]) for k in order] == sorted(tuple(codes[k:]) for k in range(len(codes)))


def check_packing(rows, ids_of, window):
    by_doc, by_seq = defaultdict(list), defaultdict(list)
    for r in rows:
        by_doc[r.doc_id].append(r)
        by_seq[r.sequence_id].append(r)
    assert set(by_doc) == set(ids_of)
    for k, own in by_doc.items():
        ids, at = ids_of[k], 0
        for r in sorted(own, key=lambda r: r.start):
            assert r.start == at and r.length > 0 and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(ids[at : at + r.length].astype("<u4").tobytes())
            at += r.length
        assert at == len(ids)
    padding = 0
    for own in by_seq.values():
        at = 0
        for r in sorted(own, key=lambda r: r.offset):
            assert r.offset == at
            at += r.length
        assert at <= window
        padding += 0 if at & (at - 1) == 0 else window - at
    return padding


def test_packing(spark):
    path = tokenizers.path("word_bpe_49k.json")
    texts = sample_texts(6)
    base = WordTokens(path).base
    ids_of = {k: np.array(base.encode(t or "", add_special_tokens=False).ids + [2]) for k, t in enumerate(texts, 1)}
    rows = packing.pack(frame(spark, texts).repartition(3), path).collect()
    assert check_packing(rows, ids_of, 4096) == 0
    small = packing.pack(frame(spark, texts).repartition(3), path, window=128, open_windows=4, with_ids=True).collect()
    assert check_packing(small, ids_of, 128) == 0
    assert packing.pack(frame(spark, texts).where("false"), path).count() == 0


def test_word_tokens_equal_the_tokenizer():
    tok = WordTokens(tokenizers.path("word_bpe_49k.json"))
    rng = random.Random(7)
    signs = ["a", "B", "é", "É", " ", "\n", "\x1c", "\x85", "\xa0", "²", "_", "'s", "'re", "'L", "l'", "1", "23", "!", "<|", "endoftext", "|>", "İ", "ß", "Σ", "中", "́"]
    for _ in range(2000):
        t = "".join(rng.choice(signs) for _ in range(rng.randrange(30)))
        raw = np.frombuffer(t.encode(), np.uint8)
        assert tok.block(raw, np.array([0, len(raw)]))[0].tolist() == tok.base.encode(t, add_special_tokens=False).ids, repr(t)


def vectors(spark, seed=1, n=400, dim=16):
    rng = np.random.default_rng(seed)
    rows = [(k, [float(x) for x in rng.normal(size=dim)], 0) for k in range(n)]
    rows += [(n + k, rows[0][1], 1) for k in range(30)]  # equal vectors: ties
    odd = [None, [], [0.0] * dim, [float("nan")] * dim, [None] + [1.0] * (dim - 1), [float("inf")] + [0.0] * (dim - 1), [1.0] * (dim - 1)]
    rows += [(1000 + k, v, 2) for k, v in enumerate(odd)] + [(None, [1.0] * dim, 2)]
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")


def brute_search(df, every, k, scale=None, zero=True):
    rows = [(r.vec_id, np.array(r.embedding, float)) for r in df.collect() if r.vec_id is not None and r.embedding and None not in r.embedding and np.isfinite(r.embedding).all()]
    rows = [(i, np.floor(v * scale) if scale else v) for i, v in rows if zero or v.any()]
    out = {}
    for q, x in rows:
        if q % every == 0:
            best = sorted(((-float(x @ v), i) for i, v in rows if i != q and len(v) == len(x)))[:k]
            out[q] = [(i, -s) for s, i in best]
    return out


def test_exact_search(spark):
    df = vectors(spark)
    got = defaultdict(list)
    for r in exact_search.exact_top_k(df, every=50).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    assert dict(got) == {q: x for q, x in brute_search(df, 50, 10, 1024.0).items() if x}
    assert exact_search.exact_top_k(df.limit(1)).count() == 0 and exact_search.exact_top_k(df.where("false")).count() == 0


def test_statistics_bound():
    rng = np.random.default_rng(2)
    x = np.floor(rng.normal(size=(50, 10)) * 1024)
    for s in exact_search.RESOLUTIONS:
        f = exact_search.statistics(x, s)
        assert (f @ f.T >= x @ x.T - 1e-3).all()


def test_ann_search(spark):
    df = vectors(spark, 3, 600, 32)
    want = brute_search(df, 20, 20, zero=False)
    got = defaultdict(list)
    for r in ann_search.ann_search(df).orderBy("query_id", "rank").collect():
        got[r.query_id].append((r.vec_id, r.score))
    hit = sum(len({i for i, _ in got[q]} & {i for i, _ in x}) for q, x in want.items())
    assert hit >= 0.9 * sum(len(x) for x in want.values())
    exact = {r.vec_id: np.array(r.embedding, float) for r in df.where("vec_id < 1000").collect()}
    for q, x in got.items():
        assert all(abs(s - float(exact[q] @ exact[i])) < 1e-9 for i, s in x if i in exact)
        assert [(-s, i) for i, s in x] == sorted((-s, i) for i, s in x)
    assert ann_search.ann_search(df.where("false")).count() == 0 and ann_search.ann_search(df.limit(1)).count() == 0


def in_order(a, b):
    total = 0.0
    for x, y in zip(a, b):
        total += x * y
    return total


@pytest.mark.parametrize("dim", [1, 24, 70])
def test_searches_with_many_copies(spark, dim):
    rng = np.random.default_rng(dim)
    base = [[float(np.float32(x)) for x in rng.normal(size=dim)] for _ in range(60)]
    rows = [(k, base[(k * 7) % 60 if k % 3 else 0]) for k in range(900)]  # a third of all rows are one vector
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>").withColumn("score", F.lit("x")).repartition(5)
    want = {q: sorted((-in_order(x, v), i) for i, v in rows if i != q)[:20] for q, x in rows if q % 20 == 0}
    got = defaultdict(list)
    for r in ann_search.ann_search(df).orderBy("query_id", "rank").collect():
        assert r["rank"] == len(got[r.query_id]) + 1
        got[r.query_id].append((-r.score, r.vec_id))
    assert dict(got) == want  # to the last bit, ties by id
    exact = defaultdict(list)
    for r in exact_search.exact_top_k(df).orderBy("query_id", "rank").collect():
        exact[r.query_id].append((-r.score, r.vec_id))
    ints = {i: np.floor(np.array(v) * 1024).astype(np.int64) for i, v in rows}
    assert dict(exact) == {q: sorted((-int(ints[q] @ ints[i]), i) for i in ints if i != q)[:10] for q in ints if q % 100 == 0}


def test_codes_estimate_and_bound():
    rng = np.random.default_rng(4)
    x, q = rng.normal(size=(2000, 64)) + 0.3, rng.normal(size=(50, 64))
    center, turn = x.mean(0), ann_search.rotations(64, 7)
    words, factor, missed = ann_search.encode(x, center, turn)
    assert words.shape == (2000, ann_search.BITS // 8)
    error = q @ ann_search.decode(words, factor, center, turn).T - q @ x.T
    deviation = np.sqrt((q**2).sum(1) / 63)[:, None] * missed
    assert abs(error.mean()) < 0.02 * deviation.mean() and (np.abs(error) <= 2.5 * deviation).mean() > 0.97
    # most candidates are told apart without their vectors
    left = [(e >= np.sort(row)[-20]).sum() for e, row in zip(q @ x.T + error + 2.5 * deviation, q @ x.T)]
    assert np.mean(left) < 0.15 * len(x)


def test_lm_score(spark):
    texts = [t if t != LONG else LONG[:4000] for t in sample_texts(9)] * 3
    words = {k: re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")) + [None] for k, t in enumerate(texts, 1)}
    out_of = {k: zlib.crc32(str(k).encode()) % 7 == 2 for k in words}
    counts = Counter(w for k, ws in words.items() if not out_of[k] for w in ws)
    n, v = sum(counts.values()), len(counts)
    rows = {r.doc_id: r for r in lm_score.lm_score(frame(spark, texts)).collect()}
    assert set(rows) == set(words)
    for k, ws in words.items():
        r = rows[k]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (out_of[k], len(ws), sum(counts[w] > 0 for w in ws), n)
        assert r.base_score == pytest.approx(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in ws))
    assert sum(r.score for r in rows.values()) > sum(r.base_score for r in rows.values())
    assert lm_score.lm_score(frame(spark, ["a"]).where("false")).count() == 0


def test_lm_counts_ends_among_commoner_words(spark):
    texts = [" ".join(f"w{(7 * k + d) % 3000}" for k in range(6000)) for d in range(30)]
    rows = lm_score.lm_score(frame(spark, texts)).collect()
    assert sum(r.held_out for r in rows) >= 2
    assert all(math.isfinite(r.score) and r.base_score < 0 for r in rows)


def lm_layout(k=300, seed=3):
    rng = np.random.default_rng(seed)
    keys = rng.permutation(np.unique(rng.integers(0, 2**63, 2 * k).astype(np.uint64)))[:k]
    return lm_score.Layout(keys, np.sort(rng.integers(1, 500, k))[::-1].astype(float), 40, rng.integers(0, 50, 64))


def test_lm_layout():
    x = lm_layout()
    assert (x.codes_of(np.append(x.keys, lm_score.END))[:-1] == x.order).all() and x.codes_of(np.array([lm_score.END]))[0] == x.end
    assert x.codes_of(np.array([64 * 7 + 5], np.uint64))[0] == x.other + 5
    assert sorted(x.slot[x.slot >= 0]) == list(range(x.slots)) and np.diff(x.low).max() <= 17
    for code in np.flatnonzero(x.slot >= 0):
        k = x.cls[code] - x.shared
        assert x.low[k] <= x.slot[code] < x.low[k + 1]
    empty = lm_score.Layout(np.zeros(0, np.uint64), np.zeros(0), 0, np.zeros(64))
    assert empty.slots == 0 and empty.classes == 65
    assert [lm_score.vocabulary_for(n) for n in (0, 10**9, 10**12, 10**14)] == [10_000, 10_000, 63_096, 398_108]


def naive_log_probability(m, u, v, w):
    """Of code w after u, v, from the rows of the model alone."""
    x, d = m.layout, lm_score.DIM
    context = m.rows[u, :d].astype(float) + m.rows[m.b + v, :d]
    energy = lambda rows: rows[:, :d].astype(float) @ context + rows[:, d]
    e = energy(m.rows[m.r : m.inner])
    out = e[x.cls[w]] - np.log(np.exp(e).sum())
    if x.slot[w] >= 0:
        k = x.cls[w] - x.shared
        e = energy(m.rows[m.inner + x.low[k] : m.inner + x.low[k + 1]])
        out += e[x.slot[w] - x.low[k]] - np.log(np.exp(e).sum())
    return out


def test_lm_is_normalised_and_learns_every_token():
    x = lm_layout()
    m = lm_score.Model(x)
    learner = lm_score.Learner(m, 0.2, 1)
    rng = np.random.default_rng(2)
    codes = rng.integers(0, x.begin, 20_000).astype(np.int32)
    rare = [5, 250, 299]  # words that occur once move, and so do their contexts
    codes[np.isin(codes, rare)] = 7
    codes[[500, 9_000, 15_000]] = rare
    two, one = x.contexts(codes, np.array([0, 400, len(codes)]))
    assert two[0] == one[0] == two[1] == one[400] == two[401] == x.begin and (two[402], one[402]) == (codes[400], codes[401])
    before = m.rows.copy()
    learner.learn(two, one, codes)
    assert learner.moved[: x.n].sum() == learner.moved[x.n : m.r].sum() == learner.moved[m.r : m.inner].sum() == len(codes)
    assert learner.moved[m.inner :].sum() == (x.slot[codes] >= 0).sum()
    new = learner.model.rows
    for code in rare:
        assert learner.moved[code] == 1 and (new[code] != before[code]).any() and (new[m.r + x.cls[code]] != before[m.r + x.cls[code]]).any()
    assert (m.rows == before).all()
    got = learner.model.log_probabilities(two[:300], one[:300], codes[:300])
    assert got == pytest.approx([naive_log_probability(learner.model, *t) for t in zip(two[:300], one[:300], codes[:300])], abs=1e-4)
    every = np.arange(x.begin, dtype=np.int32)
    total = np.exp(learner.model.log_probabilities(np.full(len(every), 3), np.full(len(every), x.begin), every)).sum()
    assert total == pytest.approx(1, abs=1e-4)


def test_lm_scores_from_the_model(spark):
    texts = [t if t != LONG else LONG[:3000] for t in sample_texts(10)]
    docs = frame(spark, texts).withColumn("doc_id", F.when(F.col("doc_id") != 6, F.col("doc_id"))).withColumn("score", F.lit(1))
    coded, model, n = lm_score.fit(docs.repartition(3), 7, 2, 2)
    rows = {r.doc_id: r for r in lm_score.scores(coded, model, n, 7, 2).collect()}
    words = {k if k != 6 else None: [*re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or "")), None] for k, t in enumerate(texts, 1)}
    counts = Counter(w for k, ws in words.items() if k and zlib.crc32(str(k).encode()) % 7 != 2 for w in ws)
    assert n == sum(counts.values()) and rows[None].held_out is None
    x = model.layout
    for k, ws in words.items():
        raw = np.frombuffer((texts[(k or 6) - 1] or "").encode(), np.uint8)
        codes = x.codes_of(lm_score.chunk_words(raw, np.array([0, len(raw)]))[0])
        assert len(codes) == len(ws) and all((c >= x.other) == (counts[w] == 0) for c, w in zip(codes, ws))
        two, one = x.contexts(codes, np.array([0, len(codes)]))
        want = sum(naive_log_probability(model, *t) for t in zip(two, one, codes))  # an unknown word has the share (0 + 1) / (0 + 0 + 1)
        assert rows[k].score == pytest.approx(want / math.log(10), rel=1e-4) and rows[k].n_known == sum(counts[w] > 0 for w in ws)


def test_automaton_against_edit_distance():
    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, old = [i] + [0] * len(b), row
            for j, y in enumerate(b, 1):
                row[j] = min(old[j] + 1, row[j - 1] + 1, old[j - 1] + (x != y))
        return row[-1]

    terms = ["aabba", "babab", "abb", "bbbbbb"]
    auto = toxicity.TermAutomaton(terms)
    rng = random.Random(1)
    for _ in range(3000):
        w = "".join(rng.choice("abc") for _ in range(rng.randint(1, 8)))
        near = [distance(w, t) for t in terms if len(t) >= 5 or w == t]
        term, edits = auto.match(w)
        assert (term >= 0) == (min(near) <= 1) and (term < 0 or distance(w, terms[term]) == edits)


def test_toxicity(spark):
    rng = random.Random(2)
    plain = ["w" + chr(97 + k // 26) + chr(97 + k % 26) for k in range(300)]
    texts, labels = [], []
    for k in range(600):
        w = [rng.choice(plain) for _ in range(40)]
        bad = k % 8 == 0
        if bad:
            for _ in range(3):
                w.insert(rng.randrange(len(w)), rng.choice(["zorgling", "frumpkin", "idiot"]))
        texts.append(" ".join(w))
        labels.append((k + 1, int(bad)))
    texts += [None, "", LONG, "you zorgl1ng and frumpkim, idiot!"]
    docs = frame(spark, texts)
    table = spark.createDataFrame(labels + [(None, 1), (5000, None)], "doc_id long, toxic int")
    rows = {r.doc_id: r for r in toxicity.score(docs, table).collect()}
    assert len(rows) == len(texts) and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows.values())
    held = [k for k, _ in labels if zlib.crc32(str(k).encode()) % 5 == 0]
    assert all(rows[k].held_out for k in held) and all(rows[k].predicted == dict(labels)[k] for k in held)
    assert [rows[601 + k].predicted for k in range(4)] == [0, 0, 0, 1]
    kept = toxicity.keep_clean(docs, table)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.select("doc_id").collect()} == {k for k, r in rows.items() if not r.predicted}
    none = toxicity.score(docs.limit(3), table.where("false"))
    assert none.count() == 3 and toxicity.score(docs.where("false"), table).count() == 0


def test_terms_beside_typographic_signs():
    m = toxicity.Matcher(["idiot", "moron"])
    for text in ("“idiot”", "idiot—you", "«\u00a0idiot\u00a0»", "、idiot。", "well…idlot"):
        raw = text.encode()
        assert m.features(np.frombuffer(raw, np.uint8), np.array([0, len(raw)]), np.array([3.0, 3.0]))[0].any(), text
    m.automaton.forget()
    assert m.automaton.match("morron") == (1, 1)


def test_toxicity_scores_against_brute_force(spark, sf):
    """The whole query's scores from plain edit distances over each text's words."""
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    model = toxicity.fit(docs, labels)
    rows = {r.doc_id: r for r in toxicity.score(docs, labels).collect()}

    def near(a, b):
        if a == b:
            return 0
        if abs(len(a) - len(b)) > 1 or len(b) < 5:
            return 2
        k = next((i for i in range(min(len(a), len(b))) if a[i] != b[i]), min(len(a), len(b)))
        return 1 if a[k + 1 :] == b[k + 1 :] or a[k:] == b[k + 1 :] or a[k + 1 :] == b[k:] else 2

    for r in docs.collect():
        hits, words = [], re.findall(rb"[0-9A-Za-z@$*'\x80-\xff-]+", (r.text or "").encode())
        for place, w in enumerate(words):
            for part in re.split(r"[^\w@$*'-]+", w.decode("utf-8", "replace").lower()):
                part = part.strip("@$*'-")
                found = sorted((e, k) for k, t in enumerate(model.terms) if part and (e := near(part, t)) < 2)
                if part in toxicity.REPORTING or found:
                    hits.append((place, found if part not in toxicity.REPORTING else None))
                    break
        reports = [place for place, f in hits if f is None]
        terms = [(place, f[0]) for place, f in hits if f is not None]
        quoted = '"' in (r.text or "") or any(c in (r.text or "") for c in "“”«»„")
        if quoted and terms:
            continue  # the marks' pairing has a test of its own
        abuse = quote = fuzzy = top = 0.0
        for place, (edits, k) in terms:
            weight = model.weights[k]
            if edits:
                fuzzy += weight
            elif any(abs(place - x) <= toxicity.WINDOW for x in reports):
                quote += weight
            else:
                abuse, top = abuse + weight, max(top, weight)
        x = [np.log1p(abuse), np.log1p(quote), np.log1p(fuzzy), np.log1p(len({k for _, (_, k) in terms})), min(1.0, len(terms) / max(len(words), 1) * 10), top, float(abuse > 0)]
        p = model.probabilities(np.array([x if terms else [0.0] * 7]))[0]
        assert rows[r.doc_id].score == pytest.approx(p), (r.doc_id, terms)


def test_quotation_counts_apart():
    m = toxicity.Matcher(["idiot"])
    w = np.array([3.0])
    raw = 'he said "you idiot" then\nyou idiot go'.encode()
    x = m.features(np.frombuffer(raw, np.uint8), np.array([0, 24, len(raw)]), w)
    assert x[0][0] == 0 and x[0][1] > 0 and x[1][0] > 0 and x[1][1] == 0


def test_licenses(spark):
    mit = "The MIT License\nCopyright (c) 2020 Someone\n\n" + licenses._MIT_BODY.replace(". ", ".\n\n").upper()
    docs = frame(spark, [mit, None, "", "intro\nReleased under the MIT Licence\nmore", "some text", mit + " and more", mit])
    rows = {r.doc_id: r for r in licenses.scan(docs).collect()}
    assert [rows[k].license_id for k in range(1, 8)] == ["MIT", None, None, None, None, None, "MIT"]
    assert rows[4].notices == "MIT" and rows[5].notices == "" and licenses.scan(docs.where("false")).count() == 0


def test_licenses_in_usual_layouts(spark):
    notice = "Copyright (c) 2020, Jane Doe <jane@example.org>\n\n"
    isc = licenses._PERMISSION + licenses._ISC_NOTICE.replace("above copyright", "above\ncopyright") + "\n\n" + licenses._ISC_WARRANTY.strip()
    bsd = (licenses._BSD_HEAD + licenses._BSD_THIRD + licenses._BSD_TAIL).replace("copyright", "\ncopyright").replace("COPYRIGHT", "\nCOPYRIGHT")
    starred = bsd
    for k in "123":
        starred = starred.replace(f" {k}. ", "\n\n* ")
    mit = licenses._MIT_BODY.replace("The above copyright", "\n\nThe above\ncopyright").replace("COPYRIGHT HOLDERS", "\nCOPYRIGHT HOLDERS")
    texts = ["ISC License\n\n" + notice + isc, "Copyright Jane Doe\n\n" + mit, "The MIT License (MIT)\n\n" + notice + mit, notice + bsd, notice + starred, notice + mit + "\nand more"]
    rows = {r.doc_id: r.license_id for r in licenses.scan(frame(spark, texts)).collect()}
    assert [rows[k] for k in range(1, 7)] == ["ISC", "MIT", "MIT", "BSD-3-Clause", "BSD-3-Clause", None]


def test_licenses_of_complete_public_texts(spark):
    """Texts that this machine happens to hold; each is found whole, and not with a sentence more."""
    folder = Path("/usr/share/common-licenses")
    names = {"Apache-2.0": "Apache-2.0", "GPL-2": "GPL-2.0", "GPL-3": "GPL-3.0", "LGPL-2.1": "LGPL-2.1", "LGPL-3": "LGPL-3.0", "MPL-2.0": "MPL-2.0", "CC0-1.0": "CC0-1.0"}
    held = {f: n for f, n in names.items() if (folder / f).exists()}
    if not held:
        pytest.skip("no license texts here")
    texts = [(folder / f).read_text(errors="replace") for f in held]
    rows = {r.doc_id: r.license_id for r in licenses.scan(frame(spark, [*texts, *(t + "\nAnd more." for t in texts), *(t.upper().replace("\n", "\n\n") for t in texts)])).collect()}
    n = len(texts)
    assert [rows[k] for k in range(1, 3 * n + 1)] == [*held.values(), *[None] * n, *held.values()]


def test_license_steps_and_their_hint(spark):
    odd = ["https://x.y/z", "a-https://b http:/c", "sub-licence v2.0 Version  3.0", "whilst fulfil licensesed ver 1.0", "v 3 of 2 0", "non-commercial copyright owner", "Copyright 2020 A\nmit licence", "\n\n", "é — ü"]
    rows = {r.doc_id: r.canonical_digest for r in licenses.scan(frame(spark, odd)).collect()}
    for k, t in enumerate(odd, 1):
        x = t.lower()
        for pattern, new in licenses.STEPS:
            x = re.sub(pattern, new.replace("$1", r"\1"), x)
        assert rows[k] == hashlib.md5(x.replace("\\1", "").strip(" ").encode()).hexdigest(), t


def test_licenses_behind_long_runs_of_other_characters(spark):
    """A run of separators may be as long as a text, in the texts and in the lines that are looked up."""
    runs = ["\u0434" * 300_000, "-=" * 150_000, "http://" * 60_000, "\U0001f600 " * 150_000]
    texts = [*runs, *(f"{r} Released under the MIT License. {r}" for r in runs), "a permission: " + " " * 200_000 + "b"]
    rows = {r.doc_id: r for r in licenses.scan(frame(spark, texts)).collect()}
    empty, notice = (hashlib.md5(x.encode()).hexdigest() for x in ("", "released under the mit license"))
    assert [rows[k].canonical_digest for k in range(1, 9)] == [empty] * 4 + [notice] * 4
    assert all(rows[k].license_id == rows[k].notices == "MIT" for k in range(5, 9)) and rows[9].license_id is None
