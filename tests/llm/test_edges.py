"""Odd rows and columns through every operator on documents: null ids, clashing names, texts above one chunk."""

import random

import pytest
from pyspark.sql import functions as F

from flowmine.llm import chunks, licenses, lm_score, ngram_join, packing, pieces, pseudonyms, suffix_dedup, toxicity
from tests.llm.test_operators import cut_repeats, near_duplicate_classes

tokenizers = pytest.importorskip("flowmine._tokenizer_assets")
CLASHING = ["chunk_id", "at", "n", "s1", "node", "carried", "answers0", "data", "offsets", "bucket", "held_out", "lines", "digest", "sequence_id"]


@pytest.fixture(scope="module")
def odd(spark):
    texts = ["one two three four five six seven", None, "", "one two three four five six seven", "idiot " * 3, "card 4111 1111 1111 1111", "x" * 120, "x" * 120]
    rows = [(k if k not in (2, 5) else None, t) for k, t in enumerate(texts, 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    for k, c in enumerate(CLASHING):
        df = df.withColumn(c, F.lit(k))
    return df.repartition(3)


def test_null_ids_and_clashing_names(spark, odd):
    """Every operator keeps rows without an id, and ignores or carries other columns whatever their names."""
    ids = sorted((r.doc_id for r in odd.select("doc_id").collect()), key=repr)
    labels = spark.createDataFrame([(1, 0)], "doc_id long, toxic int")
    tokens = tokenizers.path("word_bpe_49k.json")
    of = {
        "op1": ngram_join.ngram_join(odd),
        "op2": suffix_dedup.suffix_dedup(odd),
        "op3": pseudonyms.pseudonymise(odd, b"k"),
        "op4": pieces.round_trip(odd, tokenizers.path("piece_bpe_32k.model")),
        "op8": lm_score.lm_score(odd),
        "op9": toxicity.score(odd, labels),
        "op10": licenses.scan(odd),
    }
    for name, df in of.items():
        assert sorted((r.doc_id for r in df.select("doc_id").collect()), key=repr) == ids, name
    assert {r.doc_id for r in packing.pack(odd, tokens).select("doc_id").collect()} == set(ids)
    carried = [c for c in odd.columns if c != "text"]
    want = sorted((tuple(r) for r in odd.select(carried).collect()), key=repr)
    assert sorted((tuple(r) for r in suffix_dedup.suffix_dedup(odd, as_documents=True).select(carried).collect()), key=repr) == want
    kept = ngram_join.ngram_join(odd, as_documents=True)
    assert kept.dtypes == odd.dtypes and kept.count() == 6  # one of the two equal sentences, one of the two long words


def test_texts_above_one_chunk(spark):
    rng = random.Random(7)
    word = lambda: "".join(rng.choice("abcdefghij") for _ in range(5))
    passage = " ".join(word() for _ in range(30))
    long = " ".join(word() for _ in range(chunks.CHUNK_BYTES // 6 + 50_000))
    assert len(long) > chunks.CHUNK_BYTES
    cut = len(long) // 2
    texts = ["short " + passage, long[:cut] + " " + passage + " " + long[cut:], long, passage]
    docs = spark.createDataFrame(list(enumerate(texts, 1)), "doc_id long, text string").repartition(2)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.ngram_join(docs).collect()}
    assert got == near_duplicate_classes(texts) and got[3][1] == 2
    want = {k: v[:3] for k, v in cut_repeats(texts).items()}
    assert {r.doc_id: (r.n_bytes, r.n_removed, r.n_spans) for r in suffix_dedup.suffix_dedup(docs).collect()} == want
    rows = {r.doc_id: r for r in lm_score.lm_score(docs).collect()}
    assert [rows[k].n_tokens for k in (1, 2, 3, 4)] == [len(t.split()) + 1 for t in texts] and all(r.score < 0 for r in rows.values())
    assert sum(r.length for r in packing.pack(docs, tokenizers.path("word_bpe_49k.json")).where("doc_id = 3").collect()) > 1_000_000
