"""The pipeline's stages on their own inputs, against brute force, and the registered queries."""

import duckdb
import pytest

import __spark_entry__
import corpus_pipeline
from flowmine.llm import queries as llm
from tests.llm.test_operators import cut_repeats, near_duplicate_classes


def rows_of(df):
    return {r.doc_id: r for r in df.collect()}


@pytest.fixture(scope="module")
def staged(spark, sf, tmp_path_factory):
    """(input, output) of each stage."""
    docs, out = spark.read.parquet(f"{sf}/documents.parquet"), {}
    for name, stage in corpus_pipeline.STAGES:
        path = str(tmp_path_factory.mktemp(name) / "out")
        stage(spark, docs, sf).write.parquet(path)
        new = spark.read.parquet(path)
        out[name] = (docs, new)
        docs = new
    return out


def test_columns(staged):
    for name, (before, after) in staged.items():
        if name != "packing":
            assert after.dtypes == before.dtypes, name


def test_near_duplicates(staged):
    before, after = staged["ngram_join"]
    ids = sorted(rows_of(before))
    texts = [rows_of(before)[k].text for k in ids]
    classes = near_duplicate_classes(texts)
    want = {ids[k - 1] for k, (_, c) in classes.items() if c == k}
    assert set(rows_of(after)) == want


def test_repeats(staged):
    before, after = staged["suffix_dedup"]
    b, a = rows_of(before), rows_of(after)
    ids = sorted(b)
    want = cut_repeats([b[k].text for k in ids])
    assert set(a) == set(ids)
    for place, k in enumerate(ids, 1):
        assert a[k].text == want[place][3].decode("utf-8", "ignore") and a[k].n_chars == len(a[k].text)


def test_personal_data(staged):
    before, after = staged["pii"]
    b, a = rows_of(before), rows_of(after)
    changed = [k for k in b if a[k].text != b[k].text]
    assert changed and all("@" in b[k].text or any(c.isdigit() for c in b[k].text) or "token" in b[k].text or "password" in b[k].text for k in changed)


def test_packing(staged):
    before, after = staged["packing"]
    assert {r.doc_id for r in after.select("doc_id").distinct().collect()} == set(rows_of(before))


def test_run(spark, sf, staged):
    assert corpus_pipeline.run(spark, sf).drop("sequence_id", "offset").count() == staged["packing"][1].count()


def test_registered(spark, sf):
    names = __spark_entry__.queries()
    assert [sum(k.startswith(f"op{n}_") for k in names) for n in range(1, 11)] == [1] * 10 and "pipeline" in names
    con = duckdb.connect()
    for table in ("documents", "embeddings"):
        con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    for name, sql in llm.oracle_sql().items():
        got = llm.queries()[name](spark, sf)
        columns = sorted(got.columns)
        result = con.execute(sql)
        at = [[d[0] for d in result.description].index(c) for c in columns]
        assert sorted((tuple(r[c] for c in columns) for r in got.collect()), key=repr) == sorted((tuple(r[k] for k in at) for r in result.fetchall()), key=repr)
