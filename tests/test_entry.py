"""The driver's contract, and every query beside its SQL on the smallest scale."""

import duckdb
import pytest

import __spark_entry__
from flowmine import workloads

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return c


def test_entry(spark):
    assert __spark_entry__.entry(spark).count() == 6


def test_registry():
    assert set(__spark_entry__.oracle_sql()) <= set(__spark_entry__.queries())


#: at this scale some vertex tables are too small, and a million runs take their time
SLOW = [k for k in workloads.queries() if k.startswith(("w_grid_n50", "w_grid_n100")) or k.endswith("_m1000000")]


@pytest.mark.parametrize("name", [k for k in workloads.queries() if k not in SLOW])
def test_query(spark, sf, con, name):
    got = workloads.queries()[name](spark, sf)
    columns = sorted(got.columns)
    rows = sorted((tuple(r[c] for c in columns) for r in got.collect()), key=repr)
    sql = workloads.oracle_sql().get(name)
    if sql is None:
        return
    result = con.execute(sql)
    names = [d[0] for d in result.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    assert rows == sorted((tuple(r[k] for k in at) for r in result.fetchall()), key=repr)


def test_small_dictionaries_are_refused(spark, sf):
    with pytest.raises(ValueError, match="supplier"):
        workloads.vertex_table(spark, sf, 100)


def test_grid_has_the_published_shape(spark, sf):
    """Edge counts as published; recall rises with the runs and falls with the vertices, small graphs are found from few runs."""
    rows = {(n, m): workloads.queries()[f"w_grid_n{n}_m{m}"](spark, sf).first() for n in (10, 25) for m in (100, 1000, 10_000)}
    assert [rows[n, 100].present for n in (10, 25)] == [24, 224]
    for n in (10, 25):
        recall = [rows[n, m].recall for m in (100, 1000, 10_000)]
        assert recall == sorted(recall) and recall[-1] == 1.0 and rows[n, 10_000].verdict == "supergraph"
    assert rows[10, 100].recall == 1.0 and all(rows[10, m].recall >= rows[25, m].recall for m in (100, 1000, 10_000))


@pytest.mark.parametrize("n, edges", [(10, 24), (25, 224), (50, 1058), (100, 4569)])
def test_drawn_graphs(spark, n, edges):
    from flowmine.operators import synth

    g = [(r.u, r.v) for r in synth.random_dag(synth.vertex_table(spark, n), edges=edges).collect()]
    number = lambda x: int(x[1:])
    assert len(g) == len(set(g)) == edges and all(number(u) < number(v) for u, v in g)
    assert {number(u) for u, _ in g} == set(range(n - 1)) and {number(v) for _, v in g} == set(range(1, n))
