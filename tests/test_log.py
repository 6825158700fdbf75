"""Log preparation, sources, sinks, conditions, streams and SQL functions."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from flowmine import scratch, sinks
from flowmine.functions import udfs
from flowmine.operators import compare, conditions, graph, log, mine, noise, relations, synth
from flowmine.sources import tables as T
from flowmine.streaming import stream

T0 = dt.datetime(2024, 1, 1)


def records(spark, rows):
    return spark.createDataFrame([(c, a, k, T0 + dt.timedelta(hours=h), n) for n, (c, a, k, h) in enumerate(rows)], "c long, a string, k string, t timestamp_ntz, n long")


def test_start_end_pairing(spark):
    df = records(spark, [(1, "A", "START", 0), (1, "A", "END", 2), (1, "B", "START", 1), (1, "B", "END", 3), (1, "C", "START", 4), (1, "C", "END", 5), (1, "D", "END", 6), (None, "A", "START", 1), (1, None, "END", 1)])
    inst = log.normalize(df, "c", "a", "t", event_type="k", tie="n")
    assert inst.count() == 4 and log.normalize(df, "c", "a", "t", event_type="k", tie="n", unmatched="drop").count() == 3
    with pytest.raises(Exception, match="partner"):
        log.normalize(df, "c", "a", "t", event_type="k", tie="n", unmatched="fail").collect()
    pairs = {r.u + r.v: (r.n_before, r.n_after, r.n_overlap) for r in relations.pair_stats(log.sequences(inst)).collect()}
    assert pairs["AB"] == (0, 0, 1) and pairs["BC"] == (1, 0, 0)
    assert relations.cancel_two_way(relations.pair_stats(log.sequences(inst))).where("u = 'A' and v = 'B'").count() == 0


def test_overlap_refutes_an_order_seen_elsewhere(spark):
    df = records(spark, [(1, "A", "START", 0), (1, "A", "END", 1), (1, "B", "START", 2), (1, "B", "END", 3), (2, "A", "START", 0), (2, "A", "END", 5), (2, "B", "START", 2), (2, "B", "END", 7)])
    p = relations.pair_stats(log.sequences(log.normalize(df, "c", "a", "t", event_type="k", tie="n")))
    assert relations.cancel_two_way(p).count() == 0 and relations.cancel_two_way(p, overlap="ignore").count() == 1


def test_ties(spark):
    df = records(spark, [(1, "A", "", 0), (1, "B", "", 0), (1, "C", "", 1)])
    inst = log.normalize(df, "c", "a", "t", tie="n")
    n = lambda ties: relations.pair_stats(log.sequences(inst, ties)).agg(F.sum("n_overlap")).first()[0]
    assert n("order") == 0 and n("concurrent") == 1


def test_terminals_and_labels(spark):
    v = log.from_lists(spark, ["ABAB"])
    assert [(s.activity, s.occ) for s in log.label_instances(v).first().steps] == [("A", 1), ("B", 1), ("A", 2), ("B", 2)]
    t = log.add_terminals(v).first().steps
    assert (t[0].activity, t[-1].activity, t[0].s < t[1].s, t[-1].s > t[-2].s) == ("__begin__", "__finish__", True, True)


def test_planted_process(spark, sf):
    g = mine.mine(log.sequences(T.planted_orders(spark, sf)))
    assert sorted(r.u + r.v for r in g.collect()) == "AB AC BE CD CE DE".split()


def test_injection_is_independent_of_partitions(spark, sf):
    s = log.sequences(T.planted_orders(spark, sf))
    for kind in ("swap", "drop", "insert"):
        a, b = noise.inject(s, kind, 0.2), noise.inject(s.repartition(9), kind, 0.2)
        assert a.exceptAll(b).count() == 0 and 0 < a.exceptAll(s).count() < s.count() / 3
    with pytest.raises(ValueError):
        noise.inject(s, "other", 0.1)


def test_conditions(spark, sf):
    t = conditions.training_set(T.planted_orders(spark, sf), graph.edges_frame(spark, "AB AC CD CE".split(), "orders"))
    scores = {r.u + r.v: r.accuracy for r in conditions.evaluate(t, conditions.rules(spark, conditions.learn(t))).collect()}
    assert scores == {"AB": 1.0, "AC": 1.0, "CD": 1.0, "CE": 1.0}
    trees = conditions.learn_mllib(t)
    assert set(trees) == {("orders", "A", "B"), ("orders", "C", "D")}
    stump = conditions.stump(t).where("u = 'C' and v = 'D'").first()
    assert stump.right == stump.n and stump.threshold <= 250_000


def test_synthetic_recall_rises(spark):
    g = synth.random_dag(synth.vertex_table(spark, 12), 0.6)
    recall = []
    for m in (5, 50, 500):
        recall.append(compare.edge_scores(mine.general_dag(synth.simulate(g, m)), g).first().recall)
    assert recall == sorted(recall) and recall[-1] == 1.0
    again = synth.simulate(g, 50)
    assert again.exceptAll(synth.simulate(g, 50).repartition(5)).count() == 0


def test_execute_gives_back_the_model(spark):
    g = graph.edges_frame(spark, "AB AC BE CD CE DE".split())
    cases = spark.range(400).select(F.lit("log").alias("process"), F.col("id").alias("case_id"), (F.col("id") % 3).alias("x"), (F.col("id") % 5).alias("y"))
    runs = synth.execute(g, {("A", "B"): "x > 0", ("C", "D"): "y < 2"}, cases)
    assert compare.same_edges(mine.general_dag(runs), g)


def test_stream_equals_batch(spark, sf, tmp_path):
    events = spark.read.parquet(f"{sf}/events.parquet")
    n = events.count()
    for k in range(4):
        events.where((F.col("event_id") >= k * n // 4) & (F.col("event_id") < (k + 1) * n // 4)).coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    closing = events.orderBy(F.desc("event_id")).limit(1).withColumns({"ts": F.col("ts") + F.expr("INTERVAL 30 DAYS"), "user_id": F.lit(10_000).cast("long"), "event_id": F.lit(10**9).cast("long")})
    batch = stream.session_cases(stream.as_events(events))
    want = {(r.process, tuple(r.acts), r.n_cases) for r in stream.summarise(batch).collect()}
    for name, cases in (("session", stream.session_cases), ("state", stream.assemble_cases)):
        store = stream.SummaryStore(spark, str(tmp_path / name))
        source = lambda: cases(stream.as_events(stream.read(spark, str(tmp_path / "in"), events.schema)))  # noqa: B023, E731
        stream.run_to_end(source().select("process", "case_id", "acts"), store, str(tmp_path / f"{name}-check"))
        if name == "session":
            closing.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
        # a second start goes on where the first ended
        stream.run_to_end(source().select("process", "case_id", "acts"), store, str(tmp_path / f"{name}-check"))
        got = {(r.process, tuple(r.acts), r.n_cases) for r in store.read().collect()}
        assert got == want, name


def test_summaries_add_up(spark, sf):
    cases = log.sequences(T.events_log(spark, sf)).select("process", "case_id", log.acts().alias("acts"))
    parts = [stream.summarise(cases.where(F.col("case_id") % 2 == k)) for k in (0, 1)]
    whole = stream.summarise(cases)
    assert stream.merge_summaries(*parts).exceptAll(whole).count() == 0
    assert stream.refresh(whole).exceptAll(mine.cyclic(log.sequences(T.events_log(spark, sf)))).count() == 0


def test_store_replay_changes_nothing(spark, tmp_path):
    store = stream.SummaryStore(spark, str(tmp_path / "s"))
    cases = spark.createDataFrame([("p", 1, ["A", "B"])], "process string, case_id long, acts array<string>")
    for _ in range(2):
        store.write(cases, 0)
    assert store.read().first().n_cases == 1


def test_sinks_and_sources(spark, tmp_path):
    g = graph.edges_frame(spark, ["AB", "BC"])
    for fmt in ("parquet", "json", "dot"):
        sinks.write_model(g, str(tmp_path / fmt), fmt)
    assert spark.read.text(str(tmp_path / "dot")).first().value == 'digraph "log" { "A" -> "B"; "B" -> "C"; }'
    (tmp_path / "log.json").write_text('{"process":"p","case_id":1,"activity":"A","ts":"2024-01-01T00:00:00"}\nnonsense\n')
    rows = T.read_log(spark, str(tmp_path / "log.json")).collect()
    assert len(rows) == 2 and sum(r._bad is not None for r in rows) == 1


def test_sql_functions(spark):
    udfs.register(spark, log.from_lists(spark, ["ABCE", "ACDBE", "ACDE"]))
    assert spark.sql("SELECT * FROM ordered_pairs(array('A','B','C'))").count() == 3
    assert sorted(map(tuple, spark.sql("SELECT * FROM reduce_edges(array('A->B','B->C','A->C'))").collect())) == [("A", "B"), ("B", "C")]
    assert spark.sql("SELECT path_exists(array(named_struct('u','A','v','B'), named_struct('u','B','v','C')), 'A', 'C') AS x").first().x
    assert spark.sql("SELECT count(*) AS n FROM edges").first().n == 7


def test_scratch_scope(spark, tmp_path):
    with scratch.scope(spark):
        gone = scratch.materialise(spark.range(5), "a", bucket_by="id")
        kept = scratch.materialise(gone.where("id > 1"), "b", keep=True)
    assert kept.count() == 3
    with pytest.raises(Exception, match="exist|NOT_FOUND"):
        gone.count()


def test_sql_names_without_other_operators(tmp_path):
    """From a folder of its own, in a fresh session: the package travels with the first operator."""
    import subprocess
    import sys
    from pathlib import Path

    code = """
import sys; sys.path.insert(0, sys.argv[1])
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").getOrCreate()
from flowmine.functions import udfs
udfs.register(spark)
print("found", [tuple(r) for r in spark.sql("SELECT * FROM reduce_edges(array('A->B', 'B->C', 'A->C')) ORDER BY u").collect()])
"""
    root = str(Path(__file__).resolve().parent.parent)
    done = subprocess.run([sys.executable, "-c", code, root], cwd=tmp_path, capture_output=True, text=True, timeout=300, env={k: v for k, v in __import__("os").environ.items() if k != "PYTHONPATH"})
    assert "found [('A', 'B'), ('B', 'C')]" in done.stdout, done.stderr[-2000:]


def test_rolling_rate_of_odd_times_without_a_sliding_frame(spark, tmp_path):
    """Ties, times exactly a day and a microsecond apart, before 1970 and missing ones; no frame is read again for each of its rows."""
    import duckdb

    from flowmine import workloads

    day, us = dt.timedelta(days=1), dt.timedelta(microseconds=1)
    times = [T0, T0, T0 + day, T0 + day + us, T0 - us, T0 + 3 * day, None, None, dt.datetime(1969, 12, 31, 23, 30), dt.datetime(1970, 1, 1, 0, 10), dt.datetime(1970, 1, 1, 23, 30)]
    rows = [(k if k != 4 else None, t, kind) for k, (t, kind) in enumerate((t, kind) for kind in ("a", "b", None) for t in times[: 9 if kind == "b" else 11])]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, event_type string").write.parquet(f"{tmp_path}/events.parquet")
    df = workloads.queries()["q_rolling_rate"](spark, str(tmp_path))
    con = duckdb.connect()
    con.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    want = con.execute(workloads.oracle_sql()["q_rolling_rate"]).fetchall()
    assert sorted(map(tuple, df.collect()), key=repr) == sorted(want, key=repr)
    assert "RangeFrame, -" not in df._jdf.queryExecution().optimizedPlan().toString()


def test_state_is_held_by_buckets_in_few_partitions(spark, tmp_path):
    """Cases closed from a bucket's state are those of the log, gaps, lateness and a missing id included, whatever a shuffle's partitions."""
    import os

    at = lambda h: T0 + dt.timedelta(hours=h)
    rows = [("p", c, a, at(h), k) for k, (c, a, h) in enumerate((c, a, h) for c in [*range(40), None] for a, h in (("B", 2), ("A", 1), ("C", 20)))]
    big = (1 << 53) + 1
    rows += [("p", big, "X", at(1), 900), ("flush", -1, "flush", at(500), 901)]
    spark.createDataFrame(rows, stream.EVENTS).coalesce(1).write.parquet(f"{tmp_path}/in")
    usual = spark.conf.get("spark.sql.shuffle.partitions")
    spark.conf.set("spark.sql.shuffle.partitions", "64")
    try:
        out = []
        cases = stream.assemble_cases(stream.read(spark, f"{tmp_path}/in", stream.EVENTS), buckets=4)
        store = type("Kept", (), {"write": staticmethod(lambda df, batch: out.extend(df.collect()))})
        stream.run_to_end(cases, store, f"{tmp_path}/checkpoint")
        assert spark.conf.get("spark.sql.shuffle.partitions") == "64"
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", usual)
    got = sorted((repr(r.case_id), "".join(r.acts), r.late) for r in out)
    assert got == sorted([(repr(big), "X", False), *((repr(c), *x) for c in [*range(40), None] for x in (("AB", True), ("C", False)))])
    assert len([x for x in os.listdir(f"{tmp_path}/checkpoint/state/0") if x.isdigit()]) < 64
