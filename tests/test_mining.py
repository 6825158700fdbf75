"""Miners on worked examples with known answers, and laws they must keep."""

import random

import pytest

from flowmine.operators import baselines, compare, conform, graph, log, mine, noise, relations

CASES = {
    "runs of the sample graph": (["ABCE", "ACDBE", "ACDE"], "AB AC CD CE DB DE BE"),
    "component": (["ABCE", "ACDE", "ADBE"], "AB AC AD BE CE DE"),
    "component broken by a run": (["ABCE", "ACDE", "ADBE", "ADCE"], "AB AC AD DB BC BE CE DE"),
    "missing activity": (["ADCE", "ABCDE"], "AB AC AD BC BD CE DE"),
    "marking": (["ABCF", "ACDF", "ADEF", "AECF"], "AB AC AD AE BC CF DF EF"),
    "several answers": (["ACF", "ADCF", "ABCF", "ADECF"], "AB AC AD BC CF DC DE EC"),
    "ten activities": (["ADBEJ", "AGHEJ", "ADGHBEJ", "AGCFIBEJ"], "AD AG BE CF DB DG EJ FI GC GH HB HE IB"),
    "lost dependencies": (["ACDF", "ADEF", "AECF", "AXCF", "ADYF"], "AC AD AE AX CF DF DY EF XC YF"),
    "one run": (["AE"], "AE"),
}


def edges(df):
    return sorted(r.u + r.v for r in df.select("u", "v").collect())


@pytest.mark.parametrize("name", CASES)
def test_general(spark, name):
    runs, want = CASES[name]
    got = mine.general_dag(log.from_lists(spark, runs))
    assert edges(got) == sorted(want.split())


def test_every_case_is_conformal_in_its_scope(spark):
    for runs, _ in CASES.values():
        v = log.from_lists(spark, runs)
        r = conform.report(v, mine.general_dag(v)).first()
        assert r.complete and r.executable, runs


def test_strict_dependence_is_reported_as_lost(spark):
    v = log.from_lists(spark, CASES["lost dependencies"][0])
    g = mine.general_dag(v)
    assert conform.report(v, g).first().lost == 0
    assert conform.report(v, g, dependence="definition").first().lost == 5


def test_special(spark):
    v = log.from_lists(spark, ["ABCDE", "ACDBE", "ACBDE"])
    assert edges(mine.special_dag(v)) == sorted("AB AC CD BE DE".split())
    assert edges(mine.mine(v)) == edges(mine.special_dag(v))
    with pytest.raises(ValueError):
        mine.special_dag(log.from_lists(spark, ["ADCE", "ABCDE"]))
    assert edges(baselines.special_on_partial(log.from_lists(spark, ["ADCE", "ABCDE"]))) == sorted("AB BC BD CE DE".split())


def test_special_equals_general_and_minimum_on_complete_runs(spark):
    rng = random.Random(3)
    for _ in range(4):
        runs = ["A" + "".join(rng.sample("BCD", 3)) + "E" for _ in range(3)]
        v = log.from_lists(spark, runs)
        got = edges(mine.special_dag(v))
        assert got == edges(mine.general_dag(v))
        assert len(got) == len(baselines.exact_minimum(runs))


def test_cyclic(spark):
    v = log.from_lists(spark, ["ABDCE", "ABDCBCE", "ABCBDCE", "ADE"])
    labelled = mine.cyclic_labelled(v)
    assert sorted(f"{r.u}{r.uo}{r.v}{r.vo}" for r in labelled.collect()) == sorted("A1B1 A1D1 B1C1 B1D1 B2C2 C1B2 C1E1 C2E1 D1C2 D1E1".split())
    merged = mine.cyclic(v)
    assert edges(merged) == sorted("AB AD BC BD CB CE DC DE".split())
    assert conform.merged_report(v, labelled, merged).first().missing == 0
    with pytest.raises(ValueError, match="cyclic"):
        mine.general_dag(v)
    with pytest.raises(ValueError):
        mine.cyclic(v, max_repeat=1)
    plain = log.from_lists(spark, CASES["marking"][0])
    assert edges(mine.cyclic(plain)) == edges(mine.general_dag(plain))


def test_noise_threshold(spark):
    v = log.from_lists(spark, {"ABCDE": 17, "ADCBE": 3})
    for t in (1, 3):
        assert edges(mine.general_dag(v, threshold=t)) == sorted("AB AC AD BE CE DE".split())
    assert edges(mine.general_dag(v, threshold=4)) == sorted("AB BC CD DE".split())
    assert edges(mine.general_dag(v, threshold=4, induced="order")) == sorted("AB AC AD BC BE CD CE DE".split())
    kept = [set(edges(relations.surviving(relations.pair_stats(v), t))) for t in (1, 3, 4, 18)]
    assert all(b <= a for a, b in zip(kept, kept[1:]))
    assert edges(mine.general_dag(v, threshold=100)) == []


def test_ablations(spark):
    v = log.from_lists(spark, CASES["marking"][0])
    assert edges(baselines.without_components(v)) == sorted("AB AC AD AE BC CD CF DE DF EC EF".split())
    partial = log.from_lists(spark, ["ADCE", "ABCDE"])
    assert conform.report(partial, baselines.without_marking(partial)).first().inconsistent == 1


def test_bounds():
    assert noise.best_threshold(100, 0.05) == pytest.approx(18.790182, abs=1e-6)
    assert noise.best_threshold(20, 0.15) == pytest.approx(5.351936, abs=1e-6)
    assert noise.p_false_break(100, 19, 0.05) == pytest.approx(2.5242e-05, rel=1e-4)
    assert noise.p_false_break(100, 19, 0.05, exact=True) == pytest.approx(5.0127e-07, rel=1e-4)
    assert noise.p_false_edge(100, 19) == pytest.approx(5.4735e-05, rel=1e-4)
    assert noise.p_false_edge(100, 19, exact=True) == pytest.approx(1.3514e-10, rel=1e-4)
    assert noise.success_prob(100, 19, 0.05) > noise.success_prob(100, 19, 0.05, "union") > 0.999
    for bad in (0, 0.5, 0.7):
        with pytest.raises(ValueError):
            noise.best_threshold(10, bad)
    with pytest.raises(ValueError):
        noise.p_false_edge(10, 11)


def test_consistency(spark):
    g = graph.edges_frame(spark, "AB AC BE CD CE DE".split())
    got = {"".join(s.activity for s in r.steps): (r.ok, r.reason) for r in conform.check_runs(log.from_lists(spark, ["ACBE", "ADBE", "ABCE", "ACE", "AXE", "ACEB", "ADCE"]), g).collect()}
    assert got["ACBE"][0] and got["ABCE"][0] and got["ACE"][0]
    assert not got["ADBE"][0] and got["AXE"][1] == "unknown activity" and got["ACEB"][1] == "wrong first or last activity"
    assert got["ADCE"][1] == "violated dependency"


def test_dependence(spark):
    rel = lambda runs: {r.u + r.v: r.relation for r in relations.dependence(relations.pair_stats(log.from_lists(spark, runs))).collect()}
    a = rel(["ABCE", "ACDE", "ADBE"])
    assert a["AB"] == "v after u" and a["BD"] == "independent both ways"
    b = rel(["ABCE", "ACDE", "ADBE", "ADCE"])
    assert b["BD"] == "u after v"


def test_graph_operators(spark):
    g = graph.edges_frame(spark, "AB BC AC CD BD".split())
    assert edges(graph.transitive_reduction(g)) == ["AB", "BC", "CD"] == edges(graph.reduce_by_definition(g))
    assert compare.same_closure(g, graph.transitive_reduction(g))
    assert {r.node: r.level for r in graph.topological_order(g).collect()} == {"A": 0, "B": 1, "C": 2, "D": 3}
    loop = graph.edges_frame(spark, "AB BA BC".split())
    assert edges(graph.closure(loop)) == edges(graph.closure(loop, "spark")) == ["AA", "AB", "AC", "BA", "BB", "BC"]
    with pytest.raises(Exception, match="cycle"):
        graph.transitive_reduction(loop).collect()


def test_invariance(spark):
    runs = ["ABCF", "ACDF", "ADEF", "AECF"]
    want = edges(mine.general_dag(log.from_lists(spark, runs)))
    assert edges(mine.general_dag(log.from_lists(spark, runs[::-1] * 3).repartition(7))) == want


def test_degenerate(spark):
    empty = log.from_lists(spark, ["A"]).where("false")
    assert edges(mine.general_dag(empty)) == [] and edges(mine.general_dag(log.from_lists(spark, ["A"]))) == []
    assert edges(mine.cyclic(empty)) == [] and mine.mine(empty).count() == 0


def test_automaton(spark):
    v = log.from_lists(spark, ["SABE", "SBAE"])
    assert baselines.model_size(baselines.prefix_automaton(v)).first().n_states == 8
    assert baselines.model_size(baselines.prefix_automaton(v, 9)).first().n_states == 6
    assert len(edges(mine.general_dag(v))) == 4


def test_vertices_without_edges(spark):
    one = log.from_lists(spark, ["A"])
    r = conform.report(one, mine.general_dag(one)).first()
    assert r.conformal and r.n_cases == 1
    v = log.from_lists(spark, ["AB", "BA", "A"])
    g = mine.general_dag(v)
    assert edges(g) == []
    reasons = {"".join(s.activity for s in r.steps): r.reason for r in conform.check_runs(v, g, vertices=log.vertices(v)).collect()}
    assert reasons == {"AB": "not connected", "BA": "not connected", "A": ""}
    assert conform.check_runs(one, g).first().reason == "unknown activity"  # a graph of its edges alone
    repeated = log.from_lists(spark, ["ABAB"])
    assert conform.report(repeated, mine.cyclic_labelled(repeated), labelled=True).first().executable


def test_extraneous_tells_what_it_cuts(spark):
    g = graph.edges_frame(spark, ["SA", "SB", "SC", "SD", "AE", "BE", "CE", "DE"])
    v = log.from_lists(spark, ["SAE"])
    rows = conform.extraneous(g, v).collect()
    assert len(rows) == 2**4 - 2 and not any(r.truncated for r in rows)
    few = conform.extraneous(g, v, limit=3).collect()
    assert len(few) == 3 and all(r.truncated for r in few)
    short = conform.extraneous(g, v, max_len=3).collect()
    assert sorted("".join(r.run) for r in short) == ["SBE", "SCE", "SDE"] and all(r.truncated for r in short)
    assert [(r.run, r.truncated) for r in conform.extraneous(g, v, max_len=2).collect()] == [(None, True)]


def test_long_runs(spark):
    """A run of 1,500 steps: as many pairs as its occurrences allow, one step at a time."""
    n = 1500
    names = [f"a{k % 300:03d}" for k in range(n)]
    rows = [("long", [(a, k // 300 + 1, k + 1, k + 1) for k, a in enumerate(names)], 1)]
    from flowmine.schema import STEPS

    v = spark.createDataFrame(rows, f"process string, steps {STEPS}, n_cases long")
    p = relations.pair_stats(v, labelled=True)
    assert p.selectExpr("count(*) AS n", "sum(n_before + n_after) AS m").first() == (n * (n - 1) // 2, n * (n - 1) // 2)
    assert p.where("n_before = 1 and (uo > vo or (uo = vo and u > v))").count() == 0


def test_frequent_sequences_equal_the_library(spark):
    from pyspark.ml.fpm import PrefixSpan
    from pyspark.sql import functions as F

    rng = random.Random(5)
    runs = {}
    for _ in range(30):
        r = "".join(rng.choice("ABCD") for _ in range(rng.randint(1, 8)))
        runs[r] = rng.randint(1, 5)
    v = log.from_lists(spark, runs)
    items = v.select(F.transform(log.acts(), lambda a: F.array(a)).alias("sequence"), F.explode(F.sequence(F.lit(1).cast("long"), "n_cases"))).select("sequence")
    want = {("".join(x[0] for x in r.sequence), r.freq) for r in PrefixSpan(minSupport=0.2, maxPatternLength=4).findFrequentSequentialPatterns(items).collect()}
    assert {("".join(r.pattern), r.freq) for r in baselines.frequent_sequences(v, 0.2, 4).collect()} == want


def test_readings_of_the_logger(spark):
    from flowmine.operators import synth

    g = graph.edges_frame(spark, "AB AC BD CD DE BE".split(), "p")
    for add in ("successors", "descendants"):
        runs = ["".join(s.activity for s in r.steps) for r in synth.simulate(g, 200, add=add).collect()]
        assert all(r[0] == "A" and r[-1] == "E" and len(set(r)) == len(r) for r in runs)
        order = {"AB", "AC", "AD", "AE", "BD", "BE", "CD", "CE", "DE"}
        assert all(y + x not in order for r in runs for i, x in enumerate(r) for y in r[i + 1 :])
    with pytest.raises(ValueError):
        synth.simulate(g, 1, add="all")


def test_passes_over_the_log(spark, sf, tmp_path):
    from flowmine.plans import planner
    from flowmine.sources import tables as T

    runs = log.sequences(T.planted_orders(spark, sf))
    assert planner.passes(runs, "orders.parquet") == 1
    # the log is read for its variants alone; both passes of the miner read those
    mined = mine.general_dag(runs)
    assert planner.passes(mined, "orders.parquet") == 0 and planner.passes(mined, "flowmine_variants") == 2
    assert planner.passes(mine.special_dag(runs.where("size(steps) = 5"), check=False), "orders.parquet") == 1
    assert dict(planner.scaling([(10, 100, 1.0), (10, 1000, 10.0), (25, 100, 2.0), (25, 1000, 2.0)])) == pytest.approx({10: 1.0, 25: 0.0})


@pytest.mark.parametrize(
    "name, keys, rows",
    [
        ("b_exact_min", [0, 2], ["A>D", "C>E", "D>C"]),
        ("b_no_scc", [1], ["log>A>C", "log>C>D", "log>D>F"]),
        ("b_special_on_partial", [4], ["log>A>D", "log>C>E", "log>D>C"]),
        ("m_is_dependency_graph", [0], ["sample>0>0>true"]),
        ("m_minimality", [], []),
    ],
)
def test_small_logs_are_dealt_to_the_given_orders(spark, tmp_path, name, keys, rows):
    """What the orders leave out is not in the log; keys in neither run's class but one give one run."""
    import duckdb

    from flowmine import workloads

    spark.createDataFrame([(k,) for k in keys], "o_orderkey long").coalesce(1).write.parquet(f"{tmp_path}/orders.parquet")
    df = workloads.queries()[name](spark, str(tmp_path))
    got = sorted(">".join(str(x).lower() if isinstance(x, bool) else str(x) for x in r) for r in df.collect())
    assert got == rows
    con = duckdb.connect()
    con.execute(f"CREATE VIEW orders AS SELECT * FROM '{tmp_path}/orders.parquet/*.parquet'")
    assert len(con.execute(workloads.oracle_sql()[name]).fetchall()) == len(rows)
