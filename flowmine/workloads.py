"""Registered queries: every method, baseline, measure and operator on the given tables, with DuckDB SQL beside it.

The SQL is written from the definitions (self joins and recursive queries); the Spark side uses arrays,
bit sets and single aggregates, so that the two can disagree.
"""

from __future__ import annotations

import hashlib
import math
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine import scratch, shipping
from flowmine.operators import baselines, compare, conditions, conform, graph, log, mine, noise, relations, synth
from flowmine.schema import STEPS
from flowmine.sources import tables as T

_QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
_SQL: dict[str, str] = {}


def query(sql: str | None = None):
    def keep(fn):
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            shipping.ensure(spark)
            return fn(spark, sf_dir)

        _QUERIES[fn.__name__] = run
        if sql is not None:
            _SQL[fn.__name__] = sql
        return fn

    return keep


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


# ------------------------------------------------------------------ logs, on both sides


def events_first(spark, d):
    return log.sequences(log.first_only(T.events_log(spark, d)))


def events_all(spark, d):
    return log.sequences(T.events_log(spark, d))


def orders_runs(spark, d, **options):
    return log.sequences(T.planted_orders(spark, d, **options))


def conversations(spark, d):
    return log.sequences(T.conversations_log(spark, d))


def text(c) -> F.Column:
    return F.array_join(c, ">")


FIGURE_1 = ["AB", "AC", "BE", "CD", "CE", "DE"]
FIGURE_1_SQL = "(VALUES ('A','B'),('A','C'),('B','E'),('C','D'),('C','E'),('D','E')) f(u, v)"

EVENTS = """ev AS (SELECT 'events' AS process, user_id * 100000 + date_diff('day', DATE '1970-01-01', ts::DATE) AS case_id, event_type AS activity, ts, event_id,
  row_number() OVER (PARTITION BY user_id, ts::DATE, event_type ORDER BY ts, event_id) AS occ FROM events)"""
EVENTS_ALL = EVENTS + ", steps AS (SELECT process, case_id, activity, occ, row_number() OVER (PARTITION BY case_id ORDER BY ts, event_id) AS pos FROM ev)"
EVENTS_FIRST = EVENTS + ", steps AS (SELECT process, case_id, activity, 1 AS occ, row_number() OVER (PARTITION BY case_id ORDER BY ts, event_id) AS pos FROM ev WHERE occ = 1)"
_PLANTED = """planted AS (SELECT o_orderkey AS case_id, o_orderpriority, o_totalprice, o_custkey,
  CASE WHEN o_orderpriority = '5-LOW' THEN CASE WHEN o_totalprice > 250000 THEN 'ACDE' ELSE 'ACE' END
       WHEN o_totalprice > 250000 THEN CASE o_orderkey % 3 WHEN 0 THEN 'ABCDE' WHEN 1 THEN 'ACBDE' ELSE 'ACDBE' END
       ELSE CASE o_orderkey % 2 WHEN 0 THEN 'ABCE' ELSE 'ACBE' END END AS run FROM orders)"""


def planted_sql(swapped: bool = False, segment: bool = False, where: str = "true") -> str:
    run = "CASE WHEN case_id % 20 = 7 THEN replace(run, 'CD', 'DC') ELSE run END" if swapped else "run"
    process, source = ("c_mktsegment", "planted JOIN customer ON c_custkey = o_custkey") if segment else ("'orders'", "planted")
    return f"""{_PLANTED}, runs AS (SELECT {process} AS process, case_id, {run} AS run FROM {source} WHERE {where}),
    steps AS (SELECT process, case_id, substr(run, i::INT, 1) AS activity, 1 AS occ, i AS pos FROM runs, generate_series(1, 5) g(i) WHERE i <= length(run))"""


CONVERSATIONS = """steps AS (SELECT 'conversations' AS process, conv_id AS case_id, role AS activity, row_number() OVER (PARTITION BY conv_id, role ORDER BY turn) AS occ,
  row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos FROM conversations WHERE role IS NOT NULL AND conv_id IS NOT NULL)"""
PAIRS = """pairs AS (SELECT a.process, {a} AS u, {b} AS v, count(*) AS n FROM steps a JOIN steps b ON a.process = b.process AND a.case_id = b.case_id AND a.pos < b.pos GROUP BY ALL)"""


def mined_sql(steps: str, threshold: int | str = 1, labelled: bool = False, final: str = "SELECT process, u, v FROM kept", components: bool = True, whole: bool = False, ordered: bool = False) -> str:
    """The general miner as recursive SQL over steps(process, case_id, activity, occ, pos); ordered: a run induces only edges whose ends it has in order."""
    node = (lambda x: f"({x}.activity || ':' || {x}.occ)") if labelled else (lambda x: f"{x}.activity")
    inside = "r.u IS NULL" if components else "true"
    sets = (
        "members AS (SELECT DISTINCT process, 'all' AS s, unnest([u, v]) AS node FROM e4)"
        if whole
        else f"""named AS (SELECT process, case_id, string_agg(DISTINCT {node("steps")}, ',' ORDER BY {node("steps")}) AS s FROM steps GROUP BY ALL),
    members AS (SELECT process, s, unnest(string_split(s, ',')) AS node FROM (SELECT DISTINCT process, s FROM named))"""
    )
    in_order = "true"
    if ordered:
        sets = f"""named AS (SELECT process, case_id, string_agg({node("steps")}, ',' ORDER BY pos) AS s FROM steps GROUP BY ALL),
    members AS (SELECT process, s, t.node, t.place FROM (SELECT DISTINCT process, s FROM named), LATERAL (SELECT unnest(string_split(s, ',')) AS node, generate_subscripts(string_split(s, ','), 1) AS place) t)"""
        in_order = "a.place < b.place"
    return f"""WITH RECURSIVE {steps}, {PAIRS.format(a=node("a"), b=node("b"))},
    often AS (SELECT * FROM pairs WHERE n >= {threshold}),
    e3 AS (SELECT p.process, p.u, p.v, p.n FROM often p LEFT JOIN often q ON q.process = p.process AND q.u = p.v AND q.v = p.u WHERE q.u IS NULL AND p.u <> p.v),
    reach AS (SELECT process, u, v FROM e3 UNION SELECT r.process, r.u, e.v FROM reach r JOIN e3 e ON e.process = r.process AND e.u = r.v),
    e4 AS (SELECT e.* FROM e3 e LEFT JOIN reach r ON r.process = e.process AND r.u = e.v AND r.v = e.u WHERE {inside}),
    {sets},
    own AS (SELECT a.process, a.s, e.u, e.v FROM e4 e JOIN members a ON a.process = e.process AND a.node = e.u JOIN members b ON b.process = e.process AND b.s = a.s AND b.node = e.v WHERE {in_order}),
    ways AS (SELECT process, s, u, v FROM own UNION SELECT w.process, w.s, w.u, o.v FROM ways w JOIN own o ON o.process = w.process AND o.s = w.s AND o.u = w.v),
    kept AS (SELECT DISTINCT process, u, v FROM own o WHERE NOT EXISTS (SELECT 1 FROM own x JOIN ways w ON w.process = x.process AND w.s = x.s AND w.u = x.v
      WHERE x.process = o.process AND x.s = o.s AND x.u = o.u AND w.v = o.v))
    {final}"""


def dealt(spark, d, logs: dict[str, list[str]]) -> DataFrame:
    """A case for each of the orders, whose key deals it one of the runs of the logs."""
    runs = [(name, r) for name, own in logs.items() for r in own]
    rows = [(k, name, [(a, r[:i].count(a) + 1, i + 1, i + 1) for i, a in enumerate(r)]) for k, (name, r) in enumerate(runs)]
    given = spark.createDataFrame(rows, f"k long, process string, steps {STEPS}")
    orders = T.table(spark, d, "orders", ["o_orderkey"]).select(F.col("o_orderkey").alias("case_id"), (F.col("o_orderkey") % len(runs)).alias("k"))
    return orders.join(F.broadcast(given), "k").select("process", "case_id", "steps")


def dealt_sql(logs: dict[str, list[str]]) -> str:
    """steps of the different runs that the orders are dealt; their counts decide nothing without a threshold."""
    runs = [(name, r) for name, own in logs.items() for r in own]
    values = ", ".join(f"({k}, '{name}', '{r}')" for k, (name, r) in enumerate(runs))
    return f"""steps AS (SELECT process, k AS case_id, substr(r, i::INT, 1) AS activity, 1 AS occ, i AS pos FROM (VALUES {values}) x(k, process, r), generate_series(1, 12) g(i)
    WHERE i <= length(r) AND k IN (SELECT DISTINCT o_orderkey % {len(runs)} FROM orders))"""


def labelled(edges: DataFrame) -> DataFrame:
    return edges.select("process", F.concat_ws(":", "u", "uo").alias("u"), F.concat_ws(":", "v", "vo").alias("v"))


def arcs(edges: DataFrame) -> DataFrame:
    return edges.select("process", "u", "v")


# ------------------------------------------------------------------ scans, filters, joins, set operations


@query(f"WITH {EVENTS} SELECT case_id, activity, occ, epoch_us(ts) AS at, event_id AS tie FROM ev")
def q_events_log(spark, d):
    return T.events_log(spark, d).select("case_id", "activity", F.col("occ").cast("long").alias("occ"), F.unix_micros(F.col("t_start").cast("timestamp")).alias("at"), "tie")


@query("""SELECT event_id, user_id, event_type, value FROM events WHERE ts >= TIMESTAMP '2024-01-05' AND ts < TIMESTAMP '2024-01-20' AND event_type IN ('click', 'view') AND value BETWEEN 5 AND 60 AND event_type LIKE '%i%' AND user_id IS DISTINCT FROM 3""")
def q_log_slice(spark, d):
    ts = F.col("ts")
    return T.table(spark, d, "events", ["event_id", "ts", "user_id", "event_type", "value"]).where(
        (ts >= F.lit("2024-01-05").cast("timestamp_ntz")) & (ts < F.lit("2024-01-20").cast("timestamp_ntz")) & F.col("event_type").isin("click", "view") & F.col("value").between(5, 60) & F.col("event_type").like("%i%") & ~F.col("user_id").eqNullSafe(3)
    ).select("event_id", "user_id", "event_type", "value")


_JOINED = "SELECT o_orderpriority AS priority, l_returnflag AS flag, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL"


@query(_JOINED)
def q_join_hash(spark, d):
    o = T.table(spark, d, "orders", ["o_orderkey", "o_orderpriority"]).hint("shuffle_hash")
    return T.table(spark, d, "lineitem", ["l_orderkey", "l_returnflag"]).join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_orderpriority").alias("priority"), F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("n"))


@query(_JOINED)
def q_join_merge(spark, d):
    o = T.table(spark, d, "orders", ["o_orderkey", "o_orderpriority"]).hint("merge")
    return T.table(spark, d, "lineitem", ["l_orderkey", "l_returnflag"]).join(o, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_orderpriority").alias("priority"), F.col("l_returnflag").alias("flag")).agg(F.count("*").alias("n"))


@query(f"WITH {planted_sql()} SELECT f.u, f.v, count(*) AS n FROM steps JOIN {FIGURE_1_SQL} ON activity = f.u GROUP BY ALL")
def q_edge_broadcast(spark, d):
    e = graph.plain(graph.edges_frame(spark, FIGURE_1)).select("u", "v")
    return T.planted_orders(spark, d).join(F.broadcast(e), F.col("activity") == F.col("u")).groupBy("u", "v").agg(F.count("*").alias("n"))


_LI = "li AS (SELECT l_orderkey AS k, p_type AS a, l_shipdate AS s, l_shipdate + to_days(l_quantity::INT) AS e, l_linenumber::BIGINT * 100000000 + l_partkey AS tie, row_number() OVER (PARTITION BY l_orderkey, p_type ORDER BY l_shipdate, l_linenumber::BIGINT * 100000000 + l_partkey) AS occ FROM lineitem JOIN part ON l_partkey = p_partkey)"


@query(f"WITH {_LI} SELECT x.a AS u, y.a AS v, count(*) AS n FROM li x JOIN li y ON x.k = y.k AND x.e < y.s GROUP BY ALL")
def q_pairs_theta(spark, d):
    i = T.lineitem_intervals(spark, d)
    x, y = i.select("case_id", F.col("activity").alias("u"), "t_end"), i.select("case_id", F.col("activity").alias("v"), "t_start")
    return x.join(y, "case_id").where("t_end < t_start").groupBy("u", "v").agg(F.count("*").alias("n"))


@query(f"WITH {_LI} SELECT least(x.a, y.a) AS u, greatest(x.a, y.a) AS v, count(*) AS n FROM li x JOIN li y ON x.k = y.k AND x.s <= y.e AND y.s <= x.e AND (x.a, x.occ) < (y.a, y.occ) GROUP BY ALL")
def q_overlap(spark, d):
    p = relations.pair_stats(log.sequences(T.lineitem_intervals(spark, d)), labelled=True)
    return p.groupBy("u", "v").agg(F.sum("n_overlap").alias("n")).where("n > 0")


@query("""SELECT e.event_id, p.event_id AS last_purchase, round(p.value, 6) AS value FROM (SELECT * FROM events WHERE event_type = 'error') e
ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts""")
def q_asof(spark, d):
    ev = T.table(spark, d, "events", ["event_id", "ts", "user_id", "event_type", "value"]).where(F.col("event_type").isin("error", "purchase"))
    before = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.struct("event_id", "value"))
    return ev.withColumn("p", F.last(bought, ignorenulls=True).over(before)).where("event_type = 'error'").select("event_id", F.col("p.event_id").alias("last_purchase"), F.round("p.value", 6).alias("value"))


@query(f"WITH {EVENTS_FIRST}, {PAIRS.format(a='a.activity', b='b.activity')} SELECT a.u, a.v, a.n AS n_before, b.n AS n_after FROM pairs a JOIN pairs b ON a.u = b.v AND a.v = b.u WHERE a.u < a.v")
def q_two_way(spark, d):
    return relations.two_way(relations.pair_stats(events_first(spark, d))).select("u", "v", "n_before", "n_after")


@query(f"WITH {EVENTS} SELECT DISTINCT case_id FROM ev WHERE case_id NOT IN (SELECT case_id FROM ev WHERE activity = 'error')")
def q_runs_without(spark, d):
    i = T.events_log(spark, d).select("case_id", "activity")
    return i.select("case_id").distinct().join(i.where("activity = 'error'"), "case_id", "left_anti")


_DIFF = f"""SELECT coalesce(k.u, f.u) AS u, coalesce(k.v, f.v) AS v, CASE WHEN k.u IS NULL THEN 'missing' WHEN f.u IS NULL THEN 'extra' ELSE 'common' END AS status FROM kept k FULL JOIN {FIGURE_1_SQL} ON k.u = f.u AND k.v = f.v"""


def _noisy(spark, d, threshold):
    return mine.general_dag(orders_runs(spark, d, swap_every=20), threshold=threshold)


def _figure(spark):
    return graph.edges_frame(spark, FIGURE_1, "orders")


@query(mined_sql(planted_sql(swapped=True), final=_DIFF))
def q_edge_diff(spark, d):
    return compare.edge_diff(_noisy(spark, d, 1), _figure(spark)).select("u", "v", "status")


_COUNTS = f"WITH {EVENTS_FIRST}, {PAIRS.format(a='a.activity', b='b.activity')} SELECT u, v, n FROM pairs"


@query(_COUNTS)
def q_pairs_selfjoin(spark, d):
    s = events_first(spark, d).select("case_id", F.posexplode(log.acts()).alias("i", "a"))
    x, y = s.select("case_id", F.col("i").alias("i"), F.col("a").alias("u")), s.select("case_id", F.col("i").alias("j"), F.col("a").alias("v"))
    return x.join(y, "case_id").where("i < j").groupBy("u", "v").agg(F.count("*").alias("n"))


@query(_COUNTS)
def q_pairs_array(spark, d):
    return relations.surviving(relations.pair_stats(events_first(spark, d))).select("u", "v", F.col("support").alias("n"))


@query(f"WITH {EVENTS}, o AS (SELECT o_custkey AS case_id, o_orderpriority AS activity FROM orders) SELECT process, activity, count(*) AS n FROM (SELECT process, activity FROM ev UNION ALL SELECT 'orders', activity FROM o) GROUP BY ALL")
def q_union_log(spark, d):
    return T.events_log(spark, d).unionByName(T.orders_log(spark, d)).groupBy("process", "activity").agg(F.count("*").alias("n"))


@query(mined_sql(planted_sql(swapped=True), final=f"SELECT u, v FROM kept INTERSECT SELECT u, v FROM {FIGURE_1_SQL}"))
def q_edges_common(spark, d):
    return _noisy(spark, d, 1).select("u", "v").intersect(_figure(spark).select("u", "v"))


@query(mined_sql(planted_sql(swapped=True), final=f"SELECT u, v FROM {FIGURE_1_SQL} EXCEPT SELECT u, v FROM kept"))
def q_edges_missing(spark, d):
    return _figure(spark).select("u", "v").exceptAll(_noisy(spark, d, 1).select("u", "v"))


# ------------------------------------------------------------------ aggregates, windows, sorts


@query(f"WITH {planted_sql()}, {PAIRS.format(a='a.activity', b='b.activity')} SELECT u, v, n FROM pairs")
def q_pair_counts(spark, d):
    return relations.surviving(relations.pair_stats(orders_runs(spark, d))).select("u", "v", F.col("support").alias("n"))


_RUNS = "runs AS (SELECT process, case_id, string_agg(activity, '>' ORDER BY pos) AS run, count(*) AS len FROM steps GROUP BY ALL)"


@query(f"WITH {EVENTS_FIRST}, {_RUNS} SELECT run, count(*) AS n_cases FROM runs GROUP BY run")
def q_variants(spark, d):
    return log.variants(events_first(spark, d)).select(text(log.acts()).alias("run"), "n_cases")


@query(f"WITH {EVENTS_FIRST}, {_RUNS} SELECT case_id, run FROM runs")
def q_sequences(spark, d):
    return events_first(spark, d).select("case_id", text(log.acts()).alias("run"))


@query(
    f"""WITH {EVENTS_ALL}, {_RUNS}, sets AS (SELECT case_id, string_agg(DISTINCT activity, ',' ORDER BY activity) AS s FROM steps GROUP BY ALL)
    SELECT (SELECT count(*) FROM runs) AS n_cases, (SELECT count(DISTINCT run) FROM runs) AS n_variants, (SELECT count(DISTINCT s) FROM sets) AS n_sets, (SELECT count(*) FROM steps) AS n_events,
    (SELECT max(len) FROM runs)::BIGINT AS longest, (SELECT max(occ) FROM steps)::BIGINT AS max_repeat, (SELECT count(DISTINCT activity) FROM steps) AS n_vertices"""
)
def q_profile(spark, d):
    return log.profile(events_all(spark, d)).drop("process")


def _all_logs(spark, d):
    return T.events_log(spark, d).unionByName(T.orders_log(spark, d)).unionByName(T.conversations_log(spark, d).withColumns({"t_start": F.lit(None).cast("timestamp_ntz"), "t_end": F.lit(None).cast("timestamp_ntz")}))


_ALL = f"{EVENTS}, al AS (SELECT process, activity FROM ev UNION ALL SELECT 'orders', o_orderpriority FROM orders UNION ALL SELECT 'conversations', role FROM conversations WHERE role IS NOT NULL)"


@query(f"WITH {_ALL} SELECT process, activity, count(*) AS n FROM al GROUP BY ROLLUP (process, activity)")
def q_profile_rollup(spark, d):
    return _all_logs(spark, d).rollup("process", "activity").agg(F.count("*").alias("n"))


@query(f"WITH {_ALL} SELECT process, activity, count(*) AS n, grouping(process, activity)::BIGINT AS level FROM al GROUP BY CUBE (process, activity)")
def q_profile_cube(spark, d):
    return _all_logs(spark, d).cube("process", "activity").agg(F.count("*").alias("n"), F.grouping_id().alias("level"))


@query(f"WITH {EVENTS}, t AS (SELECT case_id, epoch_us(max(ts)) - epoch_us(min(ts)) AS us FROM ev GROUP BY case_id) SELECT count(*) AS n, round(quantile_cont(us, 0.5), 6) AS median_us, round(quantile_cont(us, 0.9), 6) AS p90_us, max(us) AS max_us FROM t")
def q_case_duration(spark, d):
    us = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    t = T.events_log(spark, d).groupBy("case_id").agg((F.max(us("t_end")) - F.min(us("t_start"))).alias("us"))
    return t.agg(F.count("*").alias("n"), F.round(F.percentile("us", F.lit(0.5)), 6).alias("median_us"), F.round(F.percentile("us", F.lit(0.9)), 6).alias("p90_us"), F.max("us").alias("max_us"))


def pair_sql(steps: str) -> str:
    return f"""WITH {steps} SELECT a.activity AS u, b.activity AS v, count(*) FILTER (a.pos < b.pos) AS n_before, count(*) FILTER (a.pos > b.pos) AS n_after, 0::BIGINT AS n_overlap, count(*) AS n_together
    FROM steps a JOIN steps b ON a.process = b.process AND a.case_id = b.case_id AND a.activity < b.activity GROUP BY ALL"""


@query(pair_sql(EVENTS_FIRST))
def q_pair_stats(spark, d):
    return relations.pair_stats(events_first(spark, d)).drop("process", "uo", "vo")


@query(f"""WITH {planted_sql()}, {PAIRS.format(a="a.activity", b="b.activity")} SELECT u, coalesce(max(n) FILTER (v = 'A'), 0) AS a, coalesce(max(n) FILTER (v = 'B'), 0) AS b, coalesce(max(n) FILTER (v = 'C'), 0) AS c, coalesce(max(n) FILTER (v = 'D'), 0) AS d, coalesce(max(n) FILTER (v = 'E'), 0) AS e FROM pairs GROUP BY u""")
def q_footprint(spark, d):
    e = relations.surviving(relations.pair_stats(orders_runs(spark, d)))
    wide = e.groupBy("u").pivot("v", list("ABCDE")).agg(F.max("support"))
    return wide.select("u", *(F.coalesce(F.col(c), F.lit(0)).alias(c.lower()) for c in "ABCDE"))


@query(f"WITH {EVENTS_ALL} SELECT case_id, arg_min(activity, pos) AS first, arg_max(activity, pos) AS last, bool_and(activity <> 'error') AS clean FROM steps GROUP BY case_id")
def q_first_last(spark, d):
    i, order = T.events_log(spark, d), F.struct("t_start", "tie")
    return i.groupBy("case_id").agg(F.min_by("activity", order).alias("first"), F.max_by("activity", order).alias("last"), F.bool_and(F.col("activity") != "error").alias("clean"))


@query(f"WITH {CONVERSATIONS} SELECT case_id, activity, occ, pos FROM steps")
def q_label_instances(spark, d):
    return log.label_instances(conversations(spark, d)).select("case_id", F.explode("steps").alias("s")).select("case_id", "s.activity", F.col("s.occ").cast("long").alias("occ"), F.col("s.s").cast("long").alias("pos"))


@query(f"WITH {EVENTS_ALL} SELECT a.activity AS u, b.activity AS v, count(*) AS support FROM steps a JOIN steps b ON a.case_id = b.case_id AND b.pos = a.pos + 1 GROUP BY ALL")
def q_directly_follows(spark, d):
    order = Window.partitionBy("case_id").orderBy("t_start", "tie")
    return T.events_log(spark, d).select(F.col("activity").alias("u"), F.lead("activity").over(order).alias("v")).where("v is not null").groupBy("u", "v").agg(F.count("*").alias("support"))


@query(f"WITH {EVENTS_ALL} SELECT case_id, pos, (SELECT coalesce(string_agg(DISTINCT b.activity, ',' ORDER BY b.activity), '') FROM steps b WHERE b.case_id = a.case_id AND b.pos < a.pos) AS before FROM steps a")
def q_prefix_sets(spark, d):
    order = Window.partitionBy("case_id").orderBy("t_start", "tie")
    before = F.collect_set("activity").over(order.rowsBetween(Window.unboundedPreceding, -1))
    return T.events_log(spark, d).select("case_id", F.row_number().over(order).cast("long").alias("pos"), F.array_join(F.array_sort(before), ",").alias("before"))


@query("SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS n FROM events")
def q_rolling_rate(spark, d):
    """A running sum over records that come and, a day later, go: each hour of a type stands alone behind what it inherits."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    move = lambda x, change, own: F.struct(x.alias("at"), F.lit(change).cast("long").alias("change"), F.lit(own).alias("own"))
    both = F.array(move(F.col("at"), 1, True), move(F.try_add("at", F.lit(86_400_000_001)), -1, False))
    e = T.table(spark, d, "events", ["event_id", "ts", "event_type"]).select("event_id", "event_type", at.alias("at"))
    moves = e.select("event_id", "event_type", F.explode(both).alias("x")).select("event_id", "event_type", "x.*").where("own or at is not null").withColumn("hour", F.expr("at div 3600000000"))
    # a sum over the hours before, which stands first in its hour; records without a time are a group of their own
    before = Window.partitionBy("event_type").orderBy("hour").rowsBetween(Window.unboundedPreceding, -1)
    net = moves.where("hour is not null").groupBy("event_type", "hour").agg(F.sum("change").alias("net"))
    inherited = net.select(F.lit(None).cast("long").alias("event_id"), "event_type", F.lit(None).cast("long").alias("at"), F.sum("net").over(before).alias("change"), F.lit(False).alias("own"), "hour")
    w = Window.partitionBy("event_type", "hour").orderBy("at").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    return moves.unionByName(inherited).withColumn("n", F.sum("change").over(w)).where("own").select("event_id", "n")


@query("""WITH x AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) > INTERVAL 12 HOURS THEN 1 ELSE 0 END AS new FROM events),
y AS (SELECT user_id, event_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM x) SELECT user_id * 100000 + k::BIGINT AS case_id, count(*) AS n, min(event_id) AS first FROM y GROUP BY ALL""")
def q_sessions(spark, d):
    return T.events_log(spark, d, "session", "12 hours").groupBy("case_id").agg(F.count("*").alias("n"), F.min("tie").alias("first"))


@query(f"WITH {EVENTS_FIRST}, {_RUNS} SELECT run, count(*) AS n_cases FROM runs GROUP BY run ORDER BY n_cases DESC, run LIMIT 10")
def q_top_variants(spark, d):
    return log.variants(events_first(spark, d)).select(text(log.acts()).alias("run"), "n_cases").orderBy(F.desc("n_cases"), "run").limit(10)


@query(f"WITH {planted_sql(segment=True)}, v AS (SELECT process, run, count(*) AS n_cases FROM runs GROUP BY ALL) SELECT process, run, n_cases, rank FROM (SELECT *, row_number() OVER (PARTITION BY process ORDER BY n_cases DESC, run) AS rank FROM v) WHERE rank <= 3")
def q_topk_per_process(spark, d):
    v = log.variants(orders_runs(spark, d, by_segment=True)).select("process", F.array_join(log.acts(), "").alias("run"), "n_cases")
    order = Window.partitionBy("process").orderBy(F.desc("n_cases"), "run")
    return v.withColumn("rank", F.row_number().over(order).cast("long")).where("rank <= 3")


# ------------------------------------------------------------------ scalar functions


@query(f"WITH {CONVERSATIONS}, {_RUNS} SELECT upper(run) AS run, substr(run, 1, 9) AS head, count(*) AS n FROM runs GROUP BY ALL")
def q_variant_text(spark, d):
    v = log.variants(conversations(spark, d)).withColumn("t", text(log.acts()))
    return v.groupBy(F.upper("t").alias("run"), F.substring("t", 1, 9).alias("head")).agg(F.sum("n_cases").alias("n"))


@query("SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '^https?://[^/]+/([^/?#]*)', 1) AS part FROM pages")
def q_url_path(spark, d):
    return T.table(spark, d, "pages", ["page_id", "url"]).select("page_id", F.regexp_extract("url", "^https?://([^/]+)", 1).alias("host"), F.regexp_extract("url", "^https?://[^/]+/([^/?#]*)", 1).alias("part"))


_GRID = "grid AS (SELECT n_nationkey AS k, (n_nationkey + 1) * 40 AS m, (n_nationkey + 1) / 60.0 AS eps FROM nation)"


def _grid(spark, d):
    k = F.col("n_nationkey").cast("long")
    return T.table(spark, d, "nation", ["n_nationkey"]).select(k.alias("k"), ((k + 1) * 40).alias("m"), ((k + 1) / 60.0).alias("eps"))


@query(f"WITH {_GRID} SELECT k::BIGINT AS k, m::BIGINT AS m, round(eps, 6) AS eps, round(m * ln(2) / (ln(2) - ln(eps)), 6) AS t FROM grid")
def q_best_threshold(spark, d):
    return _grid(spark, d).select("k", "m", F.round("eps", 6).alias("eps"), F.round(noise.best_threshold_column(F.col("m"), F.col("eps")), 6).alias("t"))


@query(f"WITH {EVENTS_ALL} SELECT case_id, activity, max(occ) AS n FROM steps GROUP BY ALL HAVING max(occ) > 1")
def q_repeat_counts(spark, d):
    counts = F.aggregate(log.acts(), F.create_map().cast("map<string,int>"), lambda m, a: F.map_concat(F.map_filter(m, lambda k, _: k != a), F.create_map(a, F.coalesce(F.try_element_at(m, a), F.lit(0)) + 1)))
    return events_all(spark, d).select("case_id", F.explode(F.map_filter(counts, lambda _, n: n > 1)).alias("activity", "n")).withColumn("n", F.col("n").cast("long"))


@query("SELECT event_id, round(value, 6) AS value, (props::JSON ->> '$.k')::BIGINT AS k FROM events")
def q_outputs(spark, d):
    o = T.events_log(spark, d).select(F.col("tie").alias("event_id"), "outputs")
    return o.select("event_id", F.round(F.get("outputs", F.lit(0)), 6).alias("value"), F.get("outputs", F.lit(1)).cast("long").alias("k"))


@query(mined_sql(planted_sql()))
def q_planted_edges(spark, d):
    return arcs(mine.mine(orders_runs(spark, d)))


# ------------------------------------------------------------------ methods

_SEQ = "SELECT process, case_id, string_agg(activity, '>' ORDER BY pos) AS run FROM steps GROUP BY process, case_id"


@query(f"WITH {EVENTS_ALL} {_SEQ}")
def m_events_sequences(spark, d):
    return events_all(spark, d).select("process", "case_id", text(log.acts()).alias("run"))


@query(f"WITH {EVENTS_ALL}, {_RUNS} SELECT run, count(*) AS n_cases FROM runs GROUP BY run")
def m_events_variants(spark, d):
    return log.variants(events_all(spark, d), compress="auto").groupBy(text(log.acts()).alias("run")).agg(F.sum("n_cases").alias("n_cases"))


@query(pair_sql(planted_sql()))
def m_pair_stats(spark, d):
    return relations.pair_stats(orders_runs(spark, d)).drop("process", "uo", "vo")


@query(
    f"""WITH {_LI} SELECT x.a || ':' || x.occ AS u, y.a || ':' || y.occ AS v, count(*) FILTER (x.e < y.s) AS n_before, count(*) FILTER (y.e < x.s) AS n_after, count(*) FILTER (x.s <= y.e AND y.s <= x.e) AS n_overlap, count(*) AS n_together
    FROM li x JOIN li y ON x.k = y.k AND (x.a, x.occ) < (y.a, y.occ) GROUP BY ALL"""
)
def m_pair_overlap(spark, d):
    p = relations.pair_stats(log.sequences(T.lineitem_intervals(spark, d)), labelled=True)
    return p.select(F.concat_ws(":", "u", "uo").alias("u"), F.concat_ws(":", "v", "vo").alias("v"), "n_before", "n_after", "n_overlap", "n_together")


@query(f"WITH {planted_sql(swapped=True)}, {PAIRS.format(a='a.activity', b='b.activity')} SELECT a.u, a.v, least(a.n, b.n) AS minority FROM pairs a JOIN pairs b ON a.u = b.v AND a.v = b.u WHERE a.u < a.v")
def m_two_way(spark, d):
    return relations.two_way(relations.pair_stats(orders_runs(spark, d, swap_every=20))).select("u", "v", F.least("n_before", "n_after").alias("minority"))


@query(
    f"""WITH RECURSIVE {planted_sql()}, {PAIRS.format(a="a.activity", b="b.activity")},
    f AS (SELECT a.u, a.v FROM pairs a LEFT JOIN pairs b ON a.u = b.v AND a.v = b.u WHERE b.u IS NULL),
    c AS (SELECT u, v FROM f UNION SELECT c.u, f.v FROM c JOIN f ON c.v = f.u),
    a AS (SELECT least(u, v) AS u, greatest(u, v) AS v FROM pairs UNION SELECT least(u, v), greatest(u, v) FROM c)
    SELECT a.u, a.v, CASE WHEN x.u IS NOT NULL AND y.u IS NOT NULL THEN 'independent both ways' WHEN x.u IS NOT NULL THEN 'v after u' WHEN y.u IS NOT NULL THEN 'u after v' ELSE 'independent' END AS relation
    FROM a LEFT JOIN c x ON x.u = a.u AND x.v = a.v LEFT JOIN c y ON y.u = a.v AND y.v = a.u"""
)
def m_dependence_footprint(spark, d):
    return relations.dependence(relations.pair_stats(orders_runs(spark, d))).select("u", "v", "relation")


def _nation_graph(spark, d, acyclic: bool):
    n = T.table(spark, d, "nation", ["n_nationkey"])
    i, j = n.select(F.col("n_nationkey").cast("long").alias("i")), n.select(F.col("n_nationkey").cast("long").alias("j"))
    arc = (F.col("i") * F.col("i") + 3 * F.col("j")) % 7 == 0
    e = i.join(j, (F.col("i") < F.col("j")) if acyclic else (F.col("i") != F.col("j"))).where(arc)
    name = lambda c: F.lpad(F.col(c).cast("string"), 2, "0")
    return e.select(F.lit("nation").alias("process"), name("i").alias("u"), name("j").alias("v"))


def _nation_sql(acyclic: bool) -> str:
    return f"""g AS (SELECT lpad(a.n_nationkey::VARCHAR, 2, '0') AS u, lpad(b.n_nationkey::VARCHAR, 2, '0') AS v FROM nation a JOIN nation b ON a.n_nationkey {"<" if acyclic else "<>"} b.n_nationkey
    WHERE (a.n_nationkey * a.n_nationkey + 3 * b.n_nationkey) % 7 = 0), r AS (SELECT u, v FROM g UNION SELECT r.u, g.v FROM r JOIN g ON r.v = g.u)"""


@query(f"WITH RECURSIVE {_nation_sql(False)} SELECT u, v FROM r")
def m_closure(spark, d):
    return graph.closure(_nation_graph(spark, d, False)).select("u", "v")


@query(f"WITH RECURSIVE {_nation_sql(False)} SELECT u, v FROM r")
def m_closure_spark(spark, d):
    return graph.closure(_nation_graph(spark, d, False), backend="spark").select("u", "v")


_SCC = "SELECT node, coalesce((SELECT min(a.v) FROM r a JOIN r b ON a.u = b.v AND a.v = b.u WHERE a.u = node), node) AS component FROM (SELECT u AS node FROM g UNION SELECT v FROM g)"


@query(f"WITH RECURSIVE {_nation_sql(False)} {_SCC}")
def m_scc(spark, d):
    return graph.scc(_nation_graph(spark, d, False)).select("node", "component")


@query(f"WITH RECURSIVE {_nation_sql(False)} {_SCC}")
def m_scc_spark(spark, d):
    return graph.scc(_nation_graph(spark, d, False), backend="spark").select("node", "component")


@query(f"WITH RECURSIVE {_nation_sql(False)} SELECT u, v FROM g WHERE NOT EXISTS (SELECT 1 FROM r WHERE r.u = g.v AND r.v = g.u)")
def m_drop_intra_scc(spark, d):
    return graph.drop_intra_scc(_nation_graph(spark, d, False)).select("u", "v")


_REDUCED = f"WITH RECURSIVE {_nation_sql(True)} SELECT u, v FROM g WHERE NOT EXISTS (SELECT 1 FROM g x JOIN r ON r.u = x.v WHERE x.u = g.u AND r.v = g.v)"


@query(_REDUCED)
def m_reduction(spark, d):
    return graph.transitive_reduction(_nation_graph(spark, d, True)).select("u", "v")


@query(_REDUCED)
def m_reduction_by_definition(spark, d):
    return graph.reduce_by_definition(_nation_graph(spark, d, True)).select("u", "v")


@query(
    f"WITH RECURSIVE {_nation_sql(True)}, p AS (SELECT u AS node, 0 AS level FROM (SELECT u FROM g UNION SELECT v FROM g) UNION SELECT g.v, p.level + 1 FROM p JOIN g ON g.u = p.node) SELECT node, max(level)::BIGINT AS level FROM p GROUP BY node"
)
def m_topological_order(spark, d):
    return graph.topological_order(_nation_graph(spark, d, True)).select("node", F.col("level").cast("long").alias("level"))


def _complete(spark, d):
    return orders_runs(spark, d).where(F.size("steps") == 5)


@query(mined_sql(planted_sql(where="length(run) = 5"), whole=True))
def m_special_dag(spark, d):
    return arcs(mine.special_dag(_complete(spark, d)))


@query(mined_sql(planted_sql(), final="SELECT process, u, v FROM e4"))
def m_dependency_graph(spark, d):
    return arcs(mine.dependency_graph(orders_runs(spark, d)))


@query(mined_sql(planted_sql(), final="SELECT k.process, k.u, k.v, e.n AS support FROM kept k JOIN e4 e USING (process, u, v)"))
def m_general_dag(spark, d):
    return graph.plain(mine.general_dag(orders_runs(spark, d)))


@query(mined_sql(planted_sql(segment=True)))
def m_general_dag_by_segment(spark, d):
    return arcs(mine.general_dag(orders_runs(spark, d, by_segment=True)))


@query(mined_sql(planted_sql(segment=True)))
def m_planner_by_segment(spark, d):
    from flowmine.plans import planner

    return arcs(planner.run(T.planted_orders(spark, d, by_segment=True)))


def _noise_query(threshold: int) -> None:
    def run(spark, d):
        return arcs(_noisy(spark, d, threshold))

    run.__name__ = f"m_noise_T{threshold}"
    query(mined_sql(planted_sql(swapped=True), threshold))(run)


for _t in (1, 200, 268, 269, 400, 800, 1298, 2500, 5000):
    _noise_query(_t)


#: rate, runs and best threshold of the noisy log, from its least unbalanced pairs
_OPTIMUM = """(SELECT ceil(m * ln(2) / (ln(2) - ln(eps))) FROM (SELECT sum(least(a.n, b.n)) / sum(a.n + b.n) AS eps, min(a.n + b.n) AS m FROM pairs a JOIN pairs b ON a.u = b.v AND a.v = b.u
WHERE a.u < a.v AND least(a.n, b.n) <= 0.2 * (a.n + b.n)))"""


@query(mined_sql(planted_sql(swapped=True), _OPTIMUM))
def m_noise_optimum(spark, d):
    """The threshold from the estimated rate, for the pairs that noise reaches: it recovers the process."""
    runs = mine.held(orders_runs(spark, d, swap_every=20))
    pairs = relations.pair_stats(runs)
    few = F.least("n_before", "n_after")
    row = pairs.where((few > 0) & (few <= 0.2 * F.col("n_together"))).agg((F.sum(few) / F.sum("n_together")).alias("eps"), F.min("n_together").alias("m")).first()
    return arcs(mine.general_dag(runs, threshold=math.ceil(noise.best_threshold(row.m, row.eps))))


_CHAIN = """runs AS (SELECT o_orderkey AS case_id, CASE WHEN o_orderkey % 20 = 7 THEN 'ADCBE' ELSE 'ABCDE' END AS run FROM orders),
steps AS (SELECT 'chain' AS process, case_id, substr(run, i::INT, 1) AS activity, 1 AS occ, i AS pos FROM runs, generate_series(1, 5) g(i))"""


def _chain_query(name: str, above: int) -> None:
    def run(spark, d):
        """A chain of five activities, k of whose runs are written backwards: thresholds up to k lose the order, k + 1 finds the chain."""
        o = T.table(spark, d, "orders", ["o_orderkey"])
        bad = F.col("o_orderkey") % 20 == 7
        k = o.where(bad).count()
        one = lambda a, i: F.struct(F.lit(a).alias("activity"), F.lit(1).alias("occ"), F.lit(i).alias("s"), F.lit(i).alias("e"))
        steps = lambda r: F.array(*(one(a, i) for i, a in enumerate(r, 1)))
        runs = o.select(F.lit("chain").alias("process"), F.col("o_orderkey").alias("case_id"), F.when(bad, steps("ADCBE")).otherwise(steps("ABCDE")).alias("steps"))
        return arcs(mine.general_dag(runs, threshold=k + above))

    run.__name__ = name
    query(mined_sql(_CHAIN, f"(SELECT count(*) + {above} FROM runs WHERE run = 'ADCBE')"))(run)


_chain_query("m_noise_chain_at_k", 0)
_chain_query("m_noise_chain_above_k", 1)


@query(mined_sql(planted_sql(swapped=True), 400, ordered=True))
def m_noise_order_T400(spark, d):
    """Marking with the other reading of an induced subgraph: swapped runs keep a shortcut."""
    return arcs(mine.general_dag(orders_runs(spark, d, swap_every=20), threshold=400, induced="order"))


@query(mined_sql(planted_sql(swapped=True, where="length(run) = 5"), 269, whole=True))
def m_noise_special_T269(spark, d):
    return arcs(mine.special_dag(orders_runs(spark, d, swap_every=20).where(F.size("steps") == 5), threshold=269))


@query(f"WITH {_GRID}, x AS (SELECT k, m, eps, ceil(m * ln(2) / (ln(2) - ln(eps))) AS t FROM grid WHERE eps < 0.5), y AS (SELECT *, lgamma(m + 1) - lgamma(t + 1) - lgamma(m - t + 1) AS c FROM x) SELECT k::BIGINT AS k, round(1 - greatest(least(1, exp(c + t * ln(eps))), least(1, exp(c - (m - t) * ln(2)))), 6) AS success FROM y")
def m_success(spark, d):
    g = _grid(spark, d).where("eps < 0.5").withColumn("t", F.ceil(noise.best_threshold_column(F.col("m"), F.col("eps"))))
    return noise.success_column(g).select("k", F.round("success", 6).alias("success"))


@query(mined_sql(EVENTS_FIRST, 300))
def m_noise_overshoot(spark, d):
    return arcs(mine.general_dag(events_first(spark, d), threshold=300))


@query(mined_sql(EVENTS_FIRST))
def m_independent_events(spark, d):
    return arcs(mine.general_dag(events_first(spark, d)))


_PRIORITIES = """f AS (SELECT o_custkey, o_orderpriority, o_orderdate, o_orderkey, row_number() OVER (PARTITION BY o_custkey, o_orderpriority ORDER BY o_orderdate, o_orderkey) AS k FROM orders),
steps AS (SELECT 'orders' AS process, o_custkey AS case_id, o_orderpriority AS activity, 1 AS occ, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS pos FROM f WHERE k = 1)"""


@query(mined_sql(_PRIORITIES))
def m_independent_priorities(spark, d):
    return arcs(mine.general_dag(log.sequences(log.first_only(T.orders_log(spark, d)))))


_TYPES = f"""{_LI}, steps AS (SELECT 'lineitem' AS process, k AS case_id, a AS activity, 1 AS occ, row_number() OVER (PARTITION BY k ORDER BY s, tie) AS pos FROM li WHERE occ = 1)"""


@query(pair_sql(_TYPES))
def m_independent_parts(spark, d):
    return relations.pair_stats(log.sequences(T.lineitem_first(spark, d))).drop("process", "uo", "vo")


@query(
    f"""WITH {planted_sql(swapped=True)}, {PAIRS.format(a="a.activity", b="b.activity")}, t AS (SELECT a.u, a.v, a.n, coalesce(b.n, 0) AS m FROM pairs a LEFT JOIN pairs b ON a.u = b.v AND a.v = b.u)
    SELECT u, v, n AS support FROM t WHERE n >= 0.05 * (n + m) AND NOT (m >= 1 AND m >= 0.05 * (n + m))"""
)
def m_noise_relative(spark, d):
    return relations.cancel_two_way(relations.pair_stats(orders_runs(spark, d, swap_every=20)), 0.05).select("u", "v", "support")


@query(f"WITH {planted_sql(swapped=True)}, {PAIRS.format(a='a.activity', b='b.activity')} SELECT round(sum(least(a.n, b.n)) / sum(a.n + b.n), 6) AS eps FROM pairs a JOIN pairs b ON a.u = b.v AND a.v = b.u WHERE a.u < a.v AND least(a.n, b.n) <= 0.2 * (a.n + b.n)")
def m_estimate_eps(spark, d):
    return noise.estimate_eps(relations.pair_stats(orders_runs(spark, d, swap_every=20))).select(F.round("eps", 6).alias("eps"))


@query(f"WITH {_GRID} SELECT k::BIGINT AS k, round(m * ln(2) / (ln(2) - ln(eps)), 6) AS t FROM grid WHERE eps < 0.5")
def m_best_threshold(spark, d):
    return _grid(spark, d).where("eps < 0.5").select("k", F.round(noise.best_threshold_column(F.col("m"), F.col("eps")), 6).alias("t"))


@query(f"WITH {_GRID} SELECT k::BIGINT AS k, eps >= 0.5 OR m * ln(2) / (ln(2) - ln(eps)) <= eps * m AS refused FROM grid WHERE k > 20 OR k < 5")
def m_threshold_guard(spark, d):
    """Rates for which no threshold is given, by the function that single values go through."""
    rows = []
    for r in _grid(spark, d).where("k > 20 or k < 5").collect():  # nine of the nations
        try:
            noise.best_threshold(r.m, r.eps)
            rows.append((r.k, False))
        except ValueError:
            rows.append((r.k, True))
    return spark.createDataFrame(rows, "k long, refused boolean")


@query(
    f"""WITH {_GRID}, x AS (SELECT k, m, eps, ceil(m * ln(2) / (ln(2) - ln(eps))) AS t FROM grid WHERE eps < 0.5), y AS (SELECT *, lgamma(m + 1) - lgamma(t + 1) - lgamma(m - t + 1) AS c FROM x)
    SELECT k::BIGINT AS k, round(c + t * ln(eps), 4) AS log_false_break, round(c - (m - t) * ln(2), 4) AS log_false_edge FROM y"""
)
def m_error_bounds(spark, d):
    g = _grid(spark, d).where("eps < 0.5")
    g = g.withColumn("t", F.ceil(noise.best_threshold_column(F.col("m"), F.col("eps"))))
    return noise.error_bounds(g).select("k", F.round("log_false_break", 4).alias("log_false_break"), F.round("log_false_edge", 4).alias("log_false_edge"))


@query(mined_sql(CONVERSATIONS, labelled=True))
def m_cyclic_labelled(spark, d):
    return labelled(mine.cyclic_labelled(conversations(spark, d)))


_MERGED = "SELECT DISTINCT process, split_part(u, ':', 1) AS u, split_part(v, ':', 1) AS v FROM kept WHERE split_part(u, ':', 1) <> split_part(v, ':', 1)"


@query(mined_sql(CONVERSATIONS, labelled=True, final=_MERGED))
def m_cyclic_merged(spark, d):
    return arcs(mine.cyclic(conversations(spark, d)))


@query(mined_sql(CONVERSATIONS, 2, labelled=True, final=_MERGED))
def m_cyclic_threshold(spark, d):
    return arcs(mine.cyclic(conversations(spark, d), threshold=2))


@query(mined_sql(EVENTS_ALL, labelled=True, final=_MERGED.replace(" WHERE split_part(u, ':', 1) <> split_part(v, ':', 1)", "")))
def m_cyclic_self_loops(spark, d):
    return arcs(mine.cyclic(events_all(spark, d), self_loops=True))


@query(mined_sql(EVENTS_ALL, labelled=True))
def m_cyclic_events(spark, d):
    return labelled(mine.cyclic_labelled(events_all(spark, d)))


_RECORDS = """rec AS (SELECT l_orderkey AS c, p_type AS a, 'START' AS k, l_shipdate AS t, l_linenumber::BIGINT * 100000000 + l_partkey AS tie FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_linenumber % 5 <> 0
  UNION ALL SELECT l_orderkey, p_type, 'END', l_shipdate + to_days(l_quantity::INT), l_linenumber::BIGINT * 100000000 + l_partkey FROM lineitem JOIN part ON l_partkey = p_partkey WHERE l_linenumber % 7 <> 0),
num AS (SELECT *, row_number() OVER (PARTITION BY c, a, k ORDER BY t, tie) AS occ FROM rec),
paired AS (SELECT c, a, occ, min(t) FILTER (k = 'START') AS b, max(t) FILTER (k = 'END') AS e FROM num GROUP BY ALL)"""


def _records(spark, d) -> DataFrame:
    """START and END records of order lines, overlapping, some without their partner."""
    li = T.table(spark, d, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_shipdate"]).join(T.table(spark, d, "part", ["p_partkey", "p_type"]), F.col("l_partkey") == F.col("p_partkey"))
    tie = F.col("l_linenumber").cast("long") * 100_000_000 + F.col("l_partkey")
    start = li.where("l_linenumber % 5 <> 0").select("l_orderkey", "p_type", F.lit("START").alias("k"), F.col("l_shipdate").alias("t"), tie.alias("tie"))
    end = li.where("l_linenumber % 7 <> 0").select("l_orderkey", "p_type", F.lit("END").alias("k"), (F.col("l_shipdate") + F.make_dt_interval(F.col("l_quantity").cast("int"))).alias("t"), tie.alias("tie"))
    return start.unionByName(end)


def _policy(policy: str, where: str) -> None:
    def run(spark, d):
        us = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
        i = log.normalize(_records(spark, d), "l_orderkey", "p_type", "t", event_type="k", tie="tie", unmatched=policy)
        return i.select("case_id", "activity", F.col("occ").cast("long").alias("occ"), us("t_start").alias("start"), us("t_end").alias("end"))

    run.__name__ = f"m_start_end_{policy}"
    query(f"WITH {_RECORDS} SELECT c AS case_id, a AS activity, occ, epoch_us(coalesce(b, e)::TIMESTAMP) AS start, epoch_us(coalesce(e, b)::TIMESTAMP) AS \"end\" FROM paired WHERE {where}")(run)


_policy("point", "true")
_policy("drop", "b IS NOT NULL AND e IS NOT NULL")


@query(f"WITH {_RECORDS} SELECT count(*) FILTER (b IS NULL OR e IS NULL) > 0 AS refused FROM paired")
def m_start_end_fail(spark, d):
    """Whether the strict policy refuses the log."""
    try:
        log.normalize(_records(spark, d), "l_orderkey", "p_type", "t", event_type="k", tie="tie", unmatched="fail").write.format("noop").mode("overwrite").save()
        refused = False
    except Exception as e:  # Spark wraps the error that the policy raises
        if "has no partner" not in str(e):
            raise
        refused = True
    return spark.createDataFrame([(refused,)], "refused boolean")


@query(
    f"""WITH {EVENTS}, day AS (SELECT user_id AS case_id, event_type AS activity, ts::DATE AS t, row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts::DATE, event_id) AS occ FROM events)
    SELECT a.activity AS u, b.activity AS v, count(*) FILTER (a.t < b.t) AS n_before, count(*) FILTER (a.t > b.t) AS n_after, count(*) FILTER (a.t = b.t) AS n_overlap FROM day a JOIN day b ON a.case_id = b.case_id AND a.activity < b.activity AND a.occ = 1 AND b.occ = 1 GROUP BY ALL"""
)
def m_ties_concurrent(spark, d):
    """Days as times: activities of one day happen at the same time."""
    df = T.table(spark, d, "events", ["event_id", "ts", "user_id", "event_type"])
    i = log.first_only(log.normalize(df, "user_id", "event_type", F.to_date("ts"), process=F.lit("events"), tie="event_id"))
    return relations.pair_stats(log.sequences(i, ties="concurrent")).select("u", "v", "n_before", "n_after", "n_overlap")


@query(
    """WITH p AS (SELECT page_id, regexp_extract(url, '^https?://([^/]+)', 1) AS host, regexp_extract(url, '^https?://[^/]+/([^/?#]*)', 1) AS part FROM pages),
    s AS (SELECT host, part, page_id FROM p WHERE host <> '' AND part <> ''), r AS (SELECT host, string_agg(part, '>' ORDER BY page_id) AS run FROM s GROUP BY host) SELECT run, count(*) AS n_cases FROM r GROUP BY run"""
)
def m_clicks_of_pages(spark, d):
    return log.variants(log.sequences(T.pages_clicks(spark, d))).groupBy(text(log.acts()).alias("run")).agg(F.sum("n_cases").alias("n_cases"))


@query("""WITH good AS (SELECT user_id FROM events GROUP BY user_id HAVING bool_or(event_type = 'purchase')) SELECT user_id AS case_id, string_agg(event_type, '>' ORDER BY ts, event_id) AS run FROM events JOIN good USING (user_id) GROUP BY user_id""")
def m_clicks_that_succeed(spark, d):
    """Choices of users who bought something."""
    e = T.table(spark, d, "events", ["event_id", "ts", "user_id", "event_type"]).withColumn("bought", F.col("event_type") == "purchase")
    return log.sequences(T.from_clickstream(e, "user_id", "event_type", "ts", "bought")).select("case_id", text(log.acts()).alias("run"))


@query(f"WITH {EVENTS_FIRST}, {_RUNS} SELECT '__begin__>' || run || '>__finish__' AS run, count(*) AS n_cases FROM runs GROUP BY run")
def m_terminals(spark, d):
    return log.add_terminals(log.variants(events_first(spark, d))).select(text(log.acts()).alias("run"), "n_cases")


_TRAINING = f"""{planted_sql()}, t AS (SELECT f.u, f.v, p.case_id, CASE WHEN f.u = 'A' THEN substr(o_orderpriority, 1, 1)::DOUBLE ELSE o_totalprice END AS x, contains(p.run, f.v)::INT AS label
FROM planted p JOIN {FIGURE_1_SQL} ON f.u IN ('A', 'C') AND contains(p.run, f.u))"""


def _training(spark, d):
    return conditions.training_set(T.planted_orders(spark, d), graph.edges_frame(spark, FIGURE_1, "orders"))


@query(f"WITH {_TRAINING} SELECT u, v, case_id, round(x, 6) AS x, label::BIGINT AS label FROM t")
def m_training_set(spark, d):
    return _training(spark, d).select("u", "v", "case_id", F.round(F.get("features", F.lit(0)), 6).alias("x"), F.col("label").cast("long").alias("label"))


@query(
    f"""WITH {_TRAINING}, g AS (SELECT u, v, x, count(*) AS n, sum(label) AS pos FROM t GROUP BY ALL),
    r AS (SELECT u, v, x, sum(n) OVER w AS n, sum(pos) OVER w AS p, sum(n) OVER e AS total, sum(pos) OVER e AS tp FROM g WINDOW w AS (PARTITION BY u, v ORDER BY x), e AS (PARTITION BY u, v)),
    s AS (SELECT u, v, x, total, n - p + tp - p AS good, row_number() OVER (PARTITION BY u, v ORDER BY n - p + tp - p DESC, x) AS k FROM r)
    SELECT u, v, round(x, 6) AS threshold, total::BIGINT AS n, good::BIGINT AS good FROM s WHERE k = 1"""
)
def m_condition_stump(spark, d):
    return conditions.stump(_training(spark, d)).select("u", "v", F.round("threshold", 6).alias("threshold"), "n", F.col("right").alias("good"))


#: what the planted process does, as a guess on the training points
_GUESSED = f"""{_TRAINING}, g AS (SELECT u, v, label, CASE v WHEN 'B' THEN x < 4.5 WHEN 'D' THEN x > 250000 ELSE true END AS guess FROM t)
SELECT u, v, count(*) FILTER (label = 1 AND guess) AS tp, count(*) FILTER (label = 0 AND guess) AS fp, count(*) FILTER (label = 1 AND NOT guess) AS fn, count(*) FILTER (label = 0 AND NOT guess) AS tn FROM g GROUP BY u, v"""


@query(f"WITH {_GUESSED}")
def m_condition_rules(spark, d):
    """The rules that the trees print decide as the planted conditions do."""
    t = scratch.materialise(_training(spark, d), "training")
    return conditions.evaluate(t, conditions.rules(spark, conditions.learn(t))).drop("process", "accuracy")


@query(f"SELECT u, v, tp + fp + fn + tn AS n, fp + fn <= 0.01 * (tp + fp + fn + tn) AS nearly FROM (WITH {_GUESSED}) WHERE tn > 0")
def m_condition_mllib(spark, d):
    """The same by Spark's trees, for the edges that have both labels; their cut points are binned, so one answer in a hundred may be wrong."""
    from pyspark.ml.functions import array_to_vector

    t = scratch.materialise(_training(spark, d).withColumn("x", array_to_vector("features")), "training")
    n = lambda a, b: F.count_if((F.col("label") == a) & (F.col("prediction") == b))
    out = None
    for (_, u, v), model in sorted(conditions.learn_mllib(t.drop("x")).items()):
        part = model.transform(t.where((F.col("u") == u) & (F.col("v") == v))).groupBy("u", "v").agg(F.count("*").alias("n"), (n(1, 0) + n(0, 1) <= 0.01 * F.count("*")).alias("nearly"))
        out = part if out is None else out.unionByName(part)
    return out


@query(f"WITH {_TRAINING} SELECT u, v, count(*) AS n, sum(label)::BIGINT AS n_pos, round(greatest(avg(label), 1 - avg(label)), 6) AS accuracy FROM t GROUP BY ALL")
def m_condition_majority(spark, d):
    return conditions.majority(_training(spark, d)).select("u", "v", "n", "n_pos", F.round("accuracy", 6).alias("accuracy"))


def _points(df: DataFrame, key: str, features, label) -> DataFrame:
    return df.select(F.lit("w").alias("process"), F.lit("U").alias("u"), F.lit("V").alias("v"), F.col(key).cast("long").alias("case_id"), features.alias("features"), label.cast("int").alias("label"))


def _stump_sql(points: str) -> str:
    return f"""WITH t AS ({points}), g AS (SELECT x, count(*) AS n, sum(label) AS pos FROM t GROUP BY x),
    r AS (SELECT x, sum(n) OVER w AS n, sum(pos) OVER w AS p, sum(n) OVER () AS total, sum(pos) OVER () AS tp FROM g WINDOW w AS (ORDER BY x)),
    s AS (SELECT x, total, n - p + tp - p AS good, row_number() OVER (ORDER BY n - p + tp - p DESC, x) AS k FROM r)
    SELECT round(x, 6) AS threshold, total::BIGINT AS n, good::BIGINT AS good FROM s WHERE k = 1"""


@query(_stump_sql("SELECT embedding[1]::DOUBLE AS x, (label < 5)::INT AS label FROM embeddings"))
def m_condition_embeddings_stump(spark, d):
    e = T.table(spark, d, "embeddings", ["vec_id", "embedding", "label"])
    t = _points(e, "vec_id", F.col("embedding").cast("array<double>"), F.col("label") < 5)
    return conditions.stump(t).select(F.round("threshold", 6).alias("threshold"), "n", F.col("right").alias("good"))


@query(_stump_sql("SELECT n_chars::DOUBLE AS x, quality::INT AS label FROM documents JOIN labels USING (doc_id)"))
def m_condition_labels_stump(spark, d):
    x = T.table(spark, d, "documents", ["doc_id", "n_chars"]).join(T.table(spark, d, "labels", ["doc_id", "quality"]), "doc_id")
    t = _points(x, "doc_id", F.array(F.col("n_chars").cast("double")), F.col("quality"))
    return conditions.stump(t).select(F.round("threshold", 6).alias("threshold"), "n", F.col("right").alias("good"))


@query()
def m_condition_embeddings(spark, d):
    e = T.table(spark, d, "embeddings", ["vec_id", "embedding", "label"])
    t = _points(e, "vec_id", F.col("embedding").cast("array<double>"), F.col("label") < 5)
    return conditions.evaluate(t, conditions.rules(spark, conditions.learn(t, min_leaf=5)))


@query()
def m_condition_labels(spark, d):
    x = T.table(spark, d, "documents", ["doc_id", "n_chars"]).join(T.table(spark, d, "labels", ["doc_id", "quality"]), "doc_id")
    t = _points(x, "doc_id", F.array(F.col("n_chars").cast("double")), F.col("quality"))
    return conditions.evaluate(t, conditions.rules(spark, conditions.learn(t, min_leaf=5)))


@query(
    f"""WITH {planted_sql(swapped=True)}, v AS (SELECT run, count(*) AS n_cases FROM runs GROUP BY run)
    SELECT run, n_cases, NOT (contains(run, 'D') AND strpos(run, 'C') > strpos(run, 'D')) AS ok FROM v"""
)
def m_consistency(spark, d):
    return conform.check_runs(orders_runs(spark, d, swap_every=20), _figure(spark)).select(F.array_join(log.acts(), "").alias("run"), "n_cases", "ok")


def conform_sql(steps: str, dependence: str = "surviving", scope: str = "closure", order_scope: str = "induced", threshold: int = 1) -> str:
    """The report on a mined graph from the definitions: dependencies without a path, paths without one, and runs that the graph refuses."""
    closure = lambda name, of: f"{name} AS (SELECT process, u, v FROM {of} UNION SELECT x.process, x.u, y.v FROM {name} x JOIN {of} y ON y.process = x.process AND y.u = x.v)"
    wanted = {"surviving": "surviving", "definition": "defined"}[dependence]
    spurious = {
        "closure": "NOT EXISTS (SELECT 1 FROM (FROM defined UNION FROM surviving) d WHERE (d.process, d.u, d.v) = (g.process, g.u, g.v))" if dependence == "surviving" else "NOT EXISTS (SELECT 1 FROM defined d WHERE (d.process, d.u, d.v) = (g.process, g.u, g.v))",
        "pairwise": "EXISTS (SELECT 1 FROM pairs p JOIN pairs q ON q.process = p.process AND q.u = p.v AND q.v = p.u WHERE (p.process, p.u, p.v) = (g.process, g.u, g.v))",
    }[scope]
    broken = {"induced": "inner_paths w ON w.process = x.process AND w.s = x.s", "global": "graph_paths w ON w.process = x.process"}[order_scope]
    return mined_sql(
        steps,
        threshold,
        final=f""", unordered AS (SELECT p.process, p.u, p.v FROM pairs p LEFT JOIN pairs q ON q.process = p.process AND q.u = p.v AND q.v = p.u WHERE q.u IS NULL),
    {closure("following", "unordered")}, {closure("graph_paths", "kept")},
    refuted AS (SELECT e.process, e.u, e.v FROM unordered e WHERE NOT EXISTS (SELECT 1 FROM following r WHERE r.process = e.process AND r.u = e.v AND r.v = e.u)),
    {closure("surviving", "refuted")},
    defined AS (SELECT a.* FROM following a LEFT JOIN following b ON b.process = a.process AND b.u = a.v AND b.v = a.u WHERE b.u IS NULL),
    inner_edges AS (SELECT k.process, a.s, k.u, k.v FROM kept k JOIN members a ON a.process = k.process AND a.node = k.u JOIN members b ON b.process = k.process AND b.s = a.s AND b.node = k.v),
    inner_paths AS (SELECT * FROM inner_edges UNION SELECT x.process, x.s, x.u, y.v FROM inner_paths x JOIN inner_edges y ON y.process = x.process AND y.s = x.s AND y.u = x.v),
    placed AS (SELECT t.process, t.case_id, t.activity, t.pos, n.s, count(*) OVER (PARTITION BY t.process, t.case_id) AS len FROM steps t JOIN named n ON n.process = t.process AND n.case_id = t.case_id),
    bad AS (SELECT process, case_id FROM placed x WHERE pos = 1 AND EXISTS (SELECT 1 FROM kept k WHERE k.process = x.process AND k.v = x.activity)
      UNION SELECT process, case_id FROM placed x WHERE pos = len AND EXISTS (SELECT 1 FROM kept k WHERE k.process = x.process AND k.u = x.activity)
      UNION SELECT x.process, x.case_id FROM placed x JOIN placed a ON a.process = x.process AND a.case_id = x.case_id AND a.pos = 1
        WHERE x.pos > 1 AND NOT EXISTS (SELECT 1 FROM inner_paths w WHERE w.process = x.process AND w.s = x.s AND w.u = a.activity AND w.v = x.activity)
      UNION SELECT x.process, x.case_id FROM placed x JOIN placed y ON y.process = x.process AND y.case_id = x.case_id AND y.pos < x.pos JOIN {broken} AND w.u = x.activity AND w.v = y.activity),
    told AS (SELECT process, count(DISTINCT case_id) AS n_cases, (SELECT count(*) FROM bad b WHERE b.process = t.process) AS inconsistent,
      (SELECT count(*) FROM {wanted} d WHERE d.process = t.process AND NOT EXISTS (SELECT 1 FROM graph_paths g WHERE (g.process, g.u, g.v) = (d.process, d.u, d.v))) AS lost,
      (SELECT count(*) FROM graph_paths g WHERE g.process = t.process AND {spurious}) AS spurious FROM steps t GROUP BY process)
    SELECT *, lost = 0 AND spurious = 0 AND inconsistent = 0 AS conformal FROM told""",
    )


def _told(report: DataFrame) -> DataFrame:
    return report.select("process", "n_cases", "inconsistent", "lost", "spurious", "conformal")


@query(conform_sql(planted_sql()))
def m_conformal(spark, d):
    runs = mine.held(orders_runs(spark, d))
    return _told(conform.report(runs, mine.general_dag(runs)))


@query(conform_sql(planted_sql(swapped=True), threshold=269))
def m_conformal_noisy(spark, d):
    """With a threshold the wrong runs are not consistent with the graph."""
    runs = mine.held(orders_runs(spark, d, swap_every=20))
    return _told(conform.report(runs, mine.general_dag(runs, threshold=269)))


#: small logs on which the readings of the definitions differ
LOGS = {
    "sample": ["ABCE", "ACDBE", "ACDE"],
    "component": ["ABCE", "ACDE", "ADBE"],
    "broken": ["ABCE", "ACDE", "ADBE", "ADCE"],
    "missing": ["ADCE", "ABCDE"],
    "marking": ["ABCF", "ACDF", "ADEF", "AECF"],
    "several": ["ACF", "ADCF", "ABCF", "ADECF"],
    "lost": ["ACDF", "ADEF", "AECF", "AXCF", "ADYF"],
    "single": ["A"],
    "lonely": ["AB", "BA", "A"],
}


def _logs(spark) -> DataFrame:
    out = None
    for name, runs in LOGS.items():
        part = log.from_lists(spark, runs, name)
        out = part if out is None else out.unionByName(part)
    return out


_LOGS_SQL = """steps AS (SELECT process, k AS case_id, substr(r, i::INT, 1) AS activity, 1 AS occ, i AS pos FROM (VALUES {}) x(process, k, r), generate_series(1, 12) g(i) WHERE i <= length(r))""".format(
    ", ".join(f"('{name}', {k}, '{r}')" for name, runs in LOGS.items() for k, r in enumerate(runs))
)


def _reading(name: str, **options) -> None:
    def run(spark, d):
        runs = _logs(spark)
        return _told(conform.report(runs, mine.general_dag(runs), **options))

    run.__name__ = name
    query(conform_sql(_LOGS_SQL, **options))(run)


_reading("m_report")
_reading("m_report_definition", dependence="definition")
_reading("m_report_pairwise", scope="pairwise")
_reading("m_report_global", order_scope="global")


@query(
    mined_sql(
        dealt_sql(LOGS),
        final=""", paths AS (SELECT process, u, v FROM kept UNION SELECT x.process, x.u, y.v FROM paths x JOIN kept y ON y.process = x.process AND y.u = x.v),
    defined AS (SELECT a.process, a.u, a.v FROM reach a LEFT JOIN reach b ON b.process = a.process AND b.u = a.v AND b.v = a.u WHERE b.u IS NULL),
    n AS (SELECT DISTINCT process, (SELECT count(*) FROM (FROM defined EXCEPT FROM paths) d WHERE d.process = s.process) AS missing, (SELECT count(*) FROM (FROM paths EXCEPT FROM defined) d WHERE d.process = s.process) AS extra FROM steps s)
    SELECT *, missing + extra = 0 AS ok FROM n""",
    )
)
def m_is_dependency_graph(spark, d):
    runs = mine.held(dealt(spark, d, LOGS))
    return conform.dependency_graph_check(runs, mine.general_dag(runs))


@query(
    mined_sql(
        planted_sql(swapped=True),
        final=""", a AS (SELECT u, v FROM kept UNION SELECT a.u, k.v FROM a JOIN kept k ON k.u = a.v), b AS (SELECT u, v FROM e4 UNION SELECT b.u, e.v FROM b JOIN e4 e ON e.u = b.v)
    SELECT (SELECT count(*) FROM (FROM a EXCEPT FROM b)) + (SELECT count(*) FROM (FROM b EXCEPT FROM a)) = 0 AS same""",
    )
)
def m_same_closure(spark, d):
    """The mined graph and the dependency graph it was reduced from stand for the same dependencies."""
    runs = mine.held(orders_runs(spark, d, swap_every=20))
    return spark.createDataFrame([(compare.same_closure(mine.general_dag(runs), mine.dependency_graph(runs)),)], "same boolean")


@query(mined_sql(planted_sql(swapped=True), final=_DIFF))
def m_edge_diff(spark, d):
    return q_edge_diff(spark, d)


@query(
    mined_sql(
        planted_sql(swapped=True),
        final=f""", diff AS ({_DIFF}), n AS (SELECT count(*) FILTER (status <> 'extra') AS present, count(*) FILTER (status <> 'missing') AS found, count(*) FILTER (status = 'common') AS common FROM diff)
        SELECT present, found, common, round(common / found, 6) AS precision, round(common / present, 6) AS recall, CASE WHEN common = present AND common = found THEN 'equal' WHEN common = present THEN 'supergraph' WHEN common = found THEN 'subgraph' ELSE 'neither' END AS verdict FROM n""",
    )
)
def m_edge_scores(spark, d):
    s = compare.edge_scores(_noisy(spark, d, 1), _figure(spark))
    return s.select("present", "found", "common", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"), "verdict")


@query(
    mined_sql(
        planted_sql(swapped=True),
        final=f""", a AS (SELECT u, v FROM kept UNION SELECT a.u, k.v FROM a JOIN kept k ON k.u = a.v), f AS (SELECT u, v FROM {FIGURE_1_SQL}), b AS (SELECT u, v FROM f UNION SELECT b.u, f.v FROM b JOIN f ON f.u = b.v),
        n AS (SELECT (SELECT count(*) FROM b) AS present, (SELECT count(*) FROM a) AS found, (SELECT count(*) FROM a JOIN b USING (u, v)) AS common)
        SELECT present, found, common, round(common / found, 6) AS precision, round(common / present, 6) AS recall FROM n""",
    )
)
def m_closure_scores(spark, d):
    s = compare.closure_scores(_noisy(spark, d, 1), _figure(spark))
    return s.select("present", "found", "common", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"))


#: vertices and edges of the experiment's graphs, with the vertex tables (fixed values)
GRID = {10: ("embeddings", "label", 24), 25: ("nation", "n_nationkey", 224), 50: ("part", "p_size", 1058), 100: ("supplier", "s_suppkey", 4569)}
GRID_RUNS = (100, 1000, 10_000)


def vertex_table(spark, d, n: int) -> DataFrame:
    """(i, name) of n vertices named after the values of a table."""
    name, column, _ = GRID[n]
    names = T.table(spark, d, name, [column]).select(F.col(column).cast("long").alias("x")).distinct()
    order = Window.partitionBy(F.lit(0)).orderBy("x")  # a dictionary, cut to n rows
    out = names.select((F.row_number().over(order) - 1).cast("long").alias("i"), F.concat(F.lit("x"), F.lpad(F.col("x").cast("string"), 4, "0")).alias("name")).where(F.col("i") < n)
    if out.count() < n:
        raise ValueError(f"{name}.{column} has fewer than {n} values at this scale")
    return out


def synthetic_graph(spark, d, n: int, seed: int = 42) -> DataFrame:
    return synth.random_dag(vertex_table(spark, d, n), edges=GRID[n][2], seed=seed)


def graph_sql(n: int, seed: int = 42) -> str:
    """given(i, j) and vertex(i, name) of the drawn graph."""
    table, column, edges = GRID[n]
    return f"""vertex AS (SELECT * FROM (SELECT row_number() OVER (ORDER BY x) - 1 AS i, 'x' || lpad(x::VARCHAR, 4, '0') AS name FROM (SELECT DISTINCT {column} AS x FROM {table})) WHERE i < {n}),
    possible AS (SELECT a.i, b.i AS j, ('0x' || substr(md5(a.i || ':' || b.i || ':{seed}'), 1, 7))::BIGINT AS h FROM vertex a JOIN vertex b ON a.i < b.i),
    needed AS (SELECT *, row_number() OVER (PARTITION BY j ORDER BY h, i) = 1 OR row_number() OVER (PARTITION BY i ORDER BY h, j) = 1 AS must FROM possible),
    given AS (SELECT i, j FROM (SELECT *, row_number() OVER (ORDER BY must DESC, h, i, j) AS k FROM needed) WHERE k <= {edges})"""


def runs_sql(given: str, m: str, process: str = "'synthetic'", seed: int = 1, descendants: bool = False) -> str:
    """steps of random runs of given(process, i, j) over vertex(process, i, name); a run's list is kept sorted, a vertex's ancestors are bits."""
    return f"""{given},
    leads AS (SELECT i, j FROM given UNION SELECT l.i, g.j FROM leads l JOIN given g ON g.i = l.j),
    node AS (SELECT v.i, coalesce((SELECT list(l.j::INT ORDER BY l.j) FROM {"leads" if descendants else "given"} l WHERE l.i = v.i), []::INT[]) AS adds, coalesce((SELECT sum(1::HUGEINT << l.i::INT) FROM leads l WHERE l.j = v.i), 0)::HUGEINT AS above FROM vertex v),
    walk AS (SELECT c AS case_id, 1 AS t, 0 AS i, [0] AS ready FROM range({m}) r(c)
      UNION ALL SELECT case_id, t, ready[1 + ('0x' || substr(md5({process} || ':' || case_id || ':' || t || ':{seed}'), 1, 7))::BIGINT % len(ready)] AS i, ready
      FROM (SELECT w.case_id, w.t + 1 AS t, list_sort(list_distinct(list_concat(list_filter(w.ready, lambda x: x <> w.i AND (n.above >> x) % 2 = 0), n.adds))) AS ready FROM walk w JOIN node n ON n.i = w.i WHERE len(n.adds) > 0) z),
    steps AS (SELECT {process} AS process, w.case_id, v.name AS activity, 1 AS occ, w.t AS pos FROM walk w JOIN vertex v ON v.i = w.i)"""


@query(f"WITH {graph_sql(25)} SELECT 'synthetic' AS process, p.name AS u, q.name AS v FROM given JOIN vertex p ON p.i = given.i JOIN vertex q ON q.i = given.j")
def m_synth_graph(spark, d):
    return synthetic_graph(spark, d, 25)


def _synth_log(name: str, add: str) -> None:
    def run(spark, d):
        return log.variants(synth.simulate(synthetic_graph(spark, d, 10), 1000, add=add)).select(text(log.acts()).alias("run"), "n_cases")

    run.__name__ = name
    query(f"WITH RECURSIVE {runs_sql(graph_sql(10), '1000', descendants=add == 'descendants')}, {_RUNS} SELECT run, count(*) AS n_cases FROM runs GROUP BY run")(run)


_synth_log("m_synth_log", "successors")
_synth_log("m_synth_log_descendants", "descendants")


_SCORES = """, truth AS (SELECT p.name AS u, q.name AS v FROM given JOIN vertex p ON p.i = given.i JOIN vertex q ON q.i = given.j),
    n AS (SELECT (SELECT count(*) FROM truth) AS present, (SELECT count(*) FROM kept) AS found, (SELECT count(*) FROM truth JOIN kept USING (u, v)) AS common)
    SELECT {n} AS n, {m} AS m, present, found, common, present - common AS missing, found - common AS extra, round(common / found, 6) AS precision, round(common / present, 6) AS recall,
    CASE WHEN common = present AND common = found THEN 'equal' WHEN common = present THEN 'supergraph' WHEN common = found THEN 'subgraph' ELSE 'neither' END AS verdict FROM n"""


def _scored(mined: DataFrame, given: DataFrame, n: int, m: int) -> DataFrame:
    s = compare.edge_scores(mined, given)
    return s.select(F.lit(n).alias("n"), F.lit(m).alias("m"), "present", "found", "common", "missing", "extra", F.round("precision", 6).alias("precision"), F.round("recall", 6).alias("recall"), "verdict")


def _synth_mined(spark, d, n: int, m: int, add: str = "successors") -> DataFrame:
    # the given graph, at most n * n edges, is made once for the runs and for the comparison
    g = spark.createDataFrame(synthetic_graph(spark, d, n).collect(), "process string, u string, v string")
    return _scored(mine.general_dag(synth.simulate(g, m, add=add), check=False), g, n, m)


def _grid_query(n: int, m: int, add: str = "successors") -> None:
    def run(spark, d):
        return _synth_mined(spark, d, n, m, add)

    run.__name__ = f"w_grid_n{n}_m{m}" + "_descendants" * (add == "descendants")
    query(mined_sql(runs_sql(graph_sql(n), str(m), descendants=add == "descendants"), final=_SCORES.format(n=n, m=m)))(run)


for _n in GRID:
    for _m in GRID_RUNS:
        _grid_query(_n, _m)
    _grid_query(_n, 10_000, "descendants")
for _n in (10, 25):  # enough runs for the time to follow them
    _grid_query(_n, 1_000_000)


#: stand-ins for the five real processes: edges of ours, with their numbers of vertices, edges and runs (the numbers are fixed values)
REAL = {
    "upload": (7, 7, 134, "AB BC BD CE DE EF FG"),
    "stress": (14, 23, 160, "AB AC AD BE BF CF CG DG DH EI FI FJ GJ GK HK IL JL JM KM LN MN BI DK"),
    "pend": (6, 7, 121, "AB AC BD CD CE DF EF"),
    "swap": (12, 11, 24, "AB BC CD DE EF FG GH HI IJ JK KL"),
    "pilot": (7, 7, 134, "AB AC BD CD DE EF FG"),
}


def _real_sql(name: str) -> str:
    n, _, m, edges = REAL[name]
    pairs = ", ".join(f"({ord(e[0]) - 65}, {ord(e[1]) - 65})" for e in edges.split())
    given = f"vertex AS (SELECT i, chr(65 + i::INT) AS name FROM range({n}) r(i)), given(i, j) AS (VALUES {pairs})"
    scores = _SCORES.format(n=n, m=m).replace(f"SELECT {n} AS n, {m} AS m, present", f"SELECT '{name}' AS process, {n} AS n, {m} AS m, (SELECT sum(2 * (length('{name}') + length(activity) + 25)) FROM steps)::BIGINT AS bytes, present")
    return f"SELECT * FROM ({mined_sql(runs_sql(given, str(m), f"'{name}'"), final=scores)})"


@query(" UNION ALL ".join(_real_sql(x) for x in REAL))
def w_real_logs(spark, d):
    """Planted processes with the real logs' numbers of vertices, edges and runs; bytes counts a START and an END record an activity."""
    out = None
    for name, (n, _, m, edges) in REAL.items():
        g = spark.createDataFrame([(name, e[0], e[1]) for e in edges.split()], "process string, u string, v string")
        runs = mine.held(synth.simulate(g, m))
        size = runs.select(F.explode(log.acts()).alias("a"), "n_cases").agg(F.sum((F.length("a") + len(name) + 25) * 2 * F.col("n_cases")).alias("bytes"))
        part = _scored(mine.general_dag(runs), g, n, m).crossJoin(F.broadcast(size)).withColumn("process", F.lit(name))  # one row each
        out = part if out is None else out.unionByName(part)
    return out


@query(f"WITH {planted_sql()}, s AS (SELECT case_id, string_agg(activity, '' ORDER BY activity) AS acts FROM steps GROUP BY case_id) SELECT acts, count(*) AS n FROM s GROUP BY acts")
def m_execute_model(spark, d):
    cases = T.table(spark, d, "orders", ["o_orderkey", "o_totalprice", "o_orderpriority"]).withColumns({"process": F.lit("orders"), "case_id": F.col("o_orderkey")})
    runs = synth.execute(graph.edges_frame(spark, FIGURE_1), {("A", "B"): "o_orderpriority <> '5-LOW'", ("C", "D"): "o_totalprice > 250000"}, cases)
    return runs.groupBy(F.array_join(F.array_sort(log.acts()), "").alias("acts")).agg(F.count("*").alias("n"))


_HASHED = """{planted}, h AS (SELECT case_id, run, length(run) AS n, ('0x' || substr(md5('orders:' || case_id || ':1'), 1, 7))::BIGINT / 268435456.0 AS a, ('0x' || substr(md5('orders:' || case_id || ':2'), 1, 7))::BIGINT / 268435456.0 AS b FROM runs)"""


@query(
    f"""WITH {_HASHED.format(planted=planted_sql())}, p AS (SELECT *, (floor(b * (n - 3)) + 2)::INT AS k FROM h)
    SELECT case_id, CASE WHEN a < 0.1 AND n >= 4 THEN substr(run, 1, k - 1) || substr(run, k + 1, 1) || substr(run, k, 1) || substr(run, k + 2) ELSE run END AS run FROM p"""
)
def m_inject_swap(spark, d):
    return noise.inject(orders_runs(spark, d), "swap", 0.1).select("case_id", F.array_join(log.acts(), "").alias("run"))


@query(
    f"""WITH {_HASHED.format(planted=planted_sql())}, p AS (SELECT *, (floor(b * (n - 2)) + 2)::INT AS k FROM h)
    SELECT case_id, CASE WHEN a < 0.1 AND n >= 4 THEN substr(run, 1, k - 1) || substr(run, k + 1) ELSE run END AS run FROM p"""
)
def m_inject_drop(spark, d):
    return noise.inject(orders_runs(spark, d), "drop", 0.1).select("case_id", F.array_join(log.acts(), "").alias("run"))


@query(
    f"""WITH {_HASHED.format(planted=planted_sql())}, p AS (SELECT *, (floor(b * (n - 2)) + 2)::INT AS k FROM h)
    SELECT case_id, CASE WHEN a < 0.1 AND n >= 4 THEN substr(run, 1, k - 1) || 'X' || substr(run, k) ELSE run END AS run FROM p"""
)
def m_inject_insert(spark, d):
    return noise.inject(orders_runs(spark, d), "insert", 0.1, name="X").select("case_id", F.array_join(log.acts(), "").alias("run"))


@query(
    f"""WITH RECURSIVE {planted_sql()}, e AS (SELECT * FROM {FIGURE_1_SQL}), grown(nodes) AS (SELECT ['A'] UNION SELECT list_sort(list_append(nodes, e.v)) FROM grown JOIN e ON list_contains(nodes, e.u) AND NOT list_contains(nodes, e.v))
    SELECT array_to_string(nodes, '') AS run, false AS truncated FROM grown WHERE list_contains(nodes, 'E') AND array_to_string(nodes, '') NOT IN (SELECT string_agg(activity, '' ORDER BY activity) FROM steps GROUP BY case_id)"""
)
def m_extraneous(spark, d):
    return conform.extraneous(_figure(spark), orders_runs(spark, d)).select(F.array_join("run", "").alias("run"), "truncated")


@query(
    f"""WITH {EVENTS_ALL}, {_RUNS}, v AS (SELECT run, any_value(len) AS len, any_value(case_id) AS case_id FROM runs GROUP BY run), s AS (SELECT case_id, string_agg(DISTINCT activity, ',' ORDER BY activity) AS acts FROM steps GROUP BY case_id)
    SELECT (SELECT sum(len * (len - 1) // 2)::BIGINT FROM v) AS pairs, (SELECT count(DISTINCT acts) FROM s) AS sets"""
)
def m_counters(spark, d):
    from flowmine.plans import planner

    return planner.counters(events_all(spark, d)).drop("process")


#: one pass for complete runs and two for others, as published
@query("SELECT * FROM (VALUES ('special', 1::BIGINT), ('general', 2::BIGINT)) f(method, passes)")
def m_passes(spark, d):
    """Passes over the runs, counted in the plans: the log itself is read once, for its variants."""
    from flowmine.plans import planner

    runs = mine.held(_complete(spark, d))
    name = "flowmine_variants"
    return spark.createDataFrame([(method, planner.passes(miner(runs, check=False), name)) for method, miner in (("special", mine.special_dag), ("general", mine.general_dag))], "method string, passes long")


# ------------------------------------------------------------------ baselines and ablations


@query(
    f"""WITH {planted_sql()}, p AS (SELECT substr(run, 1, i::INT - 1) AS source, substr(run, i::INT, 1) AS activity, substr(run, 1, i::INT) AS target FROM runs, generate_series(1, 5) g(i) WHERE i <= length(run))
    SELECT source, activity, target, count(*) AS support FROM p GROUP BY ALL"""
)
def b_automaton(spark, d):
    a = baselines.prefix_automaton(orders_runs(spark, d))
    return a.select(F.array_join("source", "").alias("source"), "activity", F.array_join("target", "").alias("target"), "support")


@query(
    f"""WITH {planted_sql()}, x AS (SELECT DISTINCT run FROM runs), p AS (SELECT DISTINCT substr(run, 1, i::INT) AS state, substr(run, i::INT + 1) AS future FROM x, generate_series(0, 5) g(i) WHERE i <= length(run)),
    t AS (SELECT DISTINCT substr(run, 1, i::INT - 1) AS a, substr(run, 1, i::INT) AS b, substr(run, i::INT, 1) AS activity FROM x, generate_series(1, 5) g(i) WHERE i <= length(run)),
    f AS (SELECT state, string_agg(future, ',' ORDER BY future) AS futures FROM p GROUP BY state)
    SELECT 'orders' AS process, (SELECT count(DISTINCT state) FROM p) AS n_states, (SELECT count(*) FROM t) AS n_transitions, false AS merged
    UNION ALL SELECT 'orders', (SELECT count(DISTINCT futures) FROM f), (SELECT count(*) FROM (SELECT DISTINCT x.futures, activity, y.futures FROM t JOIN f x ON x.state = t.a JOIN f y ON y.state = t.b)), true"""
)
def b_automaton_size(spark, d):
    runs = mine.held(orders_runs(spark, d))
    whole, merged = (baselines.model_size(baselines.prefix_automaton(runs, k)) for k in (None, 9))
    return whole.withColumn("merged", F.lit(False)).unionByName(merged.withColumn("merged", F.lit(True)))


@query(
    f"""WITH {planted_sql()}, x AS (SELECT run, count(*) AS n FROM runs GROUP BY run), p AS (SELECT DISTINCT run, n, list_reduce(list_prepend('', list_filter(string_split(run, ''), lambda c, i: (mask >> (i - 1)) % 2 = 1)), lambda a, b: CASE WHEN a = '' THEN b ELSE a || '>' || b END) AS pattern
    FROM x, generate_series(1, 31) g(mask) WHERE mask < (1 << length(run)))
    SELECT pattern, sum(n)::BIGINT AS freq FROM p GROUP BY pattern HAVING sum(n) >= 0.3 * (SELECT count(*) FROM runs)"""
)
def b_seqpatterns(spark, d):
    return baselines.frequent_sequences(orders_runs(spark, d), 0.3).select(text("pattern").alias("pattern"), "freq")


@query(f"WITH {planted_sql()} SELECT a.activity AS u, b.activity AS v, count(*) AS support FROM steps a JOIN steps b ON a.case_id = b.case_id AND b.pos = a.pos + 1 GROUP BY ALL")
def b_directly_follows(spark, d):
    return baselines.directly_follows(orders_runs(spark, d)).select("u", "v", "support")


_EX7, _EX5 = {"log": ["ABCF", "ACDF", "ADEF", "AECF"]}, {"log": ["ADCE", "ABCDE"]}


@query(mined_sql(dealt_sql(_EX7), components=False))
def b_no_scc(spark, d):
    return arcs(baselines.without_components(dealt(spark, d, _EX7)))


@query(mined_sql(planted_sql(), whole=True))
def b_no_marking(spark, d):
    """One reduction of the whole graph on runs that skip activities."""
    return arcs(baselines.without_marking(orders_runs(spark, d)))


@query(mined_sql(dealt_sql(_EX5), whole=True))
def b_special_on_partial(spark, d):
    return arcs(baselines.special_on_partial(dealt(spark, d, _EX5)))


@query(mined_sql(planted_sql(swapped=True)))
def b_no_threshold(spark, d):
    return arcs(baselines.without_threshold(orders_runs(spark, d, swap_every=20)))


@query(mined_sql(CONVERSATIONS.replace("steps AS (", "every AS (", 1) + ", steps AS (SELECT process, case_id, activity, 1 AS occ, pos FROM every WHERE occ = 1)"))
def b_first_only(spark, d):
    return arcs(baselines.first_occurrences(conversations(spark, d)))


#: small random logs, drawn by hashes, for the heuristic beside the minimum
def _small_logs() -> dict[str, list[str]]:
    out = {}
    for k in range(12):
        draw = lambda *x: int(hashlib.md5(":".join(map(str, (k, *x))).encode()).hexdigest()[:7], 16)  # noqa: B023, E731
        runs = []
        for r in range(3):
            middle = sorted((c for c in "BCD" if draw(r, c) % 4), key=lambda c: draw(r, c, "place"))  # noqa: B023
            runs.append("A" + "".join(middle) + "E")
        out[f"log{k:02d}"] = runs
    return out


#: the conformal graphs of each process: all subsets (process, mask, es) of the dependencies, the full ones and the bad ones among them
_ENUMERATED = """, surviving AS (SELECT process, u, v FROM e4 UNION SELECT x.process, x.u, y.v FROM surviving x JOIN e4 y ON y.process = x.process AND y.u = x.v),
    listed AS (SELECT process, list({'u': u, 'v': v} ORDER BY u, v) AS es FROM surviving GROUP BY process),
    chosen AS (SELECT process, mask, list_filter(es, lambda e, i: (mask >> (i - 1)) % 2 = 1) AS es FROM listed, LATERAL (SELECT unnest(generate_series(0, (1 << len(es)) - 1)) AS mask)),
    arcs AS (SELECT process, mask, unnest(es) AS e FROM chosen), ce AS (SELECT process, mask, e.u AS u, e.v AS v FROM arcs),
    cp AS (SELECT * FROM ce UNION SELECT x.process, x.mask, x.u, y.v FROM cp x JOIN ce y ON y.process = x.process AND y.mask = x.mask AND y.u = x.v),
    full_ AS (SELECT c.process, c.mask FROM (SELECT process, mask, count(*) AS n FROM cp GROUP BY process, mask) c JOIN (SELECT process, count(*) AS n FROM surviving GROUP BY process) s ON s.process = c.process AND s.n = c.n),
    ie AS (SELECT DISTINCT c.process, c.mask, m.s, c.u, c.v FROM ce c JOIN full_ f ON f.process = c.process AND f.mask = c.mask JOIN members m ON m.process = c.process AND m.node = c.u JOIN members n ON n.process = c.process AND n.s = m.s AND n.node = c.v),
    ip AS (SELECT * FROM ie UNION SELECT x.process, x.mask, x.s, x.u, y.v FROM ip x JOIN ie y ON y.process = x.process AND y.mask = x.mask AND y.s = x.s AND y.u = x.v),
    bad AS (SELECT f.process, f.mask FROM full_ f JOIN members m ON m.process = f.process WHERE m.node <> 'A' AND NOT EXISTS (SELECT 1 FROM ip WHERE ip.process = f.process AND ip.mask = f.mask AND ip.s = m.s AND ip.u = 'A' AND ip.v = m.node)
      UNION SELECT ip.process, ip.mask FROM ip JOIN named n ON n.process = ip.process AND n.s = ip.s JOIN steps a ON a.process = n.process AND a.case_id = n.case_id AND a.activity = ip.u JOIN steps b ON b.process = n.process AND b.case_id = n.case_id AND b.activity = ip.v WHERE b.pos < a.pos)"""


@query(
    mined_sql(
        dealt_sql(_small_logs()),
        final=f"""{_ENUMERATED},
    least_ AS (SELECT f.process, min(bit_count(f.mask)) AS minimum FROM full_ f WHERE NOT EXISTS (SELECT 1 FROM bad b WHERE b.process = f.process AND b.mask = f.mask) GROUP BY f.process)
    SELECT process, (SELECT count(*) FROM kept k WHERE k.process = l.process) AS mined, minimum::BIGINT AS minimum FROM least_ l""",
    )
)
def m_minimality(spark, d):
    """Edges that the miner keeps beside those of a smallest conformal graph, on small random logs."""
    runs = mine.held(dealt(spark, d, _small_logs()))
    different: dict[str, list[str]] = {}  # of five activities, so there are few
    for r in runs.select("process", F.array_join(log.acts(), "").alias("run")).collect():
        different.setdefault(r.process, []).append(r.run)
    least = spark.createDataFrame([(name, len(baselines.exact_minimum(own))) for name, own in different.items()], "process string, minimum long")
    mined = mine.general_dag(runs).groupBy("process").agg(F.count("*").alias("mined"))
    return mined.join(least, "process")


@query(
    mined_sql(
        dealt_sql(_EX5),
        final=f"""{_ENUMERATED},
    least_ AS (SELECT c.es FROM chosen c JOIN full_ f ON f.process = c.process AND f.mask = c.mask WHERE NOT EXISTS (SELECT 1 FROM bad b WHERE b.process = f.process AND b.mask = f.mask) ORDER BY bit_count(c.mask), c.es LIMIT 1)
    SELECT e.u AS u, e.v AS v FROM (SELECT unnest(es) AS e FROM least_)""",
    )
)
def b_exact_min(spark, d):
    """A smallest graph of the different runs, which are few, for they have five activities."""
    runs = log.variants(dealt(spark, d, _EX5)).select(F.array_join(log.acts(), "").alias("run"))
    return spark.createDataFrame(baselines.exact_minimum(sorted(r.run for r in runs.collect())), "u string, v string")


# ------------------------------------------------------------------ streaming


@query(f"WITH {EVENTS_ALL}, {_RUNS} SELECT run, count(*) AS n_cases FROM runs GROUP BY run")
def s_stream_equals_batch(spark, d):
    """Cases summarised in three parts and merged: the same variants as in one piece."""
    from flowmine.streaming import stream

    cases = events_all(spark, d).select("process", "case_id", log.acts().alias("acts"))
    parts = [stream.summarise(cases.where(F.pmod("case_id", F.lit(3)) == k)) for k in range(3)]
    return stream.merge_summaries(*parts).select(text("acts").alias("run"), "n_cases")


@query("SELECT epoch_us(date_trunc('day', ts)) AS start, event_type AS activity, count(*) AS n FROM events GROUP BY ALL")
def s_windows(spark, d):
    from flowmine.streaming import stream

    e = stream.as_events(T.table(spark, d, "events"))
    return stream.rates(e).select(F.unix_micros("start").alias("start"), "activity", "n")


@query(
    f"""WITH {EVENTS_ALL}, x AS (SELECT case_id, event_id, activity, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY case_id ORDER BY ts, event_id) >= INTERVAL 12 HOURS THEN 1 ELSE 0 END AS new FROM ev),
    y AS (SELECT *, sum(new) OVER (PARTITION BY case_id ORDER BY ts, event_id) AS k FROM x)
    SELECT case_id, string_agg(activity, '>' ORDER BY ts, event_id) AS run FROM y GROUP BY case_id, k"""
)
def s_sessions(spark, d):
    from flowmine.streaming import stream

    return stream.session_cases(stream.as_events(T.table(spark, d, "events"))).select("case_id", text("acts").alias("run"))


def _stream_folders(spark, name: str) -> tuple[str, str]:
    base = f"{scratch.shared_folder(spark).rstrip('/')}/{name}_{uuid.uuid4().hex}"
    return f"{base}/in", f"{base}/state"


def _replayed(spark, d, cases, late: bool = False) -> DataFrame:
    """The summary of a stream of weekly files, run to its end, stopped and started again half way.

    The last file holds one record far ahead that lets all cases before it close.
    """
    from flowmine.streaming import stream

    source, state = _stream_folders(spark, "replay")
    ev = stream.as_events(T.table(spark, d, "events"))
    week = F.floor(F.unix_micros("ts") / (7 * 86_400_000_000))
    low, high = ev.agg(F.min(week), F.max(week)).first()
    store = stream.SummaryStore(spark, f"{state}/summary")
    flush = spark.createDataFrame([("flush", -1, "flush", -1)], "process string, case_id long, activity string, tie long").withColumn("ts", F.timestamp_micros(F.lit(int((high + 60) * 7 * 86_400_000_000))))
    for k in range(int(low), int(high) + 2):
        part = ev.where(week == k) if k <= high else flush.select(*ev.columns)
        part.repartition(1).write.mode("append").parquet(source)  # one file, read by many
        if late and k == low + 1:  # a record of the first week once more, far too late
            ev.where(week == low).orderBy("ts", "tie").limit(1).withColumn("activity", F.lit("late")).coalesce(1).write.mode("append").parquet(source)
        if k in (int(low), int(high) + 1) or late:
            stream.run_to_end(cases(stream.read(spark, source, stream.EVENTS)), store, f"{state}/checkpoint")
    return store.read().where("process <> 'flush'")


_SESSIONS = f"""WITH {EVENTS_ALL}, x AS (SELECT case_id, event_id, activity, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY case_id ORDER BY ts, event_id) >= INTERVAL 12 HOURS THEN 1 ELSE 0 END AS new FROM ev),
    y AS (SELECT *, sum(new) OVER (PARTITION BY case_id ORDER BY ts, event_id) AS k FROM x), r AS (SELECT string_agg(activity, '>' ORDER BY ts, event_id) AS run FROM y GROUP BY case_id, k) SELECT run, count(*) AS n_cases FROM r GROUP BY run"""


@query(_SESSIONS)
def s_replay_late(spark, d):
    """The same with a record that comes a week too late: the watermark leaves it out, and the model started anew each week."""
    from flowmine.streaming import stream

    return _replayed(spark, d, stream.session_cases, late=True).select(text("acts").alias("run"), "n_cases")


@query(_SESSIONS)
def s_replay_sessions(spark, d):
    """A real stream: weekly batches, session windows under a watermark, a store of summaries."""
    from flowmine.streaming import stream

    return _replayed(spark, d, stream.session_cases).select(text("acts").alias("run"), "n_cases")


@query(mined_sql(EVENTS_FIRST, 300))
def s_replay_mined(spark, d):
    """The stream's cases (a user's day, assembled with state) mined from the merged summary."""
    from flowmine.streaming import stream

    summary = _replayed(spark, d, lambda e: stream.assemble_cases(e, gap_ms=24 * 3600 * 1000).select("process", "case_id", "acts"))
    firsts = summary.select("process", F.array_distinct("acts").alias("acts"), "n_cases").groupBy("process", "acts").agg(F.sum("n_cases").alias("n_cases"))
    return arcs(stream.refresh(firsts, "general", threshold=300))
