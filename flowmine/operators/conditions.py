"""Boolean conditions on edges, learnt from the outputs of the activity that an edge leaves.

A training point of edge (u, v) is what u put out in a case, labelled by whether v ran in that case too.
Trees of all edges grow together, one level a pass: a histogram over fixed cut points for every edge, node
and feature is aggregated by Spark, which also picks the splits; one row a node reaches the driver.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine import scratch

BINS = 64
KEY = ["process", "u", "v"]


def training_set(instances: DataFrame, edges: DataFrame, per: str = "case") -> DataFrame:
    """(process, u, v, case_id, features, label). per="case" takes the first u of a case, "instance" every one.

    The activities of a case are gathered once; the edges of a graph are joined as a small table.
    """
    if per not in ("case", "instance"):
        raise ValueError(f"per: {per!r}")
    ran = instances.groupBy("process", "case_id").agg(F.collect_set("activity").alias("acts"))
    mine = (instances.where("occ = 1") if per == "case" else instances).where("outputs is not null").select("process", "case_id", F.col("activity").alias("u"), F.col("outputs").alias("features"))
    arcs = edges.select("process", "u", "v").distinct().groupBy("process", "u").agg(F.collect_list("v").alias("vs"))
    points = mine.join(arcs, ["process", "u"]).join(ran, ["process", "case_id"])
    return points.select("process", "u", F.explode("vs").alias("v"), "case_id", "features", "acts").select("process", "u", "v", "case_id", "features", F.array_contains("acts", F.col("v")).cast("int").alias("label"))


@dataclass
class Node:
    n: int
    pos: int
    feature: int = -1
    threshold: float = 0.0
    below: Node | None = None
    above: Node | None = None

    @property
    def answer(self) -> bool:
        return 2 * self.pos >= self.n and self.pos > 0


@dataclass
class Forest:
    """A tree per (process, u, v)."""

    trees: dict[tuple[str, str, str], Node] = field(default_factory=dict)


def _gini(n: float, pos: float) -> float:
    return 0.0 if n == 0 else 2 * pos * (n - pos) / n


def _gini_column(n: Column, pos: Column) -> Column:
    return F.when(n == 0, F.lit(0.0)).otherwise(2 * pos * (n - pos) / n)


def _best_splits(counts: DataFrame, grid: DataFrame, min_leaf: int) -> DataFrame:
    """(process, u, v, node, cost, f, t, n, pos, total, total_pos): each open node's best split; ties to the first feature and cut."""
    upto, whole = Window.partitionBy(*KEY, "node", "f").orderBy("bin"), Window.partitionBy(*KEY, "node", "f")
    running = counts.select(*KEY, "node", "f", "bin", *(F.sum(c).over(w).alias(name) for name, c, w in (("n", "n", upto), ("pos", "pos", upto), ("total", "n", whole), ("total_pos", "pos", whole))))
    n, pos, rest, rest_pos = F.col("n"), F.col("pos"), F.col("total") - F.col("n"), F.col("total_pos") - F.col("pos")
    cost = F.round(_gini_column(n, pos) + _gini_column(rest, rest_pos), 10)
    fit = running.where((n >= min_leaf) & (rest >= min_leaf)).select(*KEY, "node", F.struct(cost.alias("cost"), "f", "bin", "n", "pos", "total", "total_pos").alias("x"))
    best = fit.groupBy(*KEY, "node").agg(F.min("x").alias("x")).select(*KEY, "node", "x.*").join(grid, [*KEY, "node", "f"])
    cut = F.element_at("grid", F.col("bin") + 1)
    # between two labels that the cut parts, half way to the next value
    above = F.least(*(F.when(F.col(c) > cut, F.col(c)) for c in ("lo0", "lo1")))
    return best.select(*KEY, "node", "cost", "f", F.when((F.col("cost") == 0) & above.isNotNull(), (cut + above) / 2).otherwise(cut).alias("t"), "n", "pos", "total", "total_pos")


def learn(training: DataFrame, *, max_depth: int = 3, min_leaf: int = 1, bins: int = BINS) -> Forest:
    """Decision trees of all edges; a constant where an edge has one label only."""
    spark = training.sparkSession
    points = scratch.materialise(training.select(*KEY, "features", "label"), "points")
    flat = points.select(*KEY, "label", F.posexplode("features").alias("f", "x")).where("x is not null and not isnan(x)")
    cuts = flat.groupBy(*KEY, "f").agg(
        F.array_distinct(F.percentile_approx("x", [i / bins for i in range(1, bins)], 10_000)).alias("cuts"),
    )
    forest = Forest({(r.process, r.u, r.v): Node(r.n, r.pos) for r in points.groupBy(*KEY).agg(F.count("*").alias("n"), F.sum("label").alias("pos")).collect()})
    at = {key + (1,): node for key, node in forest.trees.items() if 0 < node.pos < node.n}
    placed = points.withColumn("node", F.lit(1))
    for _ in range(max_depth):
        if not at:
            break
        open_nodes = spark.createDataFrame(list(at), "process string, u string, v string, node int")
        now = placed.join(open_nodes, [*KEY, "node"]).select(*KEY, "node", "label", F.posexplode("features").alias("f", "x")).where("x is not null and not isnan(x)")
        # besides the cut points, a value that ends one label is a candidate: it separates what can be separated
        ends = now.groupBy(*KEY, "node", "f").agg(*(F.max(F.when(F.col("label") == k, F.col("x"))).alias(f"hi{k}") for k in (0, 1)), *(F.min(F.when(F.col("label") == k, F.col("x"))).alias(f"lo{k}") for k in (0, 1)))
        grid = ends.join(cuts, [*KEY, "f"]).select(
            *KEY, "node", "f", F.array_sort(F.array_distinct(F.filter(F.concat("cuts", F.array("hi0", "hi1")), lambda c: c.isNotNull()))).alias("grid"), "hi0", "hi1", "lo0", "lo1"
        )
        binned = now.join(grid, [*KEY, "node", "f"]).withColumn("bin", F.size(F.filter("grid", lambda c: F.col("x") > c)))
        counts = binned.groupBy(*KEY, "node", "f", "bin").agg(F.count("*").alias("n"), F.sum("label").alias("pos"))
        splits, nxt = [], {}
        for r in _best_splits(counts, grid, min_leaf).collect():  # one row an open node
            key = (r.process, r.u, r.v, r.node)
            node = at[key]
            if r.cost >= _gini(node.n, node.pos) - 1e-9:
                continue
            node.feature, node.threshold = r.f, float(r.t)
            node.below, node.above = Node(r.n, r.pos), Node(r.total - r.n, r.total_pos - r.pos)
            splits.append((*key, node.feature, node.threshold))
            for side, child in ((2 * r.node, node.below), (2 * r.node + 1, node.above)):
                if 0 < child.pos < child.n:
                    nxt[(*key[:3], side)] = child
        at = nxt
        if splits:
            by = spark.createDataFrame(splits, "process string, u string, v string, node int, f int, t double")
            moved = placed.join(by, [*KEY, "node"], "left")
            right = F.coalesce(F.get("features", F.col("f")), F.lit(float("-inf"))) > F.col("t")
            placed = moved.select(*KEY, "features", "label", F.when(F.col("f").isNull(), F.lit(0)).when(right, 2 * F.col("node") + 1).otherwise(2 * F.col("node")).alias("node"))
            placed = scratch.materialise(placed.where("node > 0"), "placed")
    return forest


def learn_mllib(training: DataFrame, *, max_depth: int = 3, max_bins: int = 256) -> dict[tuple[str, str, str], object]:
    """Spark's decision tree for each edge that has both labels."""
    from pyspark.ml.classification import DecisionTreeClassifier
    from pyspark.ml.functions import array_to_vector

    ready = training.withColumn("x", array_to_vector("features"))
    mixed = training.groupBy(*KEY).agg(F.min("label").alias("a"), F.max("label").alias("b")).where("a < b").collect()
    tree = DecisionTreeClassifier(featuresCol="x", labelCol="label", maxDepth=max_depth, maxBins=max_bins)
    return {(r.process, r.u, r.v): tree.fit(ready.where((F.col("process") == r.process) & (F.col("u") == r.u) & (F.col("v") == r.v))) for r in mixed}


def predicate(node: Node) -> str:
    """A tree as a SQL predicate over the array column `features`."""
    if node.below is None:
        return "true" if node.answer else "false"
    a, b = predicate(node.below), predicate(node.above)
    x = f"features[{node.feature}] > {node.threshold!r}"
    if (a, b) == ("false", "true"):
        return f"({x})"
    if (a, b) == ("true", "false"):
        return f"(NOT ({x}))"
    if a == b:
        return a
    return f"(CASE WHEN {x} THEN {b} ELSE {a} END)"


def rules(spark, forest: Forest) -> DataFrame:
    """CONDITION: process, u, v, predicate, n_pos, n_neg."""
    rows = [(*key, predicate(t), t.pos, t.n - t.pos) for key, t in sorted(forest.trees.items())]
    return spark.createDataFrame(rows, "process string, u string, v string, predicate string, n_pos long, n_neg long")


def stump(training: DataFrame, feature: int = 0) -> DataFrame:
    """(process, u, v, threshold, n, right): the best single split "x > threshold" by right answers; ties to the smallest threshold.

    Exact: candidates are all values, by running counts over the sorted distinct values of each edge.
    """
    x = training.select(*KEY, F.get("features", F.lit(feature)).alias("x"), "label").where("x is not null").groupBy(*KEY, "x").agg(F.count("*").alias("n"), F.sum("label").alias("pos"))
    upto = Window.partitionBy(*KEY).orderBy("x")
    everything = Window.partitionBy(*KEY)
    running = x.select(*KEY, "x", F.sum("n").over(upto).alias("n"), F.sum("pos").over(upto).alias("p"), F.sum("n").over(everything).alias("total"), F.sum("pos").over(everything).alias("tp"))
    right = running.withColumn("right", F.col("n") - F.col("p") + F.col("tp") - F.col("p"))
    return right.groupBy(*KEY).agg(F.max_by("x", F.struct("right", -F.col("x"))).alias("threshold"), F.max("total").alias("n"), F.max("right").alias("right"))


def majority(training: DataFrame) -> DataFrame:
    """(process, u, v, n, n_pos, accuracy) of always giving the more frequent label."""
    return training.groupBy(*KEY).agg(F.count("*").alias("n"), F.sum("label").alias("n_pos")).withColumn("accuracy", F.greatest("n_pos", F.col("n") - F.col("n_pos")) / F.col("n"))


def evaluate(training: DataFrame, conditions: DataFrame) -> DataFrame:
    """(process, u, v, tp, fp, fn, tn, accuracy) of learnt predicates on training points."""
    chosen = F.lit(None).cast("boolean")
    for r in conditions.collect():  # one small row an edge
        chosen = F.when((F.col("process") == r.process) & (F.col("u") == r.u) & (F.col("v") == r.v), F.expr(r.predicate)).otherwise(chosen)
    scored = training.withColumn("guess", F.coalesce(chosen, F.lit(False)))
    n = lambda a, b: F.count_if((F.col("label") == a) & (F.col("guess") == b))
    out = scored.groupBy(*KEY).agg(n(1, True).alias("tp"), n(0, True).alias("fp"), n(1, False).alias("fn"), n(0, False).alias("tn"))
    return out.withColumn("accuracy", (F.col("tp") + F.col("tn")) / (F.col("tp") + F.col("fp") + F.col("fn") + F.col("tn")))
