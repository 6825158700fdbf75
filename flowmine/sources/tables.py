"""Adapters from the given tables, and from files, to instances of activities."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from flowmine.operators import log


def table(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A Parquet table with only the columns needed."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


LOG_SCHEMA = "process string, case_id long, activity string, event_type string, ts timestamp_ntz, tie long, outputs array<double>, _bad string"


def read_log(spark: SparkSession, path: str, fmt: str = "json") -> DataFrame:
    """A JSON-lines or CSV log; rows that don't parse are kept in column _bad. CSV has no outputs."""
    if fmt == "json":
        return spark.read.schema(LOG_SCHEMA).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").json(path)
    if fmt == "csv":
        plain = LOG_SCHEMA.replace("outputs array<double>, ", "")
        return spark.read.schema(plain).option("header", True).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "_bad").csv(path)
    if fmt == "parquet":
        return spark.read.parquet(path)
    raise ValueError(f"fmt: {fmt!r}")


def events_log(spark: SparkSession, sf_dir: str, case: str = "day", gap: str = "30 minutes") -> DataFrame:
    """Instances of `events`; a case is a user's day ("day"), a user, or a session that a gap ends."""
    df = table(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type", "value", "props"])
    day = F.col("user_id") * 100_000 + F.datediff(F.to_date("ts"), F.lit("1970-01-01").cast("date"))
    if case == "session":
        mine = Window.partitionBy("user_id").orderBy("ts", "event_id")
        new = (F.col("ts") - F.lag("ts").over(mine)) > F.expr(f"INTERVAL {gap}")
        df = df.withColumn("number", F.sum(F.coalesce(new, F.lit(False)).cast("int")).over(mine))
    key = {"day": day, "user": F.col("user_id"), "session": F.col("user_id") * 100_000 + F.col("number") if case == "session" else None}[case]
    outputs = F.array("value", F.get_json_object("props", "$.k").cast("double"))
    return log.normalize(df, key, "event_type", "ts", process=F.lit("events"), tie="event_id", outputs=outputs)


def conversations_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "conversations", ["conv_id", "turn", "role"])
    return log.normalize(df, "conv_id", "role", "turn", process=F.lit("conversations"))


def lineitem_intervals(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Activities with a duration: the part's type, from shipping for as many days as the quantity."""
    li = table(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_linenumber", "l_quantity", "l_shipdate"])
    parts = table(spark, sf_dir, "part", ["p_partkey", "p_type"])
    df = li.join(parts, F.col("l_partkey") == F.col("p_partkey"))
    end = F.col("l_shipdate") + F.make_dt_interval(F.col("l_quantity").cast("int"))
    return log.normalize(df, "l_orderkey", "p_type", "l_shipdate", process=F.lit("lineitem"), end_ts=end, tie=F.col("l_linenumber").cast("long") * 100_000_000 + F.col("l_partkey"))


def lineitem_first(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Part types by order, at the shipping date."""
    return log.first_only(log.instantaneous(lineitem_intervals(spark, sf_dir)))


def orders_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Priorities by customer."""
    df = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_orderpriority", "o_totalprice"])
    return log.normalize(df, "o_custkey", "o_orderpriority", "o_orderdate", process=F.lit("orders"), tie="o_orderkey", outputs=F.array("o_totalprice"))


def planted_orders(spark: SparkSession, sf_dir: str, *, by_segment: bool = False, swap_every: int | None = None, limit: int | None = None) -> DataFrame:
    """Instances of a process planted on `orders`: A and C always run and E ends.

    D follows C where the price is above 250000; B runs unless the priority is low, at a place given by the
    key. swap_every=20 swaps a D that directly follows C where the key modulo 20 is 7.
    """
    df = table(spark, sf_dir, "orders", ["o_orderkey", "o_custkey", "o_orderdate", "o_totalprice", "o_orderpriority"])
    process = F.lit("orders")
    if by_segment:
        customers = table(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"])
        df, process = df.join(customers, F.col("o_custkey") == F.col("c_custkey")), F.col("c_mktsegment")
    if limit is not None:
        df = df.where(F.col("o_orderkey") < limit)
    lit = lambda s: F.array(*(F.lit(c) for c in s))
    middle = F.when(F.col("o_totalprice") > 250_000, lit("CD")).otherwise(lit("C"))
    place = (F.col("o_orderkey") % (F.size("mid") + 1)).cast("int")
    inner = F.when(F.col("o_orderpriority") != "5-LOW", F.array_insert("mid", F.col("place") + 1, F.lit("B"))).otherwise(F.col("mid"))
    df = df.withColumn("mid", middle).withColumn("place", place).withColumn("acts", F.concat(lit("A"), inner, lit("E")))
    if swap_every:
        text = F.array_join("acts", "")
        df = df.withColumn("acts", F.when((F.col("o_orderkey") % swap_every == 7) & text.contains("CD"), F.split(F.replace(text, F.lit("CD"), F.lit("DC")), "")).otherwise(F.col("acts")))
    rank = F.substring("o_orderpriority", 1, 1).cast("double")
    price = F.col("o_totalprice")
    rows = df.select(process.alias("p"), "o_orderkey", "o_orderdate", rank.alias("rank"), price.alias("price"), F.posexplode("acts").alias("i", "a"))
    outputs = F.when(F.col("a") == "A", F.array("rank", "price")).when(F.col("a") == "C", F.array("price"))
    return log.normalize(rows, "o_orderkey", "a", F.col("o_orderdate") + F.make_dt_interval(mins=F.col("i")), process="p", tie="i", outputs=outputs)


def from_clickstream(df: DataFrame, case: str, activity: str, ts: str, succeeded: str | None = None) -> DataFrame:
    """Choices that users made among all activities, as they made them; only cases that ended well."""
    if succeeded is not None:
        good = df.groupBy(case).agg(F.bool_or(succeeded).alias("good")).where("good").select(case)
        df = df.join(good, case, "left_semi")
    return log.normalize(df, case, activity, ts, process=F.lit("clicks"))


def pages_clicks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by host: a host is a case, the first part of the path an activity, the page number the time."""
    df = table(spark, sf_dir, "pages", ["page_id", "url"])
    host, part = F.regexp_extract("url", r"^https?://([^/]+)", 1), F.regexp_extract("url", r"^https?://[^/]+/([^/?#]*)", 1)
    rows = df.select("page_id", host.alias("host"), part.alias("part")).where("host <> '' and part <> ''")
    return log.normalize(rows, F.conv(F.substring(F.md5("host"), 1, 7), 16, 10).cast("long"), "part", "page_id", process=F.lit("pages"))
