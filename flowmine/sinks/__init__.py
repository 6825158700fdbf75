"""Sinks for logs and models."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def write_log(df: DataFrame, path: str, by: tuple[str, ...] = ("process",), bucket: tuple[int, str] | None = None, name: str | None = None) -> None:
    """A log partitioned by columns; with bucket=(n, "case_id") and a table name also bucketed, so that case assembly later needs no shuffle."""
    writer = df.write.mode("overwrite").partitionBy(*by)
    if bucket:
        if not name:
            raise ValueError("a bucketed log needs a table name")
        writer.bucketBy(bucket[0], bucket[1]).sortBy(bucket[1]).option("path", path).saveAsTable(name)
    else:
        writer.parquet(path)


def write_model(edges: DataFrame, path: str, fmt: str = "parquet") -> None:
    """Edges as Parquet, as JSON lines, or as a text file in the DOT language."""
    if fmt == "parquet":
        edges.write.mode("overwrite").parquet(path)
    elif fmt == "json":
        edges.select(F.to_json(F.struct(*edges.columns)).alias("value")).write.mode("overwrite").text(path)
    elif fmt == "dot":
        to_dot(edges).write.mode("overwrite").text(path)
    else:
        raise ValueError(f"fmt: {fmt!r}")


def to_dot(edges: DataFrame) -> DataFrame:
    """(value): one DOT graph for each process."""
    quoted = lambda c: F.concat(F.lit('"'), F.replace(F.col(c), F.lit('"'), F.lit('\\"')), F.lit('"'))
    arcs = edges.select("process", F.concat(quoted("u"), F.lit(" -> "), quoted("v"), F.lit(";")).alias("arc"))
    return arcs.groupBy("process").agg(F.concat(F.lit("digraph "), quoted("process"), F.lit(" { "), F.array_join(F.array_sort(F.collect_list("arc")), " "), F.lit(" }")).alias("value")).select("value")
