"""Intermediate tables in the folder that the driver and all executors share.

Tables replace lineage: they are written once as Parquet below spark.checkpoint.dir and read back, so
a lost executor costs the tasks that run at that moment and nothing before them. They go when their scope
ends, or else when the application does.
"""

from __future__ import annotations

import contextlib
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

from flowmine import shipping

#: tables of the open scopes, the innermost last: (path, name of a catalogued table)
_scopes: list[list[tuple[str, str | None]]] = []


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder. Only a local session may do without one: it gets a folder of its own."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured
    current = spark.sparkContext._jsc.sc().getCheckpointDir()
    if current.isDefined():
        return current.get()
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="flowmine-shared-"))
    return spark.sparkContext._jsc.sc().getCheckpointDir().get()


def _file_system(spark: SparkSession, path: str):
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return where, where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def materialise(df: DataFrame, name: str, bucket_by: str | None = None, keep: bool = False) -> DataFrame:
    """Writes df to the shared folder and returns it as a table read from there.

    With bucket_by the table is bucketed by that column into as many buckets as a shuffle has
    partitions, and joins and groups on the column don't move it. With keep=True the table outlives the
    innermost scope.
    """
    spark = df.sparkSession
    shipping.ensure(spark)
    label = f"flowmine_{name}_{uuid.uuid4().hex}"
    path = f"{shared_folder(spark).rstrip('/')}/{label}"
    if bucket_by:
        buckets = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
        df.write.bucketBy(buckets, bucket_by).option("path", path).saveAsTable(label)
    else:
        df.write.parquet(path)
    where, files = _file_system(spark, path)
    files.deleteOnExit(where)
    if _scopes and not keep:
        _scopes[-1].append((path, label if bucket_by else None))
    return spark.table(label) if bucket_by else spark.read.schema(df.schema).parquet(path)


@contextlib.contextmanager
def scope(spark: SparkSession):
    """Drops the tables that were written inside when it ends; frames that read them must be used up by then."""
    _scopes.append([])
    try:
        yield
    finally:
        for path, label in _scopes.pop():
            if label:
                spark.sql(f"DROP TABLE IF EXISTS {label}")
            where, files = _file_system(spark, path)
            files.delete(where, True)
