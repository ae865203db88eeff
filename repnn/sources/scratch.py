"""Intermediate tables in the folder that driver and executors share."""

from __future__ import annotations

import atexit
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_folders: dict[str, str] = {}
_tables: set[str] = set()


def folder(spark: SparkSession) -> str:
    """A folder of this application under ``spark.checkpoint.dir``, removed at exit. Only a
    local session without that setting gets a temporary one; a cluster must name it."""
    app = spark.sparkContext.applicationId
    if app not in _folders:
        base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
            base = "file://" + tempfile.mkdtemp(prefix="repnn-")
            spark.sparkContext.setCheckpointDir(base)
        _folders[app] = f"{base.rstrip('/')}/points-{uuid.uuid4().hex}"
        atexit.register(_clean, spark, _folders[app])
    return _folders[app]


def _clean(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is not None:
        for table in _tables:
            spark.sql(f"DROP TABLE IF EXISTS {table}")
    _remove(spark, path)


def _remove(spark: SparkSession, path: str) -> None:
    context = spark.sparkContext._jsc
    if context is None or context.sc().isStopped():
        return
    target = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(context.hadoopConfiguration()).delete(target, True)


def new_path(spark: SparkSession, name: str) -> str:
    return f"{folder(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def store(df: DataFrame, name: str) -> DataFrame:
    """Write and read back: cuts the lineage, survives lost executors."""
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def store_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> DataFrame:
    """The same as a table bucketed by ``key``, so that joins on it need no shuffle of this
    side."""
    spark = df.sparkSession
    path, table = new_path(spark, name), f"repnn_{uuid.uuid4().hex[:16]}"
    df.repartition(buckets, key).write.format("parquet").bucketBy(buckets, key).sortBy(key).option("path", path).saveAsTable(table)
    _tables.add(table)
    out = spark.table(table)
    out._stored_at, out._table = path, table
    return out


def drop_stored(*frames: DataFrame) -> None:
    """Delete tables that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "_stored_at", None):
            if table := getattr(df, "_table", None):
                df.sparkSession.sql(f"DROP TABLE IF EXISTS {table}")
            _remove(df.sparkSession, path)
