"""Helpers that several corpus operators share."""

from __future__ import annotations

import atexit
import gc
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = UPPER.lower()

_scratch: dict[str, str] = {}


def scratch_dir(spark: SparkSession) -> str:
    """The shared folder for intermediate tables: ``spark.checkpoint.dir`` of the session.

    Only a local session without that setting (a test) gets a temporary folder; on a
    cluster, whose machines don't share one, the setting is required.
    """
    app = spark.sparkContext.applicationId
    if app not in _scratch:
        base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
        if not base:
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
            base = "file://" + tempfile.mkdtemp(prefix="repnn-checkpoint-")
            spark.sparkContext.setCheckpointDir(base)
        _scratch[app] = f"{base.rstrip('/')}/repnn-{uuid.uuid4().hex}"
        atexit.register(_remove_tree, spark, _scratch[app])
    return _scratch[app]


def _remove_tree(spark: SparkSession, path: str) -> None:
    if spark.sparkContext._jsc is None or spark.sparkContext._jsc.sc().isStopped():
        return
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def store(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there and a
    lost executor costs nothing that was already written."""
    spark = df.sparkSession
    path = f"{scratch_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._stored_at = path
    return out


def release_shuffles(spark: SparkSession) -> None:
    """Let Spark drop the shuffle files of finished queries now: it does so when the
    driver's garbage collector finds them unreachable, which may otherwise be much later."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def drop_stored(*frames: DataFrame) -> None:
    """Delete tables made by :func:`store` that nothing reads any more."""
    for df in frames:
        if path := getattr(df, "_stored_at", None):
            _remove_tree(df.sparkSession, path)


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(text: Column) -> Column:
    """A-Z to a-z and nothing else (``lower`` would also change accented letters)."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(
        F.translate(text, UPPER, LOWER)
    )


def in_slices(column: pa.Array, rows: int = 256) -> Iterator:
    """Values of an Arrow column, turned into Python objects a few rows at a time: a whole
    batch of long texts would be held twice."""
    for at in range(0, len(column), rows):
        yield from column.slice(at, rows).to_pylist()


def crc_fold(key: Column) -> Column:
    """crc32 of the key as text, mod 3; fold 1 is held out."""
    return F.crc32(key.cast("string")) % 3


def fresh(name: str, *frames: DataFrame) -> str:
    """``name``, lengthened until no frame has a column of it (in any case)."""
    taken = {c.lower() for df in frames for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def quoted(name: str) -> Column:
    """A column by its exact name, whatever characters it has."""
    return F.col("`" + name.replace("`", "``") + "`")
