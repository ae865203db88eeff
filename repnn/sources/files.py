"""Point sets in files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMA = "id bigint, vec array<double>"


def write_points(points: DataFrame, path: str, kind: str = "parquet") -> None:
    """Parquet, ORC and JSON keep the array; CSV holds it as text, numbers between blanks,
    each in the shortest form that reads back to the same bits."""
    rows = points.select("id", "vec")
    if kind == "csv":
        rows = rows.select("id", F.array_join(F.transform("vec", lambda x: x.cast("string")), " ").alias("vec"))
    rows.write.mode("overwrite").format(kind).save(path)


def read_points(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """The schema is fixed, so nothing is inferred."""
    if kind == "csv":
        text = spark.read.schema("id bigint, vec string").csv(path)
        return text.select("id", F.transform(F.split("vec", " "), lambda x: x.cast("double")).alias("vec"))
    return spark.read.schema(SCHEMA).format(kind).load(path)
