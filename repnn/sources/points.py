"""Point sets (id BIGINT, vec ARRAY<DOUBLE>) built from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from repnn.sources.scratch import store

DOC_BUCKETS = 74


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def as_doubles(vec: Column | str) -> Column:
    return F.transform(vec, lambda x: x.cast("double"))


def from_embeddings(spark: SparkSession, sf_dir: str, label: bool = False) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    more = [F.col("label")] if label else []
    return rows.select(F.col("vec_id").alias("id"), as_doubles("embedding").alias("vec"), *more)


def token_buckets(docs: DataFrame, buckets: int = DOC_BUCKETS) -> DataFrame:
    """(doc_id, bucket, cnt): hashed counts of the words of lower-cased texts."""
    word = F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z0-9]+"), F.lit(0)))
    number = F.conv(F.substring(F.md5("word"), 1, 8), 16, 10).cast("bigint") % buckets
    return docs.select("doc_id", word.alias("word")).groupBy("doc_id", number.alias("bucket")).agg(F.count("*").alias("cnt"))


def from_documents(spark: SparkSession, sf_dir: str, buckets: int = DOC_BUCKETS) -> DataFrame:
    """Relative frequencies over hashed words; texts without a word give no point. A
    document's counts meet in the partition that read it, so the shuffle moves sums."""
    counts = token_buckets(table(spark, sf_dir, "documents").select("doc_id", "text"), buckets)
    got = counts.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("bucket", "cnt"))).alias("m"), F.sum("cnt").alias("total"))
    vec = F.transform(F.sequence(F.lit(0), F.lit(buckets - 1)), lambda b: F.coalesce(F.element_at("m", b.cast("bigint")), F.lit(0)).cast("double") / F.col("total"))
    return got.select(F.col("doc_id").alias("id"), vec.alias("vec"))


def z_scores(df: DataFrame, columns: dict[str, Column], keep: list[str], places: int = 6, once: bool = False) -> DataFrame:
    """``keep`` and each column less its mean over its population deviation, rounded (the
    last bits of a distributed sum depend on its order). The one row of statistics is the
    only thing broadcast. A constant column gives zeros. The rows are read twice; ``once``
    writes them first, where a join is under them."""
    flat = df.select(*keep, *(c.cast("double").alias(n) for n, c in columns.items()))
    flat = store(flat, "features") if once else flat
    stats = flat.agg(*(f(n).alias(f"__{s}_{n}") for n in columns for s, f in (("m", F.avg), ("s", F.stddev_pop))))
    scored = [F.round(F.coalesce((F.col(n) - F.col(f"__m_{n}")) / F.nullif(F.col(f"__s_{n}"), F.lit(0.0)), F.lit(0.0)), places).alias(n) for n in columns]
    return flat.crossJoin(F.broadcast(stats)).select(*keep, *scored)


def line_id(columns: list[str]) -> Column:
    """lineitem has no key: an id from the order key and the place among its lines."""
    from pyspark.sql import Window as W

    rest = W.partitionBy("l_orderkey").orderBy(*columns)
    return (F.col("l_orderkey") * 1000 + F.row_number().over(rest) - 1).cast("bigint")


LINE_COLUMNS = ["l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"]
LINE4 = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]


def from_lines4(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four z-scored numbers of each line (statistics over all lines)."""
    rows = table(spark, sf_dir, "lineitem").withColumn("id", line_id(LINE_COLUMNS))
    scored = z_scores(rows, {c: F.col(c) for c in LINE4}, ["id"])
    return scored.select("id", F.array(*LINE4).alias("vec"))


def one_hot(column: str, values: list[str]) -> list[Column]:
    return [(F.col(column) == v).cast("double").alias(f"{column}_{v}") for v in values]


def star_of_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lines with their order, part, customer and supplier. Equi joins on keys; Spark
    broadcasts the dimensions its statistics allow."""
    t = lambda n: table(spark, sf_dir, n)
    lines = t("lineitem").withColumn("id", line_id(LINE_COLUMNS))
    return (
        lines.join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey"))
        .join(t("part").select("p_partkey", "p_size", "p_retailprice"), F.col("l_partkey") == F.col("p_partkey"))
        .join(t("customer").select("c_custkey", "c_acctbal"), F.col("o_custkey") == F.col("c_custkey"))
        .join(t("supplier").select("s_suppkey", "s_acctbal"), F.col("l_suppkey") == F.col("s_suppkey"))
    )


def from_lines21(spark: SparkSession, sf_dir: str) -> DataFrame:
    """13 z-scored numbers and 8 indicators of each line and what it joins."""
    star = star_of_lines(spark, sf_dir)
    days = lambda c: F.datediff(F.col(c), F.lit("1970-01-01"))
    numbers = {c: F.col(c) for c in [*LINE4, "l_linenumber", "o_totalprice", "p_size", "p_retailprice", "c_acctbal", "s_acctbal"]}
    numbers |= {"ship_day": days("l_shipdate"), "order_day": days("o_orderdate"), "lag_days": days("l_shipdate") - days("o_orderdate")}
    scored = z_scores(star, numbers, ["id", "l_returnflag", "l_linestatus", "o_orderstatus"], once=True)
    marks = one_hot("l_returnflag", ["A", "N", "R"]) + one_hot("l_linestatus", ["F", "O"]) + one_hot("o_orderstatus", ["F", "O", "P"])
    return scored.select("id", F.array(*numbers, *marks).alias("vec"))


def from_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "events").withColumn("epoch", F.unix_micros(F.col("ts").cast("timestamp")) / 1e6)
    scored = z_scores(rows, {"epoch": F.col("epoch"), "value": F.col("value"), "user": F.col("user_id")}, ["event_id"])
    return scored.select(F.col("event_id").alias("id"), F.array("epoch", "value", "user").alias("vec"))


def is_query(key: Column) -> Column:
    """A quarter of all ids, by the first hex digit of md5 of ``q:<id>``."""
    return F.substring(F.md5(F.concat(F.lit("q:"), key.cast("string"))), 1, 1) < "4"


def holdout(points: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(queries with qid and vec, database): disjoint."""
    queries = points.where(is_query(F.col("id"))).withColumnRenamed("id", "qid")
    return queries, points.where(~is_query(F.col("id")))


def as_queries(points: DataFrame) -> DataFrame:
    return points.withColumnRenamed("id", "qid")


def validate_points(points: DataFrame, key: str = "id", mode: str = "fail") -> tuple[DataFrame, int, int]:
    """(points, dimension, rows dropped). Refuses (``fail``) or filters (``drop``) null ids,
    null vectors, null or NaN elements and lengths other than the most common one."""
    broken = F.col(key).isNull() | F.col("vec").isNull() | F.exists("vec", lambda x: x.isNull() | F.isnan(x))
    sizes = points.where(~F.coalesce(broken, F.lit(True))).groupBy(F.size("vec").alias("d")).agg(F.count("*").alias("n"))
    top = sizes.orderBy(F.desc("n"), "d").first()
    dim = top["d"] if top else 0
    bad = F.coalesce(broken, F.lit(True)) | (F.size("vec") != dim)
    dropped = points.where(bad).count()
    if dropped and mode == "fail":
        raise ValueError(f"{dropped} rows are not points of dimension {dim}")
    return (points.where(~bad) if dropped else points), dim, dropped

