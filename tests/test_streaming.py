"""Streams give what tables give."""

import time

import pytest
from pyspark.sql import functions as F

from repnn.functions import sqlfuncs
from repnn.operators import build, measures
from repnn.plans.index import RepListIndex
from repnn.sources import points as P
from repnn.streaming import streams


@pytest.fixture(scope="module")
def index(spark, sf_dir):
    pts = P.from_embeddings(spark, sf_dir)
    return RepListIndex.build(pts.where("id % 5 <> 0"), n_reps=32, s=32)


@pytest.fixture(scope="module")
def arrivals(spark, sf_dir, tmp_path_factory):
    folder = f"file://{tmp_path_factory.mktemp('arrivals')}/in"
    P.from_embeddings(spark, sf_dir).where("id % 5 = 0").repartition(3).write.parquet(folder)
    return folder


def rows(df):
    return sorted(map(tuple, df.collect()))


def test_stream_search(spark, index, arrivals, tmp_path):
    stream = spark.readStream.schema("id bigint, vec array<double>").option("maxFilesPerTrigger", 1).parquet(arrivals)
    streams.search_stream(P.as_queries(stream), index, f"file://{tmp_path}/out", f"file://{tmp_path}/check").awaitTermination(120)
    got = spark.read.parquet(f"file://{tmp_path}/out").select("qid", "point_id", "dist")
    assert rows(got) == rows(index.search(P.as_queries(spark.read.parquet(arrivals))))


def test_growing_lists(spark, index, arrivals, tmp_path):
    radii = build.radius_from_quantile(index.points, index.reps, 32)
    stream = spark.readStream.schema("id bigint, vec array<double>").parquet(arrivals)
    streams.grow_lists(stream, index, radii, f"file://{tmp_path}/grown", f"file://{tmp_path}/check").awaitTermination(120)
    got = spark.read.parquet(f"file://{tmp_path}/grown/lists").select("rep_id", "point_id", "dist")
    want = build.members_within(spark.read.parquet(arrivals), index.reps, radii).select("rep_id", "point_id", "dist")
    assert rows(got) == rows(want)
    grown = streams.grown_index(index, f"file://{tmp_path}/grown", spark.read.parquet(arrivals))
    every = P.as_queries(spark.read.parquet(arrivals))
    assert rows(grown.search(every)) == rows(grown.search(every, engine="expr")) and grown.search(every).where("dist = 0").count() > 0
    advice = spark.read.parquet(f"file://{tmp_path}/grown/advice").agg(F.sum("arrived"), F.sum("uncovered")).first()
    assert advice[0] == 100 and 0 <= advice[1] <= 100


def test_windows_equal_batch(spark, sf_dir, tmp_path):
    events = P.table(spark, sf_dir, "events").orderBy("ts")
    events.coalesce(1).write.parquet(f"file://{tmp_path}/events")
    stream = streams.read_events(spark, f"file://{tmp_path}/events")
    query = streams.window_features(stream).writeStream.format("memory").queryName("windows").outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination(120)
    batch = {r[:2]: r for r in rows(streams.window_features(events.withColumn("ts", F.col("ts").cast("timestamp"))))}
    closed = rows(spark.table("windows"))
    assert closed and all(batch[r[:2]][2] == r[2] for r in closed)


def test_sessions_and_late_rows(spark, tmp_path):
    """Rows of a user less than an hour apart are one session; a row that comes after the
    watermark has passed its window is dropped."""
    schema = "event_id bigint, ts string, user_id bigint, event_type string, value double, props string"
    times = [["2024-01-01 00:00", "2024-01-01 00:40", "2024-01-01 05:00"], ["2024-01-20 00:00"], ["2024-01-20 00:10"], ["2024-01-01 00:10", "2024-01-20 00:30"], ["2024-03-01 00:00"]]
    for part, some in enumerate(times):  # the third file, of another user, lets the watermark take effect
        made = spark.createDataFrame([(10 * part + i, t, 2 if part == 2 else 1, "e", 1.0, "{}") for i, t in enumerate(some)], schema)
        made.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/events")
        time.sleep(0.05)
    every = spark.read.schema(streams.EVENTS).parquet(f"file://{tmp_path}/events").withColumn("ts", F.col("ts").cast("timestamp"))
    assert sorted(r.n for r in streams.session_features(every).where("user_id = 1").collect()) == [1, 1, 2, 3]
    got = {}
    for name, features in (("late_windows", streams.window_features), ("late_sessions", streams.session_features)):
        query = features(streams.read_events(spark, f"file://{tmp_path}/events")).writeStream.format("memory").queryName(name).outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination(120)
        got[name] = sorted((str(r.start)[:10], r.n) for r in spark.table(name).where("user_id = 1").collect())
    assert got["late_windows"] == [("2024-01-01", 3), ("2024-01-20", 2)]  # the late row isn't counted
    assert got["late_sessions"] == [("2024-01-01", 1), ("2024-01-01", 2), ("2024-01-20", 2)]


def test_rank_monitor(spark, tmp_path):
    for i in range(3):
        spark.createDataFrame([(1, i), (1, i + 1), (2, 5)], "label int, rank bigint").coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/ranks")
        time.sleep(0.05)
    stream = spark.readStream.schema("label int, rank bigint").option("maxFilesPerTrigger", 1).parquet(f"file://{tmp_path}/ranks")
    query = streams.rank_monitor(stream).writeStream.format("memory").queryName("monitor").outputMode("update").trigger(availableNow=True).start()
    query.awaitTermination(180)
    last = {r["label"]: r["avg_rank"] for r in spark.table("monitor").orderBy("n").collect()}
    assert last == {1: 1.5, 2: 5.0}


def test_monitor_of_a_batch(spark, index, arrivals):
    queries = P.as_queries(spark.read.parquet(arrivals))
    got = streams.monitor_batch(queries, index).first()["avg_rank"]
    assert got == pytest.approx(measures.avg_rank(measures.rank_of(index.search(queries, engine="expr"), queries, index.points, engine="expr")).first()[0])


def test_sql_surface(spark, sf_dir, index, arrivals):
    queries = P.as_queries(spark.read.parquet(arrivals))
    sqlfuncs.register_sql(spark)
    row = spark.sql("SELECT nn_l1(array(1D, 2D), array(4D, 6D)) a, nn_l2(array(1D, 2D), array(4D, 6D)) b, nn_lp(array(1D, 2D), array(4D, 6D), 1D) c").first()
    assert tuple(row) == (7.0, 5.0, 7.0)
    sqlfuncs.register_search_table(spark, index)
    sqlfuncs.routed_with_lists(index, queries).createOrReplaceTempView("routed")
    got = spark.sql("SELECT * FROM search_index(TABLE(routed) PARTITION BY rep_id)")
    assert rows(got) == rows(index.search(queries))
    far = spark.createDataFrame([(1, 5, 2.0), (1, 4, 2.0), (2, 9, 1.0)], "k bigint, id bigint, d double")
    assert rows(sqlfuncs.group_argmin(far, "k", "d", "id")) == [(1, 4, 2.0), (2, 9, 1.0)]
