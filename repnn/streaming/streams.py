"""Structured Streaming around the index."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from repnn.operators import measures
from repnn.plans.index import RepListIndex

EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def read_events(spark: SparkSession, folder: str, per_trigger: int = 1) -> DataFrame:
    """Event files of a folder as a stream, with a time zone that watermarks accept."""
    rows = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))


def search_stream(queries: DataFrame, index: RepListIndex, sink: str, checkpoint: str, available_now: bool = True):
    """Answer arriving queries (qid, vec) batch by batch; rows (qid, point_id, dist) are
    appended to Parquet. A batch that is retried overwrites its own folder."""

    def answer(batch: DataFrame, number: int) -> None:
        index.search(batch).write.mode("overwrite").parquet(f"{sink}/batch={number}")

    writer = queries.writeStream.foreachBatch(answer).option("checkpointLocation", checkpoint)
    return (writer.trigger(availableNow=True) if available_now else writer).start()


def window_features(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "2 days") -> DataFrame:
    """(user_id, start, n, avg_value) of tumbling or sliding windows; works on streams
    (append mode, rows later than ``late`` dropped) and on tables alike."""
    timed = events.withWatermark("ts", late) if events.isStreaming else events
    window = F.window("ts", length, slide) if slide else F.window("ts", length)
    got = timed.groupBy("user_id", window.alias("w")).agg(F.count("*").alias("n"), F.avg("value").alias("avg_value"))
    return got.select("user_id", F.col("w.start").alias("start"), "n", "avg_value")


def session_features(events: DataFrame, gap: str = "1 hour", late: str = "2 days") -> DataFrame:
    timed = events.withWatermark("ts", late) if events.isStreaming else events
    got = timed.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n"), F.avg("value").alias("avg_value"))
    return got.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("stop"), "n", "avg_value")


def grow_lists(arrivals: DataFrame, index: RepListIndex, radii: DataFrame, sink: str, checkpoint: str, advise_at: float = 0.05):
    """Enter arriving points (id, vec) in every list whose radius covers them. Each batch
    appends list rows, and a row (batch, arrived, uncovered, rebuild) of advice: points
    in no list are what a rebuild would fix. :func:`grown_index` searches what has entered."""
    from repnn.operators.build import members_within

    def enter(batch: DataFrame, number: int) -> None:
        got = members_within(batch, index.reps, radii, index.dist)
        got.write.mode("overwrite").parquet(f"{sink}/lists/batch={number}")
        hits = batch.sparkSession.read.schema(got.schema).parquet(f"{sink}/lists/batch={number}")
        lone = batch.join(hits.select(F.col("point_id").alias("id")), "id", "left_anti").agg(F.count("*").alias("uncovered"))
        seen = batch.agg(F.count("*").alias("arrived")).crossJoin(lone)
        advice = seen.select("arrived", "uncovered", (F.col("uncovered") > F.col("arrived") * advise_at).alias("rebuild"))
        advice.write.mode("overwrite").parquet(f"{sink}/advice/batch={number}")

    return arrivals.writeStream.foreachBatch(enter).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def grown_index(index: RepListIndex, sink: str, arrived: DataFrame) -> RepListIndex:
    """The index with the rows that :func:`grow_lists` has written to ``sink`` so far, for
    points (id, vec) that have arrived."""
    entered = arrived.sparkSession.read.parquet(f"{sink}/lists").select("rep_id", "point_id", "dist")
    return index.grown(entered, arrived)


class RunningMean(StatefulProcessor):
    """Mean rank so far for each key, in one value state."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("sums", "n bigint, total bigint")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        n, total = self.state.get() if self.state.exists() else (0, 0)
        for part in rows:
            n, total = n + len(part), total + int(part["rank"].sum())
        self.state.update((n, total))
        yield pd.DataFrame({"label": [key[0]], "n": [n], "avg_rank": [total / n]})

    def close(self) -> None:
        pass


def rank_monitor(ranks: DataFrame) -> DataFrame:
    """(label, n, avg_rank) whenever ranks (label int, rank bigint) arrive. Needs the
    RocksDB state store provider."""
    return ranks.groupBy("label").transformWithStateInPandas(RunningMean(), "label int, n bigint, avg_rank double", "Update", "None")


def monitor_batch(queries: DataFrame, index: RepListIndex) -> DataFrame:
    """Average rank of one batch of queries (exact ranks: for batches of bounded size)."""
    return measures.avg_rank(measures.rank_of(index.search(queries), queries, index.points, index.dist))

