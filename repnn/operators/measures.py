"""Accuracy, coverage, work and time."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repnn.functions.kernels import Block, mask_own, tiles, to_matrix
from repnn.functions.metrics import Metric, metric
from repnn.operators import brute


def rank_of(matches: DataFrame, q: DataFrame, x: DataFrame, dist: str | Metric = "l1", exclude_self: bool = False, engine: str = "arrow") -> DataFrame:
    """(qid, rank): how many points are strictly nearer than the answer; 0 is exact."""
    asked = q.select("qid", "vec").join(matches.select("qid", F.col("dist").alias("radius")), "qid")
    return brute.range_count(asked, x, "radius", dist, exclude_self, engine, strict=True).withColumnRenamed("cnt", "rank")


def avg_rank(ranks: DataFrame) -> DataFrame:
    return ranks.agg(F.avg("rank").alias("avg_rank"))


def rank_share(ranks: DataFrame, n: int) -> DataFrame:
    """(qid, share): (rank + 1) over the database size."""
    return ranks.select("qid", ((F.col("rank") + 1) / F.lit(n)).alias("share"))


def error_rate(ranks: DataFrame) -> DataFrame:
    return ranks.agg(F.avg((F.col("rank") > 0).cast("double")).alias("error_rate"))


def rank_profile(ranks: DataFrame) -> DataFrame:
    return ranks.groupBy("rank").agg(F.count("*").alias("cnt"))


def coverage(lists: DataFrame, x: DataFrame) -> DataFrame:
    """Share of the database in at least one list."""
    got = x.select("id").join(lists.select(F.col("point_id").alias("id")), "id", "left_semi").agg(F.count("*").alias("covered"))
    return got.crossJoin(x.agg(F.count("*").alias("n"))).select("covered", "n", (F.col("covered") / F.col("n")).alias("coverage"))


def coverage_approx(lists: DataFrame, x: DataFrame, error: float = 0.02) -> DataFrame:
    """Coverage by a sketch of distinct members: one pass without a shuffle of ids."""
    got = lists.agg(F.approx_count_distinct("point_id", error).alias("covered"))
    return got.crossJoin(x.agg(F.count("*").alias("n"))).select("covered", "n", F.least(F.col("covered") / F.col("n"), F.lit(1.0)).alias("coverage"))


def overlap(lists: DataFrame, x: DataFrame) -> DataFrame:
    """(memberships, points): how many points are in how many lists."""
    per = lists.groupBy(F.col("point_id").alias("id")).agg(F.count("*").alias("m"))
    return x.select("id").join(per, "id", "left").groupBy(F.coalesce("m", F.lit(0)).cast("bigint").alias("memberships")).agg(F.count("*").alias("points"))


def search_work(routes: DataFrame, lists: DataFrame, n_points: int, n_reps: int) -> DataFrame:
    """(brute_pairs, index_pairs, ratio): distances of brute force and of the search."""
    sizes = lists.groupBy("rep_id").agg(F.count("*").alias("size"))
    got = routes.join(sizes, "rep_id").agg(F.count("*").alias("m"), F.sum("size").alias("scanned"))
    pairs = F.col("m") * n_reps + F.col("scanned")
    return got.select((F.col("m") * n_points).alias("brute_pairs"), pairs.alias("index_pairs"), (F.col("m") * n_points / pairs).alias("ratio"))


def expected_overlap(n_points: int, n_reps: int, s: int) -> float:
    """Lists a point is in, on average."""
    return n_reps * s / n_points if n_points else 0.0


def build_work(n_points: int, n_reps: int, rounds: int) -> dict[str, int]:
    return {"distances": n_points * n_reps, "comparisons": n_points * n_reps * rounds}


def spread(points: DataFrame, dist: str | Metric = "l1") -> DataFrame:
    """(max_dist, min_dist, ratio) over all pairs; min over positive distances. Quadratic in
    block kernels; a task passes on one row."""
    dist = metric(dist)
    schema = "max_dist double, min_dist double"

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            high, low = -np.inf, np.inf
            for batch in batches:
                ids = batch.column(0).to_numpy()
                for own, part, d in tiles(to_matrix(batch.column(1)), held, dist):
                    mask_own(d, ids[own], held.ids[part])
                    d = d[np.isfinite(d)]
                    high, low = max(high, d.max(initial=-np.inf)), min(low, d[d > 0].min(initial=np.inf))
            ends = [[v if np.isfinite(v) else None] for v in (high, low)]
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.float64()) for v in ends], ["max_dist", "min_dist"])

        return run

    far = brute._over_tiles(brute.dealt(points.select("id", "vec"), "id"), "id", points, "id", make, schema, None)
    got = (brute._nothing(points, schema) if far is None else far).agg(F.max("max_dist").alias("max_dist"), F.min("min_dist").alias("min_dist"))
    return got.withColumn("ratio", F.col("max_dist") / F.col("min_dist"))


def recall_at_k(found: DataFrame, true: DataFrame) -> DataFrame:
    """Share of the true neighbours (qid, point_id) that were found."""
    hit = true.join(found.select("qid", "point_id"), ["qid", "point_id"], "left_semi").agg(F.count("*").alias("hit"))
    return hit.crossJoin(true.agg(F.count("*").alias("total"))).select((F.col("hit") / F.col("total")).alias("recall"))


def dist_ratio(matches: DataFrame, true: DataFrame) -> DataFrame:
    """(qid, ratio): the answer's distance over the true one (1 where both are 0)."""
    joined = matches.select("qid", "dist").join(true.select("qid", F.col("dist").alias("best")), "qid")
    return joined.select("qid", F.when(F.col("best") == 0, F.when(F.col("dist") == 0, 1.0).otherwise(float("inf"))).otherwise(F.col("dist") / F.col("best")).alias("ratio"))


def rounds_report(radii: DataFrame) -> DataFrame:
    """(rounds, reps): how many counts the representatives took to find their radii."""
    return radii.groupBy("rounds").agg(F.count("*").alias("reps"))


def radius_report(lists: DataFrame, s: int) -> DataFrame:
    """(off_by, reps): how far list sizes are from ``s``."""
    sizes = lists.groupBy("rep_id").agg((F.count("*") - s).alias("off_by"))
    return sizes.groupBy("off_by").agg(F.count("*").alias("reps"))


def timed(make: Callable[[], DataFrame], repeat: int = 3, warm: int = 1) -> float:
    """Median seconds of running the plan to a sink that keeps nothing."""
    took = []
    for i in range(warm + repeat):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        if i >= warm:
            took.append(time.perf_counter() - began)
    return statistics.median(took)


def speedup(brute_seconds: float, index_seconds: float) -> float:
    return brute_seconds / index_seconds


def efficiency(gain: float, n: int, n_reps: int, s: int) -> float:
    """Share of the work bound n / (n_reps + s) that a speedup reaches."""
    return gain / (n / (n_reps + s))
