"""Feature columns and relational operators around the searches."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.functions.kernels import TILE_POINTS, TILE_ROWS, Block, nearest_block, rounded, tiles, to_matrix
from repnn.functions.metrics import Metric, metric
from repnn.operators import brute
from repnn.operators.search import _leaves
from repnn.sources import points as P
from repnn.sources.scratch import store

#: what the points of a ranking may take in a task, and the queries ranked together
RANK_BYTES, RANK_ROWS = 128 << 20, 16


def filtered_nn(q: DataFrame, x: DataFrame, column: str, dist: str = "l1") -> DataFrame:
    """(qid, point_id, dist): nearest among points with the query's value of ``column``.
    Queries are held by their value and points stream past those of theirs, so other pairs
    are never formed and a task passes on one row a query."""
    dist = metric(dist)
    schema = "qid bigint, point_id bigint, dist double"

    def valued(rows: DataFrame, key: str) -> DataFrame:
        value = F.when(F.col(column) == 0, F.abs(column)).otherwise(F.col(column)) if rows.schema[column].dataType.typeName() in ("float", "double") else F.col(column)
        return rows.select(key, "vec", value.cast("string").alias("value")).where("value is not null")

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, vecs, values = shared.value
            kinds, kind = np.unique(values.astype(str), return_inverse=True)
            order = np.argsort(kind, kind="stable")
            own = dict(zip(kinds, np.split(order, np.cumsum(np.bincount(kind))[:-1]), strict=True))
            low, who = np.full(len(ids), np.inf), np.full(len(ids), np.iinfo(np.int64).max)
            for batch in batches:
                points, offered = batch.column(0).to_numpy(), to_matrix(batch.column(1))
                found, which = np.unique(batch.column(2).to_numpy(zero_copy_only=False).astype(str), return_inverse=True)
                for i, name in enumerate(found):
                    if name in own:
                        at, some = own[name], which == i
                        got, far = nearest_block(ids[at], vecs[at], Block(points[some], offered[some]), dist, bound=low[at])
                        better = (far < low[at]) | (far == low[at]) & (got < who[at])
                        low[at], who[at] = np.where(better, far, low[at]), np.where(better, got, who[at])
            keep = np.isfinite(low)
            yield pa.RecordBatch.from_arrays([pa.array(ids[keep]), pa.array(who[keep]), pa.array(low[keep])], ["qid", "point_id", "dist"])

        return run

    parts = brute._over_tiles(brute.dealt(valued(x, "id"), "id"), "id", valued(q, "qid"), "qid", make, schema, None, ("value",), carry=("value",))
    if parts is None:
        return brute._nothing(q, schema)
    near = parts.groupBy("qid").agg(F.min(F.struct("dist", "point_id")).alias("b"))
    return near.select("qid", "b.point_id", "b.dist")


#: points among which the pivots of a band join are chosen, each farthest from the ones before
PIVOTS_FROM = 1000


def far_pivots(points: DataFrame, count: int, dist: Metric) -> np.ndarray:
    """Points far from each other. They only decide what is pruned, never what is found."""
    few = brute.proper(points).select("id", "vec").orderBy(F.xxhash64("id"), "id").limit(PIVOTS_FROM).toArrow()
    vecs = to_matrix(few["vec"])
    if not len(vecs):
        return vecs
    chosen, near = [0], dist.kernel(vecs[:1], vecs)[0]
    while len(chosen) < min(count, len(vecs)):
        chosen.append(int(near.argmax()))
        near = np.minimum(near, dist.kernel(vecs[chosen[-1:]], vecs)[0])
    return vecs[chosen]


def banded(a: DataFrame, b: DataFrame, radius: float, dist: str | Metric, pivots: np.ndarray) -> DataFrame:
    """(id_a, id_b, dist) of pairs id_a < id_b within ``radius``. By the triangle inequality
    partners' distances from any pivot differ by ``radius`` at most: groups of a's rows that
    lie together meet the held points of their bands only."""
    dist = metric(dist)
    if not dist.is_metric:
        raise ValueError("bands need a metric")
    schema = "id_a bigint, id_b bigint, dist double"
    reach = radius + 1e-9 * max(1.0, radius)

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, vecs = shared.value
            far = dist.kernel(vecs, pivots)
            order = np.argsort(far[:, 0], kind="stable")
            ids, vecs, far = ids[order], vecs[order], np.ascontiguousarray(far[order].T)
            for batch in batches:
                own_ids, own = batch.column(0).to_numpy(), to_matrix(batch.column(1))
                own_far = dist.kernel(own, pivots) if len(own) else own
                for rows in _leaves(Block(np.arange(len(own)), own_far), TILE_ROWS):
                    low, high = own_far[rows].min(axis=0) - reach, own_far[rows].max(axis=0) + reach
                    at = np.arange(np.searchsorted(far[0], low[0]), np.searchsorted(far[0], high[0], "right"))
                    for p in range(1, len(far)):
                        at = at[(far[p, at] >= low[p]) & (far[p, at] <= high[p])]
                    for k in range(0, len(at), TILE_POINTS):
                        part = at[k : k + TILE_POINTS]
                        met = own_ids[rows][:, None] < ids[part]
                        for p in range(len(far)):
                            met &= np.abs(own_far[rows, p][:, None] - far[p, part]) <= reach
                            if not met.any():
                                break
                        r, c = np.flatnonzero(met.any(axis=1)), np.flatnonzero(met.any(axis=0))
                        if not r.size:
                            continue
                        d = dist.kernel(own[rows[r]], vecs[part[c]])
                        x, y = np.nonzero((d <= radius) & met[np.ix_(r, c)])
                        if x.size:
                            yield pa.RecordBatch.from_arrays([pa.array(own_ids[rows[r[x]]]), pa.array(ids[part[c[y]]]), pa.array(d[x, y])], ["id_a", "id_b", "dist"])

        return run

    hits = brute._over_tiles(brute.dealt(a.select("id", "vec"), "id"), "id", b, "id", make, schema, None) if len(pivots) else None
    return brute._nothing(a, schema) if hits is None else hits


def band_join(a: DataFrame, b: DataFrame, radius: float, dist: str = "l1") -> DataFrame:
    """(id_a, id_b, dist) of pairs id_a < id_b within ``radius``, by the distance to one
    pivot, the smallest id of ``b``."""
    first = brute.proper(b).orderBy("id").limit(1).select("vec").toArrow()
    return banded(a, b, radius, dist, to_matrix(first["vec"]))


def uncovered_points(x: DataFrame, lists: DataFrame) -> DataFrame:
    return x.select("id").join(lists.select(F.col("point_id").alias("id")), "id", "left_anti")


#: pivots of a join within a small radius
PIVOTS = 16


def near_copies(points: DataFrame, radius: float, dist: str = "l1", engine: str = "arrow") -> DataFrame:
    """(id_a, id_b, dist), id_a < id_b, within a small radius, by the bands of several pivots
    where ``dist`` is a metric; with ``engine="expr"`` a theta join of Spark SQL."""
    m = metric(dist)
    if engine == "arrow" and m.is_metric:
        points = store(points.select("id", "vec"), "points")
        return banded(points, points, radius, m, far_pivots(points, PIVOTS, m))
    found = brute.range_search(P.as_queries(points), points, radius, dist, engine=engine)
    return found.where(F.col("qid") < F.col("point_id")).select(F.col("qid").alias("id_a"), F.col("point_id").alias("id_b"), "dist")


def rank_pairs(q: DataFrame, x: DataFrame, places: int, dist: str | Metric = "l1") -> DataFrame:
    """(qid, point_id, rn, rk, drk) of all pairs: row number (ties by id), rank and dense rank
    of a query's points by rounded distance. A task holds all points and ranks a query at a
    time; where they take more than RANK_BYTES, windows over the pairs rank them."""
    dist = metric(dist)
    if brute.count_tiles(brute.proper(x), RANK_BYTES) > 1:
        far = brute.pairwise(q, x, dist, engine="arrow", places=places)
        by = W.partitionBy("qid").orderBy("dist")
        return far.select("qid", F.col("id").alias("point_id"), F.row_number().over(W.partitionBy("qid").orderBy("dist", "id")).alias("rn"), F.rank().over(by).alias("rk"), F.dense_rank().over(by).alias("drk"))

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            for batch in batches:
                ids, vecs = batch.column(0).to_numpy(), to_matrix(batch.column(1))
                for i in range(0, len(ids), RANK_ROWS):
                    d = np.empty((len(ids[i : i + RANK_ROWS]), len(held)))
                    for own, part, far in tiles(vecs[i : i + RANK_ROWS], held, dist, RANK_ROWS):
                        d[own, part] = rounded(far, places)
                    for qid, row in zip(ids[i : i + RANK_ROWS], d, strict=True):
                        some = np.flatnonzero(np.isfinite(row))
                        if not some.size:
                            continue
                        level = row[some] if some.size < len(row) else row
                        if level.min() >= 0 and level.max() * 10**places < 2**16 - 1:  # a radix sort
                            level = np.rint(level * 10**places).astype(np.uint16)
                        order = np.argsort(level, kind="stable")
                        level = level[order]
                        place = np.arange(1, len(order) + 1, dtype=np.int32)
                        new = np.r_[True, level[1:] != level[:-1]]
                        rank = np.maximum.accumulate(np.where(new, place, 0)).astype(np.int32)
                        columns = np.full(len(order), qid), held.ids[some[order]], place, rank, np.cumsum(new, dtype=np.int32)
                        yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["qid", "point_id", "rn", "rk", "drk"])

        return run

    schema = "qid bigint, point_id bigint, rn int, rk int, drk int"
    ranks = brute._over_tiles(brute.dealt(q.select("qid", "vec"), "qid"), "qid", x, "id", make, schema, RANK_BYTES)
    return brute._nothing(q, schema) if ranks is None else ranks


def argmin_forms(q: DataFrame, x: DataFrame, dist: str = "l1") -> DataFrame:
    """The same answer by three aggregates: min of a struct, min_by, and a ranked window, over
    what each part of the points offers to every query."""
    far = store(brute.nearest_parts(q, brute.dealt(x.select("id", "vec"), "id"), dist), "offers")
    by_struct = far.groupBy("qid").agg(F.min(F.struct("dist", "point_id"))["point_id"].alias("by_struct"))
    by_min = far.groupBy("qid").agg(F.min_by("point_id", F.struct("dist", "point_id")).alias("by_min_by"))
    place = F.row_number().over(W.partitionBy("qid").orderBy("dist", "point_id"))
    by_window = far.withColumn("p", place).where("p = 1").select("qid", F.col("point_id").alias("by_window"))
    return by_struct.join(by_min, "qid").join(by_window, "qid")


def feat_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Numbers of an event: epoch seconds, value, user, and the integer in its JSON."""
    rows = P.table(spark, sf_dir, "events")
    return rows.select(
        "event_id",
        (F.unix_micros(F.col("ts").cast("timestamp")) / 1e6).alias("epoch"),
        "value",
        F.col("user_id").cast("double").alias("user"),
        F.get_json_object("props", "$.k").cast("double").alias("k"),
        F.upper("event_type").alias("kind"),
    )
