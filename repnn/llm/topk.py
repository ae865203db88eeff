"""Exact top-k inner-product search by distributed histogram selection.

Vectors become integers, floor(1024 * x). Queries are worked through in blocks of a fixed
size, each broadcast and its result written; every block makes a few passes over the vectors. Each pass scores
everything and counts scores in bins of the interval that holds each query's k-th
value, until the bins are single integers. A last pass keeps the scores that reach the
k-th value and breaks ties by the smaller vec_id.

A task reports only bins at or above the one that holds its own k-th best score: the
global k-th score can't lie below, so the counts that decide are complete and their
number per task is bounded by k for each query.

Vectors that are null or hold a null or non-finite component take no part; nor do null
ids. A query's candidates are all rows but those with its own id. Query rows that repeat
an id are answered once (the smallest vector); candidate rows that repeat are candidates
each. Vectors of unequal length are compared over the missing components as zeros.

Arithmetic is exact at every size of component: float64 products while sums stay under
2**53, 64-bit integers while they stay under 2**62, Python's integers beyond that, which
is slow but ranks right. A score beyond 64 bits, which the column can't hold, is reported
as the nearest value it can hold.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.llm.common import store

SCALE = 1024
#: queries held and broadcast at once (bounds the driver and each task, whatever the data)
BLOCK_QUERIES = 2048
BINS = 2048
#: scores held at once in a task
TILE = 2_000_000


LOWEST, HIGHEST = -(1 << 63), (1 << 63) - 1


def taking_part(vector: Column) -> Column:
    """The components as doubles, or null where the vector takes no part."""
    bad = lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf"))
    return F.when(~F.exists(vector, bad), F.transform(vector, lambda x: x.cast("double")))


def _scaled(x: float) -> int:
    return math.floor(x * SCALE) if abs(x) < 2.0**60 else int(x) * SCALE


def _integers(column: pa.Array, dim: int, kind: type) -> np.ndarray:
    """Rows of a list array as integers floor(SCALE * x), held as ``kind`` (float, int or
    object for Python's integers); short rows are filled with zeros."""
    sizes = np.diff(column.offsets.to_numpy())
    flat = column.values.to_numpy()[column.offsets[0].as_py() : column.offsets[-1].as_py()].astype(np.float64)
    whole = np.array(list(map(_scaled, flat.tolist())), object) if kind is object else np.floor(flat * SCALE).astype(kind)
    if sizes.size and (sizes == dim).all():
        return whole.reshape(-1, dim)
    out = np.full((sizes.size, dim), 0, kind)
    out[np.repeat(np.arange(sizes.size), sizes), np.arange(flat.size) - np.repeat(np.r_[0, np.cumsum(sizes)[:-1]], sizes)] = whole
    return out


def _tiles(batches: Iterator[pa.RecordBatch], qids: np.ndarray, queries: np.ndarray, own_score: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(ids, scores) with a row per vector and a column per query. Own pairs get
    ``own_score``, which is under every interval."""
    kind = queries.dtype.type if queries.dtype != object else object
    rows = max(1, (TILE if kind is not object else TILE // 50) // max(len(qids), 1))
    order = np.argsort(qids)
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            part = batch.slice(at, rows)
            ids = part.column(0).to_numpy()
            score = _integers(pa.concat_arrays([part.column(1)]), queries.shape[1], kind) @ queries.T
            score = score if kind is object else score.astype(np.int64)
            where = np.minimum(np.searchsorted(qids, ids, sorter=order), len(qids) - 1)
            own = np.flatnonzero(qids[order[where]] == ids)
            score[own, order[where[own]]] = own_score
            yield ids, score


def _bin_counts(shared, k: int, own_score: int):
    """Counts of scores in bins of ``width`` over each query's interval [low, high)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids, queries, low, high, width = shared.value
        n = len(qids)
        sums = np.zeros(n * BINS, np.int64)
        over = np.zeros(n, np.int64)
        base = np.arange(n) * BINS
        for _, score in _tiles(batches, qids, queries, own_score):
            over += (score >= high).sum(axis=0)
            r, q = np.nonzero((score >= low) & (score < high))
            sums += np.bincount(((score[r, q] - low[q]) // width[q]).astype(np.int64) + base[q], minlength=n * BINS)
        table = sums.reshape(n, BINS)
        # bins under the one that holds this task's own k-th score can't hold the global one
        need = np.maximum(k - over, 0)
        reach = np.cumsum(table[:, ::-1], axis=1)[:, ::-1]
        useful = (table > 0) & ((reach - table) < need[:, None])
        q, b = np.nonzero(useful)
        yield pa.RecordBatch.from_arrays([pa.array(q), pa.array(b), pa.array(table[q, b])], ["q", "b", "n"])

    return run


def _kth_values(vectors: DataFrame, qids: np.ndarray, queries: np.ndarray, k: int, bound: int) -> np.ndarray:
    """The k-th highest score of each query (the lowest possible where there are fewer)."""
    sc = vectors.sparkSession.sparkContext
    n = len(qids)
    kind = object if queries.dtype == object else np.int64
    low = np.full(n, -bound, kind)
    high = np.full(n, bound + 1, kind)
    width = np.maximum(1, -(-(high - low) // BINS))
    above = np.zeros(n, np.int64)
    settled = np.zeros(n, bool)
    while not settled.all():
        shared = sc.broadcast((qids, queries, low, high, width))
        parts = vectors.mapInArrow(_bin_counts(shared, k, -bound - 1), "q bigint, b bigint, n bigint")
        total = parts.groupBy("q", "b").agg(F.sum("n").alias("n"))
        down = W.partitionBy("q").orderBy(F.desc("b")).rowsBetween(W.unboundedPreceding, 0)
        need = F.element_at(F.lit([int(x) for x in k - above]) if n else F.array(), (F.col("q") + 1).cast("int"))
        reached = total.withColumn("c", F.sum("n").over(down)).where(F.col("c") >= need)
        found = reached.groupBy("q").agg(F.max(F.struct("b", "c", "n")).alias("x")).select("q", "x.b", "x.c", "x.n").toArrow()
        q, b, c, m = (found[x].to_numpy() for x in ("q", "b", "c", "n"))
        fewer = ~settled
        fewer[q] = False
        low[fewer], settled[fewer] = -bound, True  # fewer than k candidates: all of them
        open_ = ~settled[q]
        q, b, c, m = q[open_], b[open_], c[open_], m[open_]
        low[q] += b * width[q]
        high[q] = np.minimum(high[q], low[q] + width[q])
        above[q] += c - m
        settled[q[(width[q] == 1).astype(bool)]] = True
        width[q] = np.maximum(1, -(-(high[q] - low[q]) // BINS))
        shared.destroy()
    return low


def _keep(shared, k: int, own_score: int):
    """Scores at or over the k-th value; of these each task passes on its own best k. With
    Python's integers the order goes as text of equal width."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        qids, queries, kth = shared.value
        big = queries.dtype == object
        digits = len(f"{-2 * own_score:x}")
        held: list[tuple] = []
        size = 0

        def best(rows: list[tuple]) -> tuple:
            q, i, s = (np.concatenate(c) for c in zip(*rows, strict=True))
            order = np.array(sorted(range(q.size), key=lambda j: (q[j], -s[j], i[j])), np.int64) if big else np.lexsort((i, -s, q))
            q, i, s = q[order], i[order], s[order]
            first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]])
            place = np.arange(q.size) - np.repeat(first, np.diff(np.r_[first, q.size]))
            return q[place < k], i[place < k], s[place < k]

        for ids, score in _tiles(batches, qids, queries, own_score):
            r, q = np.nonzero((score >= kth) & (score > own_score))
            if r.size:
                held.append((q, ids[r], score[r, q]))
                size += r.size
            if size > TILE // 8:
                held = [best(held)]
                size = held[0][0].size
        if held:
            q, i, s = best(held)
            for at in range(0, q.size, 100_000):
                cut = slice(at, at + 100_000)
                exact = [f"{x - own_score:0{digits}x}" for x in s[cut]] if big else [None] * s[cut].size
                score = np.array([min(max(x, LOWEST), HIGHEST) for x in s[cut]], np.int64) if big else s[cut]
                yield pa.RecordBatch.from_arrays([pa.array(qids[q[cut]]), pa.array(i[cut]), pa.array(score), pa.array(exact, pa.string())], ["query_id", "vec_id", "score", "exact"])

    return run


def search(table: DataFrame, k: int = 10, every: int = 100, key: str = "vec_id", vector: str = "embedding", block: int = BLOCK_QUERIES) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` best of all rows for every row whose id is
    divisible by ``every``."""
    spark = table.sparkSession
    vectors = table.select(F.col(key).cast("long").alias("vec_id"), taking_part(F.col(vector)).alias("v")).where("vec_id is not null and v is not null")
    asked = vectors.where(F.col("vec_id") % every == 0)
    stats = vectors.agg(F.max(F.size("v")).alias("dim"), F.max(F.array_max(F.transform("v", F.abs))).alias("top")).first()
    n_queries = asked.agg(F.count_distinct("vec_id")).first()[0]
    schema = "query_id bigint, rank int, vec_id bigint, score bigint"
    if not n_queries:
        return spark.createDataFrame([], schema)
    dim, top = max(stats["dim"], 1), abs(_scaled(-(stats["top"] or 0.0))) + 1
    bound = dim * top * top
    kind = np.float64 if bound < 2**53 else np.int64 if bound < 2**61 else object
    blocks = math.ceil(n_queries / block)
    written = []
    for number in range(blocks):
        own = asked.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == number).groupBy("vec_id").agg(F.min("v").alias("v")).toArrow().combine_chunks()
        if not own.num_rows:
            continue
        qids = own["vec_id"].combine_chunks().to_numpy()
        order = np.argsort(qids)
        queries = _integers(pa.concat_arrays(own["v"].chunks), dim, kind)[order]
        qids = qids[order]
        kth = _kth_values(vectors, qids, queries, k, bound)
        shared = spark.sparkContext.broadcast((qids, queries, kth))
        kept = vectors.mapInArrow(_keep(shared, k, -bound - 1), "query_id bigint, vec_id bigint, score bigint, exact string")
        rank = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc("exact"), F.desc("score"), "vec_id"))
        ranked = kept.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
        written.append(store(ranked, "top-k")._stored_at)  # a block's result and nothing else outlives it
        shared.destroy()
    return spark.read.schema(schema).parquet(*written)
