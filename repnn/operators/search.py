"""Searching the index: over the representatives, then inside the winner's list.

A search meets n_reps + s points for each query and moves no more: queries stream past
the broadcast representatives, are dealt by the winner, and meet its list, which waits
there packed in one row of a table bucketed by rep_id. Only lists that some query visits
are read (few) or handed to a task (many).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.functions.kernels import TILE_POINTS, TILE_ROWS, Block, from_matrix, joined_bytes, nearest_block, tiles, to_matrix, top_block
from repnn.functions.metrics import Metric, metric
from repnn.operators import brute
from repnn.sources.scratch import store

#: queries of one representative that one task answers; more are dealt to several, each
#: with its own copy of the list
QUERIES_PER_TASK = 100_000
#: visited lists whose ids go into the scan as a filter, and beyond that may be broadcast
VISITED_FILTER, VISITED_BROADCAST = 2_000, 1_000_000


def route(q: DataFrame, reps: DataFrame, dist: str | Metric = "l1", probes: int = 1, engine: str = "arrow") -> DataFrame:
    """(qid, rep_id, rep_dist): the ``probes`` nearest representatives of every query. The
    representatives are held and broadcast in tiles; queries stream past without a shuffle."""
    held = reps.select(F.col("rep_id").alias("id"), "vec")
    if probes == 1:
        near = brute.brute_nn(q, held, dist, engine=engine, hold="points")
        return near.select("qid", F.col("point_id").alias("rep_id"), F.col("dist").alias("rep_dist"))
    if engine == "expr":
        far = brute.pairwise(q, held, dist).withColumnRenamed("id", "point_id")
    else:
        far = brute._over_tiles(q, "qid", held, "id", _routing(metric(dist), probes), "qid bigint, point_id bigint, dist double", None)
        if far is None:
            return brute._nothing(q, "qid bigint, rep_id bigint, rep_dist double")
    place = F.row_number().over(W.partitionBy("qid").orderBy("dist", "point_id"))
    return far.withColumn("__p", place).where(F.col("__p") <= probes).select("qid", F.col("point_id").alias("rep_id"), F.col("dist").alias("rep_dist"))


ROUTED = "qid bigint, vec array<double>, rep_id bigint"


def _routing(dist: Metric, probes: int, vectors: bool = False):
    """What a task does with queries: their nearest held points, beside their vectors or
    their distances."""

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            block = Block(*shared.value[:2])
            for batch in batches:
                row, who, far = top_block(batch.column(0).to_numpy(), to_matrix(batch.column(1)), block, dist, probes)
                asked = batch.take(pa.array(row))
                if vectors:
                    yield pa.RecordBatch.from_arrays([asked.column(0), asked.column(1), pa.array(who)], ["qid", "vec", "rep_id"])
                else:
                    yield pa.RecordBatch.from_arrays([asked.column(0), pa.array(who), pa.array(far)], ["qid", "point_id", "dist"])

        return run

    return make


def route_with_vectors(q: DataFrame, reps: DataFrame, dist: str | Metric = "l1", probes: int = 1, engine: str = "arrow", shared=None) -> DataFrame:
    """(qid, vec, rep_id). Where the representatives fit one tile the vectors pass through
    the routing task, so that nothing is shuffled; else they are joined back. ``shared`` is
    that tile where it has been broadcast before."""
    if shared is not None and engine != "expr":
        return brute.proper(q, "qid").select("qid", "vec").mapInArrow(_routing(metric(dist), probes, True)(shared), ROUTED)
    held = reps.select(F.col("rep_id").alias("id"), "vec")
    if engine == "expr" or brute.count_tiles(held) > 1:
        return route(q, reps, dist, probes, engine).join(brute.proper(q, "qid").select("qid", "vec"), "qid").select("qid", "vec", "rep_id")
    routed = brute._over_tiles(q, "qid", held, "id", _routing(metric(dist), probes, True), ROUTED, None)
    return brute._nothing(q, ROUTED) if routed is None else routed


def only_visited(lists: DataFrame, routed: DataFrame, most: int) -> DataFrame:
    """The rows of ``lists`` whose rep_id some query was routed to. ``most`` bounds how many
    there can be; the ids of few become a filter that the scan of the lists applies."""
    visited = routed.select("rep_id").distinct()
    if most <= VISITED_FILTER:
        return lists.where(F.col("rep_id").isin([r["rep_id"] for r in visited.collect()]))
    return lists.join(F.broadcast(visited) if most <= VISITED_BROADCAST else visited, "rep_id", "left_semi")


def list_vectors(lists: DataFrame, points: DataFrame, visited: DataFrame | None = None) -> DataFrame:
    """(rep_id, point_id, vec) of the lists; with ``visited``, only of lists some query needs."""
    ids = lists.select("rep_id", "point_id")
    if visited is not None:
        ids = ids.join(visited, "rep_id", "left_semi")
    return ids.join(points.select(F.col("id").alias("point_id"), "vec"), "point_id").select("rep_id", "point_id", "vec")


FOUND = "qid bigint, point_id bigint, dist double"
FOUND_SCHEMA = pa.schema([("qid", pa.int64()), ("point_id", pa.int64()), ("dist", pa.float64())])


def _answers(asked: pa.Table, held: Block, dist: Metric, k: int, exclude_self: bool) -> pa.Table:
    """Rows of FOUND: the k nearest held points of each query (qid, vec)."""
    out = []
    for batch in asked.to_batches():
        ids = batch.column("qid").to_numpy()
        row, who, low = top_block(ids, to_matrix(batch.column("vec")), held, dist, k, exclude_self)
        out.append(pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(who), pa.array(low)], schema=FOUND_SCHEMA))
    return pa.Table.from_batches(out, FOUND_SCHEMA)


def scan_list(routed: DataFrame, members: DataFrame, dist: str | Metric = "l1", k: int = 1, exclude_self: bool = False, engine: str = "arrow") -> DataFrame:
    """(qid, point_id, dist) of the ``k`` nearest members of each query's list(s), partial
    per list. routed: qid, vec, rep_id; members: rep_id, point_id, vec."""
    dist = metric(dist)
    if engine == "expr":
        own = routed.select("qid", "rep_id", F.col("vec").alias("__q"))
        both = own.join(members.select("rep_id", "point_id", F.col("vec").alias("__x")), "rep_id")
        both = both.where(F.col("qid") != F.col("point_id")) if exclude_self else both
        return both.select("qid", "point_id", dist.column("__q", "__x").alias("dist")).where(F.col("dist") < float("inf"))

    def run(asked: pa.Table, offered: pa.Table) -> pa.Table:
        if not asked.num_rows or not offered.num_rows:
            return FOUND_SCHEMA.empty_table()
        return _answers(asked, Block(offered["point_id"].to_numpy(), to_matrix(offered["vec"])), dist, k, exclude_self)

    return routed.select("rep_id", "qid", "vec").groupBy("rep_id").cogroup(members.select("rep_id", "point_id", "vec").groupBy("rep_id")).applyInArrow(run, FOUND)


def scan_packed(routed: DataFrame, packed: DataFrame, dist: str | Metric = "l1", k: int = 1, exclude_self: bool = False, total: int = 0, before: int = 0) -> DataFrame:
    """The same against lists packed in rows (``before`` numbers go before each vector), which
    meet their queries where they are: only the queries are shuffled. A representative that very many of the ``total`` queries ask is
    dealt to several tasks, each with its own copy of the list."""
    dist = metric(dist)

    def run(asked: pa.Table, offered: pa.Table) -> pa.Table:
        if not asked.num_rows or not offered.num_rows:
            return FOUND_SCHEMA.empty_table()
        ids = joined_bytes(offered["ids"], np.int64)
        held = Block(ids, joined_bytes(offered["vecs"], np.float64).reshape(len(ids), -1)[:, before:])
        return _answers(asked, held, dist, k, exclude_self)

    def met(queries: DataFrame, lists: DataFrame, by: list[str]) -> DataFrame:
        return queries.groupBy(*by).cogroup(lists.groupBy(*by)).applyInArrow(run, FOUND)

    routed, packed = routed.select("rep_id", "qid", "vec"), packed.select("rep_id", "ids", "vecs")
    hot: dict[int, int] = {}
    if total > QUERIES_PER_TASK:  # at most total / QUERIES_PER_TASK can be
        loads = routed.groupBy("rep_id").agg(F.count("*").alias("n")).where(F.col("n") > QUERIES_PER_TASK)
        hot = {r["rep_id"]: -(-r["n"] // QUERIES_PER_TASK) for r in loads.collect()}
    if not hot:
        return met(routed, packed, ["rep_id"])
    is_hot = F.col("rep_id").isin(list(hot))
    parts = F.element_at(F.create_map(*(F.lit(x) for pair in hot.items() for x in pair)), F.col("rep_id"))
    dealt = routed.where(is_hot).withColumn("part", F.pmod(F.xxhash64("qid"), parts).cast("int"))
    copies = packed.where(is_hot).withColumn("part", F.explode(F.sequence(F.lit(0), parts - 1)))
    return met(routed.where(~is_hot), packed.where(~is_hot), ["rep_id"]).union(met(dealt, copies, ["rep_id", "part"]))


def best_of(found: DataFrame, k: int, probes: int = 1) -> DataFrame:
    """(qid, pos, point_id, dist): the k best of partial answers from several lists."""
    if probes > 1:  # lists overlap
        found = found.distinct()
    if k == 1:
        best = found.groupBy("qid").agg(F.min(F.struct("dist", "point_id")).alias("b"))
        return best.select("qid", F.lit(1).alias("pos"), "b.point_id", "b.dist")
    pos = F.row_number().over(W.partitionBy("qid").orderBy("dist", "point_id"))
    return found.withColumn("pos", pos).where(F.col("pos") <= k).select("qid", "pos", "point_id", "dist")


#: cells of an exact search: a row for each, members in the order of their distance from the pivot
CELLS = "rep_id bigint, size bigint, reach double, ids binary, fars binary, vecs binary"


def build_cells(points: DataFrame, pivots: DataFrame, dist: str | Metric = "l1") -> tuple[DataFrame, DataFrame]:
    """Every point in the cell of its nearest pivot: (pivots with the reach of their cells:
    rep_id, vec, reach, size; packed cells, CELLS). Points are routed with their vectors,
    so that one shuffle brings each to its cell."""
    pivots = store(pivots.select("rep_id", "vec"), "pivots")
    held = pivots.select(F.col("rep_id").alias("id"), "vec")
    dist = metric(dist)

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            block = Block(*shared.value)
            for batch in batches:
                row, who, far = top_block(batch.column(0).to_numpy(), to_matrix(batch.column(1)), block, dist, 1)
                own = batch.take(pa.array(row))
                yield pa.RecordBatch.from_arrays([pa.array(who), pa.array(far), own.column(0), own.column(1)], ["rep_id", "far", "id", "vec"])

        return run

    def run(rows: pa.Table) -> pa.Table:
        ids, far, vecs = rows["id"].to_numpy(), rows["far"].to_numpy(), to_matrix(rows["vec"])
        order = np.lexsort((ids, far))
        columns = [rows["rep_id"].to_numpy()[:1], [len(ids)], [far.max()], *([x[order].tobytes()] for x in (ids, far, vecs))]
        return pa.table([pa.array(c, t) for c, t in zip(columns, (pa.int64(), pa.int64(), pa.float64(), pa.binary(), pa.binary(), pa.binary()), strict=True)], [c.split()[0] for c in CELLS.split(", ")])

    schema, shared = "rep_id bigint, far double, id bigint, vec array<double>", brute.one_tile(held, "id")
    if shared is not None:
        near = brute.proper(points).select("id", "vec").mapInArrow(make(shared), schema)
    else:  # each tile of pivots offers its own nearest
        near = brute._over_tiles(points, "id", held, "id", make, schema, None)
        if near is None:
            return pivots.select("rep_id", "vec", F.lit(0.0).alias("reach"), F.lit(0).cast("bigint").alias("size")).limit(0), brute._nothing(points, CELLS)
        place = F.row_number().over(W.partitionBy("id").orderBy("far", "rep_id"))
        near = near.withColumn("__p", place).where("__p = 1").drop("__p")
    packed = store(near.groupBy("rep_id").applyInArrow(run, CELLS), "cells")
    return pivots.select("rep_id", "vec").join(packed.select("rep_id", "reach", "size"), "rep_id"), packed


def cell_members(packed: DataFrame) -> DataFrame:
    """(rep_id, point_id, vec, far) of packed cells."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                ids, far, vecs = (np.frombuffer(batch.column(c)[i].as_py(), t) for c, t in ((1, np.int64), (2, np.float64), (3, np.float64)))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), batch.column(0)[i].as_py())), pa.array(ids), from_matrix(vecs.reshape(len(ids), -1)), pa.array(far)], ["rep_id", "point_id", "vec", "far"])

    return packed.select("rep_id", "ids", "fars", "vecs").mapInArrow(run, "rep_id bigint, point_id bigint, vec array<double>, far double")


def open_cells(asked: DataFrame, cells: DataFrame, dist: Metric, slack: float = 1e-9, shared=None) -> DataFrame:
    """(rep_id, pivot_dist, qid, vec, best): the cells that may hold a point nearer than the
    distance each query (qid, vec, dist) has."""
    held = cells.select(F.col("rep_id").alias("id"), "vec", "reach")

    def opening(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, vecs, reach = shared.value
            block = Block(ids, vecs)
            for batch in batches:
                best = batch.column(2).to_numpy()
                for own, part, d in tiles(to_matrix(batch.column(1)), block, dist):
                    r, c = np.nonzero(d - reach[part] <= best[own][:, None] + slack)
                    rows = batch.take(pa.array(r + own.start))
                    yield pa.RecordBatch.from_arrays([pa.array(block.ids[part][c]), pa.array(d[r, c]), *rows.columns], ["rep_id", "pivot_dist", "qid", "vec", "best"])

        return run

    schema = "rep_id bigint, pivot_dist double, qid bigint, vec array<double>, best double"
    near = asked.select("qid", "vec", F.col("dist").alias("best"))
    if shared is not None:
        return near.mapInArrow(opening(shared), schema)
    rows = brute._over_tiles(near, "qid", held, "id", opening, schema, None, ("reach",), carry=("best",))
    return brute._nothing(asked, schema) if rows is None else rows


def exact_search(q: DataFrame, cells: DataFrame, packed: DataFrame, dist: str | Metric = "l1", slack: float = 1e-9) -> DataFrame:
    """(qid, point_id, dist): exact nearest points with pruning by the triangle inequality.

    A query first scans its own cell; a cell whose pivot lies farther than its reach plus
    the best distance so far can't hold anything nearer. Queries are dealt to the cells that
    stay open, and there a block of queries meets only the members whose distance to the
    pivot is within its queries' best of theirs: a slice, as members are in that order.
    """
    dist = metric(dist)
    if not dist.is_metric:
        raise ValueError("pruning needs a metric")
    q = brute.proper(q, "qid").select("qid", "vec")
    held = cells.select(F.col("rep_id").alias("id"), "vec", "reach")
    shared = brute.one_tile(held, "id", ("reach",))
    routed = route_with_vectors(q, cells, dist, shared=shared)
    first = best_of(scan_packed(routed, packed, dist), 1).drop("pos")
    bounds = store(first.join(q, "qid").select("qid", "vec", "point_id", "dist"), "bounds")

    def meet(asked: pa.Table, cell: pa.Table) -> pa.Table:
        if not asked.num_rows or not cell.num_rows:
            return FOUND_SCHEMA.empty_table()
        ids, far = joined_bytes(cell["ids"], np.int64), joined_bytes(cell["fars"], np.float64)
        vecs = joined_bytes(cell["vecs"], np.float64).reshape(len(ids), -1)
        pivot, best, qids = (asked[c].to_numpy() for c in ("pivot_dist", "best", "qid"))
        order = np.argsort(pivot, kind="stable")
        own_vecs, low, who = to_matrix(asked["vec"]), np.full(len(qids), np.inf), np.full(len(qids), -1, np.int64)
        for i in range(0, len(order), TILE_ROWS):
            at = order[i : i + TILE_ROWS]
            a, b = np.searchsorted(far, [(pivot[at] - best[at]).min() - slack, (pivot[at] + best[at]).max() + slack])
            if a < b:
                who[at], low[at] = nearest_block(qids[at], own_vecs[at], Block(ids[a:b], vecs[a:b]), dist)
        some = np.isfinite(low)
        return pa.Table.from_arrays([pa.array(qids[some]), pa.array(who[some]), pa.array(low[some])], schema=FOUND_SCHEMA)

    asked = open_cells(bounds, cells, dist, slack, shared)
    found = asked.groupBy("rep_id").cogroup(packed.select("rep_id", "ids", "fars", "vecs").groupBy("rep_id")).applyInArrow(meet, FOUND)
    return best_of(found.union(bounds.select("qid", "point_id", "dist")), 1).drop("pos")


def kdtree_search(q: DataFrame, x: DataFrame, dist: str = "l1", leaf_size: int = 32) -> DataFrame:
    """(qid, point_id, dist): exact, by one tree per block of points; queries are held.
    Good in few dimensions, no better than brute force in many."""
    dist = metric(dist)
    if dist.name not in ("l1", "l2", "linf"):
        raise ValueError("the tree prunes by coordinates: l1, l2 or linf")

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            groups = _leaves(held, TILE_ROWS)
            who, low = np.full(len(held), np.iinfo(np.int64).max), np.full(len(held), np.inf)
            for batch in batches:
                block = Block(batch.column(0).to_numpy(), to_matrix(batch.column(1)))
                leaves = _leaves(block, leaf_size)
                if not leaves:
                    continue
                boxes = np.array([(block.vecs[m].min(axis=0), block.vecs[m].max(axis=0)) for m in leaves])
                for own in groups:
                    _descend(own, held, block, leaves, boxes, dist, who, low)
            keep = np.isfinite(low)
            yield pa.RecordBatch.from_arrays([pa.array(held.ids[keep]), pa.array(who[keep]), pa.array(low[keep])], ["qid", "point_id", "dist"])

        return run

    parts = brute._over_tiles(brute.dealt(x.select("id", "vec"), "id"), "id", q, "qid", make, "qid bigint, point_id bigint, dist double", None)
    if parts is None:
        return brute._nothing(q, "qid bigint, point_id bigint, dist double")
    return parts.groupBy("qid").agg(F.min(F.struct("dist", "point_id")).alias("b")).select("qid", "b.point_id", "b.dist")


#: leaves that a group of queries meets in one call
LEAVES_AT_ONCE = 16


def _descend(own: np.ndarray, held: Block, block: Block, leaves: list[np.ndarray], boxes: np.ndarray, dist: Metric, who: np.ndarray, low: np.ndarray) -> None:
    """Nearest points of the queries ``own``, which lie together; improves who and low. Leaves
    come in the order of their distance from the group, the first alone, then in growing
    portions; each meets the queries for which it is open."""
    v, ids = held.vecs[own], held.ids[own]
    least = np.empty((len(v), len(leaves)))
    for at in range(0, len(leaves), TILE_ROWS):
        part = slice(at, at + TILE_ROWS)
        gap = np.maximum(np.maximum(boxes[part, 0] - v[:, None], v[:, None] - boxes[part, 1]), 0)
        least[:, part] = gap.sum(2) if dist.name == "l1" else np.sqrt((gap * gap).sum(2)) if dist.name == "l2" else gap.max(2)
    nearest = least.min(axis=0)
    order = np.argsort(nearest, kind="stable")
    best, found = low[own], who[own]
    at, width = 0, 1
    while at < len(order):
        bound = best * (1 + 1e-12)
        if nearest[order[at]] > bound.max():
            break
        group = order[at : at + width]
        at, width = at + width, min(2 * width, LEAVES_AT_ONCE)
        live = least[:, group] <= bound[:, None]
        rows, taken = np.flatnonzero(live.any(axis=1)), group[live.any(axis=0)]
        if not rows.size:
            continue
        some = np.concatenate([leaves[i] for i in taken])
        got, far = nearest_block(ids[rows], v[rows], Block(block.ids[some], block.vecs[some]), dist)
        better = (far < best[rows]) | (far == best[rows]) & (got < found[rows]) & (got >= 0)
        best[rows], found[rows] = np.where(better, far, best[rows]), np.where(better, got, found[rows])
    who[own], low[own] = found, best


def _leaves(block: Block, leaf_size: int) -> list[np.ndarray]:
    """Member indices of the leaves: halve along the widest coordinate until small."""
    out, todo = [], [np.arange(len(block))]
    while todo:
        at = todo.pop()
        if not at.size:
            continue
        if at.size <= leaf_size:
            out.append(at)
            continue
        wide = int(np.argmax(np.ptp(block.vecs[at], axis=0)))
        order = at[np.argsort(block.vecs[at, wide], kind="stable")]
        todo += [order[: at.size // 2], order[at.size // 2 :]]
    return out


def overlap_tree_search(q: DataFrame, x: DataFrame, dist: str = "l1", leaf_size: int = 64, overlap: float = 0.2) -> DataFrame:
    """(qid, point_id, dist): approximate, by one k-d tree with overlapping cells per block
    of points. A node halves its points along their widest coordinate, and the share
    ``overlap`` of them around the cut goes to both sides, so that a query follows one path
    down and meets one leaf."""
    dist = metric(dist)

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            who, low = np.full(len(held), -1, np.int64), np.full(len(held), np.inf)
            for batch in batches:
                block = Block(batch.column(0).to_numpy(), to_matrix(batch.column(1)))
                todo = [(np.arange(len(block)), np.arange(len(held)))] if len(block) else []
                while todo:
                    at, asked = todo.pop()
                    if not asked.size:
                        continue
                    wide = int(np.argmax(np.ptp(block.vecs[at], axis=0)))
                    order = at[np.argsort(block.vecs[at, wide], kind="stable")]
                    half, both = len(at) // 2, int(len(at) * overlap / 2)
                    if len(at) <= leaf_size or half + both >= len(at):
                        at = np.sort(at)
                        got, far = nearest_block(held.ids[asked], held.vecs[asked], Block(block.ids[at], block.vecs[at]), dist)
                        better = (far < low[asked]) | (far == low[asked]) & (got < who[asked])
                        who[asked], low[asked] = np.where(better, got, who[asked]), np.where(better, far, low[asked])
                        continue
                    left = held.vecs[asked, wide] < block.vecs[order[half], wide]
                    todo += [(order[: half + both], asked[left]), (order[half - both :], asked[~left])]
            keep = np.isfinite(low)
            yield pa.RecordBatch.from_arrays([pa.array(held.ids[keep]), pa.array(who[keep]), pa.array(low[keep])], ["qid", "point_id", "dist"])

        return run

    parts = brute._over_tiles(x, "id", q, "qid", make, FOUND, None)
    return brute._nothing(q, FOUND) if parts is None else best_of(parts, 1).drop("pos")


def _codes(rows: np.ndarray) -> np.ndarray:
    """Numbers of buckets, a row for each table; narrow ones compare faster."""
    codes = np.ascontiguousarray(np.floor(rows).T)
    return codes.astype(np.int8) if codes.size and np.abs(codes).max() < 127 else codes


def lsh_search(q: DataFrame, x: DataFrame, bucket_length: float = 1.0, tables: int = 8, radius: float = 2.0, seed: int = 7, complete: bool = True) -> DataFrame:
    """(qid, point_id, dist): l2 baseline by the random projections of Spark's own library.
    Points stream past the held queries and meet those of their buckets, so that pairs aren't
    shuffled, however many share a bucket.
    Queries without a partner within ``radius`` in a shared bucket are searched by brute
    force (``complete``), or give no row."""
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    q, x = brute.proper(q, "qid").select("qid", "vec"), brute.proper(x).select("id", "vec")
    if x.isEmpty():
        return brute._nothing(q, FOUND)
    right = x.select(array_to_vector("vec").alias("v"))
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=bucket_length, numHashTables=tables, seed=seed).fit(right)
    drawn = model._java_obj.randMatrix()
    across = np.array(list(drawn.toArray())).reshape(drawn.numCols(), drawn.numRows()) / bucket_length
    dist = metric("l2")

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            own = _codes(held.vecs @ across)
            low, who = np.full(len(held), np.inf), np.full(len(held), np.iinfo(np.int64).max)
            for batch in batches:
                block = Block(batch.column(0).to_numpy(), to_matrix(batch.column(1)))
                theirs = _codes(block.vecs @ across) if len(block) else own
                for i in range(0, len(held), TILE_ROWS):
                    rows = slice(i, min(i + TILE_ROWS, len(held)))
                    for j in range(0, len(block), TILE_POINTS):
                        part = slice(j, min(j + TILE_POINTS, len(block)))
                        met = np.zeros((rows.stop - i, part.stop - j), bool)
                        for t in range(tables):  # a bucket shared in any table
                            met |= own[t, rows][:, None] == theirs[t, part]
                        some = np.flatnonzero(met.any(axis=0))
                        if not some.size:
                            continue
                        d = dist.kernel(held.vecs[rows], block.vecs[part][some])
                        d[~met[:, some] | ~(d < radius)] = np.inf
                        at = d.argmin(axis=1)
                        far, got = d[np.arange(len(d)), at], block.ids[part][some][at]
                        better = (far < low[rows]) | (far == low[rows]) & np.isfinite(far) & (got < who[rows])
                        low[rows], who[rows] = np.where(better, far, low[rows]), np.where(better, got, who[rows])
            keep = np.isfinite(low)
            yield pa.RecordBatch.from_arrays([pa.array(held.ids[keep]), pa.array(who[keep]), pa.array(low[keep])], ["qid", "point_id", "dist"])

        return run

    parts = brute._over_tiles(brute.dealt(x, "id"), "id", q, "qid", make, FOUND, None)
    if parts is None:
        return brute._nothing(q, FOUND)
    found = best_of(parts, 1).drop("pos")
    if not complete:
        return found
    found = store(found, "lsh")
    return found.union(brute.brute_nn(q.join(found.select("qid"), "qid", "left_anti"), x, "l2"))
