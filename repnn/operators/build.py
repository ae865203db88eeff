"""Building the lists: by sorting, and by counting within radii.

The sort-based build selects the s nearest points of every representative. The build by
range counts never sorts by distance: it brackets the radius that holds s points, halves
the bracket (or cuts it into many parts) by counting, and then collects what lies within
the final radius. Brackets start at each representative's extreme distances, or from a
hashed sample of the points, which saves most passes. Radii live on the driver as arrays
of n_reps numbers and the points are read anew each round, so plans don't grow with the
rounds. The last pass packs each task's hits of a representative into one row; a list's
slots then are running counts over its packed rows, in the order of ids.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.functions.kernels import Block, choose_k, from_matrix, joined_batches, joined_bytes, runs_of_bytes, tiles, to_matrix, within
from repnn.functions.metrics import Metric, metric
from repnn.operators import brute
from repnn.sources.scratch import drop_stored, store, store_bucketed

MAX_ROUNDS = 60
#: points of a list that a sample for its first bracket should hold
SAMPLE_S = 150
#: a list in one row: its members in the order of ids, as the bytes of 64-bit numbers
PACKED = "rep_id bigint, size bigint, ids binary, dists binary, vecs binary"
#: bytes of hits that a task packs at once
PACK_BYTES = 64 << 20
#: tasks that first meet the packed rows of a list that copies push far past its length
HEAVY_PARTS = 16
#: vectors whose first copies are broadcast to find their rows
COPIES_BROADCAST = 1_000_000


def as_queries(reps: DataFrame) -> DataFrame:
    return reps.select(F.col("rep_id").alias("qid"), "vec")


def _scope(points: DataFrame, reps: DataFrame, scope: str) -> DataFrame:
    """``all`` points may be in lists, or only ``others`` than the representatives."""
    if scope == "others":
        return points.join(reps.select(F.col("rep_id").alias("id")), "id", "left_anti")
    return points


def build_by_sort(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", select: str = "heap", scope: str = "all", tile_bytes: int | None = None) -> DataFrame:
    """(rep_id, slot, point_id, dist). ``select``: ``window`` ranks all distances in Spark
    SQL; ``heap`` keeps a partial best s per block first; ``repeat_min`` extracts minima
    one by one, for very small s. ``tile_bytes`` sets how many representatives a pass takes."""
    points = _scope(points, reps, scope)
    dist = metric(dist)
    if select == "repeat_min":
        near = _repeated_minima(points, reps, s, dist)
    else:
        near = brute.brute_knn(as_queries(reps), points, s, dist, engine="expr" if select == "window" else "arrow", tile_bytes=tile_bytes)
    return near.select(F.col("qid").alias("rep_id"), (F.col("pos") - 1).cast("bigint").alias("slot"), "point_id", "dist")


def _repeated_minima(points: DataFrame, reps: DataFrame, s: int, dist: Metric) -> DataFrame:
    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            for batch in batches:
                ids = batch.column(0).to_numpy()
                order = np.argsort(ids, kind="stable")
                d = dist.kernel(held.vecs, to_matrix(batch.column(1))[order])
                d[np.isnan(d)] = np.inf
                rows = np.arange(len(d))
                for _ in range(min(s, d.shape[1])):
                    at = d.argmin(axis=1)
                    yield pa.RecordBatch.from_arrays([pa.array(held.ids), pa.array(ids[order][at]), pa.array(d[rows, at].copy())], ["qid", "point_id", "dist"])
                    d[rows, at] = np.inf

        return run

    near = brute._over_tiles(points, "id", as_queries(reps), "qid", make, "qid bigint, point_id bigint, dist double", None)
    near = brute._nothing(points, "qid bigint, point_id bigint, dist double") if near is None else near.where(F.col("dist") < float("inf"))
    pos = F.row_number().over(W.partitionBy("qid").orderBy("dist", "point_id"))
    return near.withColumn("pos", pos).where(F.col("pos") <= s)


def row_extremes(points: DataFrame, reps: DataFrame, dist: str | Metric = "l1", tile_bytes: int | None = None) -> DataFrame:
    """(rep_id, lo, hi): smallest and largest distance of each representative."""
    dist = metric(dist)

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = Block(*shared.value)
            lo, hi = np.full(len(held), np.inf), np.full(len(held), -np.inf)
            for batch in batches:
                for _, part, d in tiles(to_matrix(batch.column(1)), held, dist):
                    lo[part] = np.minimum(lo[part], d.min(axis=0))
                    hi[part] = np.maximum(hi[part], np.where(np.isfinite(d), d, -np.inf).max(axis=0))
            keep = np.isfinite(lo)
            yield pa.RecordBatch.from_arrays([pa.array(held.ids[keep]), pa.array(lo[keep]), pa.array(hi[keep])], ["rep_id", "lo", "hi"])

        return run

    parts = brute._over_tiles(points, "id", as_queries(reps), "qid", make, "rep_id bigint, lo double, hi double", tile_bytes)
    if parts is None:
        return brute._nothing(points, "rep_id bigint, lo double, hi double")
    return parts.groupBy("rep_id").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))


@dataclass
class Radii:
    """State of the bisection: one entry per representative, sorted by id."""

    rep_id: np.ndarray
    lo: np.ndarray
    hi: np.ndarray
    gamma: np.ndarray
    cnt: np.ndarray
    rounds: np.ndarray
    passes: int = 0

    def frame(self, spark) -> DataFrame:
        cols = {"rep_id": self.rep_id, "lo": self.lo, "hi": self.hi, "gamma": self.gamma, "cnt": self.cnt, "rounds": self.rounds.astype(np.int32)}
        return spark.createDataFrame(pa.table(cols)) if len(self.rep_id) else spark.createDataFrame([], "rep_id bigint, lo double, hi double, gamma double, cnt bigint, rounds int")


def _counts(points: DataFrame, vecs: np.ndarray, trial: np.ndarray, dist: Metric, tile_bytes: int | None = None) -> np.ndarray:
    """How many points lie within each trial radius: n_reps x trials, the trials of a row
    ascending at equal steps; a row of points with ``copies`` counts so often. One pass over
    the points for every ``tile_bytes`` of representatives bounds what is broadcast. A distance is compared with the largest
    trial only; those within it, which are few, are put in their bin by a division."""
    per_tile = max(1, (tile_bytes or brute.TILE_BYTES) // (8 * (vecs.shape[1] + 2 * trial.shape[1])))
    if len(vecs) > per_tile:
        cuts = range(0, len(vecs), per_tile)
        return np.concatenate([_counts(points, vecs[i : i + per_tile], trial[i : i + per_tile], dist, tile_bytes) for i in cuts])
    shared = points.sparkSession.sparkContext.broadcast((vecs, trial))
    n, k = trial.shape
    weighted = "copies" in points.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, radii = shared.value
        held = Block(np.arange(len(rows)), rows)
        step = np.maximum((radii[:, -1] - radii[:, 0]) / max(k - 1, 1), 5e-324)
        sums = np.zeros(n * k, np.int64)
        for batch in joined_batches(batches, 0):
            many = batch.column(1).to_numpy() if weighted else None
            for r, c, far in within(to_matrix(batch.column(0)), held, radii[:, -1], dist):
                own = None if many is None else many[r]
                if k == 1:
                    sums += np.bincount(c, own, n).astype(np.int64)
                    continue
                with np.errstate(over="ignore"):  # a step next to nothing
                    at = np.clip(np.ceil((far - radii[c, 0]) / step[c]), 0, k - 1).astype(np.int64)
                at += far > radii[c, at]  # the division may be one off
                at -= (at > 0) & (far <= radii[c, np.maximum(at - 1, 0)])
                sums += np.bincount(c * k + at, own, n * k).astype(np.int64)
        r, t = np.nonzero(sums.reshape(n, k))
        yield pa.RecordBatch.from_arrays([pa.array(r), pa.array(t), pa.array(sums.reshape(n, k)[r, t])], ["r", "t", "n"])

    got = points.select("vec", *(["copies"] if weighted else [])).mapInArrow(run, "r bigint, t bigint, n bigint").groupBy("r", "t").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros((n, k), np.int64)
    out[got["r"].to_numpy(), got["t"].to_numpy()] = got["n"].to_numpy()
    shared.destroy()
    return out.cumsum(axis=1)


def _sampled_brackets(points: DataFrame, reps: DataFrame, ids: np.ndarray, s: int, n: int, dist: Metric, tile_bytes: int | None) -> tuple[np.ndarray, np.ndarray]:
    """Radii that hold fewer and more than ``s`` points, from a hashed sample of the points
    that holds about SAMPLE_S of each list: order statistics 4.5 deviations around it."""
    share = min(1.0, SAMPLE_S / max(s, 1))
    sample = points.where(F.pmod(F.xxhash64(F.lit("radius"), "id"), F.lit(1 << 20)) < int(share * (1 << 20)))
    near = s * share
    wide = 4.5 * near**0.5
    upper = min(int(near + wide) + 5, n)
    lower = max(int(near - wide), 0)
    got = brute.brute_knn(as_queries(reps), sample, upper, dist, tile_bytes=tile_bytes)
    ends = got.groupBy("qid").agg(F.max(F.when(F.col("pos") <= lower, F.col("dist"))).alias("lo"), F.max("dist").alias("hi")).toArrow()
    at = np.searchsorted(ids, ends["qid"].to_numpy())
    lo, hi = np.zeros(len(ids)), np.zeros(len(ids))
    lo[at], hi[at] = ends["lo"].fill_null(0.0).to_numpy() if lower else 0.0, ends["hi"].to_numpy()
    return lo, hi


def find_radii(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", tol: float = 0.01, rounds: int | None = None, max_rounds: int = MAX_ROUNDS, fanout: int = 1, tile_bytes: int | None = None, start: str = "extremes", over: float = 0.0, distinct: DataFrame | None = None) -> Radii:
    """Radii that hold about ``s`` points: within ``tol * s`` of it, or after a fixed number
    of ``rounds`` for all rows alike. ``fanout`` trial radii per pass cut the passes to
    log(fanout + 1) of a bisection's. ``start``: the first bracket reaches from the smallest
    to the largest distance (``extremes``, a pass of its own), or is taken from a ``sample``
    and verified by the first count. With ``over``, a radius that holds s to (1 + over) * s
    points will do too: lists are cut to their s nearest later. A row whose count can't meet the target (equal
    distances) ends with its upper end, so no list is shorter than s. ``distinct`` are the
    points as :func:`distinct_points` gives them: counts then meet each vector once."""
    dist = metric(dist)
    points = brute.proper(points)
    counted = points if distinct is None else distinct
    table = reps.select("rep_id", "vec").toArrow()
    order = np.argsort(table["rep_id"].to_numpy())
    ids, vecs = table["rep_id"].to_numpy()[order], to_matrix(table["vec"])[order] if table.num_rows else np.zeros((0, 0))

    def extremes(own: DataFrame) -> tuple[np.ndarray, np.ndarray]:
        got = row_extremes(counted, own, dist, tile_bytes).toArrow()
        lo, hi = np.zeros(len(ids)), np.zeros(len(ids))
        where = np.searchsorted(ids, got["rep_id"].to_numpy())
        lo[where], hi[where] = got["lo"].to_numpy(), got["hi"].to_numpy()
        return lo, hi

    if start == "sample" and len(ids):
        lo, hi = _sampled_brackets(points, reps, ids, s, points.count(), dist, tile_bytes)
        ends = _counts(counted, vecs, np.linspace(lo, hi, max(fanout, 2) + 1, axis=1), dist, tile_bytes)
        low, high = ends[:, 0] < s, ends[:, -1] >= s
        if not high.all():  # the sample fell short of these
            far = extremes(reps.join(F.broadcast(points.sparkSession.createDataFrame([(int(i),) for i in ids[~high]], "rep_id bigint")), "rep_id"))[1]
            hi = np.where(high, hi, far)
        trial = np.linspace(lo, hi, max(fanout, 2) + 1, axis=1)
        lo, hi = np.where(low, lo, 0.0), np.where(low, hi, trial[:, 0])
        state = Radii(ids, lo, hi, (lo + hi) / 2, np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64))
        state.passes = 1
        state.rounds[:] = 1
        done = np.zeros(len(ids), bool)
        sure = np.flatnonzero(low & high)
        done[sure] = _narrow(state, sure, trial[sure], ends[sure], s, tol * s if rounds is None else None, over)
    else:
        lo, hi = extremes(reps)
        state = Radii(ids, lo, hi, (lo + hi) / 2, np.zeros(len(ids), np.int64), np.zeros(len(ids), np.int64))
        done = lo == hi
        if done.any():
            state.gamma[done] = hi[done]
            state.cnt[done] = _counts(counted, vecs[done], hi[done][:, None], dist, tile_bytes)[:, 0]
    slack = 0 if rounds is not None else tol * s
    limit = rounds if rounds is not None else max_rounds
    flat = done & (lo == hi)
    while not done.all() and state.passes < limit:
        state.passes += 1
        live = np.flatnonzero(~done)
        step = (state.hi[live] - state.lo[live])[:, None] / (fanout + 1)
        trial = state.lo[live][:, None] + step * np.arange(1, fanout + 1) if fanout > 1 else ((state.lo[live] + state.hi[live]) / 2)[:, None]
        cnt = _counts(counted, vecs[live], trial, dist, tile_bytes)
        state.rounds[live] += 1
        done[live] = _narrow(state, live, trial, cnt, s, slack if rounds is None else None, over)
    unmet = np.abs(state.cnt - s) > slack if rounds is None else state.cnt < s
    unmet &= ~flat & ~((state.cnt >= s) & (state.cnt <= (1 + over) * s))
    if unmet.any():
        state.gamma[unmet] = state.hi[unmet]
        state.cnt[unmet] = _counts(counted, vecs[unmet], state.hi[unmet][:, None], dist, tile_bytes)[:, 0]
    return state


def _narrow(state: Radii, live: np.ndarray, trial: np.ndarray, cnt: np.ndarray, s: int, slack: float | None, over: float = 0.0) -> np.ndarray:
    """Take counts within trial radii into the state of the rows ``live``; which are done."""
    k = trial.shape[1]
    rows = np.arange(len(live))
    best = np.abs(cnt - s).argmin(axis=1)
    if over:  # the smallest radius that holds s points, if it holds few more
        least = np.where(cnt >= s, cnt, np.iinfo(np.int64).max).argmin(axis=1)
        best = np.where((cnt[rows, least] >= s) & (cnt[rows, least] <= (1 + over) * s), least, best)
    state.gamma[live], state.cnt[live] = trial[rows, best], cnt[rows, best]
    enough = cnt >= s
    first = np.where(enough.any(axis=1), enough.argmax(axis=1), k)
    upper = np.where(first < k, trial[rows, np.minimum(first, k - 1)], state.hi[live])
    lower = np.where(first > 0, trial[rows, np.maximum(first - 1, 0)], state.lo[live])
    stuck = (upper == state.hi[live]) & (lower == state.lo[live])
    enough_now = (state.cnt[live] >= s) & (state.cnt[live] <= (1 + over) * s)
    done = (np.abs(state.cnt[live] - s) <= slack) | enough_now | stuck if slack is not None else np.zeros(len(live), bool)
    state.lo[live], state.hi[live] = np.where(done, state.lo[live], lower), np.where(done, state.hi[live], upper)
    return done


def bisect_once(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1") -> DataFrame:
    """(rep_id, gamma, cnt, next_lo, next_hi) after the first halving, in Spark SQL alone."""
    ends = row_extremes(points, reps, dist)
    asked = as_queries(reps).join(ends, F.col("qid") == F.col("rep_id")).withColumn("gamma", (F.col("lo") + F.col("hi")) / 2)
    cnt = brute.range_count(asked, points, "gamma", dist)
    low = F.col("cnt") < s
    return asked.select("qid", "rep_id", "lo", "hi", "gamma").join(cnt, "qid").select(
        "rep_id", "gamma", "cnt", F.when(low, F.col("gamma")).otherwise(F.col("lo")).alias("next_lo"), F.when(low, F.col("hi")).otherwise(F.col("gamma")).alias("next_hi")
    )


def radius_from_quantile(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", method: str = "exact", accuracy: int = 10_000) -> DataFrame:
    """(rep_id, radius): the s-th smallest distance, exactly, by the ``approx`` percentile
    sketch of Spark or by a ``kll`` sketch. Sketches hold about s points, within their rank
    error; accuracy is that of ``approx`` (the error is n / accuracy ranks)."""
    if method == "exact":
        near = brute.brute_knn(as_queries(reps), points, s, dist)
        return near.groupBy("qid").agg(F.max("dist").alias("radius")).select(F.col("qid").alias("rep_id"), "radius")
    n = points.count()
    far = brute.pairwise(as_queries(reps), points, dist)
    share = min(1.0, s / max(n, 1))
    sketch = F.percentile_approx("dist", share, accuracy) if method == "approx" else F.kll_sketch_get_quantile_double(F.kll_sketch_agg_double("dist", 4096), F.lit(share))
    return far.groupBy("qid").agg(sketch.alias("radius")).select(F.col("qid").alias("rep_id"), "radius")


def packed_members(points: DataFrame, reps: DataFrame, radii: DataFrame, dist: Metric, tile_bytes: int | None = None, vectors: bool = True, s: int | None = None) -> DataFrame:
    """PACKED rows of the points within each radius, a few for each representative and
    task, their vectors beside them (or vectors of no component). With ``s``, a task passes
    on what can be among a list's s nearest: where copies of a point, which may be a third of
    all, lie at the radius itself, only those of small ids. Of points with ``copies`` their
    number goes before the vector."""
    reach = as_queries(reps).join(radii.select(F.col("rep_id").alias("qid"), "radius"), "qid")
    carry = ("copies",) if "copies" in points.columns else ()

    def make(shared):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            ids, vecs, far = shared.value
            held = Block(ids, vecs)
            far = np.minimum(far, np.finfo(np.float64).max)
            last = np.full(len(held), np.iinfo(np.int64).max)  # ids at the radius that still count
            found: list[tuple] = []
            size = 0
            for batch in joined_batches(batches, 1):
                own_ids, own_vecs = batch.column(0).to_numpy(), to_matrix(batch.column(1))
                offered = within(own_vecs, held, far, dist)
                own_vecs = np.c_[batch.column(2).to_numpy(), own_vecs] if carry else own_vecs
                for r, c, low in offered:
                    if s is not None and r.size:
                        keep = (low < far[c]) | (own_ids[r] <= last[c])
                        r, c, low = r[keep], c[keep], low[keep]
                    if r.size:
                        found.append((c, own_ids[r], low, own_vecs[r] if vectors else np.zeros((r.size, 0))))
                        size += r.size * (24 + own_vecs.shape[1] * 8)
                    if size >= PACK_BYTES:
                        kept = _cut(found, s, far, last)
                        if len(kept[0]) * 2 > sum(len(f[0]) for f in found):
                            yield pack(held.ids, [kept])
                            found, size = [], 0
                        else:  # mostly copies: go on with what is left
                            found, size = [kept], len(kept[0]) * (24 + own_vecs.shape[1] * 8)
            if found:
                yield pack(held.ids, [_cut(found, s, far, last)])

        return run

    packed = brute._over_tiles(points, "id", reach, "qid", make, PACKED, tile_bytes, ("radius",), carry=carry)
    return brute._nothing(points, PACKED) if packed is None else packed


def _cut(found: list[tuple], s: int | None, far: np.ndarray, last: np.ndarray) -> tuple:
    """Hits (place of the representative, id, distance, vector), at most s of each
    representative; notes the largest id at the radius of those that were cut."""
    rep, ids, low, vecs = (np.concatenate(c) for c in zip(*found, strict=True))
    if s is None:
        return rep, ids, low, vecs
    many = np.flatnonzero(np.bincount(rep, minlength=len(far)) > s)
    if not many.size:
        return rep, ids, low, vecs
    keep = np.ones(len(rep), bool)
    for r in many:
        at = np.flatnonzero(rep == r)
        mask = choose_k(low[at][None], ids[at][None], s)[0]
        keep[at[~mask]] = False
        tied = at[mask & (low[at] == far[r])]
        last[r] = min(last[r], ids[tied].max()) if tied.size else -1 << 63
    return rep[keep], ids[keep], low[keep], vecs[keep]


def pack(rep_ids: np.ndarray, found: list[tuple]) -> pa.RecordBatch:
    """One PACKED row for each representative among the hits (its place, id, distance,
    vector)."""
    rep, ids, far, vecs = (np.concatenate(c) for c in zip(*found, strict=True))
    order = np.argsort(rep, kind="stable")
    rep = rep[order]
    cuts = np.flatnonzero(np.r_[True, rep[1:] != rep[:-1], True])
    columns = [pa.array(rep_ids[rep[cuts[:-1]]]), pa.array(np.diff(cuts)), *(runs_of_bytes(x[order], cuts) for x in (ids, far, vecs))]
    return pa.RecordBatch.from_arrays(columns, ["rep_id", "size", "ids", "dists", "vecs"])


def gather(packed: DataFrame, s: int | None, heavy: np.ndarray | None = None) -> DataFrame:
    """One PACKED row for each representative, members in the order of ids; with ``s``, a
    list that copies of a distance push past it keeps its first s by (distance, id). The rows
    of ``heavy`` representatives, which many tasks may have filled, meet in two steps."""

    def run(rows: pa.Table) -> pa.Table:
        ids, far = joined_bytes(rows["ids"], np.int64), joined_bytes(rows["dists"], np.float64)
        vecs = joined_bytes(rows["vecs"], np.float64).reshape(len(ids), -1)
        order = np.argsort(ids, kind="stable")
        if s is not None and len(ids) > s:
            order = order[choose_k(far[order][None], ids[order][None], s)[0]]
        return pa.table({"rep_id": rows["rep_id"][:1], "size": pa.array([len(order)], pa.int64()), **{n: pa.array([x[order].tobytes()], pa.binary()) for n, x in (("ids", ids), ("dists", far), ("vecs", vecs))}})

    if s is not None and heavy is not None and heavy.size:
        few = F.broadcast(packed.sparkSession.createDataFrame(pa.table({"rep_id": heavy})))
        dealt = packed.join(few, "rep_id", "left_semi").withColumn("part", F.pmod(F.xxhash64("ids"), F.lit(HEAVY_PARTS)))
        packed = packed.join(few, "rep_id", "left_anti").unionByName(dealt.groupBy("rep_id", "part").applyInArrow(run, PACKED))
    return packed.groupBy("rep_id").applyInArrow(run, PACKED)


def same_vector() -> list:
    """128 bits that tell vectors apart."""
    return [F.xxhash64("vec").alias("__h"), F.xxhash64(F.lit("copy"), "vec").alias("__g")]


def first_copies(rows: DataFrame, key: str = "id") -> DataFrame:
    """(key, first, place): of every row the smallest key among the copies of its vector, and
    its place among them, from 1."""
    same = W.partitionBy("__h", "__g").orderBy(key)
    return rows.select(key, *same_vector()).select(key, F.first(key).over(same).alias("first"), F.row_number().over(same).alias("place"))


def distinct_points(points: DataFrame, key: str = "id") -> DataFrame:
    """(key, vec, copies): each vector once, under its smallest key. Only hashes and keys are
    shuffled to find copies; the vectors are those of the smallest keys' rows."""
    hashed = points.select(key, "vec", *same_vector())
    own = store(hashed.groupBy("__h", "__g").agg(F.min(key).alias(key), F.count("*").alias("copies")), "copies")
    own = F.broadcast(own) if own.count() <= COPIES_BROADCAST else own
    rows = brute.dealt(hashed.join(own, [key, "__h", "__g"]), key).dropDuplicates([key, "__h", "__g"])
    return store(rows.select(key, "vec", "copies"), "distinct")


def build_distinct(points: DataFrame, distinct: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", buckets: int = 8, tol: float = 0.01, max_rounds: int = MAX_ROUNDS, fanout: int = 1, rounds: int | None = None, start: str = "extremes", tile_bytes: int | None = None, over: float = 0.0) -> tuple[DataFrame, Radii]:
    """The lists of :func:`build_packed` with a member for each vector instead of each point:
    ids are those of the first copies, and how many copies are in the list goes before the
    vector. Of copies those of small ids are in it, so nothing is lost. Where different
    vectors at one distance meet the end of a list, it is built of points (copies: 1)."""
    radii = find_radii(points, reps, s, dist, tol, rounds, max_rounds, fanout, tile_bytes, start, over, distinct)
    reach = radii.frame(points.sparkSession).select("rep_id", F.col("gamma").alias("radius"))
    dist = metric(dist)

    def run(rows: pa.Table) -> pa.Table:
        ids, far = joined_bytes(rows["ids"], np.int64), joined_bytes(rows["dists"], np.float64)
        vecs = joined_bytes(rows["vecs"], np.float64).reshape(len(ids), -1)
        order = np.lexsort((ids, far))
        ids, far, vecs = ids[order], far[order], vecs[order]
        ends, size = vecs[:, 0].cumsum(), s
        if ends[-1] <= s:
            size = int(ends[-1])
        else:
            end = far[np.searchsorted(ends, s)]
            low, high = np.searchsorted(far, end), np.searchsorted(far, end, "right")
            if high - low == 1:
                vecs[low, 0] = s - (ends[low - 1] if low else 0)
            elif ends[high - 1] > s:
                size, high = -1, 0
            ids, far, vecs = ids[:high], far[:high], vecs[:high]
        return pa.table({"rep_id": rows["rep_id"][:1], "size": pa.array([size], pa.int64()), **{n: pa.array([x.tobytes()], pa.binary()) for n, x in (("ids", ids), ("dists", far), ("vecs", vecs))}})

    def with_ones(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                n = batch.column(1)[i].as_py()
                vecs = np.frombuffer(batch.column(4)[i].as_py(), np.float64).reshape(n, -1)
                yield pa.RecordBatch.from_arrays([*(c.slice(i, 1) for c in batch.columns[:4]), pa.array([np.c_[np.ones(n), vecs].tobytes()], pa.binary())], batch.schema.names)

    packed = packed_members(distinct, reps, reach, dist, tile_bytes)
    lists = store_bucketed(packed.groupBy("rep_id").applyInArrow(run, PACKED), "lists", "rep_id", buckets)
    open_ends = lists.where("size < 0").select("rep_id").toArrow()
    if open_ends.num_rows:
        few = F.broadcast(points.sparkSession.createDataFrame(open_ends))
        own = packed_members(points, reps.join(few, "rep_id"), reach, dist, tile_bytes, True, s)
        own = gather(own, s, radii.rep_id[radii.cnt > 2 * s]).mapInArrow(with_ones, PACKED)
        whole = store_bucketed(lists.where("size >= 0").unionByName(own), "lists", "rep_id", buckets)
        drop_stored(lists)
        lists = whole
    return lists, radii


def unpack_distinct(packed: DataFrame, points: DataFrame) -> DataFrame:
    """(rep_id, slot, point_id, dist) of the lists of :func:`build_distinct`."""
    rows = unpack(packed, vectors=True).select("rep_id", F.col("point_id").alias("first"), "dist", F.element_at("vec", 1).cast("bigint").alias("many"))
    more = rows.where("many > 1").join(first_copies(points).withColumnRenamed("id", "point_id"), "first").where("place <= many")
    whole = rows.where("many = 1").select("rep_id", F.col("first").alias("point_id"), "dist").unionByName(more.select("rep_id", "point_id", "dist"))
    slot = (F.row_number().over(W.partitionBy("rep_id").orderBy("point_id")) - 1).cast("bigint")
    return whole.select("rep_id", slot.alias("slot"), "point_id", "dist")


def pack_lists(lists: DataFrame, points: DataFrame) -> DataFrame:
    """PACKED rows of lists (rep_id, point_id, dist) whose vectors are joined from the points."""
    rows = lists.join(points.select(F.col("id").alias("point_id"), "vec"), "point_id").select("rep_id", "point_id", "dist", "vec")

    def run(table: pa.Table) -> pa.Table:
        vecs = to_matrix(table["vec"])
        return pa.Table.from_batches([pack(table["rep_id"].to_numpy()[:1], [(np.zeros(len(vecs), np.int64), table["point_id"].to_numpy(), table["dist"].to_numpy(), vecs)])])

    return gather(rows.groupBy("rep_id").applyInArrow(run, PACKED), None)


def unpack(packed: DataFrame, vectors: bool = False) -> DataFrame:
    """(rep_id, slot, point_id, dist[, vec]) of one PACKED row per list: slots count the
    members in the order of ids."""
    columns = ["rep_id", "ids", "dists", *(["vecs"] if vectors else [])]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                ids, far = (np.frombuffer(batch.column(c)[i].as_py(), t) for c, t in ((1, np.int64), (2, np.float64)))
                out = [pa.array(np.full(len(ids), batch.column(0)[i].as_py())), pa.array(np.arange(len(ids))), pa.array(ids), pa.array(far)]
                if vectors:
                    out.append(from_matrix(np.frombuffer(batch.column(3)[i].as_py(), np.float64).reshape(len(ids), -1)))
                yield pa.RecordBatch.from_arrays(out, ["rep_id", "slot", "point_id", "dist", *(["vec"] if vectors else [])])

    return packed.select(*columns).mapInArrow(run, "rep_id bigint, slot bigint, point_id bigint, dist double" + (", vec array<double>" if vectors else ""))


def flag_members(points: DataFrame, reps: DataFrame, radii: DataFrame, dist: str | Metric = "l1") -> DataFrame:
    """(rep_id, point_id, is_member) of every pair: the membership matrix in long form."""
    reach = as_queries(reps).join(radii.select(F.col("rep_id").alias("qid"), "radius"), "qid")
    far = brute.pairs(reach, points, False).withColumn("dist", metric(dist).column("__q", "__x"))
    return far.select(F.col("qid").alias("rep_id"), F.col("id").alias("point_id"), (F.col("dist") <= F.col("radius")).alias("is_member"))


def members_within(points: DataFrame, reps: DataFrame, radii: DataFrame, dist: str | Metric = "l1") -> DataFrame:
    """(rep_id, point_id, dist) of the members only: what a build at scale emits."""
    reach = as_queries(reps).join(radii.select(F.col("rep_id").alias("qid"), "radius"), "qid")
    return brute.range_search(reach, points, "radius", dist).withColumnRenamed("qid", "rep_id")


def compact(flags: DataFrame) -> DataFrame:
    """(rep_id, slot, point_id): flagged pairs as dense lists, slots from running sums of
    the flag in the order of ids."""
    running = F.sum(F.col("is_member").cast("bigint")).over(W.partitionBy("rep_id").orderBy("point_id").rowsBetween(W.unboundedPreceding, 0))
    return flags.withColumn("slot", running - 1).where("is_member").select("rep_id", "slot", "point_id")


def build_packed(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", tol: float = 0.01, max_rounds: int = MAX_ROUNDS, overflow: str = "truncate", fanout: int = 1, scope: str = "all", rounds: int | None = None, start: str = "extremes", tile_bytes: int | None = None, vectors: bool = True, over: float = 0.0) -> tuple[DataFrame, Radii]:
    """(PACKED lists, radii) by range counts. ``overflow``: copies of a point can push a
    list past s; ``truncate`` cuts to s by (dist, id), ``keep`` keeps all within the radius."""
    points = _scope(points, reps, scope)
    radii = find_radii(points, reps, s, dist, tol, rounds, max_rounds, fanout, tile_bytes, start, over)
    reach = radii.frame(points.sparkSession).select("rep_id", F.col("gamma").alias("radius"))
    cut = s if overflow == "truncate" else None
    return gather(packed_members(points, reps, reach, metric(dist), tile_bytes, vectors, cut), cut, radii.rep_id[radii.cnt > 2 * s]), radii


def build_by_range_count(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", **options) -> tuple[DataFrame, Radii]:
    """(lists, radii), options as for :func:`build_packed`. Lists are rep_id, slot,
    point_id, dist with slots in the order of ids."""
    packed, radii = build_packed(points, reps, s, dist, **options)
    return unpack(packed), radii


def prefix_sum(df: DataFrame, order: str, value: str, key: str | None = None, inclusive: bool = True, blocks: int = 64) -> DataFrame:
    """``df`` with ``running``: the sum of ``value`` over earlier rows by ``order`` (within
    ``key``), in two phases. Rows are cut into ranges of ``order`` by sampled quantiles,
    each range is summed, the few totals are scanned, and every row adds its range's
    offset to a sum inside the range; no task ever sees more than a range."""
    keys = [key] if key else []
    cuts = df.stat.approxQuantile(order, [i / blocks for i in range(1, blocks)], 0.001) if blocks > 1 else []
    cut = F.array(*(F.lit(float(c)) for c in sorted(set(cuts)))) if cuts else F.array().cast("array<double>")
    marked = df.withColumn("__block", F.size(F.filter(cut, lambda c: c < F.col(order))))
    totals = marked.groupBy(*keys, "__block").agg(F.sum(value).alias("__total"))
    before = F.sum("__total").over(W.partitionBy(*keys).orderBy("__block").rowsBetween(W.unboundedPreceding, 0)) - F.col("__total")
    offsets = totals.select(*keys, "__block", before.alias("__before"))
    inside = W.partitionBy(*keys, "__block").orderBy(order).rowsBetween(W.unboundedPreceding, 0)
    local = F.sum(value).over(inside) - (F.lit(0) if inclusive else F.col(value))
    joined = marked.withColumn("__local", local).join(F.broadcast(offsets) if not key else offsets, [*keys, "__block"])
    return joined.withColumn("running", (F.col("__before") + F.col("__local")).cast("bigint")).drop("__block", "__local", "__before")
