"""Block work inside Arrow tasks: everything that meets every pair of two blocks.

Both stages of the index search, its build and the brute-force baseline go through
:func:`tiles`, so that comparing them compares methods, not code. A distance that is not
a number counts as infinite: such a pair is no candidate.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace
from decimal import ROUND_HALF_UP, Context, Decimal

import numpy as np
import pyarrow as pa

from repnn.functions.metrics import Metric

#: shape of a tile, rows of the streamed side times points of the held side: its two
#: buffers of doubles stay in a core's cache
TILE_ROWS, TILE_POINTS = 64, 512
_DIGITS = Context(prec=400)


def to_matrix(column: pa.Array) -> np.ndarray:
    """A list column of equal lengths as rows of doubles."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        column = column if isinstance(column, pa.Array) else pa.concat_arrays(column.chunks)
    if not len(column):
        return np.zeros((0, 0))
    sizes = np.diff(column.offsets.to_numpy())
    if column.null_count or (sizes != sizes[0]).any():
        raise ValueError("vectors are null or of different lengths; validate_points finds them")
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float64, copy=False)
    return flat.reshape(len(column), -1)


def from_matrix(rows: np.ndarray) -> pa.Array:
    at = np.arange(0, rows.size + 1, rows.shape[1] if rows.size else 1, dtype=np.int32)[: len(rows) + 1]
    return pa.ListArray.from_arrays(pa.array(at), pa.array(rows.ravel()))


def runs_of_bytes(rows: np.ndarray, cuts: np.ndarray) -> pa.Array:
    """Rows cut at ``cuts`` (row numbers, from 0 to the end), each run as one binary value."""
    data = np.ascontiguousarray(rows)
    width = data.itemsize * (data.shape[1] if data.ndim == 2 else 1)
    return pa.Array.from_buffers(pa.large_binary(), len(cuts) - 1, [None, pa.py_buffer((cuts * width).astype(np.int64)), pa.py_buffer(data)]).cast(pa.binary())


def joined_bytes(column: pa.Array | pa.ChunkedArray, kind: type, width: int | None = None) -> np.ndarray:
    """Binary values end to end, as numbers; as rows of ``width`` if that is given."""
    flat = np.frombuffer(b"".join(column.to_pylist()), kind)
    return flat if width is None else flat.reshape(-1, width)


class Block:
    """Points held in a task, sorted by id so that the first of equal distances wins."""

    def __init__(self, ids: np.ndarray, vecs: np.ndarray):
        order = np.argsort(ids, kind="stable")
        self.ids, self.vecs = ids[order], vecs[order]

    def __len__(self) -> int:
        return len(self.ids)


def tiles(stream: np.ndarray, held: Block, dist: Metric, rows: int = TILE_ROWS, points: int = TILE_POINTS) -> Iterator[tuple[slice, slice, np.ndarray]]:
    """Distances of a streamed block against a held one, tile by tile."""
    for j in range(0, len(held), points):
        part = slice(j, min(j + points, len(held)))
        for i in range(0, len(stream), rows):
            own = slice(i, min(i + rows, len(stream)))
            d = dist.kernel(stream[own], held.vecs[part])
            if np.isnan(d.sum()):
                d[np.isnan(d)] = np.inf
            yield own, part, d


#: how near to a half a distance is rounded as a decimal, and the share of a tile's distances
#: beyond which all are computed by the kernel
NEAR_HALF, UNSURE_SHARE = 1e-4, 0.25


def rounded(d: np.ndarray, places: int) -> np.ndarray:
    """Rounded half up, as Spark's and SQL's round: distances beside a half are rounded as the
    decimals they print as."""
    if places < 0 or not d.size:
        return d
    scale = 10.0**places
    scaled = d * scale
    whole = np.rint(scaled)
    out = whole / scale
    near = np.flatnonzero((np.abs(np.abs(scaled - whole) - 0.5) < NEAR_HALF).ravel())
    for i in near:
        out.flat[i] = float(Decimal(repr(float(d.flat[i]))).quantize(Decimal(1).scaleb(-places), ROUND_HALF_UP, _DIGITS)) if np.isfinite(d.flat[i]) else d.flat[i]
    large = np.abs(scaled) > 2**51
    return np.where(large, d, out) if large.any() else out


def rounded_tiles(stream: np.ndarray, held: Block, dist: Metric, places: int) -> Iterator[tuple[slice, slice, np.ndarray]]:
    """The distances of ``tiles``, rounded. Where the metric has a quick form, only what its
    error might round otherwise is computed as the kernel does."""
    if dist.quick is None or places < 0 or stream.shape[1] != held.vecs.shape[1]:
        for own, part, d in tiles(stream, held, dist):
            yield own, part, rounded(d, places)
        return
    for j in range(0, len(held), TILE_POINTS):
        part = slice(j, min(j + TILE_POINTS, len(held)))
        for i in range(0, len(stream), TILE_ROWS):
            own = slice(i, min(i + TILE_ROWS, len(stream)))
            yield own, part, _quick_rounded(stream[own], held.vecs[part], dist, places)


def _quick_rounded(a: np.ndarray, b: np.ndarray, dist: Metric, places: int) -> np.ndarray:
    scale = 10.0**places
    with np.errstate(all="ignore"):
        if got := dist.quick(a, b):
            out, slack = got
            out *= scale
            whole = np.rint(out)
            out -= whole
            np.abs(out, out=out)
            out += slack * scale
            unsure = np.flatnonzero(~(out < 0.5 - NEAR_HALF))  # also what is not a number
            if unsure.size <= UNSURE_SHARE * out.size:
                whole = np.abs(whole, out=whole)  # no negative zero
                whole /= scale
                r, c = np.divmod(unsure, len(b))
                far = dist.rows(a[r], b[c])
                whole.ravel()[unsure] = rounded(np.where(np.isnan(far), np.inf, far), places)
                return whole
    d = dist.kernel(a, b)
    d[np.isnan(d)] = np.inf
    return rounded(d, places)


def mask_own(d: np.ndarray, stream_ids: np.ndarray, held_ids: np.ndarray) -> None:
    d[stream_ids[:, None] == held_ids] = np.inf


def nearest_block(ids: np.ndarray, vecs: np.ndarray, held: Block, dist: Metric, exclude_self: bool = False, bound: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """For each streamed row: the nearest held id and its distance (inf if there is none). With
    ``bound``, what lies farther than a row's bound may be passed over."""
    best = np.full(len(ids), np.inf)
    who = np.full(len(ids), -1, np.int64)
    if low_dimensional(vecs, held.vecs, dist):
        _nearest_leaves(ids, vecs, held, exclude_self, who, best)
        return who, best
    if dist.narrow and (grid := _grid(vecs, held.vecs)):
        _nearest_narrow(ids, vecs, held, dist, exclude_self, bound, grid, who, best)
        return who, best
    for own, part, d in tiles(vecs, held, dist):
        if exclude_self:
            mask_own(d, ids[own], held.ids[part])
        at = d.argmin(axis=1)
        low = d[np.arange(len(d)), at]
        better = low < best[own]
        best[own] = np.where(better, low, best[own])
        who[own] = np.where(better, held.ids[part][at], who[own])
    return who, best


#: the largest sum of steps, points of a narrow tile, the fewest pairs and coordinates for
#: which it pays, and the share of a row's points beyond which all distances are computed
STEPS_SUM, NARROW_POINTS, NARROW_PAIRS, NARROW_DIMS, NARROW_SHARE = 32_000, 4096, 1 << 16, 8, 0.1
#: held points of a narrow tile of a range search
NARROW_REACH = 4096


def _grid(a: np.ndarray, b: np.ndarray) -> tuple[float, float] | None:
    """(origin, step) of a grid on which sums of absolute differences fit 16 bits."""
    if not len(a) or not len(b) or len(a) * len(b) < NARROW_PAIRS or a.shape[1] != b.shape[1] or not NARROW_DIMS <= a.shape[1] <= STEPS_SUM // 64:
        return None
    origin = min(a.min(), b.min())
    size = max(a.max(), b.max()) - origin
    step = size / (STEPS_SUM // a.shape[1] - 1)
    return (origin, step) if np.isfinite(size) and step > 1e-300 and size > 1e-9 * abs(origin) else None


def _nearest_narrow(ids: np.ndarray, vecs: np.ndarray, held: Block, dist: Metric, exclude_self: bool, bound: np.ndarray | None, grid: tuple[float, float], who: np.ndarray, best: np.ndarray) -> None:
    """The nearest by sums of whole steps first. A coordinate's difference is off by a step at
    most, so only points within two steps a coordinate of the least sum can be nearest; the
    distances of these are computed as the kernel does."""
    origin, step = grid
    slack = vecs.shape[1] + 2
    theirs = np.ascontiguousarray(np.rint((held.vecs - origin) / step).astype(np.int16).T)
    mine = np.rint((vecs - origin) / step).astype(np.int16)
    for i in range(0, len(vecs), TILE_ROWS):
        own = slice(i, min(i + TILE_ROWS, len(vecs)))
        sums = np.zeros((own.stop - i, len(held)), np.int16)
        buffer = np.empty((own.stop - i, NARROW_POINTS), np.int16)
        for j in range(0, len(held), NARROW_POINTS):
            part = slice(j, min(j + NARROW_POINTS, len(held)))
            out, gap = sums[:, part], buffer[:, : part.stop - j]
            for x, y in zip(np.ascontiguousarray(mine[own].T), theirs[:, part], strict=True):
                np.subtract(x[:, None], y, out=gap)
                np.abs(gap, out=gap)
                out += gap
        if exclude_self:
            sums[ids[own][:, None] == held.ids] = np.iinfo(np.int16).max
        most = sums.min(axis=1).astype(np.int64) + 2 * slack
        if bound is not None:
            most = np.minimum(most, np.minimum(bound[own] / step, STEPS_SUM) + slack)
        near = np.minimum(most, np.iinfo(np.int16).max - 1).astype(np.int16)
        r, c = np.divmod(np.flatnonzero(sums <= near[:, None]), len(held))
        if not r.size:
            continue
        if r.size > NARROW_SHARE * sums.size:
            who[own], best[own] = nearest_block(ids[own], vecs[own], held, replace(dist, narrow=False), exclude_self)
            continue
        far = pair_distances(vecs[own][r], held.vecs[c])
        order = np.lexsort((c, far, r))
        first = order[np.r_[True, r[order][1:] != r[order][:-1]]]
        who[i + r[first]], best[i + r[first]] = held.ids[c[first]], far[first]


def pair_distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of corresponding rows, coordinate after coordinate as the l1 kernel adds."""
    out = np.zeros(len(a))
    for x, y in zip(np.ascontiguousarray(a.T), np.ascontiguousarray(b.T), strict=True):
        out += np.abs(x - y)
    return out


#: points of a leaf, leaves that are met at once, rows that meet all leaves at once, and
#: coordinates of streamed rows that are cut into leaves together
LEAF, LEAVES, LEAF_ROWS, LEAF_DOUBLES = 64, 2048, 256, 1 << 20


def low_dimensional(a: np.ndarray, b: np.ndarray, dist: Metric) -> bool:
    """Whether boxes of points that lie together tell what can be near."""
    return dist.narrow and len(a) > 0 and len(b) > LEAF and a.shape[1] == b.shape[1] < NARROW_DIMS and bool(np.isfinite(a).all() and np.isfinite(b).all())


class Leaves:
    """Points halved along their widest coordinate into leaves of LEAF; the last may be filled
    up with points at infinity. Bounds and distances add coordinates in the kernel's order,
    and rounding keeps order, so a bound never exceeds a distance."""

    def __init__(self, vecs: np.ndarray):
        out, todo = [], [np.arange(len(vecs))]
        while todo:
            at = todo.pop()
            if at.size <= LEAF:
                out.append(at)
                continue
            wide = int(np.argmax(np.ptp(vecs[at], axis=0)))
            half = -(-at.size // LEAF) // 2 * LEAF
            order = at[np.argpartition(vecs[at, wide], half)]
            todo += [order[half:], order[:half]]
        short = max(range(len(out)), key=lambda i: LEAF - out[i].size)
        out.append(out.pop(short))
        rows = np.concatenate(out)
        some = np.r_[vecs[rows], np.full((-len(rows) % LEAF, vecs.shape[1]), np.inf)]
        self.at = np.r_[rows, np.zeros(-len(rows) % LEAF, np.int64)].reshape(-1, LEAF)
        self.columns = [np.ascontiguousarray(c).reshape(-1, LEAF) for c in some.T]
        self.low = np.array([c.min(axis=1) for c in self.columns])
        self.high = np.array([np.where(np.isfinite(c), c, -np.inf).max(axis=1) for c in self.columns])

    def least(self, vecs: np.ndarray) -> np.ndarray:
        """Bounds of the distances of rows to the points of each leaf."""
        out = np.zeros((len(vecs), len(self.at)))
        for v, low, high in zip(vecs.T, self.low, self.high, strict=True):
            gap = np.maximum(low - v[:, None], v[:, None] - high)
            out += np.maximum(gap, 0, out=gap)
        return out

    def far(self, leaf: np.ndarray, vecs: np.ndarray) -> np.ndarray:
        """Distances of each row to the points of its leaf."""
        out = np.zeros((len(leaf), LEAF))
        for v, column in zip(vecs.T, self.columns, strict=True):
            gap = column[leaf]
            gap -= v[:, None]
            out += np.abs(gap, out=gap)
        return out


def _nearest_leaves(ids: np.ndarray, vecs: np.ndarray, held: Block, exclude_self: bool, who: np.ndarray, best: np.ndarray) -> None:
    """The nearest by leaves of the held points: of each row's own first, then of all whose
    bound its best so far allows."""
    leaves = Leaves(held.vecs)
    place = np.full(len(ids), len(held))  # of the best among the held, which are sorted by id

    def meet(rows: np.ndarray, leaf: np.ndarray) -> None:  # rows ascending
        d = leaves.far(leaf, vecs[rows])
        if exclude_self:
            d[ids[rows][:, None] == held.ids[leaves.at[leaf]]] = np.inf
        low = d.min(axis=1)
        at = np.where((d == low[:, None]) & np.isfinite(d), leaves.at[leaf], len(held)).min(axis=1)
        order = np.lexsort((at, low, rows))
        first = order[np.r_[True, rows[order][1:] != rows[order][:-1]]]
        own = rows[first]
        better = (low[first] < best[own]) | (low[first] == best[own]) & (at[first] < place[own])
        best[own[better]], place[own[better]] = low[first][better], at[first][better]

    for i in range(0, len(ids), LEAF_ROWS):
        rows = np.arange(i, min(i + LEAF_ROWS, len(ids)))
        least = leaves.least(vecs[rows])
        nearest = least.argmin(axis=1)
        meet(rows, nearest)
        least[np.arange(len(rows)), nearest] = np.inf
        r, leaf = np.divmod(np.flatnonzero((least <= best[rows][:, None]) & (least < np.inf)), least.shape[1])
        for j in range(0, len(r), LEAVES):
            meet(rows[r[j : j + LEAVES]], leaf[j : j + LEAVES])
    some = np.isfinite(best)
    who[some] = held.ids[place[some]]


def within(vecs: np.ndarray, held: Block, reach: np.ndarray, dist: Metric) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(streamed row, held row, distance) of the pairs within the held row's reach."""
    reach = np.minimum(reach, np.finfo(np.float64).max)
    if low_dimensional(held.vecs, vecs, dist):
        leaves = Leaves(vecs)
        for i in range(0, len(held), LEAF_ROWS):
            rows = slice(i, i + LEAF_ROWS)
            g, leaf = np.divmod(np.flatnonzero(leaves.least(held.vecs[rows]) <= reach[rows][:, None]), len(leaves.at))
            g += i
            for j in range(0, len(g), LEAVES):
                own, cut = g[j : j + LEAVES], leaf[j : j + LEAVES]
                d = leaves.far(cut, held.vecs[own])
                hit = np.flatnonzero(d <= reach[own][:, None])
                p, o = np.divmod(hit, LEAF)
                yield leaves.at[cut[p], o], own[p], d.ravel()[hit]
        return
    if dist.narrow and (grid := _grid(vecs, held.vecs)):
        yield from _within_narrow(vecs, held, reach, dist, grid)
        return
    for own, part, d in tiles(vecs, held, dist):
        hit = np.flatnonzero(d <= reach[part])
        r, c = np.divmod(hit, d.shape[1])
        yield r + own.start, c + part.start, d.ravel()[hit]


def _within_narrow(vecs: np.ndarray, held: Block, reach: np.ndarray, dist: Metric, grid: tuple[float, float]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """The same by sums of whole steps first, which are off by a step a coordinate at most;
    the distances of what may be within reach are computed as the kernel does."""
    origin, step = grid
    theirs = np.ascontiguousarray(np.rint((held.vecs - origin) / step).astype(np.int16).T)
    mine = np.rint((vecs - origin) / step).astype(np.int16)
    with np.errstate(over="ignore"):
        most = np.clip(np.floor(reach / step) + vecs.shape[1] + 2, -1, np.iinfo(np.int16).max).astype(np.int16)
    for i in range(0, len(vecs), TILE_ROWS):
        own = slice(i, min(i + TILE_ROWS, len(vecs)))
        columns = np.ascontiguousarray(mine[own].T)
        for j in range(0, len(held), NARROW_REACH):
            part = slice(j, min(j + NARROW_REACH, len(held)))
            sums = np.zeros((own.stop - i, part.stop - j), np.int16)
            gap = np.empty_like(sums)
            for x, y in zip(columns, theirs[:, part], strict=True):
                np.subtract(x[:, None], y, out=gap)
                np.abs(gap, out=gap)
                sums += gap
            near = np.flatnonzero(sums <= most[part])
            if near.size > NARROW_SHARE * sums.size:
                far = dist.kernel(vecs[own], held.vecs[part]).ravel()
                near = np.flatnonzero(far <= np.tile(reach[part], own.stop - i))
                r, c = np.divmod(near, sums.shape[1])
                yield r + i, c + j, far[near]
            elif near.size:
                r, c = np.divmod(near, sums.shape[1])
                far = pair_distances(vecs[r + i], held.vecs[c + j])
                hit = far <= reach[c + j]
                yield r[hit] + i, c[hit] + j, far[hit]


def joined_batches(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[pa.RecordBatch]:
    """Batches put together while their vectors, of few components, are cut into leaves well."""
    held, size = [], 0
    for batch in batches:
        width = len(batch.column(column)[0]) if batch.num_rows else 0
        held, size = [*held, batch], size + batch.num_rows * width
        if width >= NARROW_DIMS or size >= LEAF_DOUBLES // 2:
            yield pa.concat_batches(held)
            held, size = [], 0
    if held:
        yield pa.concat_batches(held)


def choose_k(d: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Mask of the k smallest finite entries of each row, ties by ids (rows x columns). A
    partial selection, not a sort: only rows with a tie at the k-th value look at ids."""
    if d.shape[1] <= k:
        return np.isfinite(d)
    kth = np.partition(d, k - 1, axis=1)[:, k - 1 : k]
    mask = d < kth
    equal = (d == kth) & np.isfinite(d)
    need = k - mask.sum(axis=1)
    tied = equal.sum(axis=1) > need
    mask |= equal & ~tied[:, None]
    for r in np.flatnonzero(tied):
        at = np.flatnonzero(equal[r])
        mask[r, at[np.argsort(ids[r, at], kind="stable")[: need[r]]]] = True
    return mask


class BestK:
    """A running choice of each row's k best: never more than k distances and ids are held."""

    def __init__(self, rows: int, k: int):
        self.k = k
        self.far, self.ids = np.full((rows, k), np.inf), np.full((rows, k), -1, np.int64)
        self.worst = np.full(rows, np.inf)

    def offer(self, own: slice, ids: np.ndarray, d: np.ndarray) -> None:
        """Distances of the rows ``own`` to points of these ids."""
        live = np.flatnonzero((d <= self.worst[own][:, None]).any(axis=1))
        if not live.size:
            return
        rows = np.arange(len(self.far))[own][live]
        far = np.hstack([self.far[rows], d[live]])
        who = np.hstack([self.ids[rows], np.broadcast_to(ids, (live.size, len(ids)))])
        mask = choose_k(far, who, self.k)
        many = mask.sum(axis=1)
        r, c = np.nonzero(mask)
        place = np.arange(r.size) - np.repeat(np.cumsum(many) - many, many)
        self.far[rows], self.ids[rows] = np.inf, -1
        self.far[rows[r], place], self.ids[rows[r], place] = far[r, c], who[r, c]
        self.worst[rows] = self.far[rows].max(axis=1)

    def rows(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(row, id, distance) of all that is held."""
        r, c = np.nonzero(np.isfinite(self.far))
        return r, self.ids[r, c], self.far[r, c]


def top_block(ids: np.ndarray, vecs: np.ndarray, held: Block, dist: Metric, k: int, exclude_self: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, held id, distance) of the k nearest held points of each streamed row, ties by id."""
    if k == 1:
        who, low = nearest_block(ids, vecs, held, dist, exclude_self)
        row = np.flatnonzero(np.isfinite(low))
        return row, who[row], low[row]
    best = BestK(len(ids), k)
    for i in range(0, len(ids) if len(held) else 0, TILE_ROWS):
        own = slice(i, min(i + TILE_ROWS, len(ids)))
        d = np.hstack([t for _, _, t in tiles(vecs[own], held, dist)])
        if exclude_self:
            mask_own(d, ids[own], held.ids)
        best.offer(own, held.ids, d)
    return best.rows()
