"""Distance functions, each as a Column builder and as a block kernel.

Both forms add one coordinate after the other in double precision, so a distance has the
same bits whether Catalyst, NumPy or a SQL engine computes it.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

Kernel = Callable[[np.ndarray, np.ndarray], np.ndarray]


@dataclass(frozen=True)
class Metric:
    """``expr(a, b)`` over array columns; ``kernel(A, B)`` over rows of two matrices."""

    name: str
    expr: Callable[[Column, Column], Column] | None
    kernel: Kernel
    is_metric: bool = True
    #: a sum of absolute differences, of which narrow integers show what may be near
    narrow: bool = False
    #: distances of two blocks in fewer passes, with a bound of how far they are from the
    #: kernel's and from a metric's (None where it can't be told), and the kernel's distances of
    #: corresponding rows
    quick: Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray | float] | None] | None = None
    rows: Kernel | None = None

    def column(self, a: Column | str, b: Column | str) -> Column:
        a, b = (F.col(x) if isinstance(x, str) else x for x in (a, b))
        if self.expr is not None:
            return self.expr(a, b)
        kernel = self.kernel

        @F.arrow_udf("double")
        def each(x: pa.Array, y: pa.Array) -> pa.Array:  # a metric given only as a kernel
            from repnn.functions.kernels import to_matrix

            return pa.array(row_distances(kernel, to_matrix(x), to_matrix(y)))

        return each(a, b)


#: pairs of a batch whose square of distances is computed for its diagonal
DIAGONAL = 16


def row_distances(kernel: Kernel, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Distances of corresponding rows by a block kernel. Joins repeat one side over many
    rows: such a run is one call. Other rows go in small squares, of which the diagonal
    counts."""
    out = np.empty(len(a))
    starts = [np.flatnonzero(np.r_[True, (m[1:] != m[:-1]).any(axis=1)]) if len(m) else np.zeros(0, int) for m in (a, b)]
    side = int(len(starts[1]) < len(starts[0]))
    if len(starts[side]) * 4 <= len(a):
        for i, j in zip(starts[side], np.r_[starts[side][1:], len(a)], strict=True):
            out[i:j] = kernel(a[i : i + 1], b[i:j])[0] if side == 0 else kernel(a[i:j], b[i : i + 1])[:, 0]
        return out
    for i in range(0, len(a), DIAGONAL):
        out[i : i + DIAGONAL] = np.diagonal(kernel(a[i : i + DIAGONAL], b[i : i + DIAGONAL]))
    return out


def _fold(step: Callable[[Column], Column], finish: Callable[[Column], Column] = lambda s: s):
    def expr(a: Column, b: Column) -> Column:
        parts = F.zip_with(a, b, lambda x, y: step(x - y))
        return finish(F.aggregate(parts, F.lit(0.0), lambda s, x: s + x))

    return expr


def _blockwise(step: Callable[[np.ndarray], None], finish: Callable[[np.ndarray], np.ndarray] = lambda s: s) -> Kernel:
    """Differences of one coordinate at a time into a reused buffer, summed in place."""

    def kernel(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = np.zeros((len(a), len(b)), a.dtype)
        buffer = np.empty_like(out)
        left, right = np.ascontiguousarray(a.T), np.ascontiguousarray(b.T)
        for x, y in zip(left, right, strict=True):
            np.subtract(x[:, None], y, out=buffer)
            step(buffer)
            out += buffer
        return finish(out)

    return kernel


def _rowwise(step: Callable[[np.ndarray], None], finish: Callable[[np.ndarray], np.ndarray] = lambda s: s) -> Kernel:
    """Of corresponding rows, what ``_blockwise`` gives of blocks."""

    def rows(a: np.ndarray, b: np.ndarray) -> np.ndarray:
        out = np.zeros(len(a), a.dtype)
        for x, y in zip(np.ascontiguousarray(a.T), np.ascontiguousarray(b.T), strict=True):
            gap = x - y
            step(gap)
            out += gap
        return finish(out)

    return rows


def _abs(v: np.ndarray) -> None:
    np.abs(v, out=v)


def _square(v: np.ndarray) -> None:
    np.multiply(v, v, out=v)


def _power(p: float):
    def step(v: np.ndarray) -> None:
        np.abs(v, out=v)
        if p == int(p) <= 4:
            base = v.copy()
            for _ in range(int(p) - 1):
                v *= base
        else:
            np.power(v, p, out=v)

    return step


def _largest(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    out = np.zeros((len(a), len(b)), a.dtype)
    buffer = np.empty_like(out)
    for x, y in zip(np.ascontiguousarray(a.T), np.ascontiguousarray(b.T), strict=True):
        np.subtract(x[:, None], y, out=buffer)
        np.maximum(out, np.abs(buffer, out=buffer), out=out)
    return out


def _gemm(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """l2 by one matrix product; rounding may fall below zero and is clamped."""
    squares = (a * a).sum(1)[:, None] + (b * b).sum(1) - 2 * (a @ b.T)
    return np.sqrt(np.maximum(squares, 0))


#: half the distance from 1 to the next double
ULP = np.finfo(np.float64).eps / 2


def _quick_l1(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, float] | None:
    """l1 as twice the sum of the larger coordinates less all coordinates."""
    size = np.abs(a).sum(axis=1).max() + np.abs(b).sum(axis=1).max()
    if not np.isfinite(size):
        return None
    out, larger, ones = np.empty((len(a), len(b))), np.empty_like(b), np.ones(b.shape[1])
    for x, sums in zip(a, out, strict=True):
        np.maximum(b, x, out=larger)
        np.dot(larger, ones, out=sums)
    out *= 2
    out -= a.sum(axis=1)[:, None] + b.sum(axis=1)
    return out, (5 * a.shape[1] + 16) * ULP * size


def _quick_l2(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
    """l2 by a matrix product. Its squares are off by ``error`` at most, so it is told only of
    distances whose squares are larger."""
    own, theirs = (a * a).sum(axis=1), (b * b).sum(axis=1)
    error = 4 * (a.shape[1] + 8) * ULP * (own.max() + theirs.max())
    if not np.isfinite(error):
        return None
    out = a @ b.T
    out *= -2
    out += own[:, None]
    out += theirs
    out[out < 4 * error] = np.nan
    np.sqrt(out, out=out)
    return out, error / out + 4 * ULP * out


def _quick_angles(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray] | None:
    """Angles by a matrix product; told only where the cosine isn't beside 1 or -1."""
    own, theirs = (a * a).sum(axis=1), (b * b).sum(axis=1)
    least, most = min(own.min(), theirs.min()), max(own.max(), theirs.max())
    if not (least > 1e-140 and most < 1e140):
        return None
    cosine = a @ b.T
    cosine /= np.sqrt(own)[:, None]
    cosine /= np.sqrt(theirs)
    error = 5 * (a.shape[1] + 8) * ULP
    room = np.abs(cosine)
    room += error
    np.multiply(room, room, out=room)
    np.subtract(1, room, out=room)
    room[room <= 0] = np.nan
    return np.arccos(cosine, out=cosine), error / np.sqrt(room, out=room) + 16 * ULP


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def _angle(a: Column, b: Column) -> Column:
    cosine = _dot(a, b) / F.sqrt(_dot(a, a) * _dot(b, b))
    return F.acos(F.greatest(F.least(cosine, F.lit(1.0)), F.lit(-1.0)))


def _angles(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    squares = [np.zeros(len(m), m.dtype) for m in (a, b)]
    dot = np.zeros((len(a), len(b)), a.dtype)
    buffer = np.empty_like(dot)
    for x, y in zip(np.ascontiguousarray(a.T), np.ascontiguousarray(b.T), strict=True):
        squares[0] += x * x
        squares[1] += y * y
        np.multiply(x[:, None], y, out=buffer)
        dot += buffer
    return np.arccos(np.clip(dot / np.sqrt(squares[0][:, None] * squares[1]), -1, 1))


def _angle_rows(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    sums = np.zeros((3, len(a)), a.dtype)
    for x, y in zip(np.ascontiguousarray(a.T), np.ascontiguousarray(b.T), strict=True):
        sums += x * y, x * x, y * y
    return np.arccos(np.clip(sums[0] / np.sqrt(sums[1] * sums[2]), -1, 1))


_registry: dict[str, Metric] = {
    "l1": Metric("l1", _fold(F.abs), _blockwise(_abs), narrow=True, quick=_quick_l1, rows=_rowwise(_abs)),
    "l2": Metric("l2", _fold(lambda d: d * d, F.sqrt), _blockwise(_square, np.sqrt), quick=_quick_l2, rows=_rowwise(_square, np.sqrt)),
    "linf": Metric("linf", lambda a, b: F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y))), _largest),
    "angular": Metric("angular", _angle, _angles, quick=_quick_angles, rows=_angle_rows),
}


def register_metric(name: str, expr=None, kernel: Kernel | None = None, is_metric: bool = True) -> Metric:
    """Add a distance of your own. Without ``expr`` the Column form runs the kernel in a
    pandas UDF; pruning by the triangle inequality is refused unless ``is_metric``."""
    if kernel is None:
        raise ValueError("a block kernel is needed")
    _registry[name] = Metric(name, expr, kernel, is_metric)
    return _registry[name]


def _in_precision(kernel: Kernel, kind) -> Kernel:
    return lambda a, b: kernel(a.astype(kind), b.astype(kind)).astype(np.float64)


def metric(name: str | Metric = "l1", p: float | None = None, kernel: str | None = None, precision: str = "float64") -> Metric:
    """Look a metric up. ``lp`` takes p >= 1; ``kernel="gemm"`` computes l2 by a matrix
    product; ``precision="float32"`` runs block kernels in single precision."""
    if isinstance(name, Metric):
        return name
    if name == "lp":
        if p is None or p < 1:
            raise ValueError("lp is a metric for p >= 1 only")
        found = Metric(f"l{p:g}", _fold(lambda d: F.pow(F.abs(d), F.lit(float(p))), lambda s: F.pow(s, F.lit(1.0 / p))), _blockwise(_power(p), lambda s: s ** (1.0 / p)))
    elif name in _registry:
        found = _registry[name]
    else:
        raise ValueError(f"unknown metric {name!r}; register_metric adds one")
    if kernel == "gemm":
        if found.name != "l2":
            raise ValueError("the matrix-product kernel is for l2")
        found = replace(found, kernel=_gemm, quick=None, rows=None)
    if precision == "float32":
        found = replace(found, kernel=_in_precision(found.kernel, np.float32), narrow=False, quick=None, rows=None)
    return found


#: rows and columns of a tile of triples, and the steps that distances are cut into there
TRIPLE_ROWS, TRIPLE_COLUMNS, STEPS = 64, 1024, 16_000


def broken_triangles(kernel: Kernel, a: np.ndarray, c: np.ndarray, ba: np.ndarray, bc: np.ndarray, slack: float) -> int:
    """How many triples have ac > ba + bc + slack. Distances cut to whole steps (ac up, ba and
    bc down) first show where that can be, in narrow integers; only there it is computed."""
    count = 0
    top = max(ba.max(initial=0), bc.max(initial=0))
    whole = np.isfinite(top) and min(ba.min(initial=0), bc.min(initial=0)) >= 0 and not np.isnan(ba.sum() + bc.sum())
    for i in range(0, len(a), TRIPLE_ROWS):
        ac = kernel(a[i : i + TRIPLE_ROWS], c)
        own = ba[:, i : i + TRIPLE_ROWS]
        size = max(top, ac.max(initial=0))
        if not whole or not np.isfinite(size) or np.isnan(ac.sum()):
            count += sum(int(np.count_nonzero(ac > own[r, :, None] + bc[r] + slack)) for r in range(len(ba)))
            continue
        step = size / STEPS or 1.0
        own_low, bc_low = np.floor(own / step).astype(np.int16), np.floor(bc / step).astype(np.int16)
        for j in range(0, len(c), TRIPLE_COLUMNS):
            cut = slice(j, j + TRIPLE_COLUMNS)
            high = (np.ceil(ac[:, cut] / step) + 1).astype(np.int16)
            buffer, flags = np.empty_like(high), np.empty(high.shape, bool)
            least = own_low.min(axis=1, initial=STEPS).astype(int) + bc_low[:, cut].min(axis=1, initial=STEPS)
            for r in np.flatnonzero(least < high.max(initial=0)):
                np.add(own_low[r, :, None], bc_low[r, cut], out=buffer)
                np.greater(high, buffer, out=flags)
                x, y = np.divmod(np.flatnonzero(flags), flags.shape[1])
                if x.size:
                    count += int(np.count_nonzero(ac[x, y + j] > own[r, x] + bc[r, y + j] + slack))
    return count


#: rows of a tile of pairs
PAIR_ROWS = 64


def check_pairs(dist: Metric, ids: np.ndarray, vecs: np.ndarray, their_ids: np.ndarray, their_vecs: np.ndarray, same: bool, slack: float) -> tuple[list[int], np.ndarray]:
    """Counts of negative, asymmetric and far own pairs of two blocks in both orders, and the ids
    (of the first block) of which a distance isn't certain.

    A distance is certain where the quick form is off a metric and off the kernel by a sixth of
    the slack at most. Then both orders agree within the slack, and a triple of certain distances
    keeps the triangle inequality: three such errors and the rounding of its sums stay below the
    slack. The kernel computes the rows with other pairs, with an own pair, or where a distance
    might be negative, and all rows if there is no quick form."""
    counts, unsure = np.zeros(3, np.int64), []
    quick = dist.quick if dist.is_metric else None
    for i in range(0, len(vecs), PAIR_ROWS):
        own = np.arange(i, min(i + PAIR_ROWS, len(vecs)))
        own_pairs = ids[own][:, None] == their_ids
        sure = clear = np.zeros(own_pairs.shape, bool)
        with np.errstate(all="ignore"):
            if got := quick and quick(vecs[own], their_vecs):
                near, error = got
                sure = error + 4 * ULP * np.abs(near) <= slack / 6
                clear = sure & (near >= error) & ~own_pairs
        rows = np.flatnonzero(~clear.all(axis=1))
        if rows.size:
            there, mine = dist.kernel(vecs[own[rows]], their_vecs), own_pairs[rows]
            back = dist.kernel(their_vecs, vecs[own[rows]]).T
            for d in (there,) if same else (there, back):
                counts += [np.count_nonzero(c) for c in (d < 0, np.abs(there - back) > slack, mine & (d > slack))]
            if same:  # a point and itself
                sure[rows, own[rows]] |= (there[np.arange(rows.size), own[rows]] == 0)
        unsure.append(ids[own[~sure.all(axis=1)]])
    return counts.tolist(), np.concatenate(unsure)


def _triples(streamed: DataFrame, middle: bool, one: DataFrame, two: DataFrame, dist: Metric, slack: float) -> list[DataFrame]:
    """(triangle) counts of the triples a, b, c with c of ``two``: of streamed b and a of ``one``
    where the ``middle`` is streamed, else of streamed a and b of ``one``."""
    from repnn.functions.kernels import to_matrix
    from repnn.operators.brute import dealt, held_tiles

    sc = streamed.sparkSession.sparkContext
    hold = lambda rows: [sc.broadcast(to_matrix(t["vec"])) for t, _ in held_tiles(rows, "id")]
    ones = hold(one)
    twos = ones if one is two else hold(two)
    streamed, parts = dealt(streamed, "id"), []
    for first in ones:
        for second in twos:

            def run(batches: Iterator[pa.RecordBatch], first=first, second=second) -> Iterator[pa.RecordBatch]:
                held, c = first.value, second.value
                count = 0
                for batch in batches:
                    vecs = to_matrix(batch.column(1))
                    a, b = (held, vecs) if middle else (vecs, held)
                    most = min(512, max(64, (1 << 22) // max(len(a), len(c), 1)))
                    for at in range(0, len(b), most):
                        some = b[at : at + most]
                        count += broken_triangles(dist.kernel, a, c, dist.kernel(some, a), dist.kernel(some, c), slack)
                yield pa.RecordBatch.from_arrays([pa.array([count], pa.int64())], ["triangle"])

            parts.append(streamed.mapInArrow(run, "triangle bigint"))
    return parts


def check_metric(points: DataFrame, dist: str | Metric = "l1", sample: int | None = None, slack: float = 1e-9) -> DataFrame:
    """(check, violations) of symmetry, zero self-distance, sign and the triangle inequality
    over all points, or over the ``sample`` smallest ids.

    Every pair is met. A triple can only break the triangle inequality where one of its distances
    isn't certain (see :func:`check_pairs`), so the triples with a point of such a pair are met,
    each once. Of a metric without a quick form these are all triples, and the cost is the cube
    of the points."""
    from repnn.operators.brute import over_block_pairs, proper
    from repnn.sources.scratch import store

    dist = metric(dist)
    rows = proper(points).select("id", "vec")
    rows = rows.orderBy("id").limit(sample) if sample else rows

    def work(own, other, same: bool) -> Iterator[pa.RecordBatch]:
        counts, unsure = check_pairs(dist, own.ids, own.vecs, other.ids, other.vecs, same, slack)
        lists = pa.ListArray.from_arrays(pa.array([0, len(unsure)], pa.int32()), pa.array(unsure, pa.int64()))
        yield pa.RecordBatch.from_arrays([pa.array([n], pa.int64()) for n in counts] + [lists], ["negative", "symmetry", "zero_self", "unsure"])

    names = ["negative", "symmetry", "zero_self"]
    pairs = over_block_pairs(rows, work, ", ".join(f"{n} bigint" for n in names) + ", unsure array<bigint>")
    if pairs is None:
        return points.sparkSession.createDataFrame([(c, 0) for c in ("negative", "symmetry", "triangle", "zero_self")], "check string, violations bigint")
    pairs = store(pairs, "pairs")
    unsure = store(pairs.select(F.explode("unsure").alias("id")).distinct(), "unsure")
    if dist.quick is None or not dist.is_metric:
        broken = _triples(rows, True, rows, rows, dist, slack)
    elif unsure.isEmpty():
        broken = []
    else:
        some, others = rows.join(unsure, "id", "left_semi"), rows.join(unsure, "id", "left_anti")
        broken = _triples(rows, False, some, rows, dist, slack) + _triples(others, True, some, rows, dist, slack) + _triples(others, True, others, some, dist, slack)
    counts = [pairs.agg(F.sum(n).alias("violations")).select(F.lit(n).alias("check"), "violations") for n in names]
    triangle = reduce(DataFrame.union, broken).agg(F.sum("triangle")) if broken else points.sparkSession.createDataFrame([(0,)], "n bigint")
    return reduce(DataFrame.union, [*counts, triangle.toDF("violations").select(F.lit("triangle").alias("check"), F.coalesce("violations", F.lit(0)).alias("violations"))])
