"""All pairs from blocks: what tasks emit, quick forms against kernels, both orders at once."""

import re
from dataclasses import replace

import numpy as np
import pytest

from repnn import queries
from repnn.functions.metrics import Metric, metric
from repnn.operators import brute
from repnn.sources import points as P

INF, NAN = float("inf"), float("nan")


def plan_of(frame) -> str:
    return frame._jdf.queryExecution().executedPlan().toString()


# F5
def test_pairs_of_a_user_metric_are_emitted_as_lists(spark, sf_dir):
    frame = queries.QUERIES["metric_user"](spark, sf_dir)
    assert re.search(r"Generate posexplode", plan_of(frame))
    q, x = P.holdout(P.from_embeddings(spark, sf_dir))
    assert frame.count() == q.count() * x.count()


# F5
def test_lists_leave_out_what_is_no_candidate(spark):
    q = spark.createDataFrame([(1, [0.0, 0.0]), (2, [INF, 1.0]), (4, [NAN, 1.0])], "qid bigint, vec array<double>")
    x = spark.createDataFrame([(1, [1.0, 2.0]), (2, [0.5, 0.25]), (3, [INF, 0.0]), (None, [0.0, 0.0])], "id bigint, vec array<double>")
    own = Metric("own", None, metric("l1").kernel)
    for exclude, want in ((False, {(1, 1, 3.0), (1, 2, 0.75)}), (True, {(1, 2, 0.75)})):
        got = brute.pairwise(q, x, own, exclude, "arrow", 6)
        assert [f.name for f in got.schema] == ["qid", "id", "dist"]
        assert {tuple(r) for r in got.collect()} == want


def blocks(kind: str):
    """Two blocks: random, with copies, beside halves of the last place, far apart, or odd."""
    rng = np.random.default_rng(8)
    a, b = rng.normal(size=(70, 24)), rng.normal(size=(600, 24))
    b[:30] = a[:30]
    b[30:60] = a[:30] + rng.normal(size=(30, 24)) * 1e-9
    if kind == "halves":  # multiples of half a place in one coordinate
        a, b = np.zeros((70, 3)), np.zeros((600, 3))
        a[:, 0], b[:, 0], a[:, 1], b[:, 1] = 2 + np.arange(70) * 5e-7, np.arange(600) * 5e-7, 1, 1
    if kind == "large":
        a, b = a * 1e9, b * 1e9
    if kind == "odd":
        a[:5], b[100:105] = 0.0, 0.0
        a[5, 3], b[200, 3], b[201, 4] = INF, INF, -INF
        a[6], b[300] = 1e-170, 1e200
    return a, b


def quick_is_the_kernel(kind: str, name: str) -> None:
    from repnn.functions import kernels

    a, b = blocks(kind)
    held, dist = kernels.Block(np.arange(len(b)), b), metric(name)
    assert dist.quick is not None
    with np.errstate(all="ignore"):
        want = [d.copy() for *_, d in kernels.rounded_tiles(a, held, replace(dist, quick=None), 6)]
        got = [d.copy() for *_, d in kernels.rounded_tiles(a, held, dist, 6)]
    assert all(w.tobytes() == g.tobytes() for w, g in zip(want, got, strict=True))
    if kind == "random":  # and hardly anything is left to the kernel
        left = []
        kernels_only = replace(dist, kernel=lambda x, y: pytest.fail("whole tile"), rows=lambda x, y: left.append(len(x)) or dist.rows(x, y))
        assert sum(d.size for *_, d in kernels.rounded_tiles(a, held, kernels_only, 6)) == len(a) * len(b)
        assert sum(left) < 0.01 * len(a) * len(b)


# F21
@pytest.mark.parametrize("kind", ["random", "halves", "large", "odd"])
def test_quick_l1_rounds_as_the_kernel(kind):
    quick_is_the_kernel(kind, "l1")


def check_both_orders(spark, dist, tile_bytes=None, rows=1300):
    vecs = np.random.default_rng(4).normal(size=(rows, 3)).round(3)
    ids = [int(i) for i in np.random.default_rng(5).permutation(rows) * 3]
    some = [(i, [float(v) for v in row]) for i, row in zip(ids, vecs, strict=True)]
    odd = [(None, [0.0, 0.0, 0.0]), (7, None), (8, [NAN, 0.0, 0.0]), (11, [INF, 0.0, 0.0])]
    pts = spark.createDataFrame(some + odd, "id bigint, vec array<double>")
    want = brute.pairwise(P.as_queries(pts), pts, dist, engine="arrow", places=6)
    got = brute.pairwise_self(pts, dist, 6, tile_bytes)
    assert got.columns == ["qid", "id", "dist"]
    both = [{(i, j): d for i, j, d in zip(*(c.to_pylist() for c in f.toArrow().columns), strict=True)} for f in (want, got)]
    assert both[0] == both[1] and got.count() == want.count() == rows * rows


# F16
@pytest.mark.parametrize("tile_bytes", [None, 20_000])
def test_each_two_blocks_meet_once(tile_bytes, spark):
    check_both_orders(spark, metric("l1"), tile_bytes)


# F16
def test_half_of_the_distances_are_computed(spark):
    met = spark.sparkContext.accumulator(0)
    kernel = metric("l1").kernel
    pts = spark.range(2048).selectExpr("id", "array(double(id), 1.0) as vec")
    own = Metric("own", None, lambda a, b: met.add(len(a) * len(b)) or kernel(a, b))
    assert brute.pairwise_self(pts, own, 6).count() == 2048 * 2048
    assert 0.5 * 2048 * 2048 <= met.value <= 0.65 * 2048 * 2048


# F16
def test_rows_of_one_id_and_no_rows(spark):
    pts = spark.createDataFrame([(1, [0.0]), (1, [2.0]), (2, [5.0])], "id bigint, vec array<double>")
    got = sorted(tuple(r) for r in brute.pairwise_self(pts, "l1", 6).collect())
    assert got == [(1, 1, 0.0), (1, 1, 0.0), (1, 1, 2.0), (1, 1, 2.0), (1, 2, 3.0), (1, 2, 5.0), (2, 1, 3.0), (2, 1, 5.0), (2, 2, 0.0)]
    assert brute.pairwise_self(pts.where("id > 9")).collect() == []


# F18
def test_both_orders_of_linf(spark):
    check_both_orders(spark, metric("linf"), rows=600)


# F19
def test_both_orders_of_lp3(spark):
    check_both_orders(spark, metric("lp", p=3), rows=600)


# F14
@pytest.mark.parametrize("kind", ["random", "halves", "large", "odd"])
def test_quick_angles_round_as_the_kernel(kind):
    quick_is_the_kernel(kind, "angular")


# F17
@pytest.mark.parametrize("kind", ["random", "halves", "large", "odd"])
def test_quick_l2_rounds_as_the_kernel(kind):
    quick_is_the_kernel(kind, "l2")


# F8
def test_queries_meet_a_block_together_in_the_udf_form(spark):
    from repnn.functions.sqlfuncs import UDF_POINTS, udf_pairwise

    rng = np.random.default_rng(9)
    q = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.normal(size=(160, 4)))], "qid bigint, vec array<double>")
    x = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(rng.normal(size=(4 * UDF_POINTS, 4)))], "id bigint, vec array<double>")
    got = udf_pairwise(q, x, metric("l2"), 6).toArrow()
    qid, block = got["qid"].to_numpy(), got["id"].to_numpy() // UDF_POINTS
    assert len(set(zip(qid.tolist(), got["id"].to_numpy().tolist(), strict=True))) == got.num_rows == 160 * 4 * UDF_POINTS
    assert np.count_nonzero(np.diff(block)) < 160
    assert udf_pairwise(q.limit(0), x, metric("l2"), 6).count() == udf_pairwise(q, x.limit(0), metric("l2"), 6).count() == 0
