"""Lists of points that are mostly copies, and range counts by narrow sums."""

import numpy as np
import pytest

from repnn.functions.kernels import Block, within
from repnn.functions.metrics import metric
from repnn.operators import build
from repnn.plans.index import RepListIndex


def test_narrow_range_search_equals_the_kernel(monkeypatch):
    from repnn.functions import kernels

    rng = np.random.default_rng(3)
    a, b = rng.normal(size=(500, 21)), rng.normal(size=(1500, 21)).round(1)
    a[:40] = b[:40] + rng.choice([0.0, 0.1], (40, 21))
    reach = np.r_[rng.uniform(5, 20, 1480), -1.0, 0.0, np.inf, 1e308, np.full(16, 400.0)]
    d = metric("l1").kernel(a, b)
    d_at_reach = d[:, :900].min(axis=0)
    reach[:900] = d_at_reach  # equal distances count
    calls = []
    narrow = kernels._within_narrow
    monkeypatch.setattr(kernels, "_within_narrow", lambda *x: calls.append(1) or narrow(*x))
    got = {(r, c): far for rows in within(a, Block(np.arange(1500), b), reach, metric("l1")) for r, c, far in zip(*rows, strict=True)}
    r, c = np.nonzero(d <= np.minimum(reach, np.finfo(float).max))
    assert calls and got == {(i, j): d[i, j] for i, j in zip(r, c, strict=True)}


@pytest.mark.parametrize("grid", [False, True])
def test_lists_of_copies(spark, monkeypatch, grid):
    """Each vector meets the representatives once; lists and answers are those of all points.
    On a grid different vectors lie at one distance where lists end."""
    rng = np.random.default_rng(7)
    few = rng.integers(0, 3, (90, 9)).astype(float) if grid else rng.normal(size=(90, 9)).round(3)
    vecs = few[rng.integers(0, 90, 1500)]
    rows = [(int(i), v.tolist()) for i, v in zip(rng.permutation(9000)[:1500], vecs, strict=True)]
    x = spark.createDataFrame(rows[:1200], "id bigint, vec array<double>")
    q = spark.createDataFrame(rows[1200:], "qid bigint, vec array<double>")
    options = {"method": "range", "tol": 0, "fanout": 127, "start": "sample", "over": 0.2, "n_reps": 32, "s": 100}
    met = []
    counts = build._counts
    monkeypatch.setattr(build, "_counts", lambda points, *a: met.append(points.count()) or counts(points, *a))
    index = RepListIndex.build(x, **options)
    assert met and max(met) <= 90
    plain = RepListIndex.build(x, inline_vectors=False, **options)
    lists = {tuple(r) for r in index.lists.select("rep_id", "slot", "point_id", "dist").collect()}
    assert lists == {tuple(r) for r in plain.lists.select("rep_id", "slot", "point_id", "dist").collect()}
    assert len(lists) == 3200
    assert {tuple(r) for r in index.search(q).collect()} == {tuple(r) for r in plain.search(q).collect()}
    assert {tuple(r) for r in index.search_knn(q.limit(20), 3).collect()} == {tuple(r) for r in plain.search_knn(q.limit(20), 3).collect()}
