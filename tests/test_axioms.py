"""The axioms: what makes a triple certain, and counts against all triples."""

import numpy as np
import pytest

from repnn.functions.metrics import Metric, check_metric, metric

SLACK = 1e-9


def frame(spark, vecs):
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vecs)], "id bigint, vec array<double>")


def counts(dist, vecs):
    d = dist.kernel(vecs, vecs)
    triangle = sum(int(np.count_nonzero(d > d[:, b, None] + d[b] + SLACK)) for b in range(len(d)))
    return {"negative": int((d < 0).sum()), "symmetry": int((np.abs(d - d.T) > SLACK).sum()), "triangle": triangle, "zero_self": int((np.diag(d) > SLACK).sum())}


def found(got):
    return {r.check: r.violations for r in got.collect()}


# F1
@pytest.mark.parametrize("name", ["l1", "l2"])
def test_certain_pairs_need_no_triples(spark, tmp_path, name):
    vecs = np.random.default_rng(1).normal(size=(1300, 12))
    log, known = tmp_path / "pairs", metric(name)

    def kernel(a, b):
        with open(log, "a") as f:
            f.write(f"{len(a) * len(b)}\n")
        return known.kernel(a, b)

    own = Metric("logged", None, kernel, quick=known.quick, rows=known.rows)
    assert set(found(check_metric(frame(spark, vecs), own)).values()) == {0}
    assert sum(map(int, log.read_text().split())) < 1300**2


# F1
def test_pairs_that_are_not_certain_are_met_in_all_triples(spark):
    vecs = np.random.default_rng(2).normal(size=(700, 3))
    l1 = metric("l1")

    def changed(a, b, d, apart, self):  # of two points, and of one and itself
        sums = a[:, 0, None] + b[:, 0]
        return np.where(np.abs(sums - vecs[3, 0] - vecs[650, 0]) < 1e-12, apart(d), np.where(sums == 2 * vecs[40, 0], self, d))

    def longer(a, b):
        return changed(a, b, l1.kernel(a, b), lambda d: d + 9, -1.0)

    def quick(a, b):  # can't tell of these
        d, error = l1.quick(a, b)
        return changed(a, b, d, lambda d: np.nan, np.nan), error

    own = Metric("longer", None, longer, quick=quick, rows=l1.rows)
    want = counts(own, vecs)
    assert want["triangle"] > 700 and want["negative"] == 1
    assert found(check_metric(frame(spark, vecs), own)) == want
    assert found(check_metric(frame(spark, vecs), Metric("longer", None, longer))) == want


# F1
@pytest.mark.parametrize("size", [1e9, np.inf])
def test_large_coordinates_are_not_certain(spark, size):
    vecs = np.random.default_rng(3).normal(size=(150, 4))
    vecs[7, 2] = size
    with np.errstate(all="ignore"):
        assert found(check_metric(frame(spark, vecs), "l1")) == counts(metric("l1"), vecs)
        vecs *= 1e9
        assert found(check_metric(frame(spark, vecs), "l1")) == counts(metric("l1"), vecs)
