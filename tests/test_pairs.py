"""Work on pairs: what is formed and passed on, and rows at the edges."""

import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from repnn import queries
from repnn.operators import brute, features
from repnn.sources import points as P

NAN = float("nan")


def plan_of(frame) -> str:
    return frame._jdf.queryExecution().executedPlan().toString()


def no_pairs_in_joins(frame) -> bool:
    return not re.search("CartesianProduct|BroadcastNestedLoopJoin", plan_of(frame))


def test_filtered_search_joins_nothing(spark):
    q = spark.createDataFrame([(1, [0.0, 0.0], "a"), (2, [0.0, 1.0], "b"), (3, [0.0, 2.0], None), (4, [0.0, 0.0], "c")], "qid bigint, vec array<double>, kind string")
    x = spark.createDataFrame([(7, [1.0, 0.0], "a"), (5, [0.0, 1.0], "a"), (8, [0.0, 5.0], "b"), (9, [0.0, 2.0], None), (6, [NAN, 0.0], "c")], "id bigint, vec array<double>, kind string")
    got = features.filtered_nn(q, x, "kind")
    assert {tuple(r) for r in got.collect()} == {(1, 5, 1.0), (2, 8, 4.0)}
    assert not re.search("Join", plan_of(got))


def test_argmin_forms_compare_offers(spark, sf_dir):
    q, x = P.holdout(P.from_embeddings(spark, sf_dir))
    got = features.argmin_forms(q, x)
    assert no_pairs_in_joins(got)
    near = {r.qid: r.point_id for r in brute.brute_nn(q, x).collect()}
    assert {r.qid: {r.by_struct, r.by_min_by, r.by_window} for r in got.collect()} == {k: {v} for k, v in near.items()}


@pytest.mark.parametrize("name", ["metric_l1", "metric_l2", "metric_lp3", "metric_linf", "metric_angular", "metric_user", "pairwise_l1"])
def test_all_pairs_come_from_blocks(name, spark, sf_dir):
    assert no_pairs_in_joins(queries.QUERIES[name](spark, sf_dir))


def test_rounding_is_that_of_spark(spark):
    from repnn.functions.kernels import rounded

    halves = np.arange(1, 4000) / 2e6 + np.random.default_rng(1).choice([0.0, 1e-16, -1e-16, 3.0], 3999)
    d = np.concatenate([halves, np.random.default_rng(2).normal(size=2000) * 50, [0.0, 1e15 + 0.3, 0.15, 0.25, 1.05]])
    frame = spark.createDataFrame([(float(v),) for v in d], "v double")
    for places in (1, 6):
        want = [r[0] for r in frame.select(F.round("v", places)).collect()]
        assert rounded(d, places).tolist() == want


def test_hashed_search_shuffles_no_pairs(spark, sf_dir):
    from repnn.operators import search

    q, x = P.holdout(P.from_embeddings(spark, sf_dir))
    got = search.lsh_search(q, x, complete=False)
    assert "Generate" not in plan_of(got) and "Join" not in plan_of(got)
    true = {r.qid: r.dist for r in brute.brute_nn(q, x, "l2").collect()}
    found = {r.qid: r.dist for r in got.collect()}
    assert sum(d <= true[k] + 1e-9 for k, d in found.items()) >= 0.9 * len(true)


def test_tree_takes_leaves_together(spark, monkeypatch):
    from repnn.operators import search

    calls = []
    near = search.nearest_block
    monkeypatch.setattr(search, "nearest_block", lambda *a: calls.append(1) or near(*a))
    vecs = np.random.default_rng(5).normal(size=(2100, 24))
    held, block = search.Block(np.arange(100), vecs[:100]), search.Block(np.arange(2000), vecs[100:])
    leaves = search._leaves(block, 32)
    boxes = np.array([(block.vecs[m].min(axis=0), block.vecs[m].max(axis=0)) for m in leaves])
    who, low = np.full(100, 2**62), np.full(100, np.inf)
    dist = search.metric("l1")
    for own in search._leaves(held, 64):
        search._descend(own, held, block, leaves, boxes, dist, who, low)
    far = dist.kernel(held.vecs, block.vecs)
    assert (who == far.argmin(axis=1)).all() and (low == far.min(axis=1)).all()
    assert len(calls) <= 2 * (5 + len(leaves) // 16)


@pytest.mark.parametrize("name", ["spread", "range_join", "band_join", "rank_functions", "kdtree_search"])
def test_no_join_forms_pairs(name, spark, sf_dir):
    plan = plan_of(queries.QUERIES[name](spark, sf_dir))
    assert not re.search("CartesianProduct|NestedLoopJoin|SortMergeJoin|Window|Generate", plan)


def test_bands_lose_no_pair(spark):
    vecs = np.random.default_rng(9).dirichlet(np.ones(12), 400)
    vecs[100:140] = vecs[:40]
    vecs[150:190] = vecs[:40] + 0.001
    pts = spark.createDataFrame([(i * 7, [float(v) for v in row]) for i, row in enumerate(vecs)], "id bigint, vec array<double>")
    for dist, radius in (("l1", 0.05), ("l2", 0.1), ("linf", 0.0)):
        far = features.metric(dist).kernel(vecs, vecs)
        want = {(i * 7, j * 7) for i, j in zip(*np.nonzero(far <= radius), strict=True) if i < j}
        for got in (features.near_copies(pts, radius, dist), features.band_join(pts, pts, radius, dist) if radius else None):
            assert got is None or {(r.id_a, r.id_b) for r in got.collect()} == want


def test_specs_count_rows_without_partners(spark, sf_dir, tmp_path):
    import os

    import duckdb

    for f in os.listdir(sf_dir):
        if f not in ("orders.parquet", "documents.parquet"):
            os.symlink(f"{sf_dir}/{f}", tmp_path / f)
    spark.read.parquet(f"{sf_dir}/orders.parquet").where("o_orderkey % 3 > 0").write.parquet(str(tmp_path / "orders.parquet"))
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    docs.withColumn("text", F.when(F.col("doc_id") % 5 == 0, "...").otherwise(F.col("text"))).coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    con = duckdb.connect()
    for t in ("embeddings", "events", "lineitem"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet'")
    con.execute(f"create view documents as select * from '{tmp_path}/documents.parquet/*.parquet'")
    frame = queries.QUERIES["specs"](spark, str(tmp_path))
    want = con.execute(f"select {', '.join(frame.columns)} from ({queries.ORACLES['specs']})").fetchall()
    assert sorted(map(tuple, frame.collect())) == sorted(want)


def test_triangles_are_counted_where_they_break():
    from repnn.functions import metrics

    rng = np.random.default_rng(11)
    squared = lambda a, b: ((a[:, None] - b) ** 2).sum(2)  # noqa: E731  not a metric
    a, b, c = rng.normal(size=(150, 3)), rng.normal(size=(20, 3)), rng.normal(size=(1100, 3))
    ba, bc, ac = squared(b, a), squared(b, c), squared(a, c)
    want = sum(int((ac > ba[r, :, None] + bc[r] + 1e-9).sum()) for r in range(20))
    assert metrics.broken_triangles(squared, a, c, ba, bc, 1e-9) == want > 0
    l1 = metrics.metric("l1").kernel
    assert metrics.broken_triangles(l1, a, c, l1(b, a), l1(b, c), 1e-9) == 0


def test_sql_neighbors_form_no_pairs_in_joins(spark, sf_dir):
    assert no_pairs_in_joins(queries.QUERIES["sql_neighbors"](spark, sf_dir))


def test_sql_neighbors_beyond_what_is_offered(spark, sf_dir):
    from repnn.functions.sqlfuncs import register_neighbors

    q, x = P.holdout(P.from_embeddings(spark, sf_dir))
    q.createOrReplaceTempView("few_queries")
    x.createOrReplaceTempView("few_points")
    register_neighbors(spark, "few_queries", "few_points", most=3)
    for k in (3, 5):
        got = {(r.qid, r.pos, r.point_id) for r in spark.sql(f"SELECT * FROM brute_neighbors({k})").collect()}
        assert got == {(r.qid, r.pos, r.point_id) for r in brute.brute_knn(q, x, k).collect()}


def test_nearest_by_narrow_sums():
    from dataclasses import replace

    from repnn.functions import kernels
    from repnn.functions.metrics import metric

    rng = np.random.default_rng(21)
    plain, met = metric("l1"), []
    counted = replace(plain, kernel=lambda a, b: met.append(len(a) * len(b)) or plain.kernel(a, b))
    for d, outlier in ((64, 0.0), (17, 0.0), (9, 1e6), (8, float("inf"))):
        points = rng.normal(size=(3000, d)) / 8
        points[1500:] = points[:1500]  # copies: the smaller id wins
        points[7, 0] += outlier
        held = kernels.Block(rng.permutation(3000), points)
        vecs = np.vstack([points[:100], rng.normal(size=(150, d)) / 8])
        ids = np.r_[held.ids[:100], np.arange(9000, 9150)]
        for own in (False, True):
            got = kernels.nearest_block(ids, vecs, held, plain, own)
            want = kernels.nearest_block(ids, vecs, held, replace(plain, narrow=False), own)
            assert (got[0] == want[0]).all() and (got[1] == want[1]).all()
            near = kernels.nearest_block(ids, vecs, held, plain, own, want[1])
            assert (near[0] == want[0]).all() and (near[1] == want[1]).all()
    kernels.nearest_block(np.arange(500), rng.normal(size=(500, 64)), kernels.Block(np.arange(3000), rng.normal(size=(3000, 64))), counted)
    assert sum(met) < 0.2 * 500 * 3000


def test_udf_gets_no_vector_twice_a_pair(spark, monkeypatch):
    from repnn.functions import sqlfuncs
    from repnn.functions.metrics import metric

    seen = re.findall(r"CartesianProduct|BroadcastNestedLoopJoin", plan_of(queries.QUERIES["metric_udf"](spark, "/root/testdata/sf0.001")))
    assert len(seen) == 1  # queries with the numbers of blocks
    rng = np.random.default_rng(4)
    a, b = rng.normal(size=(70, 5)), rng.normal(size=(600, 5))
    b[9, 0] = float("inf")
    q = spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(a)] + [(900, None)], "qid bigint, vec array<double>")
    x = spark.createDataFrame([(3 * i, [float(v) for v in row]) for i, row in enumerate(b)] + [(-1, [NAN] * 5)], "id bigint, vec array<double>")
    got = {(r.qid, r.id): r.dist for r in sqlfuncs.udf_pairwise(q, x, metric("l1")).collect()}
    want = metric("l1").kernel(a, b)
    assert got == {(i, 3 * j): want[i, j] for i in range(70) for j in range(600) if j != 9}


def test_leaves_of_few_dimensions_lose_nothing(monkeypatch):
    from dataclasses import replace

    from repnn.functions import kernels
    from repnn.functions.metrics import metric

    plain = metric("l1")
    dense = replace(plain, narrow=False)
    rng = np.random.default_rng(31)
    for d, n in ((4, 5000), (1, 700), (7, 65)):
        points = np.round(rng.normal(size=(n, d)), 1)  # many copies and ties
        held, vecs = kernels.Block(rng.permutation(n), points), np.round(rng.normal(size=(300, d)), 1)
        ids = np.r_[held.ids[:60], np.arange(10_000, 10_240)]
        vecs[:60] = held.vecs[:60]
        for own in (False, True):
            got, want = (kernels.nearest_block(ids, vecs, held, m, own) for m in (plain, dense))
            assert (got[0] == want[0]).all() and (got[1] == want[1]).all()
        few = kernels.Block(np.arange(300), vecs)
        reach = np.r_[np.full(150, 0.3), np.full(149, 1.0), np.inf]
        met = []
        far = kernels.Leaves.far
        monkeypatch.setattr(kernels.Leaves, "far", lambda self, leaf, v: met.append(leaf.size * 64) or far(self, leaf, v))
        got, want = ({(int(r), int(c), float(x)) for rs, cs, xs in kernels.within(points, few, reach, m) for r, c, x in zip(rs, cs, xs, strict=True)} for m in (plain, dense))
        assert got == want
        assert d != 4 or 0 < sum(met) < 0.4 * 300 * n
        monkeypatch.setattr(kernels.Leaves, "far", far)


@pytest.mark.parametrize("own", [False, True])
def test_sql_search_sorts_few_pairs(spark, own):
    rng = np.random.default_rng(41)
    points = np.round(rng.normal(size=(400, 6)), 1)
    points[200:260] = points[:60]
    points[399, 2] = float("inf")
    x = spark.createDataFrame([(i, [float(v) for v in row]) for i, row in enumerate(points)] + [(500, [NAN] * 6), (501, None)], "id bigint, vec array<double>")
    q = P.as_queries(x.where("id < 90 or id >= 399"))
    got = {(r.qid, r.point_id, r.dist) for r in brute.brute_nn(q, x, exclude_self=own, engine="expr").collect()}
    assert got == {(r.qid, r.point_id, r.dist) for r in brute.brute_nn(q, x, exclude_self=own).collect()} and len(got) == 90
    kept = brute._nearest_pairs(q, x, brute.metric("l1"), own)
    assert kept.count() < 0.5 * 90 * 400 and "zip_with" not in plan_of(kept)


def test_sql_functions_written_out(spark):
    from repnn.functions.sqlfuncs import register_sql

    rng = np.random.default_rng(51)
    rows = [(i, [float(v) for v in rng.normal(size=d)], [float(v) for v in rng.normal(size=d)]) for i, d in enumerate([5] * 20 + [3, 8])]
    spark.createDataFrame([*rows, (90, None, [0.0] * 5), (91, [None, *[1.0] * 4], [0.0] * 5)], "i int, a array<double>, b array<double>").createOrReplaceTempView("written_out")
    ask = "SELECT i, nn_l1(a, b), nn_l2(a, b), round(nn_lp(a, b, 3D), 9), nn_lp(a, b, 2.5D) FROM written_out"
    register_sql(spark)
    want = {tuple(r) for r in spark.sql(ask).collect()}
    register_sql(spark, 5)
    frame = spark.sql(ask)
    assert {tuple(r) for r in frame.collect()} == want and "CASE WHEN" in plan_of(frame)
    register_sql(spark)
