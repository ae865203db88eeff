"""The engine on literal fixtures: worked examples, edges, and equal engines."""

import math
import os
import subprocess
import sys
import warnings
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from repnn.functions.kernels import BestK, choose_k
from repnn.functions.metrics import check_metric, metric, register_metric
from repnn.operators import brute, build, features, measures, search
from repnn.operators.reps import check_params, choose_reps, suggest_size
from repnn.plans import experiments
from repnn.plans import index as plan
from repnn.plans.index import RepListIndex, load_index
from repnn.sources import files
from repnn.sources import points as P


def points(spark, vecs, key="id"):
    rows = vecs.items() if isinstance(vecs, dict) else enumerate(vecs)
    return spark.createDataFrame([(int(i), [float(x) for x in np.atleast_1d(v)]) for i, v in rows], f"{key} bigint, vec array<double>")


def rows(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


@pytest.fixture(scope="module")
def line(spark):
    """Points 0..11 on a line, representatives 0, 6, 11, lists of 5."""
    pts = points(spark, list(range(12)))
    reps = points(spark, {0: 0, 6: 6, 11: 11}, "rep_id")
    return RepListIndex(reps, build.build_by_sort(pts, reps, 5), pts, metric("l1"), {"n": 12, "n_reps": 3, "s": 5, "metric": "l1", "d": 1}).inlined()


@pytest.fixture(scope="module")
def cloud(spark):
    rng = np.random.default_rng(4)
    return points(spark, rng.normal(size=(150, 5))).repartition(5), points(spark, rng.normal(size=(40, 5)), "qid").repartition(3)


def test_one_list_answers_can_be_wrong(spark, line):
    queries = points(spark, [3.4, 1.2, 4.4, 5.1, 8.4, 8.6], "qid")
    lists = {}
    for r, p in rows(line.lists, "rep_id", "point_id"):
        lists.setdefault(r, []).append(p)
    assert lists == {0: [0, 1, 2, 3, 4], 6: [4, 5, 6, 7, 8], 11: [7, 8, 9, 10, 11]}
    for engine in ("expr", "arrow"):
        found = line.search(queries, engine=engine)
        assert [p for _, p in rows(found, "qid", "point_id")] == [4, 1, 4, 5, 8, 9]
        assert [r for _, r in rows(measures.rank_of(found, queries, line.points, engine=engine), "qid", "rank")] == [1, 0, 0, 0, 0, 0]
    assert line.search_one([3.4]).first()["point_id"] == 4
    assert [p for _, p in rows(line.search(queries, probes=3), "qid", "point_id")] == [3, 1, 4, 5, 8, 9]


def test_metrics_on_a_grid(spark):
    grid = points(spark, [(i % 3, i // 3) for i in range(9)])
    want = {"l1": 4, "l2": math.sqrt(8), "linf": 2}
    corner = lambda m: brute.pairwise(P.as_queries(grid), grid, m).where("qid = 0 and id = 8").first()["dist"]
    for name, value in want.items():
        assert corner(name) == pytest.approx(value)
    assert corner(metric("lp", p=3)) == pytest.approx(2.519842, abs=1e-6)
    with pytest.raises(ValueError):
        metric("lp", p=0.5)
    with pytest.raises(ValueError):
        metric("unknown")
    with pytest.raises(ValueError):
        metric("l1", kernel="gemm")
    ties = brute.brute_nn(points(spark, [(1, 1)], "qid"), grid.where("id <> 4"))
    assert ties.first()["point_id"] == 1


def test_odd_powers_need_absolute_values(spark):
    a, b = points(spark, [(0, 5)], "qid"), points(spark, [(3, 1)])
    want = (27 + 64) ** (1 / 3)
    for engine in ("expr", "arrow"):
        assert brute.brute_nn(a, b, metric("lp", p=3), engine=engine).first()["dist"] == pytest.approx(want)


def test_kernels_and_columns_agree_to_the_bit(cloud):
    x, q = cloud
    for name in ("l1", "l2", "linf"):
        a, b = (rows(brute.brute_nn(q, x, name, engine=e), "qid", "point_id", "dist") for e in ("expr", "arrow"))
        assert a == b
    plain, product = (rows(brute.brute_nn(q, x, metric("l2", kernel=k)), "qid", "point_id", "dist") for k in (None, "gemm"))
    assert [r[:2] for r in plain] == [r[:2] for r in product]
    assert np.allclose([r[2] for r in plain], [r[2] for r in product], rtol=1e-6)
    low = rows(brute.brute_nn(q, x, metric("l1", precision="float32")), "qid", "dist")
    assert np.allclose([r[1] for r in low], [r[2] for r in rows(brute.brute_nn(q, x), "qid", "point_id", "dist")], rtol=1e-5)


def test_user_metric(cloud):
    x, q = cloud
    weighted = register_metric("first_only", kernel=lambda a, b: np.abs(a[:, :1] - b[:, :1].T))
    a = rows(brute.brute_nn(q, x, weighted), "qid", "point_id")
    b = rows(brute.brute_nn(q, x, "first_only", engine="expr"), "qid", "point_id")
    assert a == b
    bad = register_metric("squared", kernel=lambda a, b: ((a[:, None] - b) ** 2).sum(-1), is_metric=False)
    checks = dict(rows(check_metric(x, bad, sample=12), "check", "violations"))
    assert checks["symmetry"] == 0 and checks["triangle"] > 0
    with pytest.raises(ValueError):
        search.exact_search(q, *search.build_cells(x, choose_reps(x, 4)), bad)


def test_tiles_and_partitions_do_not_change_results(cloud):
    x, q = cloud
    want = rows(brute.brute_knn(q, x, 4, engine="expr"), "qid", "pos", "point_id", "dist")
    assert want == rows(brute.brute_knn(q, x, 4), "qid", "pos", "point_id", "dist")
    assert want == rows(brute.brute_knn(q, x.repartition(17), 4, tile_bytes=200), "qid", "pos", "point_id", "dist")
    for hold in ("queries", "points"):
        assert rows(brute.brute_nn(q, x, hold=hold, tile_bytes=500), "qid", "point_id") == [r[::2] for r in want if r[1] == 1]
    for strict in (False, True):
        a, b = (rows(brute.range_search(q, x, 2.0, engine=e, strict=strict), "qid", "point_id", "dist") for e in ("expr", "arrow"))
        assert a == b
        c, d = (rows(brute.range_count(q, x, 2.0, engine=e, strict=strict), "qid", "cnt") for e in ("expr", "arrow"))
        assert c == d and len(c) == 40


def test_sizes():
    assert [suggest_size(n) for n in (100_000, 200_000, 1_000_000)] == [1024, 1456, 3248]
    assert suggest_size(0) == 0 and suggest_size(5) == 5 and suggest_size(1) == 1
    with warnings.catch_warnings(record=True) as caught:
        warnings.simplefilter("always")
        assert check_params(100, 5, 10) == (5, 10) and caught
    assert check_params(10, 50, 50) == (10, 10)


def test_sample_is_the_same_with_a_threshold(spark):
    pts = points(spark, np.arange(4000.0))
    assert rows(choose_reps(pts, 40), "rep_id", "ordinal") == rows(choose_reps(pts, 40, n=4000), "rep_id", "ordinal")


def test_all_builds_agree(cloud):
    x, _ = cloud
    reps = choose_reps(x, 12)
    cols = ("rep_id", "slot", "point_id", "dist")
    want = rows(build.build_by_sort(x, reps, 9, select="window"), *cols)
    for select in ("heap", "repeat_min"):
        assert rows(build.build_by_sort(x, reps, 9, select=select), *cols) == want
    counted = [(r, slot, p, d) for r in {w[0] for w in want} for slot, (_, _, p, d) in enumerate(sorted((w for w in want if w[0] == r), key=lambda w: w[2]))]
    for options in ({"fanout": 1}, {"fanout": 4}, {"fanout": 15}, {"fanout": 127, "start": "sample"}, {"fanout": 31, "tile_bytes": 600, "start": "sample"}, {"fanout": 15, "start": "sample", "over": 0.5}):
        lists, radii = build.build_by_range_count(x, reps, 9, tol=0, **options)
        assert rows(lists, *cols) == sorted(counted) and (radii.cnt >= 9).all() and (radii.cnt <= 9 * (1 + options.get("over", 0))).all()
    assert rows(plan.build_with_pivots(x, reps, 9), *cols) == want
    assert build.find_radii(x, reps, 9, tol=0, fanout=15).passes < build.find_radii(x, reps, 9, tol=0).passes
    rounds = build.find_radii(x, reps, 9, rounds=3)
    assert set(rounds.rounds) == {3} and (rounds.cnt >= 9).all()
    loose = build.find_radii(x, reps, 9, tol=0.5)
    assert (np.abs(loose.cnt - 9) <= 4.5).all() and loose.passes <= 8
    own = {(r, p) for r, _, p, d in want if d == 0}
    assert own == {(r["rep_id"], r["rep_id"]) for r in reps.collect()}
    others = rows(build.build_by_sort(x, reps, 9, scope="others"), "point_id")
    assert not {p for (p,) in others} & {r for r, _ in own}


def test_copies_and_equal_points(spark):
    dups = points(spark, [(0.0, 0.0)] * 6 + [(1.0, 0.0), (2.0, 0.0), (3.0, 0.0), (4.0, 0.0)])
    reps = points(spark, {0: (0.0, 0.0)}, "rep_id")
    lists, radii = build.build_by_range_count(dups, reps, 3, tol=0)
    assert rows(lists, "slot", "point_id") == [(0, 0), (1, 1), (2, 2)] and radii.cnt[0] >= 3
    assert rows(build.build_by_range_count(dups, reps, 3, tol=0, fanout=9, start="sample")[0], "slot", "point_id") == [(0, 0), (1, 1), (2, 2)]
    assert radii.cnt[0] >= 3 and radii.passes <= build.MAX_ROUNDS
    early = build.find_radii(dups, reps, 3, tol=0, fanout=9, start="sample", over=1.5)
    assert early.passes <= 2 and early.cnt[0] == 6
    kept, _ = build.build_by_range_count(dups, reps, 3, tol=0, overflow="keep")
    assert kept.count() == 6
    same = points(spark, [(1.0, 1.0)] * 5)
    lists, radii = build.build_by_range_count(same, choose_reps(same, 2), 3, tol=0)
    assert lists.groupBy("rep_id").count().where("count <> 3").count() == 0 and radii.passes == 0


@pytest.mark.parametrize("pack_bytes", [64 << 20, 2000])
def test_a_third_of_all_points_are_copies(spark, monkeypatch, pack_bytes):
    """A task passes on a bounded number of the copies at a list's radius, and the lists are
    those of the sort-based build."""
    monkeypatch.setattr(build, "PACK_BYTES", pack_bytes)
    rng = np.random.default_rng(9)
    vecs = [[0.5, 0.5]] * 300 + rng.normal(size=(600, 2)).tolist()
    x = points(spark, dict(enumerate(vecs[i] for i in rng.permutation(900)))).repartition(4)
    reps, s = choose_reps(x, 10), 40
    radii = build.find_radii(x, reps, s, tol=0, fanout=15, start="sample")
    assert radii.cnt.max() >= 300
    packed = build.packed_members(x, reps, radii.frame(spark).select("rep_id", F.col("gamma").alias("radius")), metric("l1"), s=s)
    per_task = s if pack_bytes > 10_000 else 4 * s
    assert packed.groupBy("rep_id").agg(F.sum("size").alias("n")).agg(F.max("n")).first()[0] <= 4 * per_task
    lists, _ = build.build_by_range_count(x, reps, s, tol=0, fanout=15, start="sample")
    assert rows(lists, "rep_id", "point_id", "dist") == rows(build.build_by_sort(x, reps, s), "rep_id", "point_id", "dist")


def test_validation(spark):
    bad = spark.createDataFrame([(None, [1.0, 2.0]), (1, None), (2, [1.0, float("nan")]), (3, [1.0]), (4, [1.0, None]), (5, [1.0, 2.0]), (6, [3.0, 4.0])], "id bigint, vec array<double>")
    with pytest.raises(ValueError):
        P.validate_points(bad)
    good, dim, dropped = P.validate_points(bad, mode="drop")
    assert rows(good, "id") == [(5,), (6,)] and (dim, dropped) == (2, 5)


def test_empty_and_tiny(spark):
    none, one = points(spark, {}), points(spark, [(1.0, 2.0)])
    q = points(spark, [(0.0, 0.0)], "qid")
    for x, want in ((none, 0), (one, 1)):
        assert brute.brute_nn(q, x, hold="points").count() == want
        assert brute.brute_knn(q, x, 3).count() == want
        assert rows(brute.range_count(q, x, 10), "qid", "cnt") == [(0, want)]
        index = RepListIndex.build(x)
        assert index.search(q).count() == want
    assert brute.brute_nn(q.limit(0), one).count() == 0
    assert RepListIndex.build(points(spark, [1, 2, 3, 4, 5])).search(q.limit(0)).count() == 0
    assert rows(RepListIndex.build(one).search(P.as_queries(one), exclude_self=True), "qid") == []


ODD_VECTORS = [(None, [0.0, 0.0]), (100, None), (101, [float("nan"), 0.0]), (102, [None, 0.0]), (103, [float("inf"), 0.0])]


@pytest.mark.parametrize("engine", ["expr", "arrow"])
def test_rows_that_are_no_points_take_no_part(spark, engine):
    """The rule of operators.brute, on both sides and in both engines."""
    rng = np.random.default_rng(1)
    good = [(i, [float(v) for v in rng.normal(size=2)]) for i in range(30)]
    x = spark.createDataFrame(good + ODD_VECTORS, "id bigint, vec array<double>").repartition(3)
    q = spark.createDataFrame([(i + 200, v) for i, v in good[:9]] + [(i and i + 900, v) for i, v in ODD_VECTORS], "qid bigint, vec array<double>")
    clean_x, clean_q = x.where("id < 100"), q.where("qid < 900")
    want = rows(brute.brute_nn(clean_q, clean_x), "qid", "point_id", "dist")
    for hold in ("queries", "points"):
        assert rows(brute.brute_nn(q, x, engine=engine, hold=hold), "qid", "point_id", "dist") == want
    assert rows(brute.brute_knn(q, x, 3, engine=engine), "qid", "point_id") == rows(brute.brute_knn(clean_q, clean_x, 3), "qid", "point_id")
    assert rows(brute.range_search(q, x, 1.0, engine=engine), "qid", "point_id") == rows(brute.range_search(clean_q, clean_x, 1.0), "qid", "point_id")
    assert {r: c for r, c in rows(brute.range_count(q.where("qid is not null"), x, 1.0, engine=engine), "qid", "cnt") if c} == {r: c for r, c in rows(brute.range_count(clean_q, clean_x, 1.0), "qid", "cnt") if c}
    for method in ("sort", "range"):
        index = RepListIndex.build(x.where("id <> 103 or id is null"), n_reps=6, s=30, method=method)
        assert index.meta["n"] == 30 and rows(index.search(q, engine=engine), "qid", "point_id", "dist") == want
    with pytest.raises(ValueError):
        RepListIndex.build(x, bad="fail")


@pytest.mark.parametrize("engine", ["expr", "arrow"])
def test_vectors_of_different_lengths_are_refused(spark, engine):
    x = spark.createDataFrame([(1, [1.0]), (2, [1.0, 2.0, 3.0])], "id bigint, vec array<double>").coalesce(1)
    with pytest.raises(Exception, match="different lengths"):
        brute.brute_nn(points(spark, [(0.0, 0.0)], "qid"), x, engine=engine, hold="queries").collect()


def test_a_task_passes_on_its_k_best_only(spark):
    """Also beyond the size to which Spark's own group limit goes."""
    k, n, asked = 1200, 4000, 5
    rng = np.random.default_rng(2)
    x = points(spark, rng.normal(size=(n, 3)).round(1)).repartition(2)
    q = points(spark, rng.normal(size=(asked, 3)), "qid")
    got = brute.brute_knn(q, x, k)
    assert rows(got, "qid", "pos", "point_id") == rows(brute.brute_knn(q, x, k, engine="expr"), "qid", "pos", "point_id")
    held = BestK(asked, k)
    for at in range(0, n, 500):
        held.offer(slice(0, asked), np.arange(at, at + 500), rng.integers(0, 50, (asked, 500)).astype(float))
        assert held.far.shape == (asked, k) and len(held.rows()[0]) <= asked * k


def test_choice_of_the_k_smallest():
    rng = np.random.default_rng(3)
    for _ in range(50):
        d = rng.integers(0, 6, (4, 30)).astype(float)
        d[rng.random(d.shape) < 0.1] = np.inf
        ids = np.stack([rng.permutation(30) for _ in range(4)])
        k = int(rng.integers(1, 32))
        mask = choose_k(d, ids, k)
        for r in range(4):
            want = sorted((d[r, c], ids[r, c]) for c in range(30) if np.isfinite(d[r, c]))[:k]
            assert sorted((d[r, c], ids[r, c]) for c in np.flatnonzero(mask[r])) == want


def test_only_visited_lists_are_read(spark, cloud):
    """Few queries: the ids of their lists are a filter in the scan of the lists, packed or not."""
    x, q = cloud
    few = q.where("qid < 2")
    for inline in (True, False):
        index = RepListIndex.build(x, n_reps=40, s=10, inline_vectors=inline)
        found = index.search(few)
        text = found._jdf.queryExecution().executedPlan().toString()
        assert "In(rep_id" in text.replace("EqualTo(rep_id", "In(rep_id")
        assert rows(found, "qid", "point_id") == rows(index.search(few, engine="expr"), "qid", "point_id")
        routed = search.route_with_vectors(few, index.reps)
        lists = search.only_visited(index.packed if inline else index.lists, routed, 2)
        assert lists.count() <= (2 if inline else 20)


def test_index_search_shuffles_queries_only(cloud):
    x, q = cloud
    index = RepListIndex.build(x, n_reps=8, s=30)
    text = index.search(q)._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert text.count("Exchange hashpartitioning(rep_id") == 1 and "FlatMapCoGroupsInArrow" in text and "SelectedBucketsCount" in text


def test_grown_index(spark, cloud):
    x, q = cloud
    arrived = points(spark, {1000 + i: v for i, v in enumerate(np.random.default_rng(6).normal(size=(40, 5)))})
    for inline in (True, False):
        index = RepListIndex.build(x, n_reps=12, s=40, inline_vectors=inline)
        radii = index.lists.groupBy("rep_id").agg(F.max("dist").alias("radius"))
        entered = build.members_within(arrived, index.reps, radii)
        grown = index.grown(entered, arrived)
        assert grown.lists.count() == 12 * 40 + entered.count() > 12 * 40
        assert rows(grown.search(q), "qid", "point_id") == rows(grown.search(q, engine="expr"), "qid", "point_id")
        assert any(p >= 1000 for (p,) in rows(grown.search(q), "point_id"))


FAR_AWAY = """
import sys
sys.path.insert(0, {root!r})
import __spark_entry__ as contract
sys.path.remove({root!r})
from pyspark.sql import SparkSession
spark = SparkSession.builder.master("local[2]").config("spark.ui.enabled", "false").config("spark.sql.shuffle.partitions", "2").config("spark.driver.memory", "2g").getOrCreate()
sf, known = "/root/testdata/sf0.001", contract.queries()
assert contract.entry(spark).count() == 110
for name in sys.argv[1:]:
    assert name not in known or known[name](spark, sf).count() > 0
print("fine")
"""


def test_tasks_need_no_copy_of_the_package(tmp_path):
    """Functions and what is broadcast reach the workers by value: another working folder and
    no PYTHONPATH."""
    root = str(Path(__file__).resolve().parent.parent)
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    names = ["brute_knn5", "range_count", "exact_search", "op9_quality", "op10_language"]
    done = subprocess.run([sys.executable, "-c", FAR_AWAY.format(root=root), *names], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=400)
    assert "fine" in done.stdout, done.stderr[-3000:]


def test_limits_where_the_index_is_exact(cloud):
    x, q = cloud
    want = rows(brute.brute_nn(q, x), "qid", "point_id")
    assert rows(RepListIndex.build(x, n_reps=6, s=150).search(q), "qid", "point_id") == want
    full = RepListIndex.build(x, n_reps=10, s=130)
    assert full.lists.select("point_id").distinct().count() == 150
    assert rows(full.search(q, probes=10), "qid", "point_id") == want
    every = RepListIndex.build(x, n_reps=150, s=2)
    assert all(d == 0 for (d,) in rows(every.search(P.as_queries(x)), "dist"))
    assert rows(search.exact_search(q, *search.build_cells(x, choose_reps(x, 9))), "qid", "point_id") == want
    for name in ("l1", "l2", "linf"):
        assert rows(search.kdtree_search(q, x, name, leaf_size=8), "qid", "point_id", "dist") == rows(brute.brute_nn(q, x, name), "qid", "point_id", "dist")


def test_baselines_that_approximate(cloud):
    """Recall against brute force, of neighbours and of their distances."""
    x, q = cloud
    best = {i: d for i, d in rows(brute.brute_nn(q, x, "l2"), "qid", "dist")}
    found = rows(search.lsh_search(q, x, bucket_length=2.0), "qid", "dist")
    assert len(found) == len(best) and np.mean([d <= best[i] + 1e-9 for i, d in found]) >= 0.9
    assert all(d >= best[i] - 1e-9 for i, d in found)
    lone = rows(search.lsh_search(q, x, radius=1e-6), "qid", "dist")  # no partner in reach: exact
    assert np.allclose([d for _, d in lone], [best[i] for i, _ in lone]) and len(lone) == len(best)
    assert rows(search.lsh_search(q, x, radius=1e-6, complete=False), "qid") == []
    true = {i: d for i, d in rows(brute.brute_nn(q, x), "qid", "dist")}
    shares = []
    for overlap in (0.0, 0.4, 1.0):
        got = rows(search.overlap_tree_search(q, x.coalesce(1), leaf_size=20, overlap=overlap), "qid", "dist")
        assert len(got) == len(true) and all(d >= true[i] for i, d in got)
        shares.append(np.mean([d == true[i] for i, d in got]))
    assert shares[0] <= shares[1] <= shares[2] == 1


def test_hot_representatives_are_dealt_out(cloud, monkeypatch):
    x, q = cloud
    index = RepListIndex.build(x, n_reps=8, s=30)
    want = rows(index.search(q), "qid", "point_id", "dist")
    monkeypatch.setattr(search, "QUERIES_PER_TASK", 2)
    assert rows(index.search(q), "qid", "point_id", "dist") == want
    assert rows(index.search_knn(q, 3), "qid", "pos", "point_id") == rows(index.search_knn(q, 3, engine="expr"), "qid", "pos", "point_id")


def test_rank_falls_as_lists_grow(cloud):
    x, q = cloud
    ranks = [measures.avg_rank(measures.rank_of(RepListIndex.build(x, n_reps=n, s=n).search(q), q, x)).first()[0] for n in (13, 26, 45, 150)]
    assert ranks[0] > ranks[2] > ranks[3] == 0
    best = brute.brute_nn(q, x)
    assert measures.error_rate(measures.rank_of(best, q, x)).first()[0] == 0
    assert {r for (r,) in rows(measures.dist_ratio(best, best), "ratio")} == {1.0}


def test_known_answers(spark):
    """Embeddings at sf0.01, holdout split: the values recorded with the fixtures."""
    q, x = P.holdout(P.from_embeddings(spark, "/root/testdata/sf0.01"))
    index = RepListIndex.build(x, method="range", tol=0)
    assert (index.meta["n"], index.meta["n_reps"]) == (390, 64)
    ranks = measures.rank_of(index.search(q), q, x)
    got = ranks.agg(F.sum("rank"), F.count_if(F.col("rank") == 0), F.count("*")).first()
    assert tuple(got) == (146, 48, 110)
    assert measures.coverage(index.lists, x).first()["coverage"] == 1.0
    radii = build.find_radii(x, index.reps, 64, tol=0)
    assert (radii.rounds.min(), radii.rounds.max()) == (5, 17)


def test_save_and_load(spark, line, tmp_path):
    queries = points(spark, [3.4, 8.6], "qid")
    want = rows(line.search(queries), "qid", "point_id", "dist")
    line.save(f"file://{tmp_path}/plain", buckets=3)
    assert rows(load_index(spark, f"file://{tmp_path}/plain").search(queries), "qid", "point_id", "dist") == want
    line.save(f"file://{tmp_path}/bucketed", buckets=3, table="saved_lists")
    loaded = load_index(spark, f"file://{tmp_path}/bucketed", table="saved_lists")
    assert loaded.meta == line.meta | {"buckets": 3, "table": True, "packed": True}
    found = loaded.search(queries)
    assert rows(found, "qid", "point_id", "dist") == want
    plan_text = found._jdf.queryExecution().executedPlan().toString().split("== Initial Plan ==")[0]
    assert plan_text.count("Exchange") == 1 and "Exchange hashpartitioning(rep_id" in plan_text  # the queries; lists are in place
    spark.sql("DROP TABLE saved_lists")


def test_nested_lists(line):
    flat = plan.build_nested(line, 1, 1, levels=1)
    assert rows(flat, "rep_id", "point_id") == rows(line.lists, "rep_id", "point_id")
    deep = plan.build_nested(line, 2, 3)
    assert deep.groupBy("rep_id", "sub_id").count().where("count <> 3").count() == 0


def test_prefix_sums(spark):
    values = spark.createDataFrame([(i, i % 3, i % 7) for i in range(500)], "o bigint, k int, v int").repartition(6)
    want, total = [], 0
    for i in range(500):
        total += i % 7
        want.append((i, total))
    assert rows(build.prefix_sum(values, "o", "v", blocks=9), "o", "running") == want
    assert rows(build.prefix_sum(values, "o", "v", inclusive=False), "o", "running") == [(i, t - i % 7) for i, t in want]
    by_key = build.prefix_sum(values, "o", "v", key="k").where("k = 1").orderBy(F.desc("o")).first()
    assert by_key["running"] == sum(i % 7 for i in range(500) if i % 3 == 1)


def test_representatives_in_portions(cloud):
    x, _ = cloud
    reps = choose_reps(x, 12)
    cols = ("rep_id", "slot", "point_id", "dist")
    want = rows(build.build_by_sort(x, reps, 9), *cols)
    assert rows(build.build_by_sort(x, reps, 9, tile_bytes=150), *cols) == want
    small = build.find_radii(x, reps, 9, tol=0, fanout=7, tile_bytes=300)
    assert (small.gamma == build.find_radii(x, reps, 9, tol=0, fanout=7).gamma).all()


def test_files(spark, cloud, tmp_path):
    x, _ = cloud
    for kind in ("parquet", "json", "csv", "orc"):
        files.write_points(x, f"file://{tmp_path}/{kind}", kind)
        assert rows(files.read_points(spark, f"file://{tmp_path}/{kind}", kind), "id", "vec") == rows(x, "id", "vec")


def test_experiments(spark, sf_dir):
    q, x = experiments.prepared(spark, sf_dir, "embeddings")
    got = experiments.offline_search(q, x, ranked=50, n_reps=32, s=64, fanout=7)
    assert got["n_reps"] == 32 and got["avg_rank"] >= 0 and got["speedup"] > 0
    table = rows(experiments.sweep_lists(q, x, 40), "s", "avg_rank")
    assert [s for s, _ in table] == [20, 40, 80] and table[0][1] > table[2][1]
    assert measures.coverage_approx(RepListIndex.build(x).lists, x).first()["coverage"] > 0.9


def test_reported_workloads(spark, sf_dir):
    """Every experiment runs, and the measures move as they should."""
    q, x = experiments.prepared(spark, sf_dir, "embeddings")
    few = experiments.some_queries(q, 20)
    assert 5 < few.count() < 40
    steps = experiments.growth(few, x, ("4", "g"))
    assert steps[0]["n"] < steps[1]["n"] == 390
    half = experiments.second_configuration(few, x, ranked=20, n_reps=32)
    assert half["tasks"] == 2 and half["avg_rank"] >= 0
    assert experiments.one_core(few, x)["ratio"] > 0 and set(experiments.kernel_check(few, x)) == {"arrow", "gemm", "float32", "gemm_float32", "expr"}
    assert min(experiments.build_ablation(x, size=16).values()) > 0
    easy_q, easy_x = experiments.prepared(spark, sf_dir, "events")
    hard, easy = experiments.hardness(few, x, pivots=16), experiments.hardness(experiments.some_queries(easy_q, 20), easy_x, pivots=16)
    assert easy["open_share"] < 0.8 * hard["open_share"] <= 1


def test_index_of_joined_lines(spark, sf_dir):
    """The 21-d set over all lines: answers are never better than brute force's, mostly equal."""
    from repnn import queries

    q, x = P.holdout(P.from_lines21(spark, sf_dir))
    best = brute.brute_nn(q, x).withColumnRenamed("dist", "best").withColumnRenamed("point_id", "true_id")
    got = queries.QUERIES["one_list_search_line21"](spark, sf_dir).join(best, "qid").collect()
    assert len(got) == q.count() and all(r.dist >= r.best - 1e-5 for r in got)
    assert np.mean([r.dist <= r.best + 1e-5 for r in got]) > 0.6


def test_band_join_equals_range_search(cloud):
    x, _ = cloud
    assert rows(features.band_join(x, x, 1.5), "id_a", "id_b") == rows(features.near_copies(x, 1.5), "id_a", "id_b")


def test_plans(spark, cloud, sf_dir):
    """What must hold at scale: pruned scans, no nested loop in the Arrow paths, one
    exchange of queries against bucketed lists."""
    x, q = cloud
    text = lambda df: df._jdf.queryExecution().toString()
    scan = text(P.from_embeddings(spark, sf_dir))
    assert "ReadSchema: struct<vec_id:bigint,embedding:array<float>>" in scan
    assert "BroadcastHashJoin" in text(P.star_of_lines(spark, sf_dir)) and "CartesianProduct" not in text(P.star_of_lines(spark, sf_dir))
    assert "BroadcastNestedLoopJoin" in text(features.near_copies(x, 1.0, engine="expr")) or "CartesianProduct" in text(features.near_copies(x, 1.0, engine="expr"))
    near = text(brute.brute_nn(q, x))
    assert "NestedLoop" not in near and "Cartesian" not in near and "MapInArrow" in near
    assert "WindowGroupLimit" in text(brute.brute_knn(q, x, 3))
