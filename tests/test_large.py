"""What keeps queries whole on large tables: pairs are not shuffled, copies are counted and not expanded."""

import datetime
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

import __spark_entry__
from scorejoin import blocks, kernels, metrics, objects, threshold
from scorejoin.model import ObjectSet, PointSet, ScoreParams
from scorejoin.score import scored
from scorejoin.workloads import WORKLOADS, table

SF = "/root/testdata/sf0.001"
QUERIES = __spark_entry__.queries()


@pytest.fixture(scope="session")
def copied(spark, tmp_path_factory):
    """The smallest tables three times over, with shifted keys."""
    root = tmp_path_factory.mktemp("copied") / "sf0.001"
    keys = {"events": ["event_id"], "orders": ["o_orderkey", "o_custkey"], "lineitem": ["l_orderkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"]}
    for name, shifted in keys.items():
        rows = table(spark, SF, name).crossJoin(spark.range(3).withColumnRenamed("id", "copy"))
        rows.withColumns({k: F.col(k) + F.col("copy") * 1_000_000 for k in shifted}).drop("copy").write.parquet(str(root / f"{name}.parquet"))
    return str(root)


def joins(df):
    """How many joins the first physical plan has."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return len(re.findall(r"\b(?:SortMergeJoin|ShuffledHashJoin|BroadcastHashJoin|BroadcastNestedLoopJoin|CartesianProduct)\b", plan))


def test_merged_points_stand_for_all_their_pairs(spark):
    rows = [(1, 0.0, 0.5, "A"), (2, 0.0, 0.5, "A"), (3, 0.0, 0.5, "B"), (4, 1.0, 0.5, "A"), (None, 0.0, 0.5, "A"), (5, float("nan"), 0.5, "A")]
    points = PointSet(spark.createDataFrame(rows, "id long, x double, p double, cls string"))
    got = threshold.band_pairs(points.merged("cls"), points.merged("cls"), ScoreParams(1.0), 0.2)
    assert sorted((r.a_cls, r.b_cls, r.a_id, r.b_id, r.a_n * r.b_n) for r in got.collect()) == [("A", "A", 1, 1, 4), ("A", "A", 4, 4, 1), ("A", "B", 1, 3, 2), ("B", "A", 3, 1, 2), ("B", "B", 3, 3, 1)]
    assert threshold.band_join(points, points, ScoreParams(1.0), 0.2).count() == 10


def test_score_map_shuffles_no_pairs_and_counts_copies(spark, copied):
    assert joins(QUERIES["score_map"](spark, SF)) == 1
    once, thrice = ({(r.quadrant, r.bucket): r.n for r in QUERIES["score_map"](spark, d).collect()} for d in (SF, copied))
    assert once and thrice == {k: 9 * n for k, n in once.items()}


def test_equal_objects_are_scored_once_and_all_their_pairs_are_given(spark):
    schema = "id long, p double, mask array<struct<x:double,y:double,q:double>>"
    masks = [[(0.0, 0.0, 1.0), (1.0, 0.0, 0.5)], [(1.0, 0.0, 0.5), (0.0, 0.0, 1.0)], [(0.0, 0.0, 0.9)]]
    a = ObjectSet(spark.createDataFrame([(i, 0.9, masks[i % 3]) for i in range(6)] + [(9, None, masks[0]), (None, 0.9, masks[0])], schema))
    classes, members = objects.merged(a)
    assert sorted(r.id for r in classes.df.where("p IS NOT NULL").collect()) == [0, 2] and sorted(tuple(r) for r in members.where("id < 9").collect()) == [(0, 0), (0, 1), (0, 3), (0, 4), (2, 2), (2, 5)]
    params = ScoreParams(0.5)
    found = objects.object_threshold_join(a, a, params, 0.1, "percentile")
    every = spark.createDataFrame([(i, j) for i in range(6) for j in range(6)], "a_id long, b_id long")
    want = objects.object_score(a, a, params, every, "percentile").where("score >= 0.1")
    assert sorted(tuple(r) for r in found.collect()) == sorted(tuple(r) for r in want.select("a_id", "b_id", "score").collect()) != []


@pytest.mark.parametrize("metric", ["l1", "l2", "linf"])
def test_undominated_points_make_every_best_score(metric):
    r = np.random.default_rng(5)
    x, p = np.repeat(r.uniform(0, 4, (150, 2)), 4, axis=0), np.repeat(r.uniform(0.01, 1, 150), 4)
    kept = kernels.undominated(x, p, 1.0, metric, chunk=500)
    y, q = r.uniform(-3, 7, (300, 2)), np.ones(300)
    every, few = (kernels.log_scores(x[i], p[i], y, q, ScoreParams(1.0, metric)) for i in (np.arange(600), kept))
    assert len(kept) <= 75 and (every.max(0) == few.max(0)).all()


def test_best_scores_of_block_pairs_meet_few_points(spark):
    params = ScoreParams(0.5)
    rows = [(i, float(i % 7), float(i % 5), 0.9 if i % 100 == 0 else 0.01, i // 500) for i in range(1000)]
    a = spark.createDataFrame(rows, "a_id long, a0 double, a1 double, a_p double, a_block long")
    b = a.toDF("b_id", "b0", "b1", "b_p", "b_block")
    assert blocks.undominated(a, "a", 2, params).count() <= 70
    pairs = blocks.bounded_pairs(blocks.summarize(a, "a", 2), blocks.summarize(b, "b", 2), 2, params)
    got = {(r.a_block, r.b_block): r.s_max for r in blocks.true_best(a, b, pairs, 2, params).collect()}
    want = {(r.a_block, r.b_block): r.s for r in scored(a.crossJoin(b), 2, params).groupBy("a_block", "b_block").agg(F.max("score").alias("s")).collect()}
    assert got == want and len(got) == 4
    shares = sorted(r.m for r in blocks.true_best(a, b, pairs, 2, params).join(pairs, ["a_block", "b_block"]).select((F.col("s_max") / F.col("s_ub")).alias("m")).collect())
    assert sorted(r.m for r in blocks.best_shares(a, b, 2, params).collect()) == pytest.approx(shares, rel=1e-9)


@pytest.mark.parametrize("name,scale", [("quadrant_rollup", 9), ("score_on_distance", 9)])
def test_pairs_are_aggregated_where_they_are_made(spark, copied, name, scale):
    assert joins(QUERIES[name](spark, SF)) == 1
    once, thrice = (sorted(r.n for r in QUERIES[name](spark, d).collect()) for d in (SF, copied))
    assert once and thrice == [scale * n for n in once]


def test_spread_of_scores_by_ranges_equals_that_of_sorted_scores():
    r = np.random.default_rng(2)
    xa, xb, pa, pb = r.uniform(0, 9, 80), r.uniform(0, 9, 90), r.uniform(0.1, 1, 80), r.uniform(0.1, 1, 90)
    na, nb = r.integers(1, 3, 80), r.integers(1, 3, 90)
    s = pa[:, None] * pb[None] * 0.5 * np.exp(-0.5 * np.abs(xa[:, None] - xb[None]))
    ok = s >= 0.05
    every = np.sort(np.repeat(s[ok], (na[:, None] * nb[None])[ok]))
    for most in (10, 10**6):
        n, variance, gap = metrics.ordered_spread(xa, pa, na, xb, pb, nb, 0.5, 0.05, most)
        assert n == len(every) and variance == pytest.approx(every.var(ddof=1)) and gap == pytest.approx(np.diff(every).max())
    assert metrics.ordered_spread(xa[:0], pa[:0], na[:0], xb, pb, nb, 0.5, 0.05) is None
    assert metrics.ordered_spread(np.zeros(1), np.ones(1), np.array([1]), np.zeros(1), np.ones(1), np.array([1]), 0.5, 0.05) == (1, None, None)


def test_score_statistics_shuffles_no_pairs(spark):
    plan = QUERIES["score_statistics"](spark, SF)._jdf.queryExecution().executedPlan().toString()
    assert joins(QUERIES["score_statistics"](spark, SF)) == 0 and "Window" not in plan


def test_baselines_meet_no_nested_loops_of_copies(spark, copied):
    a, b = WORKLOADS["W2"].sides(spark, copied)
    params, tau = WORKLOADS["W2"].params, WORKLOADS["W2"].tau(copied)
    key = lambda df: sorted(tuple(r) for r in df.collect())
    found = key(threshold.merged_nlj_join(a, b, params, tau))
    assert found == key(threshold.nlj_join(a, b, params, tau)) and len(found) >= 9 * 50
    assert "NestedLoop" not in (p := QUERIES["sql_function_accounts"](spark, SF)._jdf.queryExecution().executedPlan().toString()) and "Cartesian" not in p
    loose = threshold.face_join_unchecked(a, b, params, tau)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in loose and "Cartesian" not in loose


def test_counters_hold_no_candidates():
    r = np.random.default_rng(4)
    args = (r.uniform(0, 9, (200, 2)), r.uniform(0.1, 1, 200), r.uniform(0, 9, (200, 2)), r.uniform(0.1, 1, 200), 0.5, 0.05)
    for name, count in kernels.COUNTING.items():
        ia, ib, got = count(*args)
        assert len(ia) == len(ib) == 0 and got == kernels.KERNELS_2D[name](*args)[2] and got["reported"] > 0


def test_model_grids_read_a_table(spark):
    for name in ("evd_cdf_grid", "evd_pdf_grid"):
        df = QUERIES[name](spark, SF)
        assert df.inputFiles() and df.count() == table(spark, SF, "events").count()


def test_pairs_of_all_classes_are_counted(spark):
    rows = [(r.o_orderstatus, r.o_orderkey, float((r.o_orderdate.date() - datetime.date(1995, 1, 1)).days), r.o_totalprice / 1000) for r in table(spark, SF, "orders").collect()]
    cls, (key, x, y) = np.array([r[0] for r in rows]), np.array([r[1:] for r in rows], float).T
    p = ((key * 7919 % 1000 + 1) / 1000) ** 3
    i, j = np.nonzero(p[:, None] * p * 0.1 * np.exp(-0.1 * (np.abs(x[:, None] - x) + np.abs(y[:, None] - y))) >= 0.01)
    got = {(r.a_cls, r.quadrant): r.n for r in QUERIES["quadrant_rollup"](spark, SF).collect()}
    assert got[(None, None)] == len(i) and {c: got[(c, None)] for c in "FOP"} == {c: int((cls[i] == c).sum()) for c in "FOP"}
    assert sum(r.n for r in QUERIES["score_map"](spark, SF).collect()) == len(i) > int(((cls[i] != "O") & (cls[j] != "F")).sum())


@pytest.mark.parametrize("name,workload", [("thr1d_nlj_events", "W1"), ("thr2d_nlj_events", "W2")])
def test_nested_loops_meet_within_cells(spark, copied, name, workload):
    w = WORKLOADS[workload]
    plan = QUERIES[name](spark, copied)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan
    key = lambda df: sorted((r.a_id, r.b_id) for r in df.collect())
    found = key(QUERIES[name](spark, copied))
    assert found == key(threshold.nlj_join(*w.sides(spark, copied), w.params, w.tau(copied))) and len(found) >= 9 * 50


def test_false_positives_of_faces_are_counted_not_made(spark, copied, monkeypatch):
    a, b = WORKLOADS["W2"].sides(spark, SF)
    params, tau = WORKLOADS["W2"].params, WORKLOADS["W2"].tau(SF)
    made = threshold.face_join_unchecked(a, b, params, tau).groupBy("face").agg(F.count("*").alias("n"), F.count_if("false_positive").alias("bad"))
    want = sorted(tuple(r) for r in made.collect())
    assert sorted(tuple(r) for r in threshold.face_counts(a, b, params, tau).collect()) == want and len(want) == 4
    assert sorted(tuple(r) for r in QUERIES["face_unchecked_false_positives"](spark, copied).collect()) == [(i, 9 * n, 9 * bad) for i, n, bad in want]
    monkeypatch.setattr(threshold, "MOST_ROWS", 40)
    assert sorted(tuple(r) for r in threshold.face_counts(a, b, params, tau).collect()) == want


def test_counted_equals_brute_force():
    r = np.random.default_rng(6)
    xa, reach, xb = r.integers(0, 50, 300) / 10, r.integers(0, 30, 300) / 10, np.sort(r.integers(0, 50, 400) / 10)
    west, at, east = kernels.windows(xa, reach, xb)
    dx = xb - xa[:, None]
    key, least, n = r.integers(0, 9, 400) * 1.0, r.integers(-1, 10, 300) * 1.0, r.integers(1, 4, 400)
    for first, end, inside in ((west, at, (dx < 0) & (dx >= -reach[:, None])), (at, east, (dx >= 0) & (dx <= reach[:, None]))):
        assert (end - first == inside.sum(1)).all()
        assert (kernels.counted(key, n, first, end, least) == (inside & (key >= least[:, None])) @ n).all()
    assert [len(w) for w in kernels.windows(xa, reach, xb[:0])] == [300] * 3


def test_best_of_blocks_apart_comes_from_few_points(spark):
    params, r = ScoreParams(0.5), np.random.default_rng(8)
    rows = {s: [(i, *map(float, r.uniform(0, 30, 2)), float(r.uniform(0.01, 1))) for i in range(1500)] for s in "ab"}
    a, b = (blocks.grid_split(spark.createDataFrame(rows[s], f"{s}_id long, {s}0 double, {s}1 double, {s}_p double"), s, 2, (10.0, 15.0) if s == "a" else (12.0, 11.0)) for s in "ab")
    pairs = blocks.bounded_pairs(blocks.summarize(a, "a", 2), blocks.summarize(b, "b", 2), 2, params)
    met = blocks._pairs_of_l1(a, b, pairs, 2, params)
    assert met.count() < 2500 < 1500 * 1500  # of all the pairs of points
    got = {(r.a_block, r.b_block): r.s_max for r in blocks.true_best(a, b, pairs, 2, params).collect()}
    want = {(r.a_block, r.b_block): r.s for r in scored(a.crossJoin(b), 2, params).groupBy("a_block", "b_block").agg(F.max("score").alias("s")).collect()}
    assert got == pytest.approx(want, rel=1e-12) and len(got) == len(want) == 54


def test_fit_over_blocks_needs_no_thinned_blocks(spark, copied, monkeypatch):
    monkeypatch.setattr(blocks, "undominated", None)
    once, thrice = (QUERIES["evd_fit_blocks"](spark, d).first() for d in (SF, copied))
    assert tuple(once) == pytest.approx(tuple(thrice)) and once.kappa != 0


def test_percentiles_are_made_where_enough_pixels_reach(spark):
    r = np.random.default_rng(3)
    pixels = lambda n: [(float(x), float(y), float(w)) for x, y, w in r.uniform(0, 6, (n, 3)) / (1, 1, 6)]
    a = ObjectSet(spark.createDataFrame([(i, 0.9, pixels(1 + i % 5)) for i in range(40)], "id long, p double, mask array<struct<x:double,y:double,q:double>>"))
    params, every = ScoreParams(0.5), spark.createDataFrame([(i, j) for i in range(40) for j in range(40)], "a_id long, b_id long")
    for q in (0.0, 0.5, 0.9, 1.0):
        want = {(r.a_id, r.b_id): r.score for r in objects.object_score(a, a, params, every, "percentile", q).where("score >= 0.1").collect()}
        some = {(r.a_id, r.b_id) for r in objects.enough_pixels(a, a, params, 0.1, q).collect()}
        assert want.keys() <= some and len(some) < 1600
        assert want and {(r.a_id, r.b_id): r.score for r in objects.object_threshold_join(a, a, params, 0.1, "percentile", q).collect()} == want
