import math

import pytest
from pyspark.sql import functions as F

from scorejoin import dnc, evd, metrics, objects, planner, sources, sqlapi, streaming, threshold, topk
from scorejoin.blocks import bounded_pairs, grid_split, range_split, schedule, summarize, true_best, variance_split
from scorejoin.model import ObjectSet, PointSet, ScoreParams
from scorejoin.workloads import WORKLOADS, enlarge, ob_sessions, pt_parts, pt_sources

SF = "/root/testdata/sf0.001"


def pairs(df):
    return sorted((r.a_id, r.b_id) for r in df.collect())


def points(spark, rows, coords=("x",)):
    schema = "id long, " + "".join(f"{c} double, " for c in coords) + "p double"
    return PointSet(spark.createDataFrame(rows, schema), coords=coords)


@pytest.mark.parametrize("name", list(WORKLOADS))
def test_threshold_methods_agree(spark, name):
    w = WORKLOADS[name]
    a, b = w.sides(spark, SF)
    tau = w.tau(SF)
    want = pairs(threshold.nlj_join(a, b, w.params, tau))
    assert 50 <= len(want) <= 100
    assert pairs(threshold.band_join(a, b, w.params, tau)) == want
    assert pairs(threshold.band_join(a, b, w.params, tau, levels=1, maxima=threshold.side_maxima(a, b))) == want
    assert pairs(threshold.sweep_join(a, b, w.params, tau)) == want
    assert pairs(planner.threshold_join(a, b, w.params, tau)) == want


def test_divide_and_conquer_logs_levels(spark):
    w = WORKLOADS["W2"]
    a, b = w.sides(spark, SF)
    log = []
    assert pairs(dnc.dnc_join(a, b, w.params, w.tau(SF), leaf_rows=16, log=log)) == pairs(threshold.nlj_join(a, b, w.params, w.tau(SF)))
    assert log[0]["frontier"] == 1 and metrics.dnc_pairs(spark, log).count() == len(log)
    assert [metrics.dnc_fan_out(d) for d in (1, 2)] == [16, 64]


def test_exact_boundary_zero_reach_and_hopeless(spark):
    a = points(spark, [(1, 0.0, 1.0), (2, 0.0, 0.5), (3, 5.0, 1.0)])
    b = points(spark, [(1, 0.0, 1.0), (2, 5.0, 1.0), (3, 5.5, 1.0)])
    p = ScoreParams(0.5)
    for f in (threshold.nlj_join, threshold.band_join, threshold.sweep_join, dnc.dnc_join):
        assert pairs(f(a, b, p, 0.5)) == [(1, 1), (3, 2)]
    assert threshold.skipped(a, p, 0.5).first().asDict() == {"kept": 2, "skipped": 1}


def test_pair_on_both_axes_is_found_once(spark):
    a = points(spark, [(1, 0.0, 0.0, 1.0)], ("x", "y"))
    b = points(spark, [(i, x, y, 1.0) for i, (x, y) in enumerate([(0.0, 0.0), (1.0, 0.0), (0.0, 1.0), (-1.0, 0.0), (0.0, -1.0)])], ("x", "y"))
    p = ScoreParams(0.5)
    for f in (threshold.quadrant_join, threshold.band_join, threshold.sweep_join_2d, lambda *x: threshold.sweep_join_2d(*x, kernel="postcheck")):
        assert pairs(f(a, b, p, 0.1)) == [(1, i) for i in range(5)]


def test_invalid_input(spark):
    nan = float("nan")
    s = points(spark, [(1, 0.0, 0.0), (2, 0.0, 1.5), (3, nan, 0.5), (4, None, 0.5), (5, 1.0, 0.5), (None, 1.0, 0.5)])
    got = s.validate().first()
    assert (got.n, got.valid, got.nan_rows, got.not_positive, got.above_one) == (6, 1, 1, 1, 1)
    assert pairs(threshold.band_join(s, s, ScoreParams(1.0), 0.01)) == [(5, 5)]
    with pytest.raises(ValueError):
        PointSet(s.df, strict=True).bound("a")
    for bad in (lambda: ScoreParams(0.0), lambda: ScoreParams(1.0, "lp"), lambda: threshold.nlj_join(s, s, ScoreParams(1.0), 0.0), lambda: topk.nlj_topk(s, s, ScoreParams(1.0), 0)):
        with pytest.raises(ValueError):
            bad()
    assert threshold.band_join(s, s, ScoreParams(0.5), 0.6).count() == 0
    empty = PointSet(s.df.limit(0))
    for f in (threshold.band_join, threshold.sweep_join, dnc.dnc_join):
        assert f(empty, s, ScoreParams(1.0), 0.1).count() == 0
    assert planner.choose(empty, s, ScoreParams(1.0), 0.1).strategy == "empty"


@pytest.mark.parametrize("name,k", [("W1", 1), ("W2", 20), ("W4", 100)])
def test_topk_methods_agree(spark, name, k):
    w = WORKLOADS[name]
    a, b = w.sides(spark, SF)
    scores = lambda df: [round(r.score, 12) for r in df.orderBy(F.desc("score")).collect()]
    want = scores(topk.nlj_topk(a, b, w.params, k))
    run = topk.Run()
    assert scores(topk.sweep_topk(a, b, w.params, k)) == want
    assert scores(topk.seeded_topk(a, b, w.params, k, 100)) == want
    assert scores(topk.scheduled_topk(a, b, w.params, k, 64, first=8, run=run)) == want
    assert scores(dnc.dnc_topk(a, b, w.params, k)) == want
    taus = [x["tau"] for x in run.waves]
    assert taus == sorted(taus) and 0 < run.block_survival <= 1 and run.pair_survival <= 1
    assert metrics.survival(spark, run).count() == 1 and metrics.waves(spark, run).count() == len(run.waves)


def test_fewer_than_k(spark):
    w = WORKLOADS["W5"]
    a, b = w.sides(spark, SF)
    assert topk.sweep_topk(a, b, w.params, 100, fill="paper").count() < 100
    assert topk.sweep_topk(a, b, w.params, 100).count() == 100
    tiny = points(spark, [(1, 0.0, 1.0)])
    assert topk.scheduled_topk(tiny, tiny, ScoreParams(1.0), 5, 4).count() == 1
    assert topk.seeded_topk(tiny, tiny, ScoreParams(1.0), 5).count() == 1


def test_blocks_hold_all_rows_and_bound_all_pairs(spark):
    w = WORKLOADS["W2"]
    a, b = w.sides(spark, SF)
    pa, pb = variance_split(a.bound("a"), "a", 2, 32), range_split(b.bound("b"), "b", 5)
    assert pa.count() == a.bound("a").count() and summarize(pa, "a", 2).agg(F.max("a_n")).first()[0] <= 40
    s = bounded_pairs(summarize(pa, "a", 2), summarize(pb, "b", 2), 2, w.params)
    t = true_best(pa, pb, s, 2, w.params).join(s, ["a_block", "b_block"])
    assert t.where("s_max > s_ub OR s_max < s_lb").count() == 0
    g = grid_split(a.bound("a"), "a", 2, (50.0, 20.0))
    for key in ("sample", "evd", "true"):
        assert schedule(g, pb, 2, w.params, key).where("order_key IS NULL").count() == 0


def test_face_variant_is_wrong_and_quadrants_are_not(spark):
    w = WORKLOADS["W2"]
    a, b = w.sides(spark, SF)
    tau = w.tau(SF)
    loose = threshold.face_join_unchecked(a, b, w.params, tau)
    assert loose.where("false_positive").count() > 0
    assert pairs(loose.where("NOT false_positive")) == pairs(threshold.nlj_join(a, b, w.params, tau))


def test_plans_have_no_nested_loops(spark):
    w = WORKLOADS["W4"]
    a, b = w.sides(spark, SF)
    plan = threshold.band_join(a, b, w.params, 0.01)._jdf.queryExecution().executedPlan().toString()
    assert "NestedLoop" not in plan and "Cartesian" not in plan and "Python" not in plan


def test_stored_confidence_floor_reaches_the_scan(spark, tmp_path):
    path = str(tmp_path / "points")
    spark.range(1000).selectExpr("id", "'A' AS cls", "id * 1.0D AS x", "0.0D AS y", "(id + 1) / 1000.0D AS p").write.parquet(path)
    s = PointSet(sources.read_points(spark, path))
    plan = threshold.band_join(s, s, ScoreParams(1.0), 0.5)._jdf.queryExecution().executedPlan().toString()
    assert "GreaterThanOrEqual(p,0.49" in plan


def test_objects(spark):
    p, tau = ScoreParams(0.5), 0.1
    rows_a, rows_b = [(1, 0.0, 0.0, 0.9), (2, 3.0, 1.0, 0.5)], [(7, 0.5, 0.0, 0.8), (8, 3.0, 1.5, 0.9)]
    a, b = points(spark, rows_a, ("x", "y")), points(spark, rows_b, ("x", "y"))
    got = objects.object_threshold_join(objects.from_points(a), objects.from_points(b), p, tau)
    assert pairs(got) == pairs(threshold.nlj_join(a, b, p, tau))
    masks = spark.createDataFrame([(1, 1.0, [(9.0, 0.0, 1.0), (0.0, 0.0, 0.1)])], "id long, p double, mask array<struct<x:double,y:double,q:double>>")
    far = spark.createDataFrame([(2, 1.0, [(0.0, 0.0, 1.0)])], masks.schema)
    best = objects.object_threshold_join(ObjectSet(masks), ObjectSet(far), p, 1e-4).first()
    assert best.score == pytest.approx(max(0.5 * math.exp(-4.5), 0.1 * 0.5))
    low = objects.object_threshold_join(ObjectSet(masks), ObjectSet(far), p, 1e-4, "percentile").first()
    assert low.score <= best.score
    assert objects.object_topk(ObjectSet(masks), ObjectSet(far), p, 3).count() == 1
    assert objects.object_bounds(ObjectSet(masks)).first().pixels == 2
    assert ob_sessions(spark, SF).count() > 0 and pt_sources(spark, SF).count() > 0 and pt_parts(spark, SF).count() == 200


def test_extreme_value_model(spark):
    k, mu, sigma = -0.4, 0.6, 0.2
    grid = spark.range(0, 20_001).select((F.col("id") / 10_000.0).alias("s"))
    area = grid.select(F.sum(evd.pdf(F.col("s"), k, mu, sigma)) / 10_000).first()[0]
    assert area == pytest.approx(1 - math.exp(-((1 + 0.4 * 0.6 / 0.2) ** 2.5)), abs=1e-3)
    assert evd.endpoint(k, mu, sigma) == pytest.approx(1.1) and evd.endpoint(0.1, mu, sigma) == math.inf
    d = spark.createDataFrame([(float(x),) for x in evd.draw(4000, k, mu, sigma)], "m double")
    got = evd.fit(d)
    assert got == pytest.approx((k, mu, sigma), abs=0.05)
    assert evd.mean(*got) == pytest.approx(d.agg(F.avg("m")).first()[0], abs=0.01)


def test_streams_equal_batches(spark, tmp_path):
    w = WORKLOADS["W1"]
    a, b = w.sides(spark, SF)
    tau = w.tau(SF)
    want = pairs(threshold.nlj_join(a, b, w.params, tau))
    bounded = b.bound("b")
    bounded.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(bounded.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    top = streaming.ContinuousTopK(5)
    matched = streaming.stream_static(a.bound("a").cache(), stream, w.params, tau)
    q = matched.writeStream.format("memory").queryName("matched").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c1")).start()
    q.awaitTermination()
    assert pairs(spark.table("matched")) == want
    q = matched.writeStream.foreachBatch(top).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c2")).start()
    q.awaitTermination()
    best = topk.nlj_topk(a, b, w.params, 5).collect()
    assert [(r.a_id, r.b_id) for r in top.rows] == [(r.a_id, r.b_id) for r in best] and top.tau == best[-1].score


def test_sql_functions_and_table_functions(spark):
    sqlapi.register(spark)
    assert spark.sql("SELECT pair_score(1D, 1D, 0D, 0.5D) AS s").first().s == 0.5
    assert spark.sql("SELECT box_distance(0D, 1D, 3D, 4D) AS s").first().s == 2.0
    assert [tuple(r) for r in spark.sql("SELECT * FROM sweep_events(0D, 1D, 1D, exp(-1D)) ORDER BY x").collect()] == [(-1.0, 0), (0.0, 1), (1.0, 3)]
    assert [r.cell for r in spark.sql("SELECT * FROM cover_cells(-0.5D, 2.5D, 1D)").collect()] == [-1, 0, 1, 2]
    assert spark.sql("SELECT * FROM quadrants(0D, 0D, 1D, 1D, 0.5D)").count() == 4


def test_sources_and_sinks(spark, tmp_path):
    sources.register(spark)
    gen = spark.read.format("probpoints").option("rows", 500).option("partitions", 3).load()
    assert gen.count() == 500 and sorted(gen.collect()) == sorted(spark.read.format("probpoints").option("rows", 500).option("partitions", 1).load().collect())
    for fmt in sources.FORMATS:
        sources.write_pairs(gen, str(tmp_path / fmt), fmt)
        assert sources.read_points(spark, str(tmp_path / fmt), fmt).count() == 500
    sources.write_clustered(gen, str(tmp_path / "clustered"), 100.0)
    assert sources.read_clustered(spark, str(tmp_path / "clustered"), 0.3).count() == gen.where("p >= 0.3").count()
    sources.save_bucketed(gen, "bucketed_points", "id", 4)
    assert spark.table("bucketed_points").count() == 500
    sources.write_pairs(gen, "", "noop")


def test_enlarged_copies_and_costs(spark):
    s = points(spark, [(1, 0.0, 1.0), (2, 1.0, 0.5)])
    e = enlarge(s.df, 4, 100.0)
    assert e.count() == 8 and e.select("id").distinct().count() == 8 and e.where("id % 4 = 0 AND x IN (0, 1)").count() == 2
    assert metrics.predicted_cost(10_000, 10_000, 100, 0.1, 5) > metrics.schedule_sort_cost(10_000, 10_000, 100) > 0
    assert metrics.sweep_cost(100, 100, 2) == pytest.approx(200 * (math.log2(100) + 2))
