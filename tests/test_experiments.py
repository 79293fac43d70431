import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from scorejoin import blocks, evd, experiments, kernels, metrics, planner, shared, streaming, threshold, topk, workloads
from scorejoin.model import PointSet, ScoreParams
from scorejoin.score import log_score, probe_keys
from scorejoin.workloads import WORKLOADS

SF = "/root/testdata/sf0.001"


def rows_of(df):
    return sorted((r.a_id, r.b_id) for r in df.collect())


def test_threshold_methods_over_sizes(spark):
    out = experiments.threshold_methods(spark, SF, factors=(1, 4), warm=False).collect()
    assert {r.method for r in out} == {"sweep", "cells", "dnc", "nlj"} and {r.factor for r in out} == {1, 4}
    for factor in (1, 4):
        assert len({r.results for r in out if r.factor == factor}) == 1 and all(r.results > 0 for r in out)
    sizes = {r.factor: r.pairs for r in out}
    assert sizes[4] == 16 * sizes[1]
    fit = metrics.slopes(spark.createDataFrame([("m", 10, 1.0), ("m", 100, 10.0), ("m", 1000, 100.0)], "method string, pairs long, seconds double")).first()
    assert fit.power == pytest.approx(1.0) and fit.fit == pytest.approx(1.0) and workloads.log_log_slope([(10, 1), (100, 10)]) == pytest.approx(1.0)


def test_topk_methods_over_sizes(spark):
    out = experiments.topk_methods(spark, SF, block_rows=64, factors=(1,), nlj_pairs=10**9, warm=False).collect()
    assert {r.method for r in out} == {"scheduled_nlj", "scheduled_dnc", "scheduled_sweep", "sweep", "seeded", "nlj"}
    assert all(r.results == 20 for r in out) and max(r.kth for r in out) == pytest.approx(min(r.kth for r in out))


def test_larger_blocks_mean_fewer_pairs_of_them(spark):
    out = experiments.block_sizes(spark, SF, sizes=(16, 64, 32768)).orderBy("block_rows").collect()
    assert [r.block_pairs for r in out] == sorted((r.block_pairs for r in out), reverse=True) and out[-1].block_pairs == 1
    assert out[0].pair_survival < out[-1].pair_survival == 1 and len({round(r.tau, 12) for r in out}) == 1


def test_thresholds_rise_and_a_schedule_needs_fewer_pairs(spark):
    out = experiments.threshold_rise(spark, SF, block_rows=16).collect()
    planned = sorted((r for r in out if r.method == "scheduled"), key=lambda r: r.step)
    assert planned[0].examined == 0 and all(a.tau <= b.tau and a.seconds <= b.seconds for a, b in zip(planned, planned[1:]))
    cells = {}
    for r in sorted((r for r in out if r.method == "sweep"), key=lambda r: (r.cell, r.step)):
        cells.setdefault(r.cell, []).append(r)
    assert cells and all(a.tau < b.tau and a.examined <= b.examined and a.seconds <= b.seconds for c in cells.values() for a, b in zip(c, c[1:]))
    a, b = WORKLOADS["W2"].sides(spark, SF)
    assert planned[-1].examined < metrics.problem_size(a, b).first().pairs / 2


def test_shape_falls_with_the_size_of_blocks(spark):
    out = experiments.evd_sweep(spark, SF, block_rows=(8, 64)).orderBy("block_rows").collect()
    assert out[0].block_pairs > out[1].block_pairs and out[0].kappa > out[1].kappa and out[0].mean_share < out[1].mean_share


def test_one_to_four_dimensions(spark):
    out = experiments.dimensions(spark, SF).collect()
    for d in (1, 2, 3, 4):
        assert len({r.results for r in out if r.dims == d}) == 1 and {r.fan_out for r in out if r.dims == d} == {4 ** (d + 1)}


def test_groups_keep_their_form_when_copied(spark):
    p = spark.createDataFrame([(1, 7, 0.0, 0.0, 0.5), (2, 7, 1.0, 2.0, 0.5), (3, 8, 10.0, 10.0, 0.5)], "id long, g long, x double, y double, p double")
    big = workloads.enlarge_groups(p, 4, "g", ("x", "y")).collect()
    at = {r.id: r for r in big}
    assert len(at) == 12
    for copy in range(4):
        one, two = at[4 + copy], at[8 + copy]
        assert two.x - one.x == pytest.approx(1.0) and two.y - one.y == pytest.approx(2.0)
    assert len({(r.x, r.y) for r in big}) > 6 and max(r.x for r in big) <= 20


def test_hot_cells_are_split_without_loss(spark):
    r = np.random.default_rng(3)
    rows = [(i, float(x), float(y), float(p)) for i, (x, y, p) in enumerate(zip(r.uniform(0, 0.5, 900), r.uniform(0, 0.5, 900), r.uniform(0.1, 1, 900)))]
    df = spark.createDataFrame(rows, "id long, x double, y double, p double")
    a, b = PointSet(df.where("id < 500"), coords=("x", "y")), PointSet(df.where("id >= 500"), coords=("x", "y"))
    params = ScoreParams(1.0)
    want = rows_of(threshold.nlj_join(a, b, params, 0.5))
    assert len(want) > 100 and rows_of(threshold.sweep_join_2d(a, b, params, 0.5, most=60)) == want
    grid = threshold.Levels(10.0, 1)
    pa, pb = threshold.place_a(a.bound("a"), [F.col("a0")], F.lit(0.1), grid), threshold.place_b(b.bound("b"), [F.col("b0")], grid)
    sa, sb, keys = threshold.bounded(pa, pb, ["level", "k0"], 60)
    assert keys == ["level", "k0", "part"]
    for side in (sa, sb):
        assert max(r["count"] for r in side.groupBy(*keys).count().collect()) < 120
    assert [r.score for r in topk.best(topk.scored(topk._swept(a, b, params, 10, 1e-6, 60).where("a_id IS NOT NULL"), 2, params), 10).collect()] == [r.score for r in topk.nlj_topk(a, b, params, 10).collect()]


def test_a_wave_reads_the_folders_of_its_blocks_only(spark):
    a, b = WORKLOADS["W2"].sides(spark, "/root/testdata/sf0.01")
    pa = blocks.laid_out(a.bound("a"), "a", 2, 64)
    pb = blocks.laid_out(b.bound("b"), "b", 2, 64)
    coarse = pa.select("a_coarse").distinct().count()
    assert 3 <= coarse <= 256
    plan, (pairs, points) = blocks.schedule_tiers(pa, pb, 2, WORKLOADS["W2"].params, "upper", 0.05)
    assert points == metrics.problem_size(a, b).first().pairs and plan.count() < pairs / 2
    whole = blocks.bounded_pairs(blocks.summarize(pa, "a", 2), blocks.summarize(pb, "b", 2), 2, WORKLOADS["W2"].params).where("s_ub >= 0.05")
    assert sorted((r.a_block, r.b_block, r.s_ub) for r in plan.collect()) == sorted((r.a_block, r.b_block, r.s_ub) for r in whole.collect())
    rows = plan.orderBy(F.col("s_ub").desc()).limit(1).collect()
    side = topk.wave_side(pa, "a", F.broadcast(spark.createDataFrame([(0, rows[0].a_block, rows[0].b_block)], "pair long, a_block long, b_block long")), rows)
    plan_text = side._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [" in plan_text and "a_coarse" in plan_text.split("PartitionFilters: [")[1].split("]")[0]
    assert side.count() == rows[0].a_n


@pytest.mark.parametrize("split", ["variance", "range"])
def test_fewer_pairs_than_k_and_empty_sides(spark, split):
    df = spark.createDataFrame([(1, 0.0, 1.0), (2, 1e6, 0.5), (3, 3.0, 0.7)], "id long, x double, p double")
    a, none = PointSet(df.where("id < 3")), PointSet(df.where("id > 9"))
    got = topk.scheduled_topk(a, PointSet(df.where("id = 3")), ScoreParams(0.5), 5, 1, split=split, fill="paper").collect()
    assert [(r.a_id, r.b_id) for r in got] == [(1, 3)]
    assert topk.scheduled_topk(a, none, ScoreParams(0.5), 5, 1, split=split, fill="paper").count() == 0


def test_planned_topk_and_reasons(spark):
    a, b = WORKLOADS["W2"].sides(spark, "/root/testdata/sf0.01")
    want = [(r.a_id, r.b_id) for r in topk.seeded_topk(a, b, WORKLOADS["W2"].params, 20).collect()]
    assert [(r.a_id, r.b_id) for r in planner.topk_join(a, b, WORKLOADS["W2"].params, 20, 512).collect()] == want


def test_log_score_and_keys(spark):
    r = spark.range(1).select(log_score(F.lit(0.5), F.lit(1e-300), F.lit(1e4), 0.5).alias("s")).first()
    assert r.s == pytest.approx(math.log(0.5) + math.log(1e-300) + math.log(0.5) - 5000)
    left, right = probe_keys(F.lit(3.0), F.lit(0.5), 0.5)
    k = spark.range(1).select(left.alias("l"), right.alias("r")).first()
    assert k.l == pytest.approx(3 + math.log(0.5) / 0.5) and k.r == pytest.approx(3 - math.log(0.5) / 0.5)


def test_moments_by_ranges_equal_those_by_ranks(spark):
    x = np.sort(evd.draw(3000, -0.3, 0.5, 0.1))
    x[100:200] = x[100]
    j, n = np.arange(len(x)), len(x)
    b0, b1, b2 = x.mean(), (x * j).mean() / (n - 1), (x * j * (j - 1)).mean() / ((n - 1) * (n - 2))
    want = (b0, 2 * b1 - b0, (6 * b2 - 6 * b1 + b0) / (2 * b1 - b0))
    df = spark.createDataFrame([(float(v),) for v in np.random.default_rng(0).permutation(x)] + [(None,)], "m double")
    assert evd.l_moments(df) == pytest.approx(want)
    k, m, s = evd.fit(df)
    assert evd.deviation(k, m, s) == pytest.approx(np.std(x), rel=0.1)


def test_counters_of_methods(spark):
    a, b = WORKLOADS["W2"].sides(spark, "/root/testdata/sf0.01")
    w = WORKLOADS["W2"]
    got = {(r.kernel, r.counter): r.amount for r in metrics.counters(a, b, w.params, w.tau("/x/sf0.01"), ["orthants", "postcheck"]).collect()}
    assert got["orthants", "probed"] == got["orthants", "reported"] == got["postcheck", "reported"] < got["postcheck", "probed"] / 2
    place = metrics.placement(a, b, w.params, w.tau("/x/sf0.01")).first()
    assert place.results == 81 <= place.candidates and place.a_rows <= place.a_placed <= 4 * place.a_rows and place.b_placed == 3 * place.b_rows


def test_resident_entries_stay_below_the_open_bases():
    x = np.arange(1000.0)[:, None]
    p = np.full(1000, 0.5)
    count = kernels.event(x, p, x, p, 1.0, 0.1)[2]
    assert count["resident"] <= 4 and count["inserted"] == 1000


def test_no_shared_folder_is_an_error_on_a_cluster():
    class Conf:
        def __init__(self, **kw):
            self.kw = kw

        def get(self, key, default=None):
            return self.kw.get(key, default)

    class Session:
        def __init__(self, **kw):
            self.conf = Conf(**kw)

    assert shared.shared_root(Session(**{"spark.master": "local[4]"})).startswith("file:")
    assert shared.shared_root(Session(**{"spark.master": "yarn", "spark.checkpoint.dir": "hdfs:///x/"})) == "hdfs:///x"
    for master in ("yarn", "local-cluster[2,1,1024]", "spark://h:7077"):
        with pytest.raises(ValueError):
            shared.shared_root(Session(**{"spark.master": master}))


def test_continuous_topk_goes_on_after_a_restart(spark, tmp_path):
    path = str(tmp_path / "state")
    rows = [(i, -i, 1.0, float((i * 37) % 100) / 100) for i in range(1, 61)]
    parts = [spark.createDataFrame(rows[i : i + 20], "a_id long, b_id long, distance double, score double") for i in (0, 20, 40)]
    first = streaming.ContinuousTopK(5, path, spark)
    first(parts[0], 0), first(parts[1], 1)
    second = streaming.ContinuousTopK(5, path, spark)
    assert second.done == 1 and second.rows == first.rows
    second(parts[1], 1), second(parts[2], 2)
    want = sorted(rows, key=lambda r: (-r[3], r[0]))[:5]
    assert [tuple(r) for r in second.rows] == want and second.tau == want[-1][3] and streaming.ContinuousTopK(5, path, spark).rows == second.rows


def _stream(spark, df, path, files):
    for i, part in enumerate(files):
        df.where(part).coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def _run(spark, stream, name, where, mode="append"):
    q = stream.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", where).start()
    q.awaitTermination()
    return spark.table(name).collect()


def test_windows_on_a_stream(spark, tmp_path):
    df = spark.sql("SELECT id % 2 AS k, timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, id * 7) AS ts, id / 100.0D AS score FROM range(60) WHERE id < 20 OR id > 30")
    for kind in ("tumbling", "sliding", "session"):
        stream = _stream(spark, df, str(tmp_path / kind), ["true"])
        got = _run(spark, streaming.windowed(stream, "ts", kind, "0 minutes", ("k",)), f"w_{kind}", str(tmp_path / f"c_{kind}"))
        want = sorted(tuple(r) for r in streaming.windowed(df, "ts", kind, by=("k",)).collect())
        # A window is given out once the watermark, the time of the last row, has passed its end.
        last = df.agg(F.max("ts")).first()[0]
        assert sorted(tuple(r) for r in got) == [r for r in want if r[2] <= last] != [], kind


def test_late_rows_and_state_that_went(spark, tmp_path):
    at = lambda m: f"timestamp'2024-01-01 00:00:00' + make_interval(0, 0, 0, 0, 0, {m})"
    path = str(tmp_path / "in")
    for i, (n, minutes) in enumerate([(1, 0), (2, 300), (4, 301), (3, 10), (1, 305)]):
        part = spark.sql(f"SELECT {n}L AS id, {at(minutes)} AS ts")
        part.coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema("id long, ts timestamp").option("maxFilesPerTrigger", 1).parquet(path)
    got = _run(spark, streaming.deduplicated(stream, "ts", ["id"], "1 hour"), "dedup", str(tmp_path / "c"))
    # A file a batch, in the order they were written; a batch drops what was late when the one before it
    # began. So 3 is hours late and dropped, and the state of 1 is long gone.
    assert sorted(r.id for r in got) == [1, 1, 2, 4]
