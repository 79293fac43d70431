import numpy as np
import pytest
from pyspark.sql import functions as F

from scorejoin import evd, functions, streaming, threshold
from scorejoin.blocks import build_tree
from scorejoin.score import array_distance
from scorejoin.workloads import WORKLOADS

SF = "/root/testdata/sf0.001"


@pytest.mark.parametrize("metric,lp", [("l1", None), ("l2", None), ("linf", None), ("lp", 3.0)])
def test_array_distances(spark, metric, lp):
    df = spark.createDataFrame([([1.0, 2.0, 5.0], [0.0, 4.0, 5.5])], "a array<double>, b array<double>")
    r = df.select(array_distance(F.col("a"), F.col("b"), metric, lp).alias("x"), functions.lp_distance(metric, lp)("a", "b").alias("y")).first()
    want = {"l1": 3.5, "l2": 5.25**0.5, "linf": 2.0, "lp": (1 + 8 + 0.125) ** (1 / 3)}[metric]
    assert r.x == pytest.approx(want) and r.y == pytest.approx(want)


def test_block_of_and_moments(spark):
    z = np.random.default_rng(1).uniform(size=(500, 3))
    tree = build_tree(z, 20)
    df = spark.createDataFrame([(r.tolist(),) for r in z], "z array<double>")
    n = [r["count"] for r in df.groupBy(functions.block_of(tree)("z").alias("b")).count().collect()]
    assert len(n) == tree.leaves and max(n) <= 20
    m = spark.createDataFrame([(float(x),) for x in z[:, 0]], "m double")
    assert m.groupBy().agg(functions.l_moments()("m").alias("l")).first().l == pytest.approx(list(evd.l_moments(m)))


def test_late_and_repeated_rows(spark, tmp_path):
    rows = spark.sql("SELECT * FROM VALUES (1, timestamp'2024-01-01 00:00:00'), (1, timestamp'2024-01-01 00:10:00'), (2, timestamp'2024-01-01 00:20:00') AS t(id, ts)")
    rows.coalesce(1).write.parquet(str(tmp_path / "in"))
    s = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    q = streaming.deduplicated(s, "ts", ["id"]).writeStream.format("memory").queryName("once").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    q.awaitTermination()
    assert sorted(r.id for r in spark.table("once").collect()) == [1, 2]


def test_stream_stream_interval_equals_batch(spark, tmp_path):
    from scorejoin.queries import _timed

    w = WORKLOADS["W1"]
    a, b = _timed(spark, SF)
    tau = w.tau(SF)
    want = sorted((r.a_id, r.b_id) for r in threshold.nlj_join(*w.sides(spark, SF), w.params, tau).collect())
    a.coalesce(1).write.parquet(str(tmp_path / "a")), b.coalesce(1).write.parquet(str(tmp_path / "b"))
    sa, sb = (spark.readStream.schema(x.schema).parquet(str(tmp_path / n)) for x, n in ((a, "a"), (b, "b")))
    q = streaming.stream_interval(sa, sb, w.params, tau).writeStream.format("memory").queryName("met").trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "c")).start()
    q.awaitTermination()
    assert sorted((r.a_id, r.b_id) for r in spark.table("met").collect()) == want
