"""Point and object sets made from the given tables, calibrated thresholds, enlargement."""

from __future__ import annotations

import math
import os
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import ObjectSet, PointSet, ScoreParams


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _micros(ts: str, since: str) -> Column:
    """Whole microseconds between two zone-less times, whatever the session's zone is."""
    return F.expr(f"(datediff(to_date({ts}), date'{since}') * 86400L + hour({ts}) * 3600 + minute({ts}) * 60) * 1000000L + cast(extract(SECOND FROM {ts}) * 1000000 as bigint)")


def skew(n: Column) -> Column:
    """A fixed confidence in (0, 1] with many low and few high values."""
    return F.pow(((n * 7919) % 1000 + 1) / F.lit(1000.0), F.lit(3.0))


def pt_events(spark, sf_dir) -> DataFrame:
    e = table(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("int")
    return e.select(F.col("event_id").alias("id"), F.col("event_type").alias("cls"), (_micros("ts", "2024-01-01") / F.lit(3.6e9)).alias("x"), F.col("value").alias("y"), F.pow((k + 1) / F.lit(100.0), F.lit(3.0)).alias("p"), "user_id", "ts")


def pt_orders(spark, sf_dir) -> DataFrame:
    o = table(spark, sf_dir, "orders")
    return o.select(F.col("o_orderkey").alias("id"), F.col("o_orderstatus").alias("cls"), F.datediff(F.to_date("o_orderdate"), F.lit("1995-01-01").cast("date")).cast("double").alias("x"), (F.col("o_totalprice") / 1000).alias("y"), skew(F.col("o_orderkey")).alias("p"), "o_custkey")


def pt_accounts(spark, sf_dir) -> DataFrame:
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("id"), F.lit("C").alias("cls"), F.col("c_acctbal").alias("x"), F.col("c_nationkey").cast("double").alias("y"))
    s = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), F.lit("S").alias("cls"), F.col("s_acctbal").alias("x"), F.col("s_nationkey").cast("double").alias("y"))
    return c.unionByName(s).withColumn("p", skew(F.col("id")))


def pt_parts(spark, sf_dir) -> DataFrame:
    p = table(spark, sf_dir, "part")
    return p.select(F.col("p_partkey").alias("id"), F.col("p_type").alias("cls"), F.col("p_retailprice").alias("x"), F.col("p_size").cast("double").alias("y"), skew(F.col("p_partkey")).alias("p"))


def pt_vectors(spark, sf_dir) -> DataFrame:
    v = table(spark, sf_dir, "embeddings")
    c = [F.col("embedding")[i].cast("double").alias(n) for i, n in enumerate("xyzw")]
    return v.select(F.col("vec_id").alias("id"), F.when(F.col("label") < 5, "L").otherwise("R").alias("cls"), *c, skew(F.col("vec_id")).alias("p"))


def pt_sources(spark, sf_dir) -> DataFrame:
    """Documents by length, with the smoothed mean quality of their source as confidence."""
    d, l = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    rate = d.select("doc_id", "source").join(l, "doc_id").groupBy("source").agg(((F.sum("quality") + 1) / (F.count("*") + 2)).alias("p"))
    return d.select("doc_id", "lang", "n_chars", "source").join(rate, "source").select(F.col("doc_id").alias("id"), F.col("lang").alias("cls"), F.col("n_chars").cast("double").alias("x"), "p")


def ob_orders(spark, sf_dir) -> DataFrame:
    """Orders as objects, their lines as mask pixels."""
    l = table(spark, sf_dir, "lineitem")
    pixel = F.struct(F.datediff(F.to_date("l_shipdate"), F.lit("1995-01-01").cast("date")).cast("double").alias("x"), F.col("l_quantity").cast("double").alias("y"), (1 - 5 * F.col("l_discount")).alias("q"))
    masks = l.groupBy("l_orderkey").agg(F.collect_list(pixel).alias("mask"))
    o = table(spark, sf_dir, "orders")
    return o.join(masks, F.col("o_orderkey") == F.col("l_orderkey")).select(F.col("o_orderkey").alias("id"), F.col("o_orderstatus").alias("cls"), skew(F.col("o_orderkey")).alias("p"), "mask")


def ob_sessions(spark, sf_dir) -> DataFrame:
    """A user's day as an object, its events as mask pixels."""
    e = pt_events(spark, sf_dir)
    pixel = F.struct("x", "y", F.pow("p", F.lit(1 / 3)).alias("q"))
    g = e.groupBy("user_id", F.to_date("ts").alias("day")).agg(F.collect_list(pixel).alias("mask"), ((F.count_if(F.col("cls") != "error") + 1) / (F.count("*") + 2)).alias("p"))
    return g.select(F.xxhash64("user_id", "day").alias("id"), F.lit("session").alias("cls"), "p", "mask")


@dataclass(frozen=True)
class Workload:
    """Two classes of a point set, the score, and thresholds calibrated to 50-100 pairs by folder."""

    points: object
    a: str
    b: str
    coords: tuple[str, ...]
    params: ScoreParams
    taus: dict[str, float]

    def sides(self, spark: SparkSession, sf_dir: str) -> tuple[PointSet, PointSet]:
        df = self.points(spark, sf_dir)
        return tuple(PointSet(df.where(F.col("cls") == c), coords=self.coords) for c in (self.a, self.b))

    def tau(self, sf_dir: str) -> float:
        return self.taus.get(os.path.basename(sf_dir.rstrip("/")), self.taus["sf0.01"])


def _taus(*t: float) -> dict[str, float]:
    return dict(zip(("sf0.001", "sf0.01", "sf0.1"), t))


# Calibrated thresholds, one a scale factor.
WORKLOADS = {
    "W1": Workload(pt_events, "click", "error", ("x",), ScoreParams(0.5), _taus(0.03357022, 0.2902974, 0.4531998)),
    "W2": Workload(pt_events, "click", "error", ("x", "y"), ScoreParams(0.5), _taus(0.0001736444, 0.04827163, 0.2584601)),
    "W3": Workload(pt_orders, "F", "O", ("x",), ScoreParams(0.1), _taus(0.02554046, 0.07723977, 0.09688744)),
    "W4": Workload(pt_orders, "F", "O", ("x", "y"), ScoreParams(0.1), _taus(0.001001132, 0.03005263, 0.06873761)),
    "W5": Workload(pt_accounts, "C", "S", ("x",), ScoreParams(0.05), _taus(7.329913e-12, 0.005694869, 0.03285761)),
    "W6": Workload(pt_vectors, "L", "R", ("x", "y", "z"), ScoreParams(10.0), _taus(1.402871, 1.598177, 3.815375)),
    "W7": Workload(pt_vectors, "L", "R", ("x", "y", "z"), ScoreParams(10.0, "l2"), _taus(2.170847, 2.48865, 4.587731)),
    "W8": Workload(pt_vectors, "L", "R", ("x", "y", "z"), ScoreParams(10.0, "linf"), _taus(2.723059, 2.944228, 5.257112)),
}
OBJECT_TAUS = {"max": _taus(0.01912054, 0.05028241), "percentile": _taus(0.004825389, 0.0199809)}


def order_objects(spark, sf_dir) -> tuple[ObjectSet, ObjectSet]:
    df = ob_orders(spark, sf_dir)
    return tuple(ObjectSet(df.where(F.col("cls") == c)) for c in ("F", "O"))


def enlarge(points: DataFrame, factor: int, step: float, coords: tuple[str, ...] = ("x",), seed: int = 1) -> DataFrame:
    """``factor`` copies of a point set, each copy moved as a whole by its own offset (a multiple of
    ``step`` an axis, by a hash of copy and seed); the first copy stays. Ids are made new."""
    if factor < 1:
        raise ValueError("factor must be at least 1")
    copies = points.sparkSession.range(factor).withColumnRenamed("id", "copy")
    out = points.crossJoin(F.broadcast(copies))
    for i, c in enumerate(coords):
        shift = F.when(F.col("copy") == 0, 0.0).otherwise(F.lit(step) * (F.pmod(F.col("copy") * 7919 + 104729 * (seed + i), F.lit(997)) - 498))
        out = out.withColumn(c, F.col(c) + shift)
    return out.withColumn("id", F.col("id") * factor + F.col("copy")).drop("copy")


def enlarge_groups(points: DataFrame, factor: int, group: str, coords: tuple[str, ...], seed: int = 1) -> DataFrame:
    """``factor`` copies of a point set in which each group of points (``group``, a whole number) is
    copied and moved by itself: the published way to enlarge, cell by cell. A copy of a group keeps its
    form and goes somewhere into an extent that has ``factor`` times the volume, so density stays; the
    first copy stays where it is. Ids are made new."""
    if factor < 1:
        raise ValueError("factor must be at least 1")
    span = points.agg(*((F.max(c) - F.min(c)).alias(c) for c in coords)).first()
    copies = points.sparkSession.range(factor).withColumnRenamed("id", "copy")
    out = points.crossJoin(F.broadcast(copies))
    for i, c in enumerate(coords):
        room = float(span[c] or 0.0) * (factor ** (1 / len(coords)) - 1)
        share = F.pmod(F.col(group) * 7919 + F.col("copy") * 104729 * (seed + i) + 1299709 * i, F.lit(9973)) / F.lit(9973.0)
        out = out.withColumn(c, F.col(c) + F.when(F.col("copy") == 0, 0.0).otherwise(share * F.lit(room)))
    return out.withColumn("id", F.col("id") * factor + F.col("copy")).drop("copy")


def log_log_slope(rows: list[tuple[float, float]]) -> float:
    """The slope of log y against log x, for time against problem size."""
    xs, ys = [math.log(x) for x, _ in rows], [math.log(y) for _, y in rows]
    mx, my = sum(xs) / len(xs), sum(ys) / len(ys)
    return sum((x - mx) * (y - my) for x, y in zip(xs, ys)) / sum((x - mx) ** 2 for x in xs)
