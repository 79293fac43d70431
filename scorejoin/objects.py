"""Objects that are masks of weighted pixels: joined by the best, or a percentile, of pixel scores.

p_a and p_b are factors of every pixel score, so a pixel of weight p * q is a point, and the best pixel
score of two objects reaches tau exactly if some pair of such points does.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .model import ObjectSet, PointSet, ScoreParams, check_k
from .score import scored
from .shared import stored
from .threshold import band_join
from .topk import best


def from_points(points: PointSet) -> ObjectSet:
    """Each point as an object of one sure pixel."""
    pixel = F.struct(*(F.col(c).cast("double").alias(c) for c in points.coords), F.lit(1.0).alias("q"))
    return ObjectSet(points.df.select(F.col(points.id).alias("id"), F.col(points.p).alias("p"), F.array(pixel).alias("mask")), coords=points.coords)


def object_bounds(objects: ObjectSet) -> DataFrame:
    """Box of each object's pixels and its greatest weight."""
    px = objects.pixels()
    box = [f(c).alias(f"{c}_{n}") for c in objects.coords for n, f in (("lo", F.min), ("hi", F.max))]
    return px.df.groupBy("id").agg(F.count("*").alias("pixels"), *box, F.max("p").alias("weight"))


def merged(objects: ObjectSet) -> tuple[ObjectSet, DataFrame]:
    """Objects of one confidence and mask as one object of the least id, and the rows (class, id) that
    say which object stands for which."""
    from pyspark.sql.window import Window

    df = objects.df.where(F.col(objects.id).isNotNull()).select(F.col(objects.id).cast("long").alias("id"), F.col(objects.p).cast("double").alias("p"), F.sort_array(objects.mask).alias("mask"))
    df = df.withColumn("class", F.min("id").over(Window.partitionBy("p", "mask")))
    kept = stored(df.withColumn("mask", F.when(F.col("id") == F.col("class"), F.col("mask"))), "members")
    return ObjectSet(kept.where(F.col("mask").isNotNull()).select("id", "p", "mask"), coords=objects.coords, q=objects.q), kept.select("class", "id")


def expanded(pairs: DataFrame, of_a: DataFrame, of_b: DataFrame) -> DataFrame:
    """Pairs of classes as the pairs of their members."""
    out = pairs.withColumnsRenamed({"a_id": "a_class", "b_id": "b_class"})
    for side, members in (("a", of_a), ("b", of_b)):
        out = out.join(members.toDF(f"{side}_class", f"{side}_id"), f"{side}_class")
    return out.select("a_id", "b_id", "score")


def _pixel_pairs(a: ObjectSet, b: ObjectSet, params: ScoreParams, tau: float) -> DataFrame:
    return band_join(a.pixels(), b.pixels(), params, tau)


def object_score(a: ObjectSet, b: ObjectSet, params: ScoreParams, pairs: DataFrame, agg: str = "max", q: float = 0.9) -> DataFrame:
    """Scores of the object pairs (a_id, b_id), over all their pixel pairs."""
    pa, pb = a.pixels().bound("a"), b.pixels().bound("b")
    met = scored(pairs.select("a_id", "b_id").join(pa, "a_id").join(pb, "b_id"), len(a.coords), params)
    value = F.max("score") if agg == "max" else F.percentile("score", F.lit(q))
    return met.groupBy("a_id", "b_id").agg(value.alias("score"))


def object_threshold_join(a: ObjectSet, b: ObjectSet, params: ScoreParams, tau: float, agg: str = "max", q: float = 0.9) -> DataFrame:
    """a_id, b_id, score of the object pairs that reach tau. A percentile is never above the best, so
    pairs whose best misses tau are out before all pixel pairs of the rest are scored; equal objects
    are scored once, as all their pixel pairs would be made twice."""
    if agg not in ("max", "percentile"):
        raise ValueError("agg must be max or percentile")
    best_of = lambda a, b: _pixel_pairs(a, b, params, tau).groupBy("a_id", "b_id").agg(F.max("score").alias("score"))
    if agg == "max":
        return best_of(a, b)
    (a, of_a), (b, of_b) = merged(a), merged(b)
    found = object_score(a, b, params, stored(enough_pixels(a, b, params, tau, q), "objects"), "percentile", q).where(F.col("score") >= tau)
    return expanded(stored(found, "objects"), of_a, of_b)


def enough_pixels(a: ObjectSet, b: ObjectSet, params: ScoreParams, tau: float, q: float) -> DataFrame:
    """The object pairs (a_id, b_id) of which so many pixel pairs reach tau as the percentile needs: it lies between
    two of the sorted scores of all pixel pairs, the higher of which must reach tau."""
    of = lambda o, s: o.pixels().bound(s).groupBy(f"{s}_id").agg(F.count("*").alias(f"{s}_pixels"))
    met = _pixel_pairs(a, b, params, tau).groupBy("a_id", "b_id").agg(F.count("*").alias("reaching"))
    n = F.col("a_pixels") * F.col("b_pixels")
    return met.join(of(a, "a"), "a_id").join(of(b, "b"), "b_id").where(F.col("reaching") >= n - F.ceil((n - 1) * F.lit(float(q)) + F.lit(1e-9))).select("a_id", "b_id")


def object_topk(a: ObjectSet, b: ObjectSet, params: ScoreParams, k: int, seed_rows: int = 500) -> DataFrame:
    """The k best object pairs by their best pixel pair. The threshold is the k-th best of distinct
    object pairs among the heaviest pixels; it falls until k object pairs are found."""
    check_k(k)
    pa, pb = a.pixels(), b.pixels()
    top = lambda s, n: s.bound(n).orderBy(F.col(f"{n}_p").desc(), f"{n}_id").limit(seed_rows)
    seeds = scored(top(pa, "a").crossJoin(F.broadcast(top(pb, "b"))), len(a.coords), params).groupBy("a_id", "b_id").agg(F.max("score").alias("score"))
    got = best(seeds, k).agg(F.count("*").alias("n"), F.min("score").alias("s")).first()
    tau = got.s if got.n >= k and got.s else 1e-6
    while True:
        found = stored(best(object_threshold_join(a, b, params, tau * (1 - 1e-12)), k), "objects")
        if found.count() >= k or tau < 1e-300:
            return best(found, k)
        tau *= 1e-6
