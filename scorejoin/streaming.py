"""Streaming forms: the sweep line is event time."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .cells import Levels, meet, place_a, place_b
from .model import ScoreParams, check_k, check_tau
from .score import can_match, point_score, reach, scored, widest_reach
from .threshold import RESULT
from .topk import best


def stream_static(static_a: DataFrame, stream_b: DataFrame, params: ScoreParams, tau: float, levels: int = 3) -> DataFrame:
    """A stream of points (b_id, b0, b_p, ..) against a fixed set (a_id, a0, a_p): no state is kept,
    other columns of the stream pass through."""
    check_tau(tau)
    grid = Levels(widest_reach(params.lam, tau), levels)
    keep = static_a.where(can_match(F.col("a_p"), params.lam, tau))
    half = F.greatest(reach(F.col("a_p"), params.lam, tau), F.lit(0.0))
    met = meet(place_b(stream_b.where(can_match(F.col("b_p"), params.lam, tau)), [F.col("b0")], grid), place_a(keep, [F.col("a0")], half, grid), 1)
    return scored(met, 1, params).where(F.col("score") >= tau)


def stream_interval(stream_a: DataFrame, stream_b: DataFrame, params: ScoreParams, tau: float, unit_seconds: float = 3600.0, late: str = "10 minutes") -> DataFrame:
    """Two streams (a_id, a_ts, a_p) and (b_id, b_ts, b_p) whose coordinate is event time: no partner is
    farther than ln(lam / tau) / lam units, so a row's state goes when the watermark has passed that. Rows
    meet by cells of time that are twice as wide: a row of the first stream is in at most two."""
    check_tau(tau)
    far = max(widest_reach(params.lam, tau), 0.0) * unit_seconds + 1
    half = int(far) + 1
    cell = lambda micros: F.floor(micros / F.lit(2_000_000 * half)).cast("long")
    at = F.unix_micros("a_ts")
    a = stream_a.where(can_match(F.col("a_p"), params.lam, tau)).withWatermark("a_ts", late)
    a = a.withColumn("a_cell", F.explode(F.sequence(cell(at - 1_000_000 * half), cell(at + 1_000_000 * half))))
    b = stream_b.where(can_match(F.col("b_p"), params.lam, tau)).withWatermark("b_ts", late).withColumn("b_cell", cell(F.unix_micros("b_ts")))
    span = F.expr(f"interval {half} seconds")
    gap = F.abs(F.unix_micros("a_ts") - F.unix_micros("b_ts")) / F.lit(1e6 * unit_seconds)
    met = a.join(b, (F.col("a_cell") == F.col("b_cell")) & (F.col("b_ts") >= F.col("a_ts") - span) & (F.col("b_ts") <= F.col("a_ts") + span))
    out = met.withColumn("distance", gap).withColumn("score", point_score(F.col("a_p"), F.col("b_p"), F.col("distance"), params.lam))
    return out.where(F.col("score") >= tau).select(*RESULT, "a_ts", "b_ts")


class ContinuousTopK:
    """The k best rows so far of a stream of scored pairs, for ``foreachBatch``: each batch is reduced
    to its k best and merged with the k rows kept. Batches that come again change nothing.

    With ``path`` the k rows are stored after each batch, in one folder a batch, and read back by the next
    run of the query, which so goes on where the last one stopped."""

    def __init__(self, k: int, path: str | None = None, spark: SparkSession | None = None):
        self.k, self.path, self.rows, self.done = check_k(k), path, [], -1
        if path is not None:
            self._restore(spark or SparkSession.getActiveSession())

    def _restore(self, spark: SparkSession) -> None:
        try:
            kept = spark.read.parquet(self.path)
        except AnalysisException:  # nothing stored so far
            return
        last = kept.agg(F.max("batch")).first()[0]
        if last is not None:
            self.rows, self.done = self._sorted(kept.where(F.col("batch") == last).select(*RESULT).collect()), last

    def _sorted(self, rows: list) -> list:
        return sorted({(r.a_id, r.b_id): r for r in rows}.values(), key=lambda r: (-r.score, r.a_id, r.b_id))[: self.k]

    def __call__(self, batch: DataFrame, number: int) -> None:
        if number <= self.done:
            return
        self.rows = self._sorted([*self.rows, *best(batch.select(*RESULT), self.k).collect()])
        if self.path is not None:
            state = batch.sparkSession.createDataFrame([tuple(r[c] for c in RESULT) for r in self.rows], "a_id long, b_id long, distance double, score double")
            state.coalesce(1).write.mode("overwrite").parquet(f"{self.path}/batch={number}")
        self.done = number

    @property
    def tau(self) -> float:
        return self.rows[-1].score if len(self.rows) == self.k else 0.0


def windowed(pairs: DataFrame, ts: str, kind: str = "tumbling", late: str | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """Counts and best scores of matched pairs in time windows, for each value of ``by``: tumbling hours,
    two-hour windows every half hour, or sessions with gaps of up to half an hour (on a stream, sessions
    need a ``by``)."""
    w = {"tumbling": lambda: F.window(ts, "1 hour"), "sliding": lambda: F.window(ts, "2 hours", "30 minutes"), "session": lambda: F.session_window(ts, "30 minutes")}[kind]()
    df = pairs.withWatermark(ts, late) if late else pairs
    return df.groupBy(*by, w.alias("w")).agg(F.count("*").alias("n"), F.max("score").alias("best")).select(*by, F.col("w.start").alias("w_start"), F.col("w.end").alias("w_end"), "n", "best")


def deduplicated(stream: DataFrame, ts: str, keys: list[str], late: str = "1 hour") -> DataFrame:
    """Rows whose keys did not occur within the watermark."""
    return stream.withWatermark(ts, late).dropDuplicatesWithinWatermark(keys)
