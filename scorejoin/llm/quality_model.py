"""Ordinal quality model: one score per text, cut by ordered thresholds into grades.

The score is a sum of weights of hashed text features (words without case, runs of punctuation),
each counted once per text. The chance of at most grade k is logistic(threshold k - score); weights
are shared by all grades and thresholds are kept in order (a cumulative-link model). The expected
grade and the tail probability of the top grade follow and are used for selection.

Training uses at most ``Grading.sample`` rated documents (those of least hash, a documented bound)
on the driver; scoring is one narrow pass with a weight table of fixed size.

Grades made from the labels: 0 toxic, 1 low quality, 2 good.

Edge cases: a null or empty text has score 0 and the grade that the thresholds give it; ratings that
are null or outside the range, or of no document, are left out; without any rating all weights are
zero and every document is kept; repeated rows are each scored; other columns pass through ``keep``.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkit as tk


@dataclass(frozen=True)
class Grading:
    """sample: most rated documents used; bits: size of the weight table; seen: sampled documents
    that must have a feature; ridge: weight of the squared weights; least_top: tail probability of
    the top grade from which a document is kept."""

    grades: int = 3
    sample: int = 12_000
    bits: int = 22
    seen: int = 4
    rounds: int = 200
    ridge: float = 1e-3
    rate: float = 0.08
    least_top: float = 0.27


_WORD = np.zeros(256, dtype=bool)
_WORD[128:] = True
for _a, _b in ((48, 58), (65, 91), (97, 123)):
    _WORD[_a:_b] = True
_MARK = ~_WORD & ~tk.IS_SPACE


def features(data: np.ndarray, offs: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """(row, feature) of every distinct feature of every row, ordered."""
    parts = []
    for member, salt in ((_WORD, 0), (_MARK, 0x632BE59BD9B4E019)):
        starts, ends, rows = tk.spans_of(member[data], offs)
        h = tk.span_hashes(data, starts, ends, lower=True) ^ np.uint64(salt)
        parts.append((rows.astype(np.uint64) << np.uint64(bits)) | (h >> np.uint64(64 - bits)))
    both = np.unique(np.concatenate(parts))
    return (both >> np.uint64(bits)).astype(np.int64), (both & np.uint64((1 << bits) - 1)).astype(np.int64)


@dataclass
class Model:
    weights: np.ndarray
    thresholds: np.ndarray

    def tails(self, score: np.ndarray) -> np.ndarray:
        """Chances of more than grade k, for each k but the last; one row per score."""
        return 1 - _logistic(self.thresholds[None, :] - score[:, None])


def _logistic(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def fit(rows: np.ndarray, cols: np.ndarray, grade: np.ndarray, g: Grading) -> Model:
    """The model of greatest penalised likelihood, by Adam over the whole sample.

    ``rows``, ``cols``: the features of each text; grades weigh in by the root of their rarity."""
    weights = np.zeros(1 << g.bits, np.float32)
    start = np.linspace(-1.0, 1.0, g.grades - 1) - 1.0
    if not len(grade):
        return Model(weights, np.full(g.grades - 1, -40.0))
    used, at, times = np.unique(cols, return_inverse=True, return_counts=True)
    often = times >= g.seen
    keep = often[at]
    rows, at = rows[keep], (np.cumsum(often) - 1)[at[keep]]
    used = used[often]
    share = np.bincount(grade, minlength=g.grades) / len(grade)
    mass = 1 / np.sqrt(np.maximum(share, 1e-3))[grade]
    mass /= mass.sum()
    w = np.zeros(len(used))
    steps = np.concatenate((start[:1], np.log(np.maximum(np.diff(start), 1e-3))))
    state = [np.zeros(len(w) + len(steps)) for _ in range(2)]
    for t in range(1, g.rounds + 1):
        theta = steps[0] + np.concatenate(([0.0], np.cumsum(np.exp(steps[1:]))))
        score = np.bincount(rows, w[at], minlength=len(grade))
        cuts = np.concatenate(([-np.inf], theta, [np.inf]))
        with np.errstate(invalid="ignore"):
            hi, lo = _logistic(cuts[grade + 1] - score), _logistic(cuts[grade] - score)
        hi[grade == g.grades - 1], lo[grade == 0] = 1.0, 0.0
        p = np.maximum(hi - lo, 1e-12)
        slope = mass * (hi + lo - 1)
        g_w = -np.bincount(at, slope[rows], minlength=len(w)) + g.ridge * w
        up, down = mass * hi * (1 - hi) / p, mass * lo * (1 - lo) / p
        g_theta = -np.array([up[grade == k].sum() - down[grade == k + 1].sum() for k in range(g.grades - 1)])
        g_steps = np.concatenate(([g_theta.sum()], [g_theta[k + 1 :].sum() * np.exp(steps[k + 1]) for k in range(g.grades - 2)]))
        grad = np.concatenate((g_w, g_steps))
        state[0] = 0.9 * state[0] + 0.1 * grad
        state[1] = 0.99 * state[1] + 0.01 * grad * grad
        move = g.rate * (state[0] / (1 - 0.9**t)) / (np.sqrt(state[1] / (1 - 0.99**t)) + 1e-8)
        w -= move[: len(w)]
        steps = steps - move[len(w) :]
    weights[used] = w
    return Model(weights, steps[0] + np.concatenate(([0.0], np.cumsum(np.exp(steps[1:])))))


def grades(labels: DataFrame) -> DataFrame:
    """(doc_id, grade) from quality and toxic marks; rows with a missing mark are left out."""
    grade = F.when(F.col("toxic") == 1, 0).when(F.col("quality") == 1, 2).otherwise(1)
    return labels.where("doc_id IS NOT NULL AND quality IS NOT NULL AND toxic IS NOT NULL").select("doc_id", grade.cast("int").alias("grade"))


def train(docs: DataFrame, rated: DataFrame, g: Grading = Grading()) -> Model:
    """Fit on at most ``g.sample`` documents of ``rated`` (doc_id, grade)."""
    chosen = rated.where(F.col("grade").between(0, g.grades - 1)).groupBy("doc_id").agg(F.min("grade").alias("grade")).orderBy(F.xxhash64("doc_id"), "doc_id").limit(g.sample)

    def run(batches):
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(1))
            for i, j in tk.steps(offs):
                rows, cols = features(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], g.bits)
                ends = np.concatenate(([0], np.cumsum(np.bincount(rows, minlength=j - i)))).astype(np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i), pa.ListArray.from_arrays(pa.array(ends), pa.array(cols.astype(np.int32)))], ["grade", "cols"])
        tk.release()

    picked = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id").select("grade", "text")
    got = picked.mapInArrow(run, "grade int, cols array<int>").toArrow()
    grade = got.column("grade").to_numpy().astype(np.int64)
    sizes = np.array([len(x) for x in got.column("cols")], dtype=np.int64)
    cols = np.concatenate([np.zeros(0, np.int64), *(x.values.to_numpy() for x in got.column("cols"))]).astype(np.int64)
    return fit(np.repeat(np.arange(len(grade)), sizes), cols, grade, g)


def score(docs: DataFrame, model: Model, g: Grading = Grading()) -> DataFrame:
    """doc_id, score, expected_grade, p_low (grade 0), p_top (top grade), grade (most likely), kept."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        m = sent.value
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(1))
            for i, j in tk.steps(offs):
                rows, cols = features(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], g.bits)
                s = np.bincount(rows, m.weights[cols], minlength=j - i).astype(float)
                tails = m.tails(s)
                chance = np.concatenate((np.ones((j - i, 1)), tails), axis=1) - np.concatenate((tails, np.zeros((j - i, 1))), axis=1)
                out = [s, tails.sum(axis=1), chance[:, 0], tails[:, -1], chance.argmax(axis=1).astype(np.int32), tails[:, -1] >= g.least_top]
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(i, j - i).cast(pa.int64()), *map(pa.array, out)], ["doc_id", "score", "expected_grade", "p_low", "p_top", "grade", "kept"])
        tk.release()

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, score double, expected_grade double, p_low double, p_top double, grade int, kept boolean")


def keep(docs: DataFrame, model: Model, g: Grading = Grading()) -> DataFrame:
    """The rows of ``docs`` that are kept, with all their columns; one narrow pass."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    at = docs.columns.index("text")

    def run(batches):
        m = sent.value
        for batch in batches:
            data, offs = tk.text_bytes(batch.column(at))
            good = np.zeros(batch.num_rows, dtype=bool)
            for i, j in tk.steps(offs):
                rows, cols = features(data[offs[i] : offs[j]], offs[i : j + 1] - offs[i], g.bits)
                good[i:j] = m.tails(np.bincount(rows, m.weights[cols], minlength=j - i))[:, -1] >= g.least_top
            yield batch.filter(pa.array(good))
        tk.release()

    return docs.mapInArrow(run, docs.schema)
