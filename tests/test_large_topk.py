"""Cells and blocks in which nearly every pair reaches the threshold."""

import numpy as np
import pandas as pd
import pytest

from scorejoin import kernels, threshold, topk
from scorejoin.model import PointSet, ScoreParams


def _points(seed, n=3000):
    r = np.random.default_rng(seed)
    return r.uniform(0, 60, (n, 2)), r.uniform(0.01, 1, n) ** 3


@pytest.mark.parametrize("copies", [1, 30])
def test_kernels_look_at_few_pairs_once_k_are_known(copies):
    (xa, pa), (xb, pb) = _points(1), _points(2)
    xa, pa = np.repeat(xa[: 3000 // copies], copies, axis=0), np.repeat(pa[: 3000 // copies], copies)
    s = kernels._log_score(xa, pa, xb, pb, 0.5, "l1", None)
    want = np.sort(s, axis=None)[-20:]
    for f, most in ((kernels.topk_sweep, 0.1), (kernels.quadrant_split, 0.02)):
        ia, ib, count = f(xa, pa, xb, pb, 0.5, 1e-6, k=20)
        assert np.sort(s[ia, ib])[-20:] == pytest.approx(want, abs=1e-12)
        assert {(i, j) for i, j in np.argwhere(s >= want[0])} <= set(zip(ia, ib))
        assert count["probed"] < most * s.size and len(ia) < 20 + 30 * copies


@pytest.mark.parametrize("inner", ["nlj", "dnc", "sweep"])
def test_others_of_a_wave_meet_the_threshold_of_its_best_pair(spark, inner, monkeypatch):
    (xa, pa), (xb, pb) = _points(3, 2000), _points(4, 2000)
    sides = [PointSet(spark.createDataFrame([(i, *map(float, x), float(p)) for i, (x, p) in enumerate(zip(*side))], "id long, x double, y double, p double"), coords=("x", "y")) for side in ((xa, pa), (xb, pb))]
    calls, join = [], topk._join_wave
    monkeypatch.setattr(topk, "_join_wave", lambda *a: calls.append((len(a[3]), a[7])) or join(*a))
    got = topk.scheduled_topk(*sides, ScoreParams(0.5), 20, 256, inner, seed=False).collect()
    s = kernels._log_score(xa, pa, xb, pb, 0.5, "l1", None)
    order = np.argsort(-s, axis=None)[:20]
    assert [(r.a_id, r.b_id) for r in got] == [divmod(int(n), len(xb)) for n in order]
    assert calls[0] == (1, 1e-6) and all(tau > 1e-6 for _, tau in calls[1:]) and len(calls) > 1, calls


@pytest.mark.parametrize("dims,metric", [(1, "l1"), (2, "l1"), (3, "linf")])
def test_kernels_get_parts_of_bounded_pairs(dims, metric):
    (xa, pa), (xb, pb) = _points(5, 400), _points(6, 300)
    xa, xb = (np.column_stack((x, x[::-1]))[:, :dims] / 30 for x in (xa, xb))
    params, tau = ScoreParams(0.5, metric), 0.02
    near = np.abs(xa[:, None, 0] - xb[None, :, 0]) <= (np.log(pa * 0.5 / tau) / 0.5)[:, None]
    seen = np.zeros((400, 300), int)
    for at, to in threshold.in_parts(xa, pa, xb, params, tau, lambda: 1000):
        seen[np.ix_(at, to)] += 1
        assert near[np.ix_(at, to)].sum() <= 1000
    s = np.exp(kernels._log_score(xa, pa, xb, pb, 0.5, metric, None))
    assert (seen[s >= tau] == 1).all() and (s >= tau).sum() > 5000 and seen.max() == 1


def test_dense_cells_are_swept_in_frames_of_bounded_rows(spark):
    (xa, pa), (xb, pb) = _points(7, 2500), _points(8, 2500)
    pa, pb = pa**0.1, pb**0.1
    sides = [PointSet(spark.createDataFrame([(i, float(x[0]) / 30, float(p)) for i, (x, p) in enumerate(zip(*side))], "id long, x double, p double")) for side in ((xa, pa), (xb, pb))]
    want = int((np.exp(kernels._log_score(xa[:, :1] / 30, pa, xb[:, :1] / 30, pb, 0.5, "l1", None)) >= 0.1).sum())
    assert threshold.sweep_join(*sides, ScoreParams(0.5), 0.1, "orthants").count() == want > 5_000_000
    run, _ = threshold.run_parts("orthants", kernels.KERNELS_1D, 1, ScoreParams(0.5), 0.1)
    both = pd.concat([pd.DataFrame({"side": n, "id": np.arange(2500), "x0": x[:, 0] / 30, "p": p}) for n, x, p in ((0, xa, pa), (1, xb, pb))])
    frames = [len(f) for f in run(iter([both]))]
    assert max(frames) <= threshold.FRAME_ROWS and sum(frames) == want
