import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from scorejoin import kernels as K


def _sides(seed: int, dims: int, n: int, m: int, digits: int):
    r = np.random.default_rng(seed)
    xa, xb = np.round(r.uniform(0, 6, (n, dims)), digits), np.round(r.uniform(0, 6, (m, dims)), digits)
    pa, pb = r.uniform(0.01, 1, n) ** 2, r.uniform(0.01, 1, m) ** 2
    if seed % 3 == 0:
        pa[:], pb[: m // 2] = 1.0, 1.0
    return xa, pa, xb, pb


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([1, 2, 3]), st.integers(0, 50), st.integers(0, 50), st.integers(0, 2), st.sampled_from([0.1, 0.5, 2.0, 10.0]), st.sampled_from([1.0, 0.5, 0.1, 0.001]))
def test_kernels_agree_with_brute_force(seed, dims, n, m, digits, lam, share):
    args = (*_sides(seed, dims, n, m, digits), lam, lam * share)
    want = set(zip(*(x.tolist() for x in K.nlj(*args)[:2])))
    for name, kernel in {1: K.KERNELS_1D, 2: K.KERNELS_2D, 3: K.KERNELS_ND}[dims].items():
        if name == "unchecked":
            continue
        ia, ib, count = kernel(*args)
        got = list(zip(ia.tolist(), ib.tolist()))
        assert len(got) == len(set(got)) and set(got) == want, name
        assert count["reported"] == len(want)


@pytest.mark.parametrize("metric,lp", [("l2", None), ("linf", None), ("lp", 3.0)])
def test_metrics(metric, lp):
    args = (*_sides(5, 3, 80, 90, 2), 1.0, 0.05)
    want = set(zip(*(x.tolist() for x in K.nlj(*args, metric, lp)[:2])))
    for kernel in (K.block, K.quadrant_split):
        ia, ib, _ = kernel(*args, metric, lp)
        assert set(zip(ia.tolist(), ib.tolist())) == want


def test_unchecked_faces_report_a_point_outside_its_quadrant():
    # Two equal pyramids, the second displaced to the north; the point lies under the first one's
    # north-east face and behind the second one's, but south of its centre.
    xa, pa = np.array([[0.0, 0.0], [0.0, 2.0]]), np.array([0.9, 0.9])
    xb, pb = np.array([[1.0, 0.5]]), np.array([0.4])
    args = (xa, pa, xb, pb, 1.0, 0.07)
    layered, postchecked, loose = K.orthants(*args), K.face_lists(*args), K.face_lists(*args, mode="unchecked")
    assert layered[0].tolist() == postchecked[0].tolist() == [0]
    assert layered[2]["probed"] == 1 and postchecked[2]["probed"] >= 2 and loose[2]["reported"] >= 2
    assert set(zip(*(x.tolist() for x in K.nlj(*args)[:2]))) == {(0, 0)}


def test_layers_look_at_results_only_and_lists_at_far_more():
    r = np.random.default_rng(4)
    xa, xb = r.uniform(0, 1, (1500, 2)) * (1, 2000), r.uniform(0, 1, (1500, 2)) * (1, 2000)
    args = (xa, r.uniform(0.2, 1, 1500), xb, r.uniform(0.2, 1, 1500), 1.0, 0.05)
    want = K.nlj(*args)[2]["reported"]
    layered, listed = K.orthants(*args)[2], K.face_lists(*args)[2]
    assert layered["probed"] == layered["reported"] == listed["reported"] == want > 100
    assert listed["probed"] > 100 * want


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.integers(1, 4), st.integers(0, 40), st.integers(0, 40))
def test_dominated_equals_brute_force(seed, keys, n, m):
    r = np.random.default_rng(seed)
    a, b = r.integers(0, 6, (n, keys)), r.integers(0, 6, (m, keys))
    ranked = [K._ranked(a[:, d], b[:, d], "right" if d % 2 else "left") for d in range(keys)]
    i, j = K.dominated([x[0] for x in ranked], [x[1] for x in ranked])
    want = {(i, j) for i in range(n) for j in range(m) if all(a[i, d] <= b[j, d] if d % 2 else a[i, d] < b[j, d] for d in range(keys))}
    got = list(zip(i.tolist(), j.tolist()))
    assert len(got) == len(set(got)) and set(got) == want


@pytest.mark.parametrize("dims", [1, 2, 3, 4])
def test_orthants_in_up_to_four_dimensions(dims):
    args = (*_sides(dims, dims, 120, 130, 1), 0.5, 0.02)
    ia, ib, count = K.orthants(*args)
    want = set(zip(*(x.tolist() for x in K.nlj(*args)[:2])))
    assert len(ia) == len(want) and set(zip(ia.tolist(), ib.tolist())) == want and count["probed"] == len(want)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([1, 2, 3]), st.integers(1, 60), st.integers(1, 60), st.integers(1, 30), st.sampled_from([1e-12, 1e-3, 0.1]), st.sampled_from([1, 50, 1 << 18]))
def test_sweep_with_rising_threshold_keeps_the_best(seed, dims, n, m, k, tau, most):
    xa, pa, xb, pb = _sides(seed, dims, n, m, 1)
    trace: list = []
    ia, ib, count = K.topk_sweep(xa, pa, xb, pb, 0.5, tau, k, trace=trace, most=most)
    assert len(set(zip(ia, ib))) == len(ia)
    all_ = K._log_score(xa, pa, xb, pb, 0.5, "l1", None)
    got = sorted(all_[ia, ib], reverse=True)[:k]
    want = [x for x in sorted(all_.ravel(), reverse=True)[:k] if x >= np.log(tau)]
    assert np.allclose(got[: len(want)], want)
    assert all(a[1] < b[1] and a[0] <= b[0] and a[2] <= b[2] and a[3] <= b[3] for a, b in zip(trace, trace[1:]))


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from([1, 2]), st.integers(1, 40), st.integers(1, 40), st.integers(1, 30), st.booleans())
def test_rising_threshold_keeps_the_best(seed, dims, n, m, k, scheduled):
    xa, pa, xb, pb = _sides(seed, dims, n, m, 1)
    trace: list = []
    ia, ib, _ = K.topk(xa, pa, xb, pb, 0.5, 1e-12, k, size=8, scheduled=scheduled, trace=trace)
    s = lambda i, j: K._log_score(xa[[i]], pa[[i]], xb[[j]], pb[[j]], 0.5, "l1", None)[0, 0]
    got = sorted((s(i, j) for i, j in zip(ia, ib)), reverse=True)[:k]
    want = sorted(K._log_score(xa, pa, xb, pb, 0.5, "l1", None).ravel(), reverse=True)[:k]
    reach = [x for x in want if x >= np.log(1e-12)]
    assert np.allclose(got[: len(reach)], reach)
    assert all(a[1] < b[1] for a, b in zip(trace, trace[1:]))


def test_offset_is_what_bases_shrink_by():
    lam, tau, new, p = 0.5, 0.01, 0.03, 0.6
    t = K.TauOffset(tau)
    assert t.rise(new) and not t.rise(tau)
    before, after = ((np.log(p) + np.log(lam) - np.log(x)) / lam for x in (tau, new))
    assert before - after == pytest.approx(t.offset / lam)


def test_counters_skip_hopeless_points():
    xa, pa = np.array([[0.0], [0.0]]), np.array([1.0, 0.1])
    xb, pb = np.array([[0.0]]), np.array([1.0])
    ia, _, count = K.event(xa, pa, xb, pb, 0.5, 0.5)
    assert ia.tolist() == [0] and count["skipped"] == 1 and count["inserted"] == 1
