"""What runs inside one cell or one pair of blocks, on numpy arrays.

Kernels return candidate pairs as two index arrays and counters; distances, scores and the final
comparison are left to one column expression, so all methods agree to the bit. ``slack`` widens the
tests a little, so no pair is lost to rounding.

Counters: inserted, skipped (hopeless points of the first set), probes, probed (entries looked at),
reported (candidates), resident (entries held at once, at most).
"""

from __future__ import annotations

import heapq
import itertools
import math
import time
from bisect import bisect_left, bisect_right, insort
from collections import Counter

import numpy as np

SLACK = 1e-9


def pair_distance(xa: np.ndarray, xb: np.ndarray, metric: str, lp: float | None) -> np.ndarray:
    gap = np.abs(xa - xb)
    if gap.shape[-1] == 1:
        return gap[..., 0]
    if metric == "l1":
        return gap.sum(-1)
    if metric == "l2":
        return np.sqrt((gap * gap).sum(-1))
    if metric == "linf":
        return gap.max(-1)
    return (gap**lp).sum(-1) ** (1 / lp)


def _log_score(xa, pa, xb, pb, lam, metric, lp) -> np.ndarray:
    return np.log(pa)[:, None] + np.log(pb)[None, :] + math.log(lam) - lam * pair_distance(xa[:, None, :], xb[None, :, :], metric, lp)


def log_scores(xa, pa, xb, pb, params) -> np.ndarray:
    """The logs of the scores of all pairs."""
    return _log_score(xa, pa, xb, pb, params.lam, params.metric, params.lp)


def undominated(x: np.ndarray, p: np.ndarray, lam: float, metric: str = "l1", lp: float | None = None, chunk: int = 1 << 20) -> np.ndarray:
    """Indices of the points that can be one of a best pair: of equal points the first, and no point that
    another one beats at every partner, being surer by more than the decay over the gap between them. Points
    are taken in falling confidence, so the one that beats a point is kept before it or is beaten itself; the
    margin leaves all near ties in."""
    _, first = np.unique(np.column_stack((x, p)), axis=0, return_index=True)
    order = first[np.argsort(-p[first], kind="stable")]
    w = np.log(p)
    kept, at, step = np.zeros(0, np.int64), 0, 64
    while at < len(order):
        new = order[at : at + min(step, max(1, chunk // max(1, len(kept))))]
        at, step = at + len(new), min(step * 2, 1024)

        def free(of: np.ndarray, by: np.ndarray) -> np.ndarray:
            reach = w[by][None, :] - lam * pair_distance(x[of][:, None, :], x[by][None, :, :], metric, lp)
            return ~(reach > w[of][:, None] + SLACK).any(axis=1)

        if len(kept):
            new = new[free(new, kept)]
        kept = np.concatenate((kept, new[free(new, new)]))
    return kept


def facing(x: np.ndarray, p: np.ndarray, lam: float, towards: tuple[int, ...]) -> np.ndarray:
    """Indices of the points of a block that can make its best pair with a block that lies above (1) or below (-1) it
    along the axes, with at most one axis along which they overlap (0); L1. The decay along the other axes is
    part of a point's own weight, so one point is the best of all for any partner, or those are left that no
    other one beats along the free axis."""
    weight = np.log(p) + lam * (x * np.array(towards)).sum(axis=1)
    free = [i for i, c in enumerate(towards) if c == 0]
    if not free:
        return np.array([weight.argmax()])
    order = np.lexsort((weight, x[:, free[0]]))
    t, weight = lam * x[order, free[0]], weight[order]
    rising, falling = weight + t, weight - t
    kept = (rising >= np.maximum.accumulate(rising) - SLACK) & (falling >= np.maximum.accumulate(falling[::-1])[::-1] - SLACK)
    kept[1:] &= (t[1:] != t[:-1]) | (weight[1:] != weight[:-1])
    return order[kept]


def best_pair(xa: np.ndarray, pa: np.ndarray, xb: np.ndarray, pb: np.ndarray, params, size: int = 512) -> tuple[int, int]:
    """The pair of the best score: both sides in falling confidence, a chunk with a chunk, until the confidences
    alone cannot reach the best found."""
    oa, ob = np.argsort(-pa, kind="stable"), np.argsort(-pb, kind="stable")
    wa, wb = np.log(pa[oa]), np.log(pb[ob])
    most, found = -np.inf, (int(oa[0]), int(ob[0]))
    for i in range(0, len(oa), size):
        for j in range(0, len(ob), size):
            if wa[i] + wb[j] + math.log(params.lam) <= most - SLACK:
                break
            at, to = oa[i : i + size], ob[j : j + size]
            s = log_scores(xa[at], pa[at], xb[to], pb[to], params)
            if s.max() > most:
                k, n = divmod(int(s.argmax()), len(to))
                most, found = s[k, n], (int(at[k]), int(to[n]))
    return found


def nlj(xa, pa, xb, pb, lam, tau, metric="l1", lp=None, chunk: int = 1 << 21):
    """All pairs, a chunk of the first set at a time."""
    count = Counter(inserted=len(pa), probes=len(pb), probed=len(pa) * len(pb))
    rows = max(1, chunk // max(1, len(pb)))
    out = [np.nonzero(_log_score(xa[i : i + rows], pa[i : i + rows], xb, pb, lam, metric, lp) >= math.log(tau) - SLACK) for i in range(0, len(pa), rows)]
    ia = np.concatenate([np.zeros(0, np.int64), *(o[0] + i * rows for i, o in enumerate(out))])
    ib = np.concatenate([np.zeros(0, np.int64), *(o[1] for o in out)])
    count["reported"] = len(ia)
    return ia, ib, count


def event(xa, pa, xb, pb, lam, tau, metric="l1", lp=None):
    """One dimension: a line passes over starts, centres and ends of the first set's bases and over
    the points of the second. The falling slopes ahead of their centres are kept in one ordered list,
    the rising ones behind in another; each point is two searches."""
    r = (np.log(pa) + math.log(lam) - math.log(tau)) / lam
    x, y = xa[:, 0], xb[:, 0]
    count: Counter = Counter()
    moves = []
    for i in range(len(x)):
        if r[i] < -SLACK:
            count["skipped"] += 1
            continue
        far = max(r[i], 0.0) + SLACK * (1 + abs(x[i]))
        moves += [(x[i] - far, 0, i), (x[i], 1, i), (x[i] + far, 3, i)]
    moves += [(y[j], 2, j) for j in range(len(y))]
    moves.sort()
    ahead: list[tuple[float, int]] = []
    behind: list[tuple[float, int]] = []
    ia, ib = [], []
    for _, kind, i in moves:
        if kind == 0:
            insort(ahead, (x[i] - r[i], i))
            count["inserted"] += 1
        elif kind == 1:
            ahead.pop(bisect_left(ahead, (x[i] - r[i], i)))
            insort(behind, (x[i] + r[i], i))
        elif kind == 3:
            behind.pop(bisect_left(behind, (x[i] + r[i], i)))
        else:
            w = math.log(pb[i]) / lam
            s = SLACK * (1 + abs(y[i]))
            hits = [e[1] for e in ahead[: bisect_right(ahead, (y[i] + w + s, len(x)))]] + [e[1] for e in behind[bisect_left(behind, (y[i] - w - s, -1)) :]]
            count["probes"] += 1
            count["probed"] += len(hits)
            ia += hits
            ib += [i] * len(hits)
        count["resident"] = max(count["resident"], len(ahead) + len(behind))
    count["reported"] = len(ia)
    return np.array(ia, np.int64), np.array(ib, np.int64), count


def _prefixes(n: int, group_a: np.ndarray, rank: np.ndarray, group_b: np.ndarray, below: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """All (i, j) of one group with ``rank[i] < below[j]``, ranks being below n: each group is sorted by rank, so the hits of
    a j are a run. One sort, two searches a j, and the hits."""
    key = group_a * (n + 1) + rank
    order = np.argsort(key, kind="stable")
    key = key[order]
    first = np.searchsorted(key, group_b * (n + 1))
    hits = np.searchsorted(key, group_b * (n + 1) + np.minimum(below, n)) - first
    run = np.repeat(first - (np.cumsum(hits) - hits), hits) + np.arange(int(hits.sum()))
    return order[run], np.repeat(np.arange(len(group_b)), hits)


def dominated(ranks: list[np.ndarray], below: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """All (i, j) with ``ranks[d][i] < below[d][j]`` for every key d; ranks are 0 .. n - 1.

    A layered structure: rows sorted by the first key are blocks of 1, 2, 4, .. rows; the prefix a j
    may have falls into one block for each bit of its length. In such a block the next key is
    treated the same way, in the last layer the hits are a run. Only hits are ever looked at."""
    n, m = len(ranks[0]), len(below[0])
    none = np.zeros(0, np.int64)
    ia, ib = [none], [none]

    def layer(d: int, i: np.ndarray, group_a: np.ndarray, j: np.ndarray, group_b: np.ndarray) -> None:
        if not len(i) or not len(j):
            return
        if d == len(ranks) - 1:
            at, to = _prefixes(n, group_a, ranks[d][i], group_b, below[d][j])
            ia.append(i[at])
            ib.append(j[to])
            return
        key = group_a * (n + 1) + ranks[d][i]
        order = np.argsort(key, kind="stable")
        key, i, group_a = key[order], i[order], group_a[order]
        first = np.searchsorted(key, group_b * (n + 1))
        prefix = np.searchsorted(key, group_b * (n + 1) + np.minimum(below[d][j], n)) - first
        place = np.arange(len(i)) - np.searchsorted(group_a, group_a)
        for bit in range(int(prefix.max(initial=0)).bit_length()):
            has = np.flatnonzero(prefix >> bit & 1)
            if not len(has):
                continue
            block = group_b[has] * (n + 1) + (prefix[has] >> bit) - 1
            asked, to = np.unique(block, return_inverse=True)
            mine = group_a * (n + 1) + (place >> bit)
            at = np.minimum(np.searchsorted(asked, mine), len(asked) - 1)
            of = np.flatnonzero(asked[at] == mine)
            layer(d + 1, i[of], at[of], j[has], to)

    layer(0, np.arange(n), np.zeros(n, np.int64), np.arange(m), np.zeros(m, np.int64))
    return np.concatenate(ia), np.concatenate(ib)


def _ranked(a: np.ndarray, b: np.ndarray, side: str) -> tuple[np.ndarray, np.ndarray]:
    """Ranks of ``a``, and for each of ``b`` how many of ``a`` are below it (``right``: or equal)."""
    order = np.argsort(a, kind="stable")
    rank = np.empty(len(a), np.int64)
    rank[order] = np.arange(len(a))
    return rank, np.searchsorted(a[order], b, side)


def windows(xa: np.ndarray, r: np.ndarray, xb: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each of ``xa``, as positions in ``xb`` (ascending): the first with xb - xa >= -r, the first not below it, and
    the end of those with xb - xa <= r; by these very comparisons, as rounding moves a sum past its limit."""
    n, last = len(xb), max(len(xb) - 1, 0)
    if not n:
        return tuple(np.zeros(len(xa), np.int64) for _ in range(3))
    west, east = np.searchsorted(xb, xa - r), np.searchsorted(xb, xa + r, "right")
    while len(k := np.flatnonzero((west > 0) & (xb[np.maximum(west - 1, 0)] - xa >= -r))):
        west[k] = np.searchsorted(xb, xb[west[k] - 1])
    while len(k := np.flatnonzero((west < n) & (xb[np.minimum(west, last)] - xa < -r))):
        west[k] = np.searchsorted(xb, xb[west[k]], "right")
    while len(k := np.flatnonzero((east < n) & (xb[np.minimum(east, last)] - xa <= r))):
        east[k] = np.searchsorted(xb, xb[east[k]], "right")
    while len(k := np.flatnonzero((east > 0) & (xb[np.maximum(east - 1, 0)] - xa > r))):
        east[k] = np.searchsorted(xb, xb[east[k] - 1])
    return west, np.searchsorted(xb, xa), east


def counted(key: np.ndarray, weight: np.ndarray, first: np.ndarray, end: np.ndarray, least: np.ndarray) -> np.ndarray:
    """The weights of the rows ``first`` .. ``end`` - 1 whose key is at least ``least``, summed up for each query. Rows
    are blocks of 1, 2, 4, .. rows sorted by key; a prefix falls into one block for each bit of its length."""
    n, out = len(key), np.zeros(len(least), np.int64)
    line = np.sort(key)
    rank, low = np.searchsorted(line, key), np.searchsorted(line, least)
    for bit in range(int(max(end.max(initial=0), first.max(initial=0))).bit_length()):
        at = (np.arange(n) >> bit) * (n + 1) + rank
        order = np.argsort(at, kind="stable")
        at, total = at[order], np.concatenate((np.zeros(1, np.int64), np.cumsum(weight[order])))
        for prefix, sign in ((end, 1), (first, -1)):
            has = np.flatnonzero(prefix >> bit & 1)
            block = ((prefix[has] >> bit) - 1) * (n + 1)
            out[has] += sign * (total[np.searchsorted(at, block + n + 1)] - total[np.searchsorted(at, block + low[has])])
    return out


def mergetree(xa, pa, xb, pb, lam, tau, metric="l1", lp=None):
    """One dimension, static: the bases that hold b's interval, by starts and ends as two keys."""
    r = (np.log(pa) + math.log(lam) - math.log(tau)) / lam
    keep = np.flatnonzero(r >= -SLACK)
    w = np.log(pb) / lam
    s = SLACK * (1 + np.abs(xb[:, 0]))
    lo, hi = xa[keep, 0] - r[keep], xa[keep, 0] + r[keep]
    starts, ends = _ranked(lo, xb[:, 0] + w + s, "right"), _ranked(-hi, -(xb[:, 0] - w - s), "right")
    ia, ib = dominated([starts[0], ends[0]], [starts[1], ends[1]])
    return keep[ia], ib, Counter(skipped=len(pa) - len(keep), inserted=len(keep), probes=len(pb), probed=len(ia), reported=len(ia), resident=len(keep))


def _signs(dims: int) -> list[tuple[int, ...]]:
    """The orthants of a point: for each axis, whether partners lie at or above it, or below it."""
    return list(itertools.product((1, -1), repeat=dims))


def _face_keys(sign: tuple[int, ...], x: np.ndarray, add: np.ndarray, lam: float) -> np.ndarray:
    return add - lam * (x * np.array(sign)).sum(axis=1)


def orthants(xa, pa, xb, pb, lam, tau, metric="l1", lp=None):
    """Any dimension, L1: one face of each orthant of each point is a plane of fixed slopes, kept as one
    number. A partner must lie in the orthant (a test on each axis) and on or above the face: all
    these keys together are one search, so no point that fails one of them is looked at."""
    keep = np.flatnonzero(np.log(pa) + math.log(lam) - math.log(tau) >= -SLACK * lam)
    count: Counter = Counter(skipped=len(pa) - len(keep), inserted=len(keep), probes=len(pb), resident=len(keep))
    ia, ib = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
    x, low = xa[keep], math.log(tau) - math.log(lam) - np.log(pa[keep])
    for sign in _signs(xa.shape[1]):
        h = _face_keys(sign, xb, np.log(pb), lam)
        keys = [_ranked(_face_keys(sign, x, low, lam), h + SLACK * (1 + np.abs(h)), "right")]
        # The side tests prune most, so they are the inner layers' groups; ties belong to the upper side.
        keys += [_ranked(s * x[:, d], s * xb[:, d], "right" if s > 0 else "left") for d, s in enumerate(sign)]
        i, j = dominated([k[0] for k in keys[1:]] + [keys[0][0]], [k[1] for k in keys[1:]] + [keys[0][1]])
        ia.append(keep[i])
        ib.append(j)
    ia, ib = np.concatenate(ia), np.concatenate(ib)
    count["probed"] = count["reported"] = len(ia)
    return ia, ib, count


def face_lists(xa, pa, xb, pb, lam, tau, metric="l1", lp=None, mode: str = "postcheck", pairs: bool = True):
    """The rejected forms in two dimensions, L1: a line passes over x, and the faces it meets are kept in
    one list a quadrant, ordered by face number alone. ``postcheck`` reads all hits of a list and
    tests the side of y of each, so it looks at points that lie elsewhere; ``unchecked`` leaves the test
    out, and so reports points that lie behind a face but outside its quadrant. ``pairs`` off counts only:
    a hit is not held, and where nothing is tested after a list's search, not even looked at."""
    r = (np.log(pa) + math.log(lam) - math.log(tau)) / lam
    low = math.log(tau) - math.log(lam) - np.log(pa)
    quadrants = [(1, 1), (-1, 1), (-1, -1), (1, -1)]
    g = [_face_keys(q, xa, low, lam) for q in quadrants]
    x, y = xa[:, 0], xa[:, 1]
    count: Counter = Counter(probes=len(pb))
    moves = []
    for i in range(len(x)):
        if r[i] < -SLACK:
            count["skipped"] += 1
            continue
        far = max(r[i], 0.0) + SLACK * (1 + abs(x[i]))
        moves += [(x[i] - far, 0, i), (x[i], 1, i), (x[i] + far, 3, i)]
    moves += [(xb[j, 0], 2, j) for j in range(len(xb))]
    moves.sort()
    faces: list[list[tuple[float, int]]] = [[], [], [], []]
    heights: list[list[float]] = [[], [], [], []]

    def put(q: int, i: int) -> None:
        at = bisect_left(faces[q], (g[q][i], i))
        faces[q].insert(at, (g[q][i], i))
        heights[q].insert(at, y[i])

    def drop(q: int, i: int) -> None:
        at = bisect_left(faces[q], (g[q][i], i))
        faces[q].pop(at), heights[q].pop(at)

    ia, ib = [], []
    for _, kind, i in moves:
        if kind == 0:
            put(1, i), put(2, i)
            count["inserted"] += 1
        elif kind == 1:
            drop(1, i), drop(2, i), put(0, i), put(3, i)
        elif kind == 3:
            drop(0, i), drop(3, i)
        else:
            for q, sign in enumerate(quadrants):
                h = _face_keys(sign, xb[i : i + 1], np.log(pb[i : i + 1]), lam)[0]
                upto = bisect_right(faces[q], (h + SLACK * (1 + abs(h)), len(x)))
                count["probed"] += upto
                if not pairs:
                    if mode == "postcheck" and upto:
                        below = int((np.array(heights[q][:upto]) <= xb[i, 1]).sum())
                        upto = below if q < 2 else upto - below
                    count["reported"] += upto
                    continue
                hits = [e[1] for e in faces[q][:upto]]
                if mode == "postcheck":
                    hits = [k for k in hits if (xb[i, 1] >= y[k]) == (q < 2)]
                ia += hits
                ib += [i] * len(hits)
    if pairs:
        count["reported"] = len(ia)
    return np.array(ia, np.int64), np.array(ib, np.int64), count


def block(xa, pa, xb, pb, lam, tau, metric="l1", lp=None, size: int = 256):
    """Any dimension and metric: both sides in chunks along the first axis, chunk pairs whose bound
    misses tau are skipped, the rest are scored densely."""
    oa, ob = np.argsort(xa[:, 0], kind="stable"), np.argsort(xb[:, 0], kind="stable")
    ia, ib, count = [], [], Counter(inserted=len(pa), probes=len(pb))
    for u, v in _bounded(xa, pa, oa, xb, pb, ob, lam, metric, lp, size):
        if u[2] < math.log(tau) - SLACK:
            break
        a, b = u[0], v
        count["probed"] += len(a) * len(b)
        i, j = np.nonzero(_log_score(xa[a], pa[a], xb[b], pb[b], lam, metric, lp) >= math.log(tau) - SLACK)
        ia.append(a[i])
        ib.append(b[j])
    ia = np.concatenate([np.zeros(0, np.int64), *ia])
    ib = np.concatenate([np.zeros(0, np.int64), *ib])
    count["reported"] = len(ia)
    return ia, ib, count


def _chunks(x: np.ndarray, p: np.ndarray, order: np.ndarray, size: int):
    return [(c := order[i : i + size], x[c].min(0), x[c].max(0), p[c].max()) for i in range(0, len(order), size)]


def _bounded(xa, pa, oa, xb, pb, ob, lam, metric, lp, size):
    """Chunk pairs, the best bound first: ((a, _, log bound), b)."""
    ca, cb = _chunks(xa, pa, oa, size), _chunks(xb, pb, ob, size)
    if not ca or not cb:
        return
    lo_a, hi_a, lo_b, hi_b = (np.array([c[k] for c in cs]) for cs in (ca, cb) for k in (1, 2))
    gap = np.maximum(0, np.maximum(lo_a[:, None] - hi_b[None], lo_b[None] - hi_a[:, None]))
    d = pair_distance(gap, np.zeros_like(gap), metric, lp)
    bound = np.log(np.array([c[3] for c in ca]))[:, None] + np.log(np.array([c[3] for c in cb]))[None] + math.log(lam) - lam * d
    for n in np.argsort(-bound, axis=None, kind="stable"):
        i, j = divmod(int(n), len(cb))
        yield (ca[i][0], None, bound[i, j]), cb[j][0]


class TauOffset:
    """A rising threshold. Instead of moving the ends of all bases by ln((tau + d) / tau) / lam when
    it rises by d, one offset is taken off ln p of the probing point."""

    def __init__(self, start: float):
        self.start = self.tau = start

    def rise(self, tau: float) -> bool:
        if tau <= self.tau:
            return False
        self.tau = tau
        return True

    @property
    def offset(self) -> float:
        return math.log(self.tau / self.start)


def topk(xa, pa, xb, pb, lam, tau, k, metric="l1", lp=None, size: int = 256, scheduled: bool = True, trace: list | None = None):
    """The k best pairs that reach tau, with a threshold that rises to the k-th best score so far.

    scheduled: chunk pairs in the order of their bounds, else the first set is passed in the order
    of its first axis, as a line does that passes over it. Returns index arrays and counters."""
    rising = TauOffset(tau)
    best_s = np.zeros(0)
    best_a, best_b = np.zeros(0, np.int64), np.zeros(0, np.int64)
    count = Counter(inserted=len(pa), probes=len(pb))
    oa, ob = np.argsort(xa[:, 0], kind="stable"), np.argsort(xb[:, 0], kind="stable")
    order = _bounded(xa, pa, oa, xb, pb, ob, lam, metric, lp, size)
    if not scheduled:
        order = iter(sorted(order, key=lambda p: (xa[p[0][0], 0].min(), xb[p[1], 0].min())))
    for u, b in order:
        if u[2] < math.log(rising.tau) - SLACK:
            if scheduled:
                break
            continue
        a = u[0]
        s = _log_score(xa[a], pa[a], xb[b], pb[b], lam, metric, lp)
        count["probed"] += s.size
        i, j = np.nonzero(s >= math.log(tau) + rising.offset - SLACK)
        if not len(i):
            continue
        best_s = np.concatenate((best_s, s[i, j]))
        best_a, best_b = np.concatenate((best_a, a[i])), np.concatenate((best_b, b[j]))
        if len(best_s) >= k:
            kth = np.partition(best_s, len(best_s) - k)[len(best_s) - k]
            keep = best_s >= kth - SLACK
            best_s, best_a, best_b = best_s[keep], best_a[keep], best_b[keep]
            if rising.rise(math.exp(kth)) and trace is not None:
                trace.append((count["probed"], rising.tau))
    count["reported"] = len(best_a)
    return best_a, best_b, count


def topk_sweep(xa, pa, xb, pb, lam, tau, k, metric="l1", lp=None, trace: list | None = None, most: int = 1 << 18):
    """The k best pairs that reach tau, L1, by a line that passes over the first axis with a rising
    threshold. The faces of all open bases are kept sorted, one list an orthant, and stay as they are:
    what a risen threshold would take off every base is taken off ln p of the probing point, as one
    offset. Points are probed in batches along the line, each up to twice the one before and of at most
    ``most`` pairs of point and open base, and after each the threshold rises to the k-th best so far.

    Returns index arrays (every pair that was among the best when it was met) and counters; ``trace``
    gets (pairs looked at, threshold, place on the line, seconds) at each rise."""
    began, rising = time.perf_counter(), TauOffset(tau)
    r = (np.log(pa) + math.log(lam) - math.log(tau)) / lam
    keep = np.flatnonzero(r >= -SLACK)
    count: Counter = Counter(skipped=len(pa) - len(keep), inserted=len(keep), probes=len(pb))
    far = np.maximum(r[keep], 0.0) + SLACK * (1 + np.abs(xa[keep, 0]))
    start, end = xa[keep, 0] - far, xa[keep, 0] + far
    by_start = np.argsort(start, kind="stable")
    low = math.log(tau) - math.log(lam) - np.log(pa[keep])
    signs = _signs(xa.shape[1])
    g = [_face_keys(sign, xa[keep], low, lam) for sign in signs]
    line = np.argsort(xb[:, 0], kind="stable")
    best_s, best_a, best_b = np.zeros(0), np.zeros(0, np.int64), np.zeros(0, np.int64)
    opens_before = np.searchsorted(start[by_start], xb[line, 0], "right")
    opened, live, at, step = 0, np.zeros(0, np.int64), 0, 32
    while at < len(line):
        step *= 2
        while step > 1 and step * (len(live) + opens_before[min(at + step, len(line)) - 1] - opened) > most:
            step //= 2
        points = line[at : at + step]
        at += len(points)
        upto = int(opens_before[at - 1])
        live = np.concatenate((live, by_start[opened:upto]))
        # What the threshold has risen since the start is taken off both ends of a base, too: one that is closed or
        # empty by now stays so, one that is not open yet only waits.
        less = rising.offset / lam
        live, opened = live[(end[live] - less >= xb[points[0], 0]) & (far[live] >= less)], upto
        count["resident"] = max(count["resident"], len(live))
        weight = np.log(pb[points]) - rising.offset
        met = live[start[live] + less <= xb[points[-1], 0]]
        for sign, face in zip(signs, g):
            order = met[np.argsort(face[met], kind="stable")]
            h = _face_keys(sign, xb[points], weight, lam)
            hits = np.searchsorted(face[order], h + SLACK * (1 + np.abs(h)), "right")
            i = order[np.arange(int(hits.sum())) - np.repeat(np.cumsum(hits) - hits, hits)]
            j = np.repeat(points, hits)
            count["probed"] += len(i)
            gap = xb[j] - xa[keep[i]]
            inside = np.all([(gap[:, d] >= 0) if s > 0 else (gap[:, d] < 0) for d, s in enumerate(sign)], axis=0)
            i, j, gap = keep[i[inside]], j[inside], gap[inside]
            best_s = np.concatenate((best_s, np.log(pa[i]) + np.log(pb[j]) + math.log(lam) - lam * np.abs(gap).sum(axis=1)))
            best_a, best_b = np.concatenate((best_a, i)), np.concatenate((best_b, j))
        if len(best_s) >= k:
            kth = np.partition(best_s, len(best_s) - k)[len(best_s) - k]
            top = best_s >= kth - SLACK
            best_s, best_a, best_b = best_s[top], best_a[top], best_b[top]
            if rising.rise(math.exp(kth)) and trace is not None:
                trace.append((count["probed"], rising.tau, float(xb[points[-1], 0]), time.perf_counter() - began))
    count["reported"] = len(best_a)
    return best_a, best_b, count


def quadrant_split(xa, pa, xb, pb, lam, tau, metric="l1", lp=None, leaf: int = 64, k: int | None = None):
    """Divide and conquer on two boxes: a pair of boxes whose bound misses tau is dropped, small
    pairs are scored densely, others are split at the middle of every axis, confidence included.

    With ``k`` only the k best pairs are asked for: the box pair of the best bound comes first, and the threshold
    rises to the k-th best score so far, so no more than about k pairs are held."""
    ia, ib, count = [], [], Counter(inserted=len(pa), probes=len(pb))
    za, zb = np.column_stack((xa, pa)), np.column_stack((xb, pb))
    rising, found = TauOffset(tau), np.zeros(0)
    todo: list[tuple] = []

    def box(z: np.ndarray, at: np.ndarray) -> tuple:
        return at, z[at].min(0), z[at].max(0)

    def parts(z: np.ndarray, own: tuple) -> list[tuple]:
        at, low, high = own
        if len(at) <= leaf:
            return [own]
        code = ((z[at] > (low + high) / 2) << np.arange(z.shape[1])).sum(1)
        return [box(z, at[code == c]) for c in np.unique(code)]

    def add(some_a: list[tuple], some_b: list[tuple], depth: int) -> None:
        low_a, high_a, low_b, high_b = (np.array([o[e] for o in some]) for some in (some_a, some_b) for e in (1, 2))
        gap = np.maximum(0, np.maximum(low_a[:, None, :-1] - high_b[None, :, :-1], low_b[None, :, :-1] - high_a[:, None, :-1]))
        d = pair_distance(gap, np.zeros_like(gap), metric, lp)
        bound = np.log(high_a[:, -1])[:, None] + np.log(high_b[:, -1])[None] + math.log(lam) - lam * d
        count["box_pairs"] += bound.size
        for i, j in zip(*np.nonzero(bound >= math.log(rising.tau) - SLACK)):
            heapq.heappush(todo, (-bound[i, j] if k else -depth, next(turn), some_a[i], some_b[j], depth))

    turn = itertools.count()
    if len(pa) and len(pb):
        add([box(za, np.arange(len(pa)))], [box(zb, np.arange(len(pb)))], 0)
    while todo:
        first, _, own, other, depth = heapq.heappop(todo)
        if k and -first < math.log(rising.tau) - SLACK:
            break
        a, b = own[0], other[0]
        if len(a) <= leaf and len(b) <= leaf or depth > 40:
            # Boxes that can't be split any more may have many rows of one place.
            for a in np.array_split(a, max(1, len(a) * len(b) >> 21)):
                count["probed"] += len(a) * len(b)
                s = _log_score(xa[a], pa[a], xb[b], pb[b], lam, metric, lp)
                i, j = np.nonzero(s >= math.log(rising.tau) - SLACK)
                ia.append(a[i])
                ib.append(b[j])
                if k and len(i):
                    found = np.concatenate((found, s[i, j]))
                    ia, ib = [np.concatenate(ia)], [np.concatenate(ib)]
                    if len(found) >= k:
                        kth = np.partition(found, len(found) - k)[len(found) - k]
                        top = found >= kth - SLACK
                        found, ia, ib = found[top], [ia[0][top]], [ib[0][top]]
                        rising.rise(math.exp(kth))
            continue
        add(parts(za, own), parts(zb, other), depth + 1)
    ia = np.concatenate([np.zeros(0, np.int64), *ia])
    ib = np.concatenate([np.zeros(0, np.int64), *ib])
    count["reported"] = len(ia)
    return ia, ib, count


KERNELS_1D = {"event": event, "mergetree": mergetree, "orthants": orthants, "block": block, "nlj": nlj, "dnc": quadrant_split}
#: Any metric; the others ask for L1.
KERNELS_ND = {"block": block, "nlj": nlj, "dnc": quadrant_split}
KERNELS_L1 = KERNELS_ND | {"orthants": orthants}
KERNELS_2D = KERNELS_L1 | {"postcheck": face_lists, "unchecked": lambda *a, **k: face_lists(*a, **k, mode="unchecked")}
#: Kernels that can count without holding their candidates.
COUNTING = {"postcheck": lambda *a, **k: face_lists(*a, **k, pairs=False), "unchecked": lambda *a, **k: face_lists(*a, **k, mode="unchecked", pairs=False)}
