"""NumPy kernels: exact nearest centres, the triangle-inequality filter and Yinyang passes, on blocks of points."""

from __future__ import annotations

import numpy as np

BIG = np.iinfo(np.int64).max


def direct(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Distances of matching rows by plain differences."""
    return np.sqrt(np.square(x - c).sum(axis=1))


def nearest(x: np.ndarray, centers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(id, distance) of each point's nearest centre; the lowest id wins a tie. Products first, near ties by differences."""
    if not len(x):
        return np.empty(0, np.int64), np.empty(0)
    sq = np.square(x).sum(1)[:, None] + np.square(centers).sum(1)[None, :] - 2.0 * (x @ centers.T)
    best = sq.min(axis=1)
    close = sq <= (best + 1e-9 * (1.0 + np.abs(sq).max(axis=1)))[:, None]
    cid = np.argmax(close, axis=1)
    dist = direct(x, centers[cid])
    for i in np.flatnonzero(close.sum(axis=1) > 1):
        ids = np.flatnonzero(close[i])
        d = np.sqrt(np.square(centers[ids] - x[i]).sum(axis=1))
        j = int(np.argmin(d))
        cid[i], dist[i] = ids[j], d[j]
    return cid, dist


def center_distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.square(a[:, None, :] - b[None, :, :]).sum(axis=2))


def filtered(x, prev_id, prev_d, dcc, centers, start="closest", order="static", two_sided=False, kept=0):
    """First pass with the filter. Returns (id, distance, evaluations, lower bounds of all centres).

    ``dcc``: old centres x new centres, in the features of ``x``; ``prev_d`` may come from a larger feature set.
    ``start``: ``first`` (listed) or ``closest`` to the old centre. ``order``: ``given``, ``by_dcc`` (stops at the
    first failure, as bounds only grow) or ``static`` (one mask). ``kept``: that many old centres are new ones
    with the same ids and ``prev_d`` is exact, so the incumbent is free and only the others can win.
    """
    n, k = len(x), len(centers)
    rows = np.arange(n)
    link = dcc[prev_id]
    low = np.abs(link - prev_d[:, None]) if two_sided else link - prev_d[:, None]
    slack = 1e-9 * (1.0 + link + prev_d[:, None])
    if kept:
        best, dist, evals = prev_id.astype(np.int64).copy(), prev_d.astype(float).copy(), np.zeros(n, np.int64)
        open_ = np.zeros((n, k), bool)
        open_[:, kept:] = True
    else:
        best = np.zeros(n, np.int64) if start == "first" else np.argmin(link, axis=1)
        dist, evals = direct(x, centers[best]), np.ones(n, np.int64)
        open_ = np.ones((n, k), bool)
        open_[rows, best] = False
    bound = low.copy()
    if not kept:
        bound[rows, best] = dist

    def measure(at, j):
        d = direct(x[at], centers[j] if np.ndim(j) else np.broadcast_to(centers[j], (len(at), centers.shape[1])))
        evals[at] += 1
        bound[at, j] = d
        better = (d < dist[at]) | ((d == dist[at]) & (np.broadcast_to(j, d.shape) < best[at]))
        w = at[better]
        dist[w], best[w] = d[better], np.broadcast_to(j, d.shape)[better]

    if order == "static":
        open_ &= low - slack <= dist[:, None]
        for j in range(k):
            at = np.flatnonzero(open_[:, j])
            if len(at):
                measure(at, j)
    elif order == "given":
        for j in range(k):
            at = np.flatnonzero(open_[:, j] & (low[:, j] - slack[:, j] <= dist))
            if len(at):
                measure(at, j)
    else:
        ranked = np.argsort(dcc, axis=1, kind="stable")[prev_id]
        alive = np.ones(n, bool)
        for r in range(k):
            j = ranked[:, r]
            alive &= link[rows, j] - prev_d - slack[rows, j] <= dist  # grows along the order; the two-sided bound doesn't
            if not alive.any():
                break
            at = np.flatnonzero(alive & open_[rows, j] & (low[rows, j] - slack[rows, j] <= dist))
            if len(at):
                measure(at, j[at])
    return best, dist, evals, bound


def sums(x: np.ndarray, cid: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    n = np.bincount(cid, minlength=k)
    s = np.stack([np.bincount(cid, weights=x[:, j], minlength=k) for j in range(x.shape[1])], axis=1) if x.shape[1] else np.zeros((k, 0))
    return n, s


def updated(centers: np.ndarray, n: np.ndarray, s: np.ndarray) -> np.ndarray:
    """Means; a centre without points stays."""
    return np.where(n[:, None] > 0, s / np.maximum(n, 1)[:, None], centers)


def groups_of(centers: np.ndarray, t: int, rounds: int = 5) -> np.ndarray:
    """Group of each centre, by a few Lloyd rounds among the centres."""
    t = max(1, min(t, len(centers)))
    g = centers[:t].copy()
    for _ in range(rounds):
        of, _ = nearest(centers, g)
        g = updated(g, *sums(centers, of, t))
    return nearest(centers, g)[0]


def group_bounds(bound: np.ndarray, own: np.ndarray, group: np.ndarray, t: int) -> np.ndarray:
    """Per point and group the least bound of its centres but the point's own."""
    b = bound.copy()
    b[np.arange(len(b)), own] = np.inf
    return np.stack([b[:, group == g].min(axis=1) if (group == g).any() else np.full(len(b), np.inf) for g in range(t)], axis=1)


def yinyang_pass(x, own, ub, lb, centers, moved, group):
    """One later iteration. Returns (own, ub, lb, evaluations); exact, the lowest id wins a tie."""
    t = lb.shape[1]
    drift = np.array([moved[group == g].max() if (group == g).any() else 0.0 for g in range(t)])
    ub = ub + moved[own]
    lb = np.maximum(lb - drift[None, :], 0.0)
    eps = 1e-12 * (1.0 + ub)
    evals = 0
    at = np.flatnonzero(lb.min(axis=1) <= ub + eps)
    if len(at):
        ub[at] = direct(x[at], centers[own[at]])
        evals += len(at)
        at = at[lb[at].min(axis=1) <= ub[at] * (1 + 1e-12) + 1e-12]
    if not len(at):
        return own, ub, lb, evals
    xa, mine, d = x[at], own[at].copy(), ub[at].copy()
    first, first_d = mine.copy(), d.copy()
    lba = lb[at]
    opened = lba <= d[:, None] * (1 + 1e-12) + 1e-12
    near = np.full((len(at), t), np.inf)  # least distance to another centre of an opened group
    for g in range(t):
        rows = np.flatnonzero(opened[:, g])
        if not len(rows):
            continue
        ids = np.flatnonzero(group == g)
        dist = center_distances(xa[rows], centers[ids])
        self_ = ids[None, :] == first[rows][:, None]
        evals += int((~self_).sum())
        other = np.where(self_, np.inf, dist)
        j = np.argmin(other, axis=1)
        m = other[np.arange(len(rows)), j]
        better = (m < d[rows]) | ((m == d[rows]) & (ids[j] < mine[rows]))
        two = np.partition(np.concatenate([other, np.full((len(rows), 1), np.inf)], axis=1), 1, axis=1)[:, 1]
        near[rows, g] = m
        w = rows[better]
        # the former best of another group becomes that group's nearest other centre
        old_group = group[mine[w]]
        near[w, old_group] = np.minimum(near[w, old_group], d[w])
        near[w, g] = np.where(old_group == g, np.minimum(two[better], d[w]), two[better])
        mine[w], d[w] = ids[j[better]], m[better]
    lba = np.where(opened, near, lba)
    left = np.flatnonzero(mine != first)
    g0 = group[first[left]]
    lba[left, g0] = np.minimum(lba[left, g0], first_d[left])
    own, ub, lb = own.copy(), ub.copy(), lb.copy()
    own[at], ub[at], lb[at] = mine, d, lba
    return own, ub, lb, evals


def to_segments(x: np.ndarray, y: np.ndarray, starts: np.ndarray, sums: bool = True, ends: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of each row of ``x`` to each segment of ``y`` (from one of ``starts`` to the next, none empty): the sum of the
    distances, the least and the largest squared distance. By plain differences, in blocks that stay in cache; what is
    not asked for is left at its start value."""
    total, least, most = np.zeros((len(x), len(starts))), np.full((len(x), len(starts)), np.inf), np.zeros((len(x), len(starts)))
    cols, space = np.ascontiguousarray(y.T), np.empty((2, 64 * 1024))
    for a in range(0, len(y), 1024):
        b = min(a + 1024, len(y))
        lo, hi = np.searchsorted(starts, a, "right") - 1, np.searchsorted(starts, b, "left")
        at = np.maximum(starts[lo:hi], a) - a
        for i in range(0, len(x), 64):
            own, to = x[i : i + 64], slice(i, i + 64)
            sq, diff = (s[: len(own) * (b - a)].reshape(len(own), -1) for s in space)
            sq[:] = 0.0
            for j in range(x.shape[1]):
                np.subtract(own[:, j, None], cols[j, a:b], out=diff)
                np.multiply(diff, diff, out=diff)
                np.add(sq, diff, out=sq)
            if ends:
                np.minimum(least[to, lo:hi], np.minimum.reduceat(sq, at, axis=1), out=least[to, lo:hi])
                np.maximum(most[to, lo:hi], np.maximum.reduceat(sq, at, axis=1), out=most[to, lo:hi])
            if sums:
                total[to, lo:hi] += np.add.reduceat(np.sqrt(sq, out=sq), at, axis=1)
    return total, least, most
