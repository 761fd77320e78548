"""Kernels and local plans against direct loops, and the worked illustrations."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from clustertune.operators import centers as C
from clustertune.operators import kernels as K
from clustertune.plans import local as L
from clustertune.plans import search as S


def brute(x, c):
    d = K.center_distances(x, c)
    return d.argmin(1), d.min(1)


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.integers(1, 60), st.integers(1, 6), st.integers(1, 9), st.integers(1, 9), st.sampled_from([0, 1, 6]))
def test_filter_equals_brute_force(seed, n, d, k1, k2, digits):
    rng = np.random.default_rng(seed)
    x = np.round(rng.normal(size=(n, d)), digits)  # rounding makes ties and duplicates
    old, new = x[rng.integers(0, n, k1)], x[rng.integers(0, n, k2)]
    p, r = brute(x, old)
    want = brute(x, new)
    for start in ("first", "closest"):
        for order in ("given", "by_dcc", "static"):
            for two in (False, True):
                cid, dist, evals, bound = K.filtered(x, p, r, K.center_distances(old, new), new, start, order, two)
                assert (cid == want[0]).all() and np.allclose(dist, want[1])
                assert (evals >= 1).all() and (evals <= k2).all()
                assert (bound <= K.center_distances(x, new) + 1e-9).all()


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.integers(2, 80), st.integers(1, 5), st.integers(1, 10), st.integers(1, 4))
def test_yinyang_equals_lloyd(seed, n, d, k, per):
    rng = np.random.default_rng(seed)
    x = np.round(rng.normal(size=(n, d)), 1)
    c = x[rng.choice(n, min(k, n), replace=False)]
    bound = K.center_distances(x, c)
    y, its, _ = L.yinyang(x, c, (bound.argmin(1), bound.min(1), bound), 40, per)
    for _ in range(its):
        c = K.updated(c, *K.sums(x, brute(x, c)[0], len(c)))
    assert np.allclose(c, y)


def test_filter_branches():
    """One centre skipped, one measured and kept out, one replacing (U1); a tie keeps the lower id (U2)."""
    x, old = np.array([[0.0, 0.0]]), np.array([[1.0, 0.0]])
    new = np.array([[2.0, 0.0], [0.0, 2.5], [0.5, 0.0], [9.0, 0.0]])
    cid, dist, evals, _ = K.filtered(x, np.array([0]), np.array([1.0]), K.center_distances(old, new), new, "first", "given")
    assert (cid[0], dist[0], evals[0]) == (2, 0.5, 3)
    tie = np.array([[1.0, 0.0], [-1.0, 0.0]])
    assert K.filtered(x, np.array([0]), np.array([1.0]), K.center_distances(old, tie), tie, "closest", "static")[0][0] == 0


def test_feature_sets_and_stale_states_break_the_bound():
    rng = np.random.default_rng(3)
    grow = stale = two = 0
    for _ in range(40):
        x = rng.normal(size=(60, 6))
        old, new = x[:5], x[5:12]
        p, r = brute(x[:, :2], old[:, :2])
        grow += int((K.center_distances(old, new)[p] - r[:, None] > K.center_distances(x, new) + 1e-9).sum())  # U4: measured in fewer features
        p, r = brute(x, old)
        two += int((np.abs(K.center_distances(old[:, :2], new[:, :2])[p] - r[:, None]) > K.center_distances(x[:, :2], new[:, :2]) + 1e-9).sum())
        moved = K.updated(old, *K.sums(x, p, 5))
        low = K.center_distances(moved, new)[p] - r[:, None]  # U5: centres moved since the distance was measured
        stale += int((low > K.center_distances(x, new) + 1e-9).sum())
        fixed = low - K.direct(old, moved)[p][:, None]
        assert (fixed <= K.center_distances(x, new) + 1e-9).all()
        assert (K.center_distances(old[:, :2], new[:, :2])[p] - r[:, None] <= K.center_distances(x[:, :2], new[:, :2]) + 1e-9).all()
    assert grow and stale and two


def test_center_reuse_algebra():
    c = np.arange(15.0).reshape(5, 3)
    assert np.array_equal(C.project_centers(c, [1, 2, 3], [1, 2, 3], np.zeros(3)), c)
    moved = C.project_centers(c, [1, 2, 3], [2, 3, 4], np.array([0.0, 0.0, 7.0]))
    assert np.array_equal(moved[:, :2], c[:, 1:]) and (moved[:, 2] == 7).all()
    small = C.shrink_centers(c, 3)
    assert small.shape == (3, 3) and (small >= c.min(0) - 1e-9).all() and (small <= c.max(0) + 1e-9).all()
    assert np.array_equal(C.shrink_centers(c, 5), c)


def test_curve_tools():
    ks, err = [1, 2, 3, 4, 5, 6], [0.5, 0.3, 0.15, 0.12, 0.11, 0.11]
    assert ks[S.elbow(ks, err)] == 3
    chosen = S.select_ks(ks, err, 0.01)
    assert {1, 2, 3, 4, 6} <= set(chosen) and len(chosen) < 6
    for how in ("linear", "monotone"):
        got = S.interpolate(ks, {k: e for k, e in zip(ks, err) if k in chosen}, how)
        assert np.abs(np.array(got) - err).max() <= 0.02


def test_lanes():
    two = {(r["d"]): r["lane"] for r in S.lanes([2, 3, 4, 5], [20, 30], 2)}
    assert two == {2: 0, 4: 0, 3: 1, 5: 1}
    wide = S.schedule([2, 3, 4], [20, 30, 40, 50], 5)
    assert {r["lane"] for r in wide} == set(range(5))
    lane = {(r["d"], r["k"]): r["lane"] for r in wide}
    assert all(r["src_d"] is None or lane[r["src_d"], r["src_k"]] == r["lane"] for r in wide)
    assert all(r["src_d"] is None or r["src_d"] >= r["d"] for r in wide)


def blobs(n=1200, d=6, classes=4, seed=0, folds=10):
    rng = np.random.default_rng(seed)
    lab = rng.integers(0, classes, n)
    x = rng.normal(size=(n, d)) + rng.normal(size=(classes, d))[lab] * 2
    ids = np.arange(n)
    return L.LocalData(x, lab, ids, L.hashed(ids, 17) % folds)


def test_filter_never_changes_a_search():
    data = blobs(folds=3)
    off = S.uniform_search(data, [2, 4, 6], [5, 8, 12], L.Policy("centers", centers_cv="chain", centers_k=True, centers_fs=True))
    on = S.uniform_search(data, [2, 4, 6], [5, 8, 12], L.PAPER)
    for a, b in zip(off, on):
        assert (a["d"], a["k"], a["iters"]) == (b["d"], b["k"], b["iters"]) and a["error"] == b["error"]
        assert b["evals_first"] <= a["evals_first"]
        assert b["evals_first"] + b["skipped"] == b["full_first"]


def test_reported_behaviour():
    """Reuse across validations is the largest factor; every technique saves; the surface survives the saving."""
    data = blobs()
    ab = S.speedups(data, [2, 4, 6], [20, 30, 40])
    its = {p: ab[p]["iterations"] for p in ("centers_cv", "centers_k", "centers_fs")}
    assert its["centers_cv"] == max(its.values()) and min(its.values()) > 1
    assert ab["filter_k"]["first_evals"] > 1.1 and ab["filter_fs"]["first_evals"] > 1.1
    full = S.uniform_search(data, [2, 4], S.cluster_counts(8))
    surface, total = S.two_phase(data, [2, 4], S.cluster_counts(8))
    assert 0 < total["k_saving"] < 0.7 and S.surface_gap(surface, full)["max"] < 0.08


def test_hill_climb_budget_and_objective():
    best, trace = S.hill_climb(blobs(400, folds=3), [2, 3, 4], [4, 8, 12], 0.7, L.PAPER, max_configs=7)
    assert len(trace) == 7 and len({(r["d"], r["k"]) for r in trace}) == 7
    ok = [r for r in trace if 1 - r["error"] >= 0.7]
    assert not ok or best["k"] == min(r["k"] for r in ok)
    assert S.score(0.2, 9, 0.9) < S.score(0.05, 50, 0.9)


def test_edge_cases():
    data = blobs(30, folds=3)
    a = L.run_trial(data, 2, 100, 0)  # more clusters than points
    assert a.k <= 30
    one = L.LocalData(data.x, np.zeros(30, int), data.ids, data.fold)
    assert L.run_trial(one, 2, 1, 0).log["error"] == 0
    same = L.LocalData(np.ones((30, 2)), data.label, data.ids, data.fold)
    assert L.run_trial(same, 2, 3, 0).log["iters"] >= 1
    assert S.mpe([(1.1, 1.0), (0.9, 1.0), (1.0, 0.0)])[1:] == (pytest.approx(10.0), 1)
    assert S.Stepwise(lambda f: -sum(f)).forward([1, 2, 3], 2) == [3, 2]
    assert S.Stepwise(lambda f: -sum(f)).backward([1, 2, 3], 2) == [2, 3]
