"""Measures of all pairs, in blocks and as tasks, against whole matrices of distances."""

import tracemalloc

import numpy as np
import pytest

from clustertune.operators import kernels
from clustertune.operators import metrics as M
from clustertune.plans import search as S
from clustertune.plans.local import LocalData, internal_metrics


def by_matrix(x, cid):
    """(Dunn index, silhouette) from the matrix of all distances."""
    pair = kernels.center_distances(x, x)
    same = cid[:, None] == cid[None, :]
    s = []
    for i in range(len(x)):
        means = {c: pair[i, (cid == c) & (np.arange(len(x)) != i)].mean() for c in set(cid) if ((cid == c) & (np.arange(len(x)) != i)).any()}
        a, b = means.get(cid[i]), min((v for c, v in means.items() if c != cid[i]), default=None)
        s.append((b - a) / max(a, b) if a is not None and b is not None and max(a, b) > 0 else 0.0)
    return pair[~same].min() / pair[same].max(), np.mean(s)


@pytest.fixture(scope="module")
def x():
    rng = np.random.default_rng(9)
    x = np.concatenate([rng.normal(c, 0.7, (n, 3)) for c, n in (((0, 0, 0), 700), ((4, 1, 0), 500), ((0, 5, 2), 99))])
    return np.vstack([x, [[30.0, 30, 30]], x[:100]])  # a cluster of one point, and copies


def test_metrics_in_blocks(x):
    for c in (x[[0, 700, 1200, 1299]], x[[0, 1, 2, 700, 1299]]):
        cid = kernels.nearest(x, c)[0]
        got = internal_metrics(x, cid, c)
        assert (got["dunn"], got["silhouette"]) == pytest.approx(by_matrix(x, cid), rel=1e-12)
    alone = internal_metrics(x[:1], np.zeros(1, int), x[:1])
    assert alone["dunn"] == alone["silhouette"] == 0.0


def test_metrics_hold_no_matrix_of_all_pairs():
    x = np.random.default_rng(2).normal(size=(6000, 3))
    cid = kernels.nearest(x, x[:5])[0]
    tracemalloc.start()
    internal_metrics(x, cid, x[:5])
    most = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert most < 20_000_000  # the matrix alone has 288 MB


def test_study_by_tasks(spark, x, monkeypatch):
    data = LocalData(x, np.arange(len(x)) % 2, np.arange(len(x)), np.arange(len(x)) % 2)
    want = S.quality_study(data, 2, 4, 2, max_iter=5)
    monkeypatch.setattr(S, "PAIRS_A_TASK", 300_000)
    got = S.quality_study(data, 2, 4, 2, max_iter=5)
    assert {m: v["with"] for m, v in got.items()} == pytest.approx({m: v["with"] for m, v in want.items()})
    assert {m: v["without"] for m, v in got.items()} == pytest.approx({m: v["without"] for m, v in want.items()})


def frames(spark, x, cid):
    return (
        spark.createDataFrame([(i * 3, [float(v) for v in r]) for i, r in enumerate(x)], "point_id long, features array<double>").repartition(3),
        spark.createDataFrame([(i * 3, int(c), 0.0) for i, c in enumerate(cid)], "point_id long, cid int, dist double"),
    )


@pytest.mark.parametrize("group", [32_000_000, 10_000])
def test_frames_of_any_size(spark, x, monkeypatch, group):
    monkeypatch.setattr(M, "GROUP_BYTES", group)
    monkeypatch.setattr(M, "PAIRS_A_TASK", 500_000)
    c = x[[0, 700, 1200, 1299]]
    cid = kernels.nearest(x, c)[0]
    pts, own = frames(spark, x, cid)
    want = by_matrix(x, cid)
    assert M.dunn(pts, own, c).first()[0] == pytest.approx(want[0], rel=1e-12)
    assert M.silhouette(pts, own).first()[0] == pytest.approx(want[1], rel=1e-12)


def test_frames_without_pairs(spark):
    pts, own = frames(spark, np.zeros((3, 2)), [0, 0, 0])
    assert M.dunn(pts, own, np.zeros((1, 2))).first()[0] is None and M.silhouette(pts, own).first()[0] == 0.0


def large():
    x = np.random.default_rng(5).normal(size=(20_100, 2)) + np.repeat([[0.0, 0], [9, 0], [0, 9]], 6_700, axis=0)
    c = np.array([[0.0, 0], [9, 0], [0, 9]])
    return x, c, kernels.nearest(x, c)[0]


def test_dunn_of_more_than_20000_points(spark):
    x, c, cid = large()
    pts, own = frames(spark, x, cid)
    assert M.dunn(pts, own, c).first()[0] == pytest.approx(internal_metrics(x, cid, c)["dunn"])


def test_silhouette_of_more_than_20000_points(spark):
    x, c, cid = large()
    pts, own = frames(spark, x, cid)
    assert M.silhouette(pts, own).first()[0] == pytest.approx(internal_metrics(x, cid, c)["silhouette"])
