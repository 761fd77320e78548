"""Distributed trials against the same searches in one process."""

import numpy as np
import pytest

from pyspark.sql import functions as F

from clustertune.plans import search as S
from clustertune.plans.local import ABLATIONS, FAST, NONE, PAPER, LocalData
from clustertune.plans.scaled import SparkTrials, trials
from clustertune.sources.tables import exact_quantiles, rows_before

DS, KS = [2, 3], [3, 6]


@pytest.fixture(scope="module")
def both(spark):
    rng = np.random.default_rng(4)
    x = np.concatenate([rng.normal(c, 0.6, (70, 4)) for c in ([0, 0, 0, 0], [3, 1, 0, 2], [0, 4, 2, 1], [5, 5, 1, 0])])
    rows = [(int(i * 7 + 3), None if i == 5 else int(i // 70 if rng.random() < 0.9 else 0), [float(v) for v in p]) for i, p in enumerate(x)]
    pts = spark.createDataFrame(rows, "point_id long, label int, features array<double>").repartition(2)
    return LocalData.of(pts, 2), SparkTrials(pts, 2)


def same(a, b, evals=True):
    key = lambda r: (r["d"], r["k"])
    for x, y in zip(sorted(a, key=key), sorted(b, key=key), strict=True):
        assert key(x) == key(y) and x["iters"] == y["iters"] and x["error"] == pytest.approx(y["error"], abs=1e-12)
        if evals:
            assert x["evals_first"] >= y["evals_first"] > 0


@pytest.mark.parametrize("policy", [NONE, PAPER, FAST, ABLATIONS["filter_fs"]], ids=lambda p: p.name)
def test_uniform_search(both, policy):
    local, spread = both
    same(S.uniform_search(local, DS, KS, policy, max_iter=8), S.uniform_search(spread, DS, KS, policy, max_iter=8), evals=policy.name == "none")


def test_filter_saves_evaluations(both):
    spread = both[1]
    rows = {p.name: S.uniform_search(spread, DS, KS, p, max_iter=8) for p in (NONE, ABLATIONS["filter_k"], FAST)}
    first = {n: sum(r["evals_first"] + r["evals_overhead"] for r in log) for n, log in rows.items()}
    assert first["fast"] < first["filter_k"] < first["none"]


def test_two_phase_and_hill_climb(both):
    local, spread = both
    (a, ta), (b, tb) = (S.two_phase(x, DS, KS, FAST, max_iter=8) for x in both)
    assert [(r["d"], r["k"], r["source"], round(r["error"], 9)) for r in a] == [(r["d"], r["k"], r["source"], round(r["error"], 9)) for r in b]
    assert ta["k_saving"] == tb["k_saving"]
    (ba, xa), (bb, xb) = (S.hill_climb(x, DS, KS, 0.8, FAST, max_iter=8) for x in both)
    assert [(r["d"], r["k"], r["moved"]) for r in xa] == [(r["d"], r["k"], r["moved"]) for r in xb] and (ba["d"], ba["k"]) == (bb["d"], bb["k"])


def test_lanes_and_quality(spark, both):
    local, spread = both
    one, two = (S.run_lanes(spark, x, DS, KS, 2, FAST, max_iter=8).collect() for x in both)
    assert sorted((r["d"], r["k"], r["iters"], round(r["error"], 9)) for r in one) == sorted((r["d"], r["k"], r["iters"], round(r["error"], 9)) for r in two)
    q, r = (S.quality_study(x, 3, 4, 1, FAST, 8) for x in both)
    assert all(q[m]["with"] == pytest.approx(r[m]["with"]) and q[m]["without"] == pytest.approx(r[m]["without"]) for m in ("error", "wcss", "davies_bouldin"))


def test_choice_by_size(spark):
    pts = spark.createDataFrame([(i, i % 2, [float(i), float(i % 7), float(i % 3)]) for i in range(60)], "point_id long, label int, features array<double>")
    near, far = trials(pts, 2), trials(pts, 2, limit=0)
    far.tasks = None  # as on a large cluster
    assert isinstance(near, LocalData) and isinstance(far, SparkTrials)
    same(S.uniform_search(near, [2], [3, 4], FAST, max_iter=10), S.uniform_search(far, [2], [3, 4], FAST, max_iter=10), evals=False)


def test_resume(spark, both, tmp_path):
    """A search that was cut off goes on where it stood."""
    local, path = both[0], f"file://{tmp_path}/log"
    whole = S.uniform_search(local, DS, KS, NONE, max_iter=8)
    S.append_log(spark, path, [r for r in whole if r["d"] == max(DS)][:1])
    log = S.resume(spark, path, local, DS, KS, NONE, max_iter=8)
    assert {(r["d"], r["k"]): r["error"] for r in log} == {(r["d"], r["k"]): r["error"] for r in whole}
    assert spark.read.parquet(path).count() == len(whole)
    assert len(S.resume(spark, path, local, DS, KS, NONE, max_iter=8)) == len(whole)  # nothing is left to do
    assert len(S.resume(spark, path + "2", local, DS, KS[:1], NONE, max_iter=3)) == len(DS)


def test_random_search(both):
    best, trace = S.random_search(both[0], DS, KS, 0.8, FAST, max_configs=3, max_iter=8)
    assert len(trace) == 3 == len({(r["d"], r["k"]) for r in trace}) and best in trace
    assert S.response_cost(3, 20) == 60


def test_exact_quantiles(spark):
    for values in ([float(i * 37 % 1009) for i in range(3000)], [5.0] * 900 + [float(i) for i in range(600)], [1.0, 2.0], [3.0]):
        df = spark.createDataFrame([(v,) for v in [*values, None]], "x double").repartition(3)
        shares = [0.0, 0.25, 1 / 3, 0.5, 0.99, 1.0]
        want = [float(v) for v in np.quantile(values, shares)]
        for gather in (1_000_000, 100, 1):
            assert exact_quantiles(df, F.col("x"), shares, gather) == pytest.approx(want)
    assert exact_quantiles(spark.createDataFrame([], "x double"), F.col("x"), [0.5]) == [None]


def test_rows_before(spark):
    df = spark.createDataFrame([(k, k % 4 + 1) for k in (0, 1, 5, 9, 10, 11, 300)], "k long, c long")
    got = {r["k"]: r["_before"] for r in rows_before(df, "k", "c", 5).collect()}
    assert got == {0: 0, 1: 1, 5: 3, 9: 5, 10: 7, 11: 10, 300: 14}
