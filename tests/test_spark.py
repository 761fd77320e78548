"""Spark forms against each other and against DuckDB, plans, streaming and edge cases."""

import os

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from clustertune.functions import vectors as V
from clustertune.operators import assign as A
from clustertune.operators import features as X
from clustertune.operators import kernels
from clustertune.operators import kmeans as K
from clustertune.plans import contract
from clustertune.sources import tables as T

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in T.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    return con


CHOSEN = ["data_statistics", "init_sample", "assign_exact_sql", "filter_across_k", "filter_across_features", "filter_anchor_growing", "filter_skipped_counts", "bound_audit", "shrink_centers", "reuse_centers", "reuse_plan", "lloyd_assign", "yinyang_filtered_assign", "cv_error_grid", "interpolated_curve", "lane_waves", "pca_covariance", "stream_scored", "cost_cube"]


@pytest.mark.parametrize("name", CHOSEN)
def test_contract(spark, duck, name):
    df = contract.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    cur = duck.execute(contract.ORACLES[name])
    at = [[x[0] for x in cur.description].index(c) for c in cols]
    assert got == sorted(repr(tuple(r[i] for i in at)) for r in cur.fetchall())


def points(spark, x, parts=3):
    return spark.createDataFrame([(i, 0, [float(v) for v in r]) for i, r in enumerate(x)], "point_id long, label int, features array<double>").repartition(parts)


def test_partitioning_does_not_matter(spark):
    x = np.random.default_rng(1).normal(size=(200, 3))
    c = x[:7]
    want = kernels.nearest(x, c)[0].tolist()
    for parts in (1, 4, 17):
        p = points(spark, x, parts)
        assert [r["cid"] for r in A.assign_exact(p, c).orderBy("point_id").collect()] == want
        assert [r["cid"] for r in A.assign_exact(p, c, "sql").orderBy("point_id").collect()] == want
    assert np.allclose(K.lloyd(points(spark, x), c, 20).centers, K.yinyang(points(spark, x), c, 2, 20)[0].centers)


def test_filter_misuse_is_refused(spark):
    x = np.random.default_rng(1).normal(size=(20, 4))
    p = points(spark, x)
    st = A.as_state(A.assign_exact(p, x[:3, :2]))
    with pytest.raises(ValueError):
        A.assign_filtered(p, st, x[:3, :2], x[3:6], "across_features")
    with pytest.raises(ValueError):
        A.assign_filtered(p, st, x[:3], x[3:6, :2], "across_features", two_sided=True)
    with pytest.raises(ValueError):
        A.check_size(np.zeros((3000, 3000)))


def test_missing_states_get_brute_force(spark):
    x = np.random.default_rng(2).normal(size=(50, 3))
    p, old, new = points(spark, x), x[:4], x[4:10]
    st = A.as_state(A.assign_exact(p, old)).where("point_id % 2 = 0")
    got = A.assign_filtered(p, st, old, new).orderBy("point_id").collect()
    assert [r["cid"] for r in got] == kernels.nearest(x, new)[0].tolist()
    assert all(r["evals"] + r["skipped"] == 6 for r in got)


def test_valid_points(spark):
    df = spark.createDataFrame([(1, [1.0, 2.0]), (2, None), (3, [float("nan"), 1.0]), (4, [1.0]), (5, [None, 1.0])], "point_id long, features array<double>")
    assert [r["point_id"] for r in T.valid_points(df).collect()] == [1]
    with pytest.raises(Exception, match="invalid feature vector"):
        T.valid_points(df, "reject").collect()


def test_bands_and_pca(spark):
    x = np.random.default_rng(3).normal(size=(80, 10)) @ np.diag(np.arange(1, 11.0))
    p = points(spark, x)
    m = X.fit_pca(p)
    assert np.allclose(m.ratios, np.sort(np.linalg.eigvalsh(np.cov(x.T, bias=True)))[::-1] / np.trace(np.cov(x.T, bias=True)))
    y = np.array([r["features"] for r in X.project(p, m, 10).orderBy("point_id").collect()])
    assert np.allclose(kernels.center_distances(y, y), kernels.center_distances(x, x))
    b = X.banded(p, 4, 10)
    assert b.columns[-3:] == ["f_b0", "f_b1", "f_b2"] and len(X.from_bands(b, 5, 4).first()["features"]) == 5


def test_plans(spark):
    li = T.read_table(spark, SF, "lineitem", ["l_quantity", "l_tax"]).where("l_quantity > 49")
    plan = li._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(l_quantity), GreaterThan(l_quantity,49.0)]" in plan and "l_shipdate" not in plan.split("Physical Plan")[1]
    e = T.embeddings(spark, SF, 8)
    c = contract.start(e, 4)
    assert "Exchange" not in A.assign_exact(e, c)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in A.assign_filtered_sql(e, A.as_state(A.assign_exact(e, c)), c, c)._jdf.queryExecution().executedPlan().toString()


def test_vector_columns(spark):
    r = spark.range(1).select(V.l2(F.array(F.lit(0.0), F.lit(3.0)), F.array(F.lit(4.0), F.lit(0.0))).alias("l"), V.cosine(F.array(F.lit(1.0)), F.array(F.lit(2.0))).alias("c"), V.take_features(F.array(F.lit(1.0), F.lit(2.0), F.lit(3.0)), [0, 2]).alias("t"), V.vec_add(F.array(F.lit(1.0)), F.array(F.lit(2.0))).alias("a")).first()
    assert (r["l"], r["c"], r["t"], r["a"]) == (5.0, 1.0, [1.0, 3.0], [3.0])


def test_streams(spark):
    from clustertune.streaming import scoring as Z

    c = np.array([[20.0], [200.0]])
    s = Z.scored(Z.events_stream(spark, SF), c)
    n = T.read_table(spark, SF, "events").count()
    assert Z.run_to_table(Z.deduplicated(s).select("event_id")).count() == n
    w = Z.run_to_table(Z.windowed(s), "complete")
    assert w.agg(F.sum("n")).first()[0] == n
    drift = Z.run_to_table(Z.drift_monitor(s.select("cid", "dist"), [1.0, 1e9]), "update")
    assert {r["cid"]: r["alarm"] for r in drift.collect()} == {0: True, 1: False}
    steps = Z.minibatch_centers(Z.events_stream(spark, SF), c)
    assert len(steps) == 2 and not np.allclose(steps[0], steps[1])


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 12
    assert set(contract.ORACLES) <= set(entry.queries())
