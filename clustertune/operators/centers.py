"""Centre sets: random picks, growing, shrinking, moving between feature sets, and their reuse."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clustertune.functions.vectors import hashed
from clustertune.operators import kernels


def init_random(pts: DataFrame, k: int, seed: int = 42, how: str = "sample", skip: int = 0) -> np.ndarray:
    """``k`` centres: the points first in hash order (from number ``skip`` on), or uniform in the features' box."""
    if how == "box":
        lo, hi = (np.array(v) for v in feature_box(pts))
        return lo + np.random.default_rng(seed).random((k, len(lo))) * (hi - lo)
    rows = pts.select(hashed(F.col("point_id"), seed).alias("_h"), "point_id", "features").orderBy("_h", "point_id").limit(k + skip).collect()  # k rows
    return np.array([r["features"] for r in rows[skip:]], dtype=float)


def feature_box(pts: DataFrame) -> tuple[list[float], list[float]]:
    e = pts.select(F.posexplode("features").alias("j", "x")).groupBy("j").agg(F.min("x").alias("lo"), F.max("x").alias("hi")).orderBy("j").collect()  # a row per feature
    return [r["lo"] for r in e], [r["hi"] for r in e]


def feature_means(pts: DataFrame, how: str = "mean") -> np.ndarray:
    agg = F.avg("x") if how == "mean" else F.percentile_approx("x", 0.5)
    rows = pts.select(F.posexplode("features").alias("j", "x")).groupBy("j").agg(agg.alias("m")).orderBy("j").collect()  # a row per feature
    return np.array([r["m"] for r in rows])


def grow_centers(centers: np.ndarray, k: int, pts: DataFrame, seed: int = 42) -> np.ndarray:
    """The old centres with ids kept, then points in hash order from number ``len(centers)`` on."""
    extra = k - len(centers)
    return np.vstack([centers, init_random(pts, extra, seed, skip=len(centers))]) if extra > 0 else centers


def shrink_centers(centers: np.ndarray, k: int, sizes: np.ndarray | None = None, rounds: int = 10) -> np.ndarray:
    """Group centres of a small Lloyd among the centres (weighted by ``sizes`` if given), ids by least member."""
    w = np.ones(len(centers)) if sizes is None else np.maximum(np.asarray(sizes, float), 1e-12)
    g = centers[:k].copy()
    for _ in range(rounds):
        of, _ = kernels.nearest(centers, g)
        n = np.bincount(of, weights=w, minlength=k)
        s = np.stack([np.bincount(of, weights=w * centers[:, j], minlength=k) for j in range(centers.shape[1])], axis=1)
        g = np.where(n[:, None] > 0, s / np.where(n > 0, n, 1)[:, None], g)
    of, _ = kernels.nearest(centers, g)
    least = [int(np.flatnonzero(of == j).min()) if (of == j).any() else len(centers) + j for j in range(k)]
    return g[np.argsort(least, kind="stable")]


def project_centers(centers: np.ndarray, old: list[int], new: list[int], fill: np.ndarray) -> np.ndarray:
    """Centres in feature set ``new``: shared features are copied by identity, others get ``fill``."""
    at = {f: i for i, f in enumerate(old)}
    return np.stack([centers[:, at[f]] if f in at else np.full(len(centers), fill[i]) for i, f in enumerate(new)], axis=1)


def cluster_means(pts: DataFrame, assignment: DataFrame, k: int) -> np.ndarray:
    """Mean of every feature per cluster of an assignment (a fill value for new features)."""
    rows = pts.join(assignment.select("point_id", "cid"), "point_id").select("cid", F.posexplode("features").alias("j", "x")).groupBy("cid", "j").agg(F.avg("x").alias("m")).collect()  # k x d rows
    out = np.full((k, 1 + max(r["j"] for r in rows)), np.nan)
    for r in rows:
        out[r["cid"], r["j"]] = r["m"]
    return np.where(np.isnan(out), np.nanmean(out, axis=0), out)


def reuse_centers(centers: np.ndarray, old: list[int], new: list[int], k: int, pts: DataFrame | None, fill: np.ndarray, seed: int = 42) -> np.ndarray:
    """Features first, then the number of centres."""
    c = project_centers(centers, old, new, fill)
    if k < len(c):
        return shrink_centers(c, k)
    return grow_centers(c, k, pts, seed) if k > len(c) else c


def centers_df(spark: SparkSession, centers: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(i, [float(v) for v in c]) for i, c in enumerate(centers)], "cid int, center array<double>")


def melted(spark: SparkSession, centers: np.ndarray) -> DataFrame:
    """``(cid, dim, value)`` with six decimals."""
    return centers_df(spark, centers).select("cid", F.posexplode("center").alias("dim", "value")).select("cid", "dim", (F.round("value", 6) + F.lit(0.0)).alias("value"))
