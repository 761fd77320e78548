"""Principal components from one pass of partial Gram sums, folds, and bands of features for wide tables."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clustertune.functions.vectors import fold_of
from clustertune.operators.assign import matrix


def with_folds(pts: DataFrame, folds: int) -> DataFrame:
    return pts.withColumn("fold", fold_of(F.col("point_id"), folds))


def covariance(pts: DataFrame) -> tuple[np.ndarray, np.ndarray, int]:
    """(means, population covariance, n); tasks send d x d sums, so the driver's share doesn't grow with the rows."""
    first = pts.select(F.size("features").alias("d")).first()
    d = first["d"] if first else 0
    center = np.array(pts.limit(1).first()["features"], float) if first else np.zeros(0)  # shift for numerical stability

    def run(batches):
        n, s, g = 0, np.zeros(d), np.zeros((d, d))
        for b in batches:
            x = matrix(b.column(0), d) - center
            n, s, g = n + len(x), s + x.sum(axis=0), g + x.T @ x
        if n:
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(d + 1), pa.int32()), pa.array([[float(n)], *[[float(s[i]), *g[i].tolist()] for i in range(d)]], pa.list_(pa.float64()))], ["i", "v"])

    flat = pts.select("features").mapInArrow(run, "i int, v array<double>").select("i", F.posexplode("v").alias("j", "x"))
    rows = flat.groupBy("i", "j").agg(F.sum("x").alias("x")).collect()  # (d + 1) x d numbers
    n, s, g = 0, np.zeros(d), np.zeros((d, d))
    for r in rows:
        if r["i"] == 0:
            n = int(r["x"])
        elif r["j"] == 0:
            s[r["i"] - 1] = r["x"]
        else:
            g[r["i"] - 1, r["j"] - 1] = r["x"]
    m = s / max(n, 1)
    return m + center, g / max(n, 1) - np.outer(m, m), n


@dataclass
class PcaModel:
    means: np.ndarray
    vectors: np.ndarray  # columns are components
    ratios: np.ndarray

    def dims(self, share: float = 0.99) -> int:
        """Components up to ``share`` of the variation, two at least."""
        return min(len(self.ratios), max(2, int(np.searchsorted(np.cumsum(self.ratios), share - 1e-12) + 1)))


def fit_pca(pts: DataFrame) -> PcaModel:
    """Components by falling variance; each one's largest loading is positive."""
    means, cov, _ = covariance(pts)
    values, vectors = np.linalg.eigh(cov)
    order = np.argsort(-values, kind="stable")
    values, vectors = np.maximum(values[order], 0.0), vectors[:, order]
    sign = np.sign(vectors[np.abs(vectors).argmax(axis=0), np.arange(len(values))])
    return PcaModel(means, vectors * np.where(sign == 0, 1, sign), values / max(values.sum(), 1e-300))


def project(pts: DataFrame, model: PcaModel, d: int) -> DataFrame:
    """``pts`` with its features replaced by the first ``d`` components."""
    w, m = model.vectors[:, :d], model.means
    at = pts.columns.index("features")

    def run(batches):
        for b in batches:
            y = (matrix(b.column(at), len(m)) - m) @ w
            yield b.set_column(at, "features", pa.FixedSizeListArray.from_arrays(pa.array(y.reshape(-1)), d).cast(pa.list_(pa.float64())))

    return pts.mapInArrow(run, pts.schema)


def banded(pts: DataFrame, width: int = 8, d: int = 64) -> DataFrame:
    """Features cut into columns ``f_b0, f_b1, ...``, so that a small prefix is read without the rest."""
    bands = [F.slice("features", 1 + i, width).alias(f"f_b{i // width}") for i in range(0, d, width)]
    return pts.select(*[c for c in pts.columns if c != "features"], *bands)


def from_bands(df: DataFrame, d: int, width: int = 8) -> DataFrame:
    """The points' first ``d`` features, from as few bands as hold them."""
    need = [f"f_b{i}" for i in range(-(-d // width))]
    keep = [c for c in df.columns if not c.startswith("f_b")]
    return df.select(*keep, F.slice(F.concat(*need), 1, d).alias("features"))
