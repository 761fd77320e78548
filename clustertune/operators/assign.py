"""Assignment of points to centres: exact and filtered, as Arrow kernels and as SQL plans."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clustertune.functions.vectors import l2
from clustertune.operators import kernels
from clustertune.operators.centers import centers_df

BROADCAST_BYTES = 64_000_000
OUT = "point_id long, cid int, dist double, evals long, skipped long"


def matrix(column: pa.Array, d: int) -> np.ndarray:
    """A block of feature arrays as a matrix."""
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), dtype=float).reshape(len(column), -1)[:, :d] if len(column) else np.empty((0, d))


def check_size(*arrays: np.ndarray) -> None:
    """What is shipped to every task must stay small, whatever the data."""
    total = sum(a.nbytes for a in arrays)
    if total > BROADCAST_BYTES:
        raise ValueError(f"centres of {total} bytes are too large to broadcast; split the wave")


def assign_exact(pts: DataFrame, centers: np.ndarray, form: str = "kernel") -> DataFrame:
    """Nearest centre of each point by brute force."""
    check_size(centers)
    k, d = centers.shape
    if form == "sql":
        at = F.array(*[F.struct(l2(F.col("_x"), F.array(*[F.lit(float(v)) for v in c])).alias("dist"), F.lit(i).alias("cid")) for i, c in enumerate(centers)])
        best = pts.select("point_id", F.slice("features", 1, d).alias("_x")).select("point_id", F.array_min(at).alias("b"))
        return best.select("point_id", F.col("b.cid").alias("cid"), F.col("b.dist").alias("dist"), F.lit(k).cast("long").alias("evals"), F.lit(0).cast("long").alias("skipped"))

    def run(batches):
        for b in batches:
            cid, dist = kernels.nearest(matrix(b.column(1), d), centers)
            n = b.num_rows
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(cid, pa.int32()), pa.array(dist), pa.array(np.full(n, k), pa.int64()), pa.array(np.zeros(n), pa.int64())], ["point_id", "cid", "dist", "evals", "skipped"])

    return pts.select("point_id", "features").mapInArrow(run, OUT)


def _subset(mode: str, old_d: int, new_d: int, same_k: bool) -> None:
    if mode == "across_k" and old_d != new_d:
        raise ValueError("across_k needs the same features")
    if mode in ("across_features", "both") and new_d > old_d:
        raise ValueError("the new feature set must be a subset of the old one; use mode='anchor'")
    if mode not in ("across_k", "across_features", "both", "anchor", "across_folds"):
        raise ValueError(f"unknown mode {mode}")


def assign_filtered(pts: DataFrame, state: DataFrame, old: np.ndarray, centers: np.ndarray, mode: str = "across_k", start: str = "closest", order: str = "static", two_sided: bool = False, known_exact: bool = False) -> DataFrame:
    """Nearest centre of each point with the filter; feature sets are prefixes of ``features``.

    ``state``: ``point_id, cid_prev, d_prev`` of the earlier trial, measured to ``old``. Points without a state get
    the brute force. ``two_sided`` holds across k only; ``known_exact``: the old centres lead the new ones.
    """
    _subset(mode, old.shape[1], centers.shape[1], len(old) == len(centers))
    if two_sided and mode not in ("across_k", "across_folds"):
        raise ValueError("the two-sided bound does not hold across feature sets")
    check_size(old, centers)
    d, k, kept = centers.shape[1], len(centers), len(old) if known_exact else 0
    if known_exact and not (len(old) <= k and np.array_equal(old, centers[: len(old)])):
        raise ValueError("known_exact needs the old centres to lead the new ones")
    grow = mode == "anchor" and d > old.shape[1]
    lifted = np.hstack([old, np.zeros((len(old), d - old.shape[1]))]) if grow else old[:, :d]
    dcc = kernels.center_distances(lifted, centers)

    def run(batches):
        for b in batches:
            x = matrix(b.column(1), d)
            prev = b.column(2).to_numpy(zero_copy_only=False)
            r = b.column(3).to_numpy(zero_copy_only=False).astype(float)
            lost = np.isnan(prev.astype(float)) | np.isnan(r)
            cid, dist, evals = np.zeros(len(x), np.int64), np.zeros(len(x)), np.zeros(len(x), np.int64)
            at = np.flatnonzero(~lost)
            p = prev[at].astype(np.int64)
            extra = 0
            if grow:  # one distance to the lifted old centre makes the bound valid
                r[at] = kernels.direct(x[at], lifted[p])
                extra = 1
            if len(at):
                cid[at], dist[at], e, _ = kernels.filtered(x[at], p, r[at], dcc, centers, start, order, two_sided, kept)
                evals[at] = e + extra
            rest = np.flatnonzero(lost)
            if len(rest):
                cid[rest], dist[rest] = kernels.nearest(x[rest], centers)
                evals[rest] = k
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(cid, pa.int32()), pa.array(dist), pa.array(evals), pa.array(k + extra * (~lost) - evals, pa.int64())], ["point_id", "cid", "dist", "evals", "skipped"])

    joined = pts.select("point_id", "features").join(state.select("point_id", "cid_prev", "d_prev"), "point_id", "left")
    return joined.mapInArrow(run, OUT)


def assign_filtered_sql(pts: DataFrame, state: DataFrame, old: np.ndarray, centers: np.ndarray) -> DataFrame:
    """The set-oriented filter in one row-local expression: centres whose distance from the old centre is at most the
    old distance plus the distance to the centre closest to it; no shuffle but the join with the state."""
    _subset("both", old.shape[1], centers.shape[1], False)
    d, k = centers.shape[1], len(centers)
    dcc = kernels.center_distances(old[:, :d], centers)
    table = centers_df(pts.sparkSession, centers)
    rows = [(p, [(float(dcc[p, j]), j, [float(v) for v in centers[j]]) for j in range(k)], int(np.argmin(dcc[p]))) for p in range(len(old))]
    near = table.sparkSession.createDataFrame(rows, "cid_prev int, cand array<struct<dcc:double,cid:int,center:array<double>>>, j0 int")
    base = pts.join(state, "point_id").join(F.broadcast(near), "cid_prev").withColumn("_x", F.slice("features", 1, d))
    base = base.withColumn("_u", l2(F.col("_x"), F.get("cand", F.col("j0"))["center"]))
    base = base.withColumn("_s", F.filter("cand", lambda c: c["dcc"] <= (F.col("d_prev") + F.col("_u")) * (1 + 1e-9) + 1e-9))
    best = F.array_min(F.transform("_s", lambda c: F.struct(l2(F.col("_x"), c["center"]).alias("dist"), c["cid"].alias("cid"))))
    out = base.select("point_id", best.alias("b"), F.size("_s").cast("long").alias("survivors"))
    return out.select("point_id", F.col("b.cid").alias("cid"), F.col("b.dist").alias("dist"), "survivors", (F.col("survivors") + 1).alias("evals"), (k - F.col("survivors") - 1).alias("skipped"))


def as_state(assignment: DataFrame) -> DataFrame:
    return assignment.select("point_id", F.col("cid").alias("cid_prev"), F.col("dist").alias("d_prev"))


def finalize_state(pts: DataFrame, assignment: DataFrame, before: np.ndarray, after: np.ndarray, how: str = "refresh") -> DataFrame:
    """A state that holds for the centres ``after`` an update: measured anew, or inflated by the centre's movement."""
    if how == "refresh":
        return as_state(assign_exact(pts, after))
    moved = F.array(*[F.lit(float(v)) for v in kernels.direct(before, after)])
    return assignment.select("point_id", F.col("cid").alias("cid_prev"), (F.col("dist") + F.get(moved, F.col("cid"))).alias("d_prev"))


def audit_bounds(pts: DataFrame, state: DataFrame, old: np.ndarray, centers: np.ndarray, two_sided: bool = False) -> DataFrame:
    """How many (point, centre) pairs break the bound; for tests, as it measures all of them."""
    d = centers.shape[1]
    dcc = kernels.center_distances(old[:, :d], centers)

    def run(batches):
        for b in batches:
            x = matrix(b.column(0), d)
            p, r = b.column(1).to_numpy(zero_copy_only=False), b.column(2).to_numpy(zero_copy_only=False)
            low = dcc[p] - r[:, None]
            low = np.abs(low) if two_sided else low
            bad = int((low > kernels.center_distances(x, centers) + 1e-9).sum())
            yield pa.RecordBatch.from_arrays([pa.array([bad], pa.int64()), pa.array([x.shape[0] * len(centers)], pa.int64())], ["bad", "pairs"])

    rows = pts.join(state, "point_id").select("features", "cid_prev", "d_prev").mapInArrow(run, "bad long, pairs long")
    return rows.agg(F.coalesce(F.sum("bad"), F.lit(0)).alias("violations"), F.coalesce(F.sum("pairs"), F.lit(0)).alias("pairs"))


def plan_first_pass(sample: np.ndarray, prev: np.ndarray, r: np.ndarray, old: np.ndarray, centers: np.ndarray, least: float = 0.1) -> str:
    """``filtered`` or ``brute`` by the saving on a sample of rows: with little saving, plain products are faster."""
    d = centers.shape[1]
    _, _, e, _ = kernels.filtered(sample[:, :d], prev, r, kernels.center_distances(old[:, :d], centers), centers)
    return "filtered" if 1 - e.sum() / max(1, len(sample) * len(centers)) >= least else "brute"
