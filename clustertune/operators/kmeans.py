"""Distributed exact k-means: Lloyd, Yinyang, Yinyang after a filtered first pass, and waves of trials.

Points stay where they are: an iteration is one scan whose tasks emit one matrix of sums per trial, added in two
steps before the driver sees a matrix per trial. Yinyang's bounds travel with the points as columns; the pass that
writes them writes each batch's sums beside them, so no second scan of the features is needed.
"""

from __future__ import annotations

import time
import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clustertune.operators import kernels
from clustertune.operators.assign import check_size, matrix

WAVE_BYTES = 64_000_000
SALTS = 64
PARTS = "i int, rows int, m binary"


def shared_path(spark: SparkSession, kind: str) -> str:
    """A new path below the folder that the cluster names in spark.checkpoint.dir; a local one only where that is unset,
    as in tests on one machine."""
    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    return f"{base or 'file:///tmp/clustertune-shared'}/{kind}-{uuid.uuid4().hex}"


def stored(df: DataFrame, kind: str) -> DataFrame:
    """``df`` through the shared folder: cuts lineage, survives lost executors."""
    path = shared_path(df.sparkSession, kind)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def packed(total: dict[int, np.ndarray]) -> pa.RecordBatch:
    """Matrices by number as rows of ``PARTS``."""
    return pa.RecordBatch.from_arrays([pa.array(list(total), pa.int32()), pa.array([len(m) for m in total.values()], pa.int32()), pa.array([np.ascontiguousarray(m, dtype=np.float64).tobytes() for m in total.values()], pa.binary())], ["i", "rows", "m"])


def _sum(matrices) -> np.ndarray:
    total = None
    for raw in matrices:
        m = np.frombuffer(raw, dtype=np.float64)
        total = m.copy() if total is None else np.add(total, m, out=total)
    return total


def added(parts: DataFrame, few: bool = False) -> dict[int, np.ndarray]:
    """The sums of the matrices of each number, added within salts first, so that no task gets one from every task.
    ``few``: all of them together are small (the caller has multiplied tasks by bytes), and the driver adds them."""

    def add(table: pa.Table) -> pa.Table:
        total = _sum(m.as_py() for m in table.column("m"))
        return pa.table({"i": table.column("i").slice(0, 1), "rows": table.column("rows").slice(0, 1), "m": pa.array([total.tobytes()], pa.binary())})

    if not few:
        parts = parts.withColumn("salt", F.pmod(F.spark_partition_id(), F.lit(SALTS))).groupBy("i", "salt").applyInArrow(add, PARTS).groupBy("i").applyInArrow(add, PARTS)
    each: dict[int, list[bytes]] = {}
    rows = {}
    table = parts.toArrow()  # a matrix per number, or small
    for i, n, m in zip(*(table.column(c).to_pylist() for c in ("i", "rows", "m"))):
        each.setdefault(i, []).append(m)
        rows[i] = n
    return {i: _sum(m).reshape(rows[i], -1) for i, m in each.items()}


@dataclass
class Result:
    centers: np.ndarray
    iterations: int
    evals: int
    seconds: float = 0.0
    log: list[dict] = field(default_factory=list)


@dataclass
class Job:
    """One trial of a wave: features are the first ``d``, points of fold ``fold`` are held out (None: none are)."""

    centers: np.ndarray
    fold: int | None = None
    done: bool = False
    iterations: int = 0

    @property
    def d(self) -> int:
        return self.centers.shape[1]


def wave_sums(pts: DataFrame, jobs: list[Job]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Counts and sums of every job's clusters, from one scan for all jobs."""
    parts = [(i, j.centers, j.fold) for i, j in enumerate(jobs) if not j.done]
    check_size(*[c for _, c, _ in parts])
    folded = "fold" in pts.columns
    cols = ["features", "fold"] if folded else ["features"]

    def run(batches):
        total: dict[int, np.ndarray] = {}
        for b in batches:
            x = matrix(b.column(0), max(c.shape[1] for _, c, _ in parts))
            fold = b.column(1).to_numpy(zero_copy_only=False) if folded else None
            for i, c, f in parts:
                own = x[:, : c.shape[1]] if f is None else x[fold != f][:, : c.shape[1]]
                n, s = kernels.sums(own, kernels.nearest(own, c)[0], len(c))
                m = np.hstack([n[:, None], s])
                total[i] = total[i] + m if i in total else m
        if total:
            yield packed(total)

    got = added(pts.select(*cols).mapInArrow(run, PARTS))
    none = {i: np.zeros((len(j.centers), 1 + j.centers.shape[1])) for i, j in enumerate(jobs)}
    return [(m[:, 0].astype(np.int64), m[:, 1:]) for m in (got.get(i, none[i]) for i in none)]


def run_wave(pts: DataFrame, jobs: list[Job], max_iter: int = 100, tol: float = 0.0) -> list[Job]:
    """All jobs to convergence, one scan an iteration; converged jobs leave the wave. Waves are cut by bytes."""
    size, start = 0, 0
    for end, j in enumerate(jobs + [None]):
        if j is None or size + j.centers.nbytes > WAVE_BYTES:
            own = jobs[start:end]
            for _ in range(max_iter):
                if all(x.done for x in own):
                    break
                for x, (n, s) in zip(own, wave_sums(pts, own)):
                    if not x.done:
                        new = kernels.updated(x.centers, n, s)
                        x.iterations += 1
                        x.done = float(np.abs(new - x.centers).max(initial=0.0)) <= tol
                        x.centers = new
            size, start = 0, end
        if j is not None:
            size += j.centers.nbytes
    return jobs


def lloyd(pts: DataFrame, centers: np.ndarray, max_iter: int = 100, tol: float = 0.0) -> Result:
    """Assign all, average, repeat."""
    t, n = time.time(), pts.count()
    job = run_wave(pts, [Job(centers)], max_iter, tol)[0]
    return Result(job.centers, job.iterations, n * len(centers) * job.iterations, time.time() - t)


def yinyang(pts: DataFrame, centers: np.ndarray, groups: int | None = None, max_iter: int = 100, tol: float = 0.0, state: DataFrame | None = None, old: np.ndarray | None = None) -> tuple[Result, DataFrame]:
    """Exact k-means with group bounds; with ``state`` and ``old`` the first pass is filtered.

    Returns the result and the final ``point_id, cid, dist`` (measured to the last assignment's centres).
    """
    began = time.time()
    k, d = centers.shape
    t = groups or max(1, k // 10)
    group = kernels.groups_of(centers, t)
    filtered = state is not None
    dcc = kernels.center_distances(old[:, :d], centers) if filtered else None
    check_size(centers, *([dcc] if filtered else []))
    frame = pts.select("point_id", "features")
    if filtered:
        frame = frame.join(state.select("point_id", "cid_prev", "d_prev"), "point_id")
    schema = "point_id long, features array<double>, cid int, ub double, lb array<double>, rows int, m binary"

    def out(b, x, own, ub, lb, evals):
        n, sums = kernels.sums(x, own, k)
        total = np.hstack([np.full((k, 1), evals / k), n[:, None], sums]).tobytes()  # with the batch's first point
        lists = pa.ListArray.from_arrays(np.arange(0, lb.size + 1, t), lb.reshape(-1))
        rest = len(own) - 1
        return pa.RecordBatch.from_arrays(
            [b.column(0), b.column(1), pa.array(own, pa.int32()), pa.array(ub), lists, pa.array([k] + [None] * rest, pa.int32()), pa.array([total] + [None] * rest, pa.binary())],
            ["point_id", "features", "cid", "ub", "lb", "rows", "m"],
        )

    def first(batches):
        for b in batches:
            if not b.num_rows:
                continue
            x = matrix(b.column(1), d)
            if filtered:
                own, ub, e, bound = kernels.filtered(x, b.column(2).to_numpy(zero_copy_only=False), b.column(3).to_numpy(zero_copy_only=False), dcc, centers)
                evals = int(e.sum())
            else:
                bound = kernels.center_distances(x, centers)
                own, ub = kernels.nearest(x, centers)
                evals = bound.size
            yield out(b, x, own, ub, np.maximum(kernels.group_bounds(bound, own, group, t), 0.0), evals)

    def later(c, moved):
        def run(batches):
            for b in batches:
                if not b.num_rows:
                    continue
                x, lb = matrix(b.column(1), d), matrix(b.column(4), t).copy()
                own, ub, lb, e = kernels.yinyang_pass(x, b.column(2).to_numpy(zero_copy_only=False).astype(np.int64), b.column(3).to_numpy(zero_copy_only=False).copy(), lb, c, moved, group)
                yield out(b, x, own, ub, lb, e)

        return run

    c, evals, log = centers, 0, []
    frame = stored(frame.mapInArrow(first, schema), "yinyang")
    for it in range(max_iter):
        sums = added(frame.where("m IS NOT NULL").select(F.lit(0).alias("i"), "rows", "m"))  # one small column is read
        m = sums.get(0, np.zeros((k, 2 + d)))
        n, s, step = np.rint(m[:, 1]).astype(np.int64), m[:, 2:], int(round(m[:, 0].sum()))
        evals += step
        log.append({"iteration": it + 1, "evals": step})
        new = kernels.updated(c, n, s)
        moved = kernels.direct(c, new)
        c = new
        if moved.max(initial=0.0) <= tol or it == max_iter - 1:
            break
        frame = stored(frame.mapInArrow(later(c, moved), schema), "yinyang")
    own = frame.select("point_id", "cid", F.col("ub").alias("dist"))
    return Result(c, len(log), evals, time.time() - began, log), own


def mllib_kmeans(pts: DataFrame, k: int, seed: int = 42, max_iter: int = 20, bisecting: bool = False) -> DataFrame:
    """``point_id, cid`` by the library's own k-means, as an outside reference."""
    from pyspark.ml.clustering import BisectingKMeans, KMeans
    from pyspark.ml.functions import array_to_vector

    df = pts.select("point_id", array_to_vector("features").alias("v"))
    model = (BisectingKMeans if bisecting else KMeans)(k=k, seed=seed, maxIter=max_iter, featuresCol="v", predictionCol="cid").fit(df)
    return model.transform(df).select("point_id", "cid")
