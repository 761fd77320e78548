"""Cost and quality measures as DataFrame plans."""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from clustertune.functions.vectors import l2
from clustertune.operators import kernels
from clustertune.operators.assign import matrix
from clustertune.operators.centers import centers_df
from clustertune.operators.kmeans import stored

GROUP_BYTES = 32_000_000  # of points that one pass compares all points with
PAIRS_A_TASK = 200_000_000


def label_clusters(assignment: DataFrame, labels: DataFrame) -> DataFrame:
    """``cid, class, votes``: each cluster's majority class, the smaller class on a tie."""
    v = assignment.select("point_id", "cid").join(labels.select("point_id", "label"), "point_id").groupBy("cid", "label").agg(F.count(F.lit(1)).alias("votes"))
    best = v.groupBy("cid").agg(F.min_by(F.struct("label", "votes"), F.struct(-F.col("votes"), "label")).alias("b"))
    return best.select("cid", F.col("b.label").alias("class"), F.col("b.votes").alias("votes"))


def classify(assignment: DataFrame, classes: DataFrame, fallback: int) -> DataFrame:
    """``point_id, predicted`` by the class of the nearest centre; clusters without a class give ``fallback``."""
    return assignment.select("point_id", "cid").join(F.broadcast(classes.select("cid", "class")), "cid", "left").select("point_id", F.coalesce("class", F.lit(fallback)).alias("predicted"))


def overall_majority(labels: DataFrame) -> int:
    row = labels.groupBy("label").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "label").first()
    return int(row["label"]) if row else 0


def classification_error(predicted: DataFrame, labels: DataFrame) -> DataFrame:
    return predicted.join(labels.select("point_id", "label"), "point_id").agg(F.avg((F.col("predicted") != F.col("label")).cast("double")).alias("error"), F.count(F.lit(1)).alias("n"))


def confusion(predicted: DataFrame, labels: DataFrame, classes: list[int]) -> DataFrame:
    """One row per true class, one column per predicted class."""
    p = predicted.join(labels.select("point_id", "label"), "point_id").groupBy("label").pivot("predicted", classes).agg(F.count(F.lit(1)))
    return p.select("label", *[F.coalesce(F.col(f"`{c}`"), F.lit(0)).cast("long").alias(f"p{c}") for c in classes])


def wcss(assignment: DataFrame) -> DataFrame:
    return assignment.groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("dist") * F.col("dist")).alias("wcss"))


def davies_bouldin(assignment: DataFrame, centers: np.ndarray) -> DataFrame:
    """Mean over clusters of the worst (spread + spread) / distance of centres."""
    s = assignment.groupBy("cid").agg(F.avg("dist").alias("s")).join(F.broadcast(centers_df(assignment.sparkSession, centers)), "cid")
    a, b = s.alias("a"), s.alias("b")
    r = a.join(F.broadcast(b), F.col("a.cid") != F.col("b.cid")).withColumn("r", F.try_divide(F.col("a.s") + F.col("b.s"), l2(F.col("a.center"), F.col("b.center"))))  # k x k rows
    return r.groupBy("a.cid").agg(F.max("r").alias("m")).agg(F.avg("m").alias("davies_bouldin"))


def _compared(pts: DataFrame, assignment: DataFrame, schema: str, block: Callable[[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray], pa.RecordBatch], sums: bool) -> tuple[DataFrame, dict[int, int]]:
    """What all points have to do with all points, a pass for each group of points that fits a broadcast; and the
    clusters' sizes. ``block(ids, cid, clusters, a, b)`` turns a batch's distances to the group's clusters into rows:
    the sums of distances as ``a`` (``sums``), or the least and the largest squared distances as ``a`` and ``b``."""
    p = stored(pts.select("point_id", "features").join(assignment.select("point_id", "cid"), "point_id"), "clustered")
    sc = p.sparkSession.sparkContext
    sizes = {r["cid"]: r["n"] for r in p.groupBy("cid").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per cluster
    n, d = sum(sizes.values()), p.select(F.max(F.size("features")).alias("d")).first()["d"] or 0
    groups = max(1, -(-n * 8 * (d + 1) // GROUP_BYTES))
    rows = p.repartition(max(1, min(-(-n * n // groups // PAIRS_A_TASK), -(-n // 64)))).select("point_id", "cid", "features")
    group_of = F.pmod(F.xxhash64("point_id"), F.lit(groups))

    def against(g: int) -> DataFrame:
        t = p.where(group_of == g).select("cid", "features").toArrow().combine_chunks()  # at most about GROUP_BYTES
        cid = t.column("cid").to_numpy()
        order = np.argsort(cid, kind="stable")
        clusters, starts = np.unique(cid[order], return_index=True)
        y = matrix(pa.array([], pa.list_(pa.float64())) if not len(cid) else t.column("features").combine_chunks(), d)[order]
        shared = sc.broadcast((y, starts, clusters))

        def run(batches):
            y, starts, clusters = shared.value
            for b in batches:
                total, least, most = kernels.to_segments(matrix(b.column(2), d), y, starts, sums=sums, ends=not sums)
                yield block(b.column(0), b.column(1).to_numpy(), clusters, total if sums else least, most)

        return rows.mapInArrow(run, schema)

    return reduce(DataFrame.unionAll, [against(g) for g in range(groups)]), sizes


def dunn(pts: DataFrame, assignment: DataFrame, centers: np.ndarray, form: str = "pairwise") -> DataFrame:
    """``pairwise``: exact, by comparing all points with all; ``centroid``: least distance of centres over twice the largest radius."""
    if form == "centroid":
        c = centers_df(assignment.sparkSession, centers)
        used = c.join(assignment.select("cid").distinct(), "cid")
        gap = used.alias("a").join(F.broadcast(used.alias("b")), F.col("a.cid") < F.col("b.cid")).agg(F.min(l2(F.col("a.center"), F.col("b.center"))).alias("gap"))
        return gap.join(assignment.agg((2 * F.max("dist")).alias("width"))).select(F.try_divide("gap", "width").alias("dunn"))

    def block(ids, cid, clusters, least, most):
        other = cid[:, None] != clusters[None, :]
        gap, width = np.where(other, least, np.inf).min(initial=np.inf), np.where(other, 0.0, most).max(initial=0.0)
        return pa.RecordBatch.from_arrays([pa.array([gap if np.isfinite(gap) else None], pa.float64()), pa.array([width])], ["gap", "width"])

    ends, _ = _compared(pts, assignment, "gap double, width double", block, sums=False)
    return ends.agg(F.sqrt(F.min("gap")).alias("gap"), F.sqrt(F.max("width")).alias("width")).select(F.try_divide("gap", "width").alias("dunn"))


def silhouette(pts: DataFrame, assignment: DataFrame, form: str = "exact") -> DataFrame:
    """``exact``: pairwise Euclidean, by comparing all points with all; ``squared``: the library's scalable squared form."""
    if form == "squared":
        from pyspark.ml.evaluation import ClusteringEvaluator
        from pyspark.ml.functions import array_to_vector

        p = pts.select("point_id", "features").join(assignment.select("point_id", "cid"), "point_id")
        v = ClusteringEvaluator(featuresCol="v", predictionCol="cid").evaluate(p.select("cid", array_to_vector("features").alias("v")))
        return pts.sparkSession.createDataFrame([(float(v),)], "silhouette double")

    def block(ids, cid, clusters, total, _):
        n = len(cid)
        return pa.RecordBatch.from_arrays([pa.array(np.repeat(np.asarray(ids), len(clusters)), pa.int64()), pa.array(np.repeat(cid, len(clusters)), pa.int32()), pa.array(np.tile(clusters, n), pa.int32()), pa.array(total.reshape(-1))], ["point_id", "own", "other", "s"])

    sums, sizes = _compared(pts, assignment, "point_id long, own int, other int, s double", block, sums=True)
    counts = F.broadcast(pts.sparkSession.createDataFrame(list(sizes.items()), "other int, n long"))
    near = sums.groupBy("point_id", "own", "other").agg(F.sum("s").alias("s")).join(counts, "other")
    near = near.withColumn("m", F.try_divide("s", F.col("n") - F.when(F.col("own") == F.col("other"), 1).otherwise(0)))  # a point is not compared with itself
    s = near.groupBy("point_id").agg(F.min(F.when(F.col("own") == F.col("other"), F.col("m"))).alias("a"), F.min(F.when(F.col("own") != F.col("other"), F.col("m"))).alias("b"))
    return s.agg(F.avg(F.coalesce(F.try_divide(F.col("b") - F.col("a"), F.greatest("a", "b")), F.lit(0.0))).alias("silhouette"))


def mpe(with_: DataFrame, without: DataFrame, keys: list[str], value: str) -> DataFrame:
    """Signed and absolute mean percent error over configs; zero bases are counted and left out."""
    j = with_.select(*keys, F.col(value).alias("w")).join(without.select(*keys, F.col(value).alias("o")), keys)
    e = F.try_divide(100 * (F.col("w") - F.col("o")), F.col("o"))
    return j.agg(F.avg(e).alias("signed"), F.avg(F.abs(e)).alias("absolute"), F.count_if(F.col("o") == 0).alias("left_out"))


def lane_balance(log: DataFrame) -> DataFrame:
    """Largest over mean seconds of the lanes."""
    per = log.groupBy("lane").agg(F.sum("seconds").alias("s"))
    return per.agg(F.try_divide(F.max("s"), F.avg("s")).alias("imbalance"))


def explained(ratios: DataFrame) -> DataFrame:
    w = Window.orderBy("component").rowsBetween(Window.unboundedPreceding, 0)  # a row per component
    return ratios.withColumn("cumulative", F.sum("ratio").over(w))


def nearest_m(pts: DataFrame, centers: np.ndarray, m: int) -> DataFrame:
    """``point_id, rank, cid, dist``: the ``m`` nearest centres of each point, without a shuffle."""
    d = centers.shape[1]
    at = F.array(*[F.struct(l2(F.col("_x"), F.array(*[F.lit(float(v)) for v in c])).alias("dist"), F.lit(i).alias("cid")) for i, c in enumerate(centers)])
    top = pts.select("point_id", F.slice("features", 1, d).alias("_x")).select("point_id", F.posexplode(F.slice(F.array_sort(at), 1, m)).alias("r", "b"))
    return top.select("point_id", (F.col("r") + 1).alias("rank"), F.col("b.cid").alias("cid"), F.col("b.dist").alias("dist"))
