"""Streaming: scoring with frozen centres, windows, deduplication, drift state and mini-batch centre updates."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from clustertune.functions.vectors import l2
from clustertune.operators import kernels
from clustertune.operators.kmeans import Job, shared_path, wave_sums


def events_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    stream = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))  # watermarks need an instant


def scored(events: DataFrame, centers: np.ndarray, features=None) -> DataFrame:
    """``cid, dist`` of each event's nearest centre; a row-local expression, so it runs on streams as on tables."""
    x = features if features is not None else F.array("value")
    at = F.array(*[F.struct(l2(x, F.array(*[F.lit(float(v)) for v in c])).alias("dist"), F.lit(i).alias("cid")) for i, c in enumerate(centers)])
    return events.withColumn("_b", F.array_min(at)).withColumns({"cid": F.col("_b.cid"), "dist": F.col("_b.dist")}).drop("_b")


def run_to_table(df: DataFrame, mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is available and returns its sink as a table: Parquet files for rows that are appended;
    the driver's memory for aggregates that are updated or complete, which have a row per group."""
    spark = df.sparkSession
    if mode == "append":
        base = shared_path(spark, "stream")
        w = df.writeStream.format("parquet").option("path", f"{base}/rows").option("checkpointLocation", checkpoint or f"{base}/checkpoint")
        w.outputMode(mode).trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{base}/rows")
    name = f"s{uuid.uuid4().hex}"
    w = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True)
    if checkpoint:
        w = w.option("checkpointLocation", checkpoint)
    w.start().awaitTermination()
    return spark.table(name)


def score_available(spark: SparkSession, sf_dir: str, centers: np.ndarray) -> DataFrame:
    return run_to_table(scored(events_stream(spark, sf_dir), centers).select("event_id", "cid", "dist"))


def windowed(stream: DataFrame, kind: str = "tumbling", late: str = "1 hour") -> DataFrame:
    """Counts and mean distance per cluster and window, with late rows dropped behind the watermark."""
    w = {"tumbling": lambda: F.window("ts", "1 day"), "sliding": lambda: F.window("ts", "1 day", "12 hours"), "session": lambda: F.session_window("ts", "6 hours")}[kind]()
    return stream.withWatermark("ts", late).groupBy(w.alias("w"), "cid").agg(F.count(F.lit(1)).alias("n"), F.avg("dist").alias("mean_dist"))


def deduplicated(stream: DataFrame, key: str = "event_id", late: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", late).dropDuplicatesWithinWatermark([key])


def clicks_after_views(stream: DataFrame, within: str = "1 hour") -> DataFrame:
    """Pairs of a view and a click of the same user within an hour (stream-stream interval join)."""
    v = stream.where("event_type = 'view'").select(F.col("user_id").alias("u"), F.col("ts").alias("seen")).withWatermark("seen", "2 hours")
    c = stream.where("event_type = 'click'").select("user_id", F.col("ts").alias("clicked")).withWatermark("clicked", "2 hours")
    return v.join(c, F.expr(f"u = user_id AND clicked >= seen AND clicked <= seen + interval {within}")).select("user_id", "seen", "clicked")


def drift_monitor(stream: DataFrame, expected: list[float], factor: float = 1.5) -> DataFrame:
    """Running mean distance per cluster against the expected one; ``alarm`` asks for a new tuning run."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def step(key, batches, state):
        n, s = state.get if state.exists else (0, 0.0)
        for b in batches:
            n, s = n + len(b), s + float(b["dist"].sum())
        state.update((n, s))
        mean = s / n if n else 0.0
        yield pd.DataFrame([(int(key[0]), n, mean, mean > factor * expected[int(key[0])])], columns=["cid", "n", "mean_dist", "alarm"])

    return stream.groupBy("cid").applyInPandasWithState(step, "cid int, n long, mean_dist double, alarm boolean", "n long, s double", "update", GroupStateTimeout.NoTimeout)


def minibatch_centers(stream: DataFrame, centers: np.ndarray, rounds: int = 1) -> list[np.ndarray]:
    """Each micro-batch starts from the last one's centres; returns the centres after every batch."""
    out = [centers]

    def update(batch: DataFrame, _: int) -> None:
        if batch.isEmpty():
            return
        c = out[-1]
        for _i in range(rounds):
            n, s = wave_sums(batch.select(F.array("value").alias("features")), [Job(c)])[0]
            c = kernels.updated(c, n, s)
        out.append(c)

    stream.writeStream.foreachBatch(update).trigger(availableNow=True).start().awaitTermination()
    return out
