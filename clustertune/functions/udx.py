"""User-facing functions for SQL text: a grid table function, out-of-sample scoring and a vector mean."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, DoubleType, IntegerType

from clustertune.operators import kernels


class ConfigGrid:
    """Table function ``config_grid(dmin, dmax, dstep, kmin, kcount, kstep)`` -> (d, k)."""

    def eval(self, dmin: int, dmax: int, dstep: int, kmin: int, kcount: int, kstep: int):
        for d in range(dmin, dmax + 1, dstep):
            for i in range(kcount):
                yield d, kmin + i * kstep


def nearest_udf(centers: np.ndarray):
    """Arrow-batched ``nearest(features) -> cid`` for frozen centres."""

    @F.pandas_udf(IntegerType())
    def nearest(x: pd.Series) -> pd.Series:
        m = np.array(x.tolist(), dtype=float).reshape(len(x), -1)[:, : centers.shape[1]]
        return pd.Series(kernels.nearest(m, centers)[0].astype("int32"))

    return nearest


@F.pandas_udf(ArrayType(DoubleType()))
def vec_avg(x: pd.Series) -> list:
    """Mean vector of a group; ``Summarizer.mean`` aggregates partially and is preferred on large groups."""
    return np.array(x.tolist(), dtype=float).mean(axis=0).tolist()


def register(spark: SparkSession, centers: np.ndarray | None = None) -> None:
    spark.udtf.register("config_grid", F.udtf(ConfigGrid, returnType="d: int, k: int"))
    spark.udf.register("vec_avg", vec_avg)
    if centers is not None:
        spark.udf.register("nearest_center", nearest_udf(centers))
