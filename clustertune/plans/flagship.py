"""The flagship: a cross-validated error grid whose trials take over each other's work, with its costs."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from clustertune.plans import search as S
from clustertune.plans.local import FAST
from clustertune.plans.scaled import trials
from clustertune.sources import tables as T


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    data = trials(T.doc_lang(spark, sf_dir), 3)
    log = S.uniform_search(data, [2, 4, 8], [5, 8, 11, 14], FAST, max_iter=30)
    names = ["d", "k", "error", "evals_first", "skipped", "iters", "reuse_kind"]
    return spark.createDataFrame([tuple(r[n] for n in names) for r in log], "d int, k int, error double, evals long, skipped long, iters long, reuse_kind string".replace("evals long", "evals_first long"))
