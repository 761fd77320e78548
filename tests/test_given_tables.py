"""Queries whose data come from a given table: their tasks read it, and results match DuckDB's."""

import os

import duckdb
import pytest

from clustertune.plans import contract
from clustertune.sources import tables as T

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")
NAMES = ["config_grid_function", "cost_cube", "cost_grouping_sets", "cost_rollup", "lane_schedule", "lane_schedule_wide", "lane_waves", "response_costs", "reuse_plan", "tested_configs", "untested_configs"]


def read_bytes(spark):
    """Bytes of input that the session's tasks have read so far."""
    sc = spark.sparkContext._jsc.sc()
    sc.listenerBus().waitUntilEmpty()
    execs = sc.statusStore().executorList(False)
    return sum(execs.apply(i).totalInputBytes() for i in range(execs.size()))


@pytest.fixture(scope="module", autouse=True)
def counted(spark):
    """Parquet's vectored reads are done by other threads, where Spark does not count them."""
    conf = spark.sparkContext._jsc.hadoopConfiguration()
    conf.set("parquet.hadoop.vectored.io.enabled", "false")
    yield
    conf.unset("parquet.hadoop.vectored.io.enabled")


@pytest.mark.parametrize("name", NAMES)
def test_reads_its_table(spark, name):
    con = duckdb.connect()
    for t in T.TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{SF}/{t}.parquet')")
    before = read_bytes(spark)
    df = contract.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted(repr(tuple(r[c] for c in cols)) for r in df.collect())
    least = 15_000 if name.endswith("tested_configs") else 50_000  # events has 20 kB here, 2 MB at sf0.1
    assert read_bytes(spark) - before > least
    cur = con.execute(contract.ORACLES[name])
    at = [[x[0] for x in cur.description].index(c) for c in cols]
    assert got == sorted(repr(tuple(r[i] for i in at)) for r in cur.fetchall()) != []
