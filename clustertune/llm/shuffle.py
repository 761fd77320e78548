"""Uniform shuffle by a hypergeometric communication matrix.

The input is cut into blocks by a keyed hash of the rows. How many rows each block sends to each shard is
drawn from the exact multivariate hypergeometric law, so a shard's size is fixed beforehand (row counts at
most one apart) and the outcome is a uniform permutation: rows are permuted inside their block, dealt out by
the matrix, exchanged, and permuted again inside the shard.

Only the matrix (blocks x shards counts, blocks bounded by ``rows / BLOCK_ROWS``) is on the driver. All
permutations are by keyed hashes, never by task or partition number, so a lost executor changes nothing.
The slot in a shard is found from sub-ranges of the second key, so no task has to hold a whole shard.

Defined results: a null text has size 16 and no bytes; equal rows are interchangeable; null ids are dealt
like others; an empty table gives an empty result; more shards than rows leaves empty shards.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SHARDS, SEED = 40, 20240601
OVERHEAD = 16
BLOCK_ROWS = 500_000
LEAST_BLOCKS = 64
SUB_ROWS = 200_000


def draw(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """One hypergeometric number by inversion over all support points with non-negligible mass, for any sizes."""
    lo, hi = max(0, n - bad), min(n, good)
    if lo == hi:
        return lo
    total = good + bad
    mode = int(min(hi, max(lo, (n + 1) * (good + 1) // (total + 2))))
    sd = (n * (good / total) * (bad / total) * max(total - n, 1) / max(total - 1, 1)) ** 0.5
    a, b = max(lo, int(mode - 14 * sd - 30)), min(hi, int(mode + 14 * sd + 30))
    k = np.arange(a, b, dtype=np.float64)
    step = np.log(good - k) + np.log(n - k) - np.log(k + 1) - np.log(bad - n + k + 1)
    logp = np.concatenate([[0.0], np.cumsum(step)])
    p = np.exp(logp - logp.max())
    return a + int(np.searchsorted(np.cumsum(p) / p.sum(), rng.random(), side="right"))


def matrix(block_rows: list[int], shard_rows: list[int], seed: int) -> np.ndarray:
    """Counts with the given row and column sums, drawn as a uniform shuffle would deal them."""
    rng, left = np.random.default_rng(seed), list(shard_rows)
    out = np.zeros((len(block_rows), len(shard_rows)), dtype=np.int64)
    for i, need in enumerate(block_rows):
        rest = sum(left)
        for j in range(len(left)):
            rest -= left[j]
            out[i, j] = draw(rng, left[j], rest, need)
            need -= int(out[i, j])
            left[j] -= int(out[i, j])
    return out


def even_rows(total: int, shards: int) -> list[int]:
    return [total // shards + (j < total % shards) for j in range(shards)]


def assign(rows: DataFrame, key: list[Column], shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """``rows`` with ``shard`` and ``slot``; ``key`` is what tells rows apart (equal rows are interchangeable)."""
    spark = rows.sparkSession
    total = rows.count()
    n_blocks = max(LEAST_BLOCKS, -(-total // BLOCK_ROWS))
    rows = rows.withColumn("_block", F.pmod(F.xxhash64(F.lit(seed), *key), F.lit(n_blocks)).cast("int"))
    sizes = {r["_block"]: r["c"] for r in rows.groupBy("_block").agg(F.count(F.lit(1)).alias("c")).collect()}  # a row per block
    blocks = sorted(sizes)
    counts = matrix([sizes[b] for b in blocks], even_rows(total, shards), seed)
    ends = np.cumsum(counts, axis=1)
    deal = spark.createDataFrame([(int(b), [int(x) for x in ends[i]]) for i, b in enumerate(blocks)], "_block int, _ends array<long>")
    first, second = F.xxhash64(F.lit(seed + 1), *key), F.xxhash64(F.lit(seed + 2), *key)
    local = Window.partitionBy("_block").orderBy(first, *key)
    rows = rows.withColumn("_at", F.row_number().over(local).cast("long"))
    rows = rows.join(F.broadcast(deal) if n_blocks <= 10_000 else deal, "_block")  # 40 longs a block: 3 MB at that bound
    rows = rows.withColumn("shard", F.size(F.filter("_ends", lambda e: e < F.col("_at"))).cast("int"))
    subs = max(1, -(-total // (shards * SUB_ROWS)))
    rows = rows.withColumn("_key", second).withColumn("_sub", F.floor((F.col("_key").cast("double") / 2.0**64 + 0.5) * subs).cast("int"))
    base = rows.groupBy("shard", "_sub").agg(F.count(F.lit(1)).alias("_c"))
    base = base.select("shard", "_sub", (F.sum("_c").over(Window.partitionBy("shard").orderBy("_sub")) - F.col("_c")).alias("_before"))
    if subs == 1:
        rows = rows.withColumn("_before", F.lit(0).cast("long"))
    else:
        rows = rows.join(base, ["shard", "_sub"])
    slot = F.row_number().over(Window.partitionBy("shard", "_sub").orderBy("_key", *key)) - 1 + F.col("_before")
    return rows.withColumn("slot", slot.cast("long")).drop("_block", "_at", "_ends", "_key", "_sub", "_before")


def shuffled(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS, seed: int = SEED) -> DataFrame:
    """The digest of each row (id, size, text_crc32) with its shard and slot."""
    text = F.col(text_col)
    rows = df.select(F.col(id_col), (F.coalesce(F.octet_length(text), F.lit(0)) + OVERHEAD).cast("long").alias("size"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"))
    return assign(rows, [F.col(id_col), F.col("size"), F.col("text_crc32")], shards, seed)


def write_shards(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", shards: int = SHARDS, seed: int = SEED) -> None:
    """Writes all columns of ``df`` below ``path``, one folder per shard, rows in slot order."""
    text = F.col(text_col)
    rows = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row"), F.col(id_col).alias("_i"), (F.coalesce(F.octet_length(text), F.lit(0)) + OVERHEAD).cast("long").alias("_z"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("_x"))
    placed = assign(rows, [F.col("_i"), F.col("_z"), F.col("_x")], shards, seed)
    placed.repartitionByRange(shards, "shard", "slot").sortWithinPartitions("shard", "slot").select("_row.*", F.col("shard").alias("_shard"), F.col("slot").alias("_slot")).write.partitionBy("_shard").parquet(path)


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    out = shuffled(documents(spark, sf_dir))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
