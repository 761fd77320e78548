"""Benchmark decontamination: a hash set of normalised benchmark n-grams is shipped with the plan, every
window of every document is looked up in it, hits are verified word for word, and the covered words or the
documents that hold them are removed.

Native: DataFrame functions only. The set travels as an ``InSet`` literal, so its size is counted first;
above ``MAX_LITERAL_WINDOWS`` windows the lookup is a join on the window hash instead (same rows).

Defined results: a null or empty text or benchmark item has no words and hits nothing; an item of fewer than
``N`` words is one window of its own length; equal benchmark rows count as one item id; null item ids match
but are not listed; repeated document rows each get their result; a null id is carried; extra columns are
ignored (``scan``) or kept (``clean_documents``).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from clustertune.llm.common import ascii_lower

N = 10
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
MAX_LITERAL_WINDOWS = 50_000


def words(text: Column) -> Column:
    return F.filter(F.split(ascii_lower(F.coalesce(text, F.lit(""))), NOT_WORD, -1), lambda w: w != "")


def _window_hash(w: Column, i: Column, length: int) -> Column:
    return F.xxhash64(*[F.get(w, i + j) for j in range(length)])


def _windows(w: Column, length: int) -> Column:
    """Every window of ``length`` words as ``(i, len, h)``; ``w`` must have as many words."""
    return F.transform(F.sequence(F.lit(0), F.size(w) - length), lambda i: F.struct(i.alias("i"), F.lit(length).alias("len"), _window_hash(w, i, length).alias("h")))


def _known(windows: Column, hashes: list[int]) -> Column:
    return F.filter(windows, lambda x: x["h"].isin(hashes))


def benchmark_windows(bench: DataFrame, item_col: str = "item_id", text_col: str = "text", n: int = N) -> DataFrame:
    """Distinct ``(len, h, key, items)``: each window's length, hash, words and the items that hold it."""
    w = bench.select(F.col(item_col).cast("string").alias("item"), words(F.col(text_col)).alias("w")).where(F.size("w") > 0)
    w = w.withColumn("len", F.least(F.size("w"), F.lit(n)))
    w = w.select("item", "w", "len", F.explode(F.sequence(F.lit(0), F.size("w") - F.col("len"))).alias("i"))
    w = w.select("item", "len", F.slice("w", F.col("i") + 1, F.col("len")).alias("g"))
    h = F.lit(None).cast("long")
    for length in range(n, 0, -1):
        h = F.when(F.col("len") == length, _window_hash(F.col("g"), F.lit(0), length)).otherwise(h)
    w = w.select("item", "len", h.alias("h"), F.array_join("g", " ").alias("key"))
    return w.groupBy("len", "h", "key").agg(F.collect_set("item").alias("items"))


def scan(docs: DataFrame, bench: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", bench_text: str = "text", n: int = N) -> DataFrame:
    """Per row of ``docs``: ``id, n_words, n_hit, n_items, items`` (sorted, comma-joined), ``spans``."""
    grams = benchmark_windows(bench, item_col, bench_text, n)
    lengths = {r["len"]: r["c"] for r in grams.groupBy("len").agg(F.count(F.lit(1)).alias("c")).collect()}  # n rows at most
    base = docs.select(F.col(id_col).alias("_id"), words(F.col(text_col)).alias("_w")).withColumn("_rid", F.monotonically_increasing_id())
    if sum(lengths.values()) <= MAX_LITERAL_WINDOWS:
        hashes: dict[int, list[int]] = {length: [] for length in lengths}
        for r in grams.select("len", "h").distinct().collect():
            hashes[r["len"]].append(r["h"])
        found = _literal_hits(base, hashes)
        grams = F.broadcast(grams)
    else:
        found = _joined_hits(base, grams, sorted(lengths))
    found = found.join(grams.select(F.col("len").alias("_len"), F.col("h").alias("_h"), F.col("key").alias("_key"), F.col("items").alias("_items")), ["_len", "_h", "_key"], "left")
    good = F.col("_items").isNotNull()
    out = found.groupBy("_rid", "_id", "_n").agg(
        F.sort_array(F.collect_set(F.when(good, F.struct(F.col("_i").alias("i"), (F.col("_i") + F.col("_len")).alias("e"))))).alias("_s"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set(F.when(good, F.col("_items")))))).alias("_items"),
    )
    spans = F.aggregate(
        "_s", F.struct(F.lit(0).alias("e"), F.lit(0).cast("long").alias("t")),
        lambda a, x: F.struct(F.greatest(a["e"], x["e"]).alias("e"), (a["t"] + F.greatest(F.lit(0), x["e"] - F.greatest(a["e"], x["i"]))).alias("t")),
        lambda a: a["t"],
    )
    return out.select(
        F.col("_id").alias(id_col), F.col("_n").cast("long").alias("n_words"), spans.alias("n_hit"),
        F.size("_items").cast("long").alias("n_items"), F.array_join("_items", ",").alias("items"), F.col("_s").alias("spans"),
    )


def _hit_rows(found: DataFrame) -> DataFrame:
    """One row per hit, one with nulls for a document without hits; the hit's words come along for the check."""
    found = found.select("_rid", "_id", F.size("_w").alias("_n"), F.transform("_hits", lambda x: F.struct(
        x["i"].alias("i"), x["len"].alias("len"), x["h"].alias("h"), F.array_join(F.slice(F.col("_w"), x["i"] + 1, x["len"]), " ").alias("key"),
        F.size("_w").alias("unused"))).alias("_hits"))
    found = found.select("_rid", "_id", "_n", F.explode_outer("_hits").alias("x"))
    return found.select("_rid", "_id", "_n", F.col("x.i").alias("_i"), F.col("x.len").alias("_len"), F.col("x.h").alias("_h"), F.col("x.key").alias("_key"))


def _literal_hits(base: DataFrame, hashes: dict[int, list[int]]) -> DataFrame:
    w, parts = F.col("_w"), []
    for length, known in sorted(hashes.items()):
        parts.append(F.when(F.size(w) >= length, _known(_windows(w, length), known)))
    empty = F.expr("array_remove(array(named_struct('i', 0, 'len', 0, 'h', 0L)), named_struct('i', 0, 'len', 0, 'h', 0L))")
    return _hit_rows(base.withColumn("_hits", F.concat(*[F.coalesce(p, empty) for p in parts]) if parts else empty))


def _joined_hits(base: DataFrame, grams: DataFrame, lengths: list[int]) -> DataFrame:
    """For a benchmark of any size: windows are exploded and joined by hash, so nothing grows on the driver. Each
    document also sends a row without a window; rows that meet no benchmark hash end at the join."""
    w = F.col("_w")
    none = F.array(F.struct(F.lit(-1).alias("i"), F.lit(0).alias("len"), F.lit(0).cast("long").alias("h")))
    parts = [F.coalesce(F.when(F.size(w) >= n, _windows(w, n)), none) for n in lengths]
    rows = base.select("_rid", "_id", F.size(w).alias("_n"), F.explode(F.transform(F.array_distinct(F.concat(none, *parts)), lambda x: F.struct(
        x["i"].alias("i"), x["len"].alias("len"), x["h"].alias("h"), F.when(x["i"] >= 0, F.array_join(F.slice(w, x["i"] + 1, x["len"]), " ")).alias("key"), F.size(w).alias("unused")))).alias("x"))
    rows = rows.select("_rid", "_id", "_n", F.col("x.i").alias("_i"), F.col("x.len").alias("_len"), F.col("x.h").alias("_h"), F.col("x.key").alias("_key"))
    known = grams.select(F.col("h").alias("_h"), F.col("len").alias("_len")).distinct().withColumn("_known", F.lit(True))
    return rows.join(known, ["_h", "_len"], "left").where("_known OR _i = -1").drop("_known")


def clean_documents(docs: DataFrame, bench: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without the rows that hold a benchmark window; its columns as they were. Up to ``MAX_LITERAL_WINDOWS``
    windows each row decides for itself and nothing is shuffled."""
    grams = benchmark_windows(bench)
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    if sum(r["c"] for r in grams.groupBy("len").agg(F.count(F.lit(1)).alias("c")).collect()) > MAX_LITERAL_WINDOWS:  # n rows at most
        return scan(docs.select(row, F.col(text_col).alias("_text")), bench, "_row", "_text").where("n_hit = 0").select("_row.*")
    known: dict[int, list] = {}
    for r in grams.select("len", "h", "key").collect():
        known.setdefault(r["len"], []).append((r["h"], r["key"]))
    w, bad = F.col("_w"), F.lit(False)

    def held(length: int, pairs: list) -> Column:
        hashes, keys = list({h for h, _ in pairs}), [k for _, k in pairs]
        return F.exists(_known(_windows(w, length), hashes), lambda x: F.array_join(F.slice(w, x["i"] + 1, F.lit(length)), " ").isin(keys))

    for length, pairs in sorted(known.items()):
        bad = bad | F.when(F.size(w) >= length, held(length, pairs)).otherwise(False)
    # The row number, which the condition must use, keeps the optimizer from computing the words once per window.
    tagged = docs.select(row, words(F.col(text_col)).alias("_w"), F.monotonically_increasing_id().alias("_rid"))
    return tagged.where(~bad & (F.col("_rid") >= 0)).select("_row.*")


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    out = scan(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2("items", 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"), "items")


def hits_sql(source: str) -> str:
    """DuckDB CTEs up to ``hit(rn, n_words, n_hit, n_items, items)`` over ``source(rn, t_)``."""
    word = "list_filter(string_split_regex(translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+'), lambda w: w <> '')"
    return f"""
      bw AS (SELECT CAST(item_id AS VARCHAR) AS item, {word.format("coalesce(text, '')")} AS w FROM benchmark),
      bg AS (SELECT DISTINCT item, least(len(w), {N}) AS n, array_to_string(w[i + 1:i + least(len(w), {N})], ' ') AS k
             FROM (SELECT item, w, unnest(range(0, len(w) - least(len(w), {N}) + 1)) AS i FROM bw WHERE len(w) > 0)),
      dw AS (SELECT rn, {word.format("t_")} AS w FROM {source}),
      dg AS (SELECT rn, n, i, array_to_string(w[i + 1:i + n], ' ') AS k
             FROM (SELECT rn, w, n, unnest(range(0, len(w) - n + 1)) AS i FROM dw, (SELECT DISTINCT n FROM bg) WHERE len(w) >= n)),
      dh AS (SELECT rn, dg.n, i, item FROM dg JOIN bg ON dg.k = bg.k AND dg.n = bg.n),
      cv AS (SELECT rn, count(DISTINCT p) AS c FROM (SELECT rn, unnest(range(i, i + n)) AS p FROM dh) GROUP BY rn),
      it AS (SELECT rn, count(DISTINCT item) AS c, string_agg(DISTINCT item, ',' ORDER BY item) AS s FROM dh GROUP BY rn),
      hit AS (SELECT dw.rn, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(cv.c, 0) AS BIGINT) AS n_hit,
                     CAST(coalesce(it.c, 0) AS BIGINT) AS n_items, coalesce(it.s, '') AS items
              FROM dw LEFT JOIN cv USING (rn) LEFT JOIN it USING (rn))"""


ORACLE_SQL = f"""WITH src AS (SELECT row_number() OVER () AS rn, doc_id, coalesce(text, '') AS t_ FROM documents), {hits_sql("src")}
  SELECT doc_id, n_words, n_hit, n_items, sha256(items) AS items_sha256, n_hit > 0 AS contaminated, items FROM src JOIN hit USING (rn)"""
