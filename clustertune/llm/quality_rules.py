"""Rule bitmask ledger: every quality rule is evaluated once, its failure bit and its measurement are stored,
and versioned policies and ablations are then bitwise operations on the ledger (no text is read again).

Native: DataFrame functions only. One narrow projection per row, no shuffle; only policies' ablation
counts aggregate (one partial-aggregated row per policy and rule).

Defined results: a null or empty text has no words, so every measurement is 0 and it fails ``few_words``;
a null id is carried; repeated rows give repeated rows; an empty table gives an empty ledger; extra columns
are ignored (``ledger``) or kept (``apply_policy``).
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE = r"[\x20\x09-\x0D]+"
SPACE_CHARS = "\t\n\x0b\f\r "
SYMBOLS = "#*$%&|<>"
RUN = 5  # words of the windows that count as repeats

#: Rules in the order of their bits: name -> failure condition over the measurements of the ledger.
RULES: dict[str, str] = {
    "few_words": "n_words < 10",
    "repeated_words": "100 * n_repeat_words > 20 * n_words",
    "symbol_heavy": "100 * n_symbols > 25 * word_chars",
    "repeated_lines": "100 * n_dup_lines > 60 * n_lines",
    "long_words": "word_chars > 60 * n_words",
    "short_words": "word_chars < 2 * n_words",
}


@dataclass(frozen=True)
class Policy:
    """A version of the decision: the rules whose bits reject a document."""

    version: int
    rules: tuple[str, ...]

    @property
    def mask(self) -> int:
        return sum(1 << list(RULES).index(r) for r in self.rules)


POLICIES = {
    1: Policy(1, ("few_words", "repeated_words")),
    2: Policy(2, ("few_words", "repeated_words", "symbol_heavy", "repeated_lines", "long_words", "short_words")),
}
CURRENT = 2


def _measured(df: DataFrame, text_col: str, keep: list[str]) -> DataFrame:
    text = F.coalesce(F.col(text_col), F.lit(""))
    step = df.select(
        *keep,
        F.filter(F.split(text, SPACE, -1), lambda w: w != "").alias("_words"),
        F.filter(F.split(text, "\n", -1), lambda x: F.translate(x, SPACE_CHARS, "") != "").alias("_lines"),
        F.length(F.translate(text, SPACE_CHARS, "")).cast("long").alias("word_chars"),
        (F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).cast("long").alias("n_symbols"),
    )
    # A column read once inside a lambda would be inlined there and computed per element, so each is read twice at least.
    words = F.col("_words")
    windows = F.when(
        F.size(words) > RUN,
        F.transform(F.sequence(F.lit(0), F.greatest(F.size(words) - RUN, F.lit(0))), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(RUN)])),
    )
    step = step.select(
        *keep, "word_chars", "n_symbols",
        F.size(words).cast("long").alias("n_words"),
        F.size("_lines").cast("long").alias("n_lines"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        windows.alias("_h"),
    )
    h = F.col("_h")
    step = step.withColumn("_s", F.when(F.size(h) > F.size(F.array_distinct(h)), F.sort_array(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))))
    s = F.col("_s")
    again = F.filter(s, lambda x, i: (F.get(s, i - 1)["h"] == x["h"]) | (F.get(s, i + 1)["h"] == x["h"]))
    starts = F.sort_array(F.transform(again, lambda x: x["i"]))
    covered = F.aggregate(
        starts,
        F.struct(F.lit(0).alias("e"), F.lit(0).cast("long").alias("t")),
        lambda a, x: F.struct((x + RUN).alias("e"), (a["t"] + RUN - F.greatest(F.lit(0), a["e"] - x)).alias("t")),
        lambda a: a["t"],
    )
    return step.select(*keep, "n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", F.when(s.isNull(), F.lit(0).cast("long")).otherwise(covered).alias("n_repeat_words"))


def ledger(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", extra: tuple[str, ...] = ()) -> DataFrame:
    """One row per document: its id, the measurements and ``failed`` (bit b set: rule number b failed)."""
    out = _measured(df, text_col, [id_col, *extra])
    bits = F.lit(0).cast("long")
    for b, condition in enumerate(RULES.values()):
        bits = bits.bitwiseOR(F.when(F.expr(condition), F.lit(1 << b).cast("long")).otherwise(F.lit(0).cast("long")))
    return out.withColumn("failed", bits)


def verdict(failed: Column, policy: Policy) -> Column:
    return failed.bitwiseAND(F.lit(policy.mask).cast("long")) == 0


def apply_policy(df: DataFrame, policy: Policy = POLICIES[CURRENT], text_col: str = "text") -> DataFrame:
    """The rows of ``df`` that the policy keeps, with exactly the columns of ``df``."""
    tagged = df.select(F.struct(*[F.col(f"`{c}`") for c in df.columns]).alias("_row"), F.col(text_col).alias("_text"))
    # The row number keeps the optimizer from moving the filter, and with it the measurements, below the projections.
    judged = ledger(tagged, "_row", "_text").withColumn("_at", F.monotonically_increasing_id())
    return judged.where(verdict(F.col("failed"), policy) & (F.col("_at") >= 0)).select("_row.*")


def ablation(led: DataFrame, policy: Policy) -> DataFrame:
    """Per rule of the policy: documents that fail it, that fail only it, and that the policy without it keeps."""
    mask = F.lit(policy.mask).cast("long")
    aggs = [F.count(F.lit(1)).alias("n_docs")]
    for r in policy.rules:
        bit = F.lit(1 << list(RULES).index(r)).cast("long")
        hit = F.col("failed").bitwiseAND(mask)
        aggs += [
            F.sum(F.when(hit.bitwiseAND(bit) != 0, 1).otherwise(0)).alias(f"fail_{r}"),
            F.sum(F.when(hit == bit, 1).otherwise(0)).alias(f"only_{r}"),
            F.sum(F.when(hit.bitwiseAND(F.bitwise_not(bit)) == 0, 1).otherwise(0)).alias(f"kept_{r}"),
        ]
    rows = ", ".join(f"'{r}', fail_{r}, only_{r}, kept_{r}" for r in policy.rules)
    return led.agg(*aggs).selectExpr("n_docs", f"stack({len(policy.rules)}, {rows}) as (rule, n_fail, n_only, n_kept_without)")


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    led = ledger(documents(spark, sf_dir))
    base = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return led.select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words",
        base.alias("base_failed"),
        (~base & verdict(F.col("failed"), POLICIES[CURRENT])).alias("kept"),
        "n_lines",
        "failed",
    )


def measures_sql(source: str = "documents", columns: str = "doc_id, text") -> str:
    """DuckDB text that yields ``rn, {columns}`` and the measurements for each row of ``source``."""
    space = "'[\\x20\\x09-\\x0D]+'"
    return f"""
      src AS (SELECT row_number() OVER () AS rn, coalesce(text, '') AS t_, {columns} FROM {source}),
      wl AS (SELECT rn, list_filter(string_split_regex(t_, {space}), lambda w: w <> '') AS w,
                    list_filter(string_split(t_, chr(10)), lambda x: regexp_replace(x, {space}, '', 'g') <> '') AS l FROM src),
      g AS (SELECT rn, w, unnest(range(0, len(w) - {RUN - 1})) AS i FROM wl WHERE len(w) >= {RUN}),
      gk AS (SELECT rn, i, array_to_string(w[i + 1:i + {RUN}], ' ') AS k FROM g),
      rep AS (SELECT rn, i FROM (SELECT rn, i, count(*) OVER (PARTITION BY rn, k) AS c FROM gk) WHERE c > 1),
      cov AS (SELECT rn, count(DISTINCT p) AS n FROM (SELECT rn, unnest(range(i, i + {RUN})) AS p FROM rep) GROUP BY rn),
      m AS (SELECT src.*, CAST(len(w) AS BIGINT) AS n_words,
                   CAST(length(regexp_replace(t_, {space}, '', 'g')) AS BIGINT) AS word_chars,
                   CAST(length(t_) - length(regexp_replace(t_, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
                   CAST(len(l) AS BIGINT) AS n_lines,
                   CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines,
                   CAST(coalesce(cov.n, 0) AS BIGINT) AS n_repeat_words
            FROM src JOIN wl USING (rn) LEFT JOIN cov USING (rn))"""


def failed_sql() -> str:
    return " + ".join(f"CASE WHEN {c} THEN {1 << b} ELSE 0 END" for b, c in enumerate(RULES.values()))


ORACLE_SQL = f"""WITH {measures_sql()},
  f AS (SELECT *, CAST({failed_sql()} AS BIGINT) AS failed,
               (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed FROM m)
  SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
         (NOT base_failed AND (failed & {POLICIES[CURRENT].mask}) = 0) AS kept, n_lines, failed FROM f"""
