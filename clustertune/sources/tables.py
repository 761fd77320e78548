"""Sources, sinks and the workloads (W1-W13) built from the given tables."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from clustertune.operators.kmeans import stored

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()
# The letters whose frequencies are features of W4.
LETTERS = list("abcdefghijklmnopqrstuvwxyzäöüßéèàçñáíóú")
FEW_LETTERS = list("etaoinsr")


def read_table(spark: SparkSession, sf_dir: str, name: str, cols: list[str] | None = None) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*cols) if cols else df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str | None = None) -> DataFrame:
    reader = spark.read.format(fmt)
    return (reader.schema(schema) if schema else reader).load(path)


def register(spark: SparkSession, sf_dir: str) -> None:
    for t in TABLES:
        read_table(spark, sf_dir, t).createOrReplaceTempView(t)


def save_state(df: DataFrame, path: str, by: tuple[str, ...] = ()) -> None:
    w = df.write.mode("overwrite")
    (w.partitionBy(*by) if by else w).parquet(path)


def points(df: DataFrame, key: str, features, label=None) -> DataFrame:
    """The canonical frame ``(point_id, label, features)``."""
    vec = F.transform(features, lambda x: x.cast("double"))
    return df.select(F.col(key).cast("long").alias("point_id"), (label if label is not None else F.lit(None)).cast("int").alias("label"), vec.alias("features"))


def valid_points(pts: DataFrame, mode: str = "drop") -> DataFrame:
    """Rows whose features are present, finite and of the common length; ``mode='reject'`` raises on the first other."""
    d = pts.select(F.max(F.size("features")).alias("d")).first()["d"]
    good = F.col("features").isNotNull() & (F.size("features") == F.lit(d or 0)) & F.forall("features", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    if mode == "reject":
        return pts.withColumn("features", F.when(good, F.col("features")).otherwise(F.raise_error(F.lit("invalid feature vector")).cast("array<double>")))
    return pts.where(good)


def embeddings(spark: SparkSession, sf_dir: str, d: int = 64) -> DataFrame:
    e = read_table(spark, sf_dir, "embeddings")
    return points(e, "vec_id", F.slice("embedding", 1, d), F.col("label"))


def rows_before(counts: DataFrame, key: str, count: str, group: int = 4096) -> DataFrame:
    """``key, _before``: the sum of ``count`` over all smaller keys. Whole numbers as keys; summed within groups of
    ``group`` neighbours and over the groups, so that the one task that sees all groups has few rows."""
    far = counts.groupBy(F.floor(F.col(key) / group).alias("_far")).agg(F.sum(count).alias("_n"))
    far = far.select("_far", (F.sum("_n").over(Window.orderBy("_far")) - F.col("_n")).alias("_base"))  # a row per group
    near = counts.withColumn("_far", F.floor(F.col(key) / group))
    near = near.withColumn("_near", F.sum(count).over(Window.partitionBy("_far").orderBy(key)) - F.col(count))
    return near.join(far, "_far").select(key, (F.col("_base") + F.col("_near")).alias("_before"))


def exact_quantiles(df: DataFrame, value, shares: list[float], gather: int = 1_000_000) -> list[float | None]:
    """Quantiles as ``percentile`` defines them (linear between neighbours; nulls don't count). Where more than
    ``gather`` values are in question, approximate quantiles narrow the range, counts confirm it, and only what lies
    in the range is gathered, so no task holds all values."""
    v = df.select(value.cast("double").alias("v")).where("v IS NOT NULL")
    first = v.agg(F.count(F.lit(1)).alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi")).first()
    if first["n"] <= gather:
        return list(v.agg(*[F.percentile("v", x).alias(f"q{i}") for i, x in enumerate(shares)]).first())

    def at(rank: int) -> float:
        lo, hi, below, n = first["lo"], first["hi"], 0, first["n"]
        while lo < hi and n > gather:
            inside, place = v.where((F.col("v") >= lo) & (F.col("v") <= hi)), (rank - below) / n
            a, b = inside.agg(F.percentile_approx("v", [max(0.0, place - 0.001), min(1.0, place + 0.001)], 10_000).alias("q")).first()["q"]
            c = v.agg(F.count_if(F.col("v") < a).alias("a"), F.count_if((F.col("v") >= a) & (F.col("v") <= b)).alias("m")).first()
            if not c["a"] <= rank < c["a"] + c["m"] or c["m"] >= n:
                break  # the estimate missed or cannot narrow further: gather what is left by value
            lo, hi, below, n = a, b, c["a"], c["m"]
        if lo == hi:
            return lo
        inside = v.where((F.col("v") >= lo) & (F.col("v") <= hi)).groupBy("v").agg(F.count(F.lit(1)).alias("c")).orderBy("v")
        for r in inside.toLocalIterator():  # distinct values of the range, a partition at a time
            below += r["c"]
            if rank < below:
                return r["v"]
        return hi

    out = []
    for x in shares:
        r = x * (first["n"] - 1)
        low = at(int(r))
        out.append(low + (r - int(r)) * (at(int(r) + 1) - low) if r > int(r) else low)
    return out


def lineitem_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``point_id`` (a dense rank of the unique key, by ranges) and the numeric columns of W1-W3."""
    li = read_table(spark, sf_dir, "lineitem", ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_shipdate"])
    key = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    li = li.withColumn("_slice", F.floor(F.col("l_orderkey") / 1000))
    base = rows_before(li.groupBy("_slice").agg(F.count(F.lit(1)).alias("_c")), "_slice", "_c")
    ranked = li.withColumn("_r", F.row_number().over(Window.partitionBy("_slice").orderBy(*key))).join(base, "_slice")
    return ranked.select(
        (F.col("_before") + F.col("_r")).cast("long").alias("point_id"), "l_quantity", "l_extendedprice", "l_discount", "l_tax",
        F.datediff("l_shipdate", F.lit("1995-01-01").cast("date")).cast("double").alias("ship_day"), "l_returnflag",
    )


LI_FEATURES = ["l_quantity", "l_extendedprice", "l_discount", "l_tax", "ship_day"]


def standardized(df: DataFrame, cols: list[str], keep: list[str]) -> DataFrame:
    """Columns scaled to mean 0 and standard deviation 1 (population); a constant column becomes 0."""
    stats = df.agg(*[F.avg(c).alias(f"m_{c}") for c in cols], *[F.stddev_pop(c).alias(f"s_{c}") for c in cols]).first()  # one row
    scaled = [(F.lit(0.0) if not stats[f"s_{c}"] else (F.col(c) - stats[f"m_{c}"]) / stats[f"s_{c}"]).alias(c) for c in cols]
    return df.select(*keep, *scaled)


def lineitem_points(spark: SparkSession, sf_dir: str, kind: str = "rev") -> DataFrame:
    """W1 (``rev``), W2 (``unit``) and W3 (``flag``): standardised features, labels by exact quantile bands. The numbered
    rows are stored once, since bands, scales and every iteration scan them."""
    raw = stored(lineitem_columns(spark, sf_dir), "lineitem")
    if kind == "flag":
        label = F.when(F.col("l_returnflag") == "A", 0).when(F.col("l_returnflag") == "N", 1).otherwise(2)
    else:
        value, bands = (F.col("l_extendedprice") * (1 - F.col("l_discount")), 4) if kind == "rev" else (F.col("l_extendedprice") / F.col("l_quantity"), 3)
        label = sum(((value > q).cast("int") for q in exact_quantiles(raw, value, [i / bands for i in range(1, bands)])), F.lit(0))
    raw = raw.withColumn("label", label)
    out = standardized(raw, LI_FEATURES, ["point_id", "label"])
    return points(out, "point_id", F.array(*LI_FEATURES), F.col("label"))


def letter_shares(text, letters: list[str]):
    low = F.lower(text)
    n = F.greatest(F.length(text), F.lit(1))
    return [((F.length(low) - F.length(F.replace(low, F.lit(c)))) / n) for c in letters]


LANGS = ["de", "en", "es", "fr"]


def doc_lang(spark: SparkSession, sf_dir: str, letters: list[str] = LETTERS) -> DataFrame:
    """W4: letter frequencies, label = language."""
    d = read_table(spark, sf_dir, "documents", ["doc_id", "text", "lang"])
    return points(d, "doc_id", F.array(*letter_shares(F.col("text"), letters)), F.array_position(F.array(*[F.lit(x) for x in LANGS]), F.col("lang")) - 1)


def text_statistics(text):
    n = F.length(text)
    safe = F.greatest(n, F.lit(1))
    words = F.size(F.split(F.trim(text), "[ \n]+"))
    return [
        F.log1p(n.cast("double")), words.cast("double"), n / F.greatest(words, F.lit(1)),
        F.length(F.regexp_replace(text, "[^0-9]", "")) / safe, F.length(F.regexp_replace(text, "[^A-Z]", "")) / safe,
        F.length(F.regexp_replace(text, "[^#*$%&|<>]", "")) / safe, F.length(F.regexp_replace(text, "[^\n]", "")) / safe,
        F.size(F.array_distinct(F.split(F.lower(F.trim(text)), "[ \n]+"))) / F.greatest(words, F.lit(1)),
    ]


TEXT_STATISTICS = ["log_length", "words", "word_length", "digits", "uppers", "symbols", "newlines", "type_token"]


def doc_quality(spark: SparkSession, sf_dir: str, target: str = "quality") -> DataFrame:
    """W5 (``quality``) and W6 (``toxic``): eight text statistics of the labelled documents, standardised."""
    d = read_table(spark, sf_dir, "documents", ["doc_id", "text"]).join(read_table(spark, sf_dir, "labels"), "doc_id")
    d = d.select("doc_id", F.col(target).alias("label"), *[c.alias(n) for c, n in zip(text_statistics(F.col("text")), TEXT_STATISTICS)])
    return points(standardized(d, TEXT_STATISTICS, ["doc_id", "label"]), "doc_id", F.array(*TEXT_STATISTICS), F.col("label"))


ROLE_STATISTICS = ["log_length", "word_length", "questions", "stops", "digits"]


def conv_role_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "conversations")
    t = F.col("text")
    n = F.greatest(F.length(t), F.lit(1))
    share = lambda pattern: F.length(F.regexp_replace(t, pattern, "")) / n
    words = F.greatest(F.size(F.split(F.trim(t), "[ \n]+")), F.lit(1))
    role = F.when(F.col("role") == "assistant", 0).when(F.col("role") == "system", 1).otherwise(2)
    return c.select((F.col("conv_id") * 1000 + F.col("turn")).alias("point_id"), role.alias("label"), F.log1p(F.length(t).cast("double")).alias("log_length"), (F.length(t) / words).alias("word_length"), share("[^?]").alias("questions"), share("[^.]").alias("stops"), share("[^0-9]").alias("digits"))


def conv_role(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W7: text statistics of turns, label = role."""
    c = standardized(conv_role_columns(spark, sf_dir), ROLE_STATISTICS, ["point_id", "label"])
    return points(c, "point_id", F.array(*ROLE_STATISTICS), F.col("label"))


# The categories of the one-hot columns.
PRIORITIES = ["1-URGENT", "2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"]
STATUSES = ["F", "O", "P"]


def one_hot(df: DataFrame, col: str, values: list[str], prefix: str) -> DataFrame:
    return df.withColumns({f"{prefix}{i}": F.when(F.col(col) == v, 1.0).otherwise(0.0) for i, v in enumerate(values)})


def distinct_values(df: DataFrame, col: str, most: int = 10_000) -> list[str]:
    """Sorted categories of a column; refuses columns with more than ``most``."""
    got = [r[0] for r in df.select(col).distinct().where(F.col(col).isNotNull()).limit(most + 1).collect()]
    if len(got) > most:
        raise ValueError(f"{col} has more than {most} categories")
    return sorted(got)


def orders_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = read_table(spark, sf_dir, "orders").join(read_table(spark, sf_dir, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(F.broadcast(read_table(spark, sf_dir, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    base = o.select(F.col("o_orderkey").alias("point_id"), "c_mktsegment", F.col("o_totalprice"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("double").alias("order_day"), "c_acctbal", F.col("n_nationkey").cast("double").alias("nation"), "o_orderpriority", "o_orderstatus")
    base = one_hot(base, "o_orderpriority", distinct_values(base, "o_orderpriority"), "priority_")
    return one_hot(base, "o_orderstatus", STATUSES, "status_").drop("o_orderpriority", "o_orderstatus")


def orders_num(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W9: mixed numeric and one-hot columns, label = market segment."""
    o = orders_columns(spark, sf_dir)
    cols = [c for c in o.columns if c not in ("point_id", "c_mktsegment")]
    seg = distinct_values(o, "c_mktsegment")
    o = o.withColumn("label", F.array_position(F.array(*[F.lit(s) for s in seg]), F.col("c_mktsegment")) - 1)
    return points(standardized(o, cols, ["point_id", "label"]), "point_id", F.array(*cols), F.col("label"))


def part_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = read_table(spark, sf_dir, "part", ["p_partkey", "p_size", "p_retailprice", "p_type", "p_brand"])
    return one_hot(p.select(F.col("p_partkey").alias("point_id"), F.col("p_size").cast("double").alias("size"), "p_retailprice", "p_type", "p_brand"), "p_type", distinct_values(p, "p_type"), "type_")


def part_num(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W10: part attributes, label = brand."""
    p = part_columns(spark, sf_dir)
    cols = [c for c in p.columns if c not in ("point_id", "p_type", "p_brand")]
    brands = distinct_values(p, "p_brand")
    p = p.withColumn("label", F.array_position(F.array(*[F.lit(s) for s in brands]), F.col("p_brand")) - 1)
    return points(standardized(p, cols, ["point_id", "label"]), "point_id", F.array(*cols), F.col("label"))


def event_columns(events: DataFrame) -> DataFrame:
    hour = F.hour("ts") * (2 * 3.141592653589793 / 24)
    return events.select(F.col("event_id").alias("point_id"), "event_type", "value", F.sin(hour).alias("hour_sin"), F.cos(hour).alias("hour_cos"), F.dayofmonth("ts").cast("double").alias("day"), F.get_json_object("props", "$.k").cast("double").alias("k"))


EVENT_FEATURES = ["value", "hour_sin", "hour_cos", "day", "k"]
EVENT_TYPES = ["click", "login", "purchase", "search", "view"]


def event_num(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W11: event attributes, label = type."""
    e = event_columns(read_table(spark, sf_dir, "events"))
    types = distinct_values(e, "event_type")
    e = e.withColumn("label", F.array_position(F.array(*[F.lit(s) for s in types]), F.col("event_type")) - 1)
    return points(standardized(e, EVENT_FEATURES, ["point_id", "label"]), "point_id", F.array(*EVENT_FEATURES), F.col("label"))


PAGE_FEATURES = ["html_length", "tags", "links", "scripts", "url_length"]


def page_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    h = F.col("html")
    hits = lambda s: ((F.length(h) - F.length(F.replace(h, F.lit(s)))) / len(s)).cast("double")
    return read_table(spark, sf_dir, "pages").select(F.col("page_id").alias("point_id"), F.length(h).cast("double").alias("html_length"), hits("<").alias("tags"), hits("<a ").alias("links"), hits("<script").alias("scripts"), F.length("url").cast("double").alias("url_length"))


def page_num(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W12: page attributes, no label."""
    return points(standardized(page_columns(spark, sf_dir), PAGE_FEATURES, ["point_id"]), "point_id", F.array(*PAGE_FEATURES))


NATION_FEATURES = ["customers", "customer_balance", "suppliers", "supplier_balance"]


def nation_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = read_table(spark, sf_dir, "customer").groupBy("c_nationkey").agg(F.count(F.lit(1)).cast("double").alias("customers"), F.avg("c_acctbal").alias("customer_balance"))
    s = read_table(spark, sf_dir, "supplier").groupBy("s_nationkey").agg(F.count(F.lit(1)).cast("double").alias("suppliers"), F.avg("s_acctbal").alias("supplier_balance"))
    n = read_table(spark, sf_dir, "nation").join(read_table(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    n = n.join(c, F.col("n_nationkey") == F.col("c_nationkey"), "left").join(s, F.col("n_nationkey") == F.col("s_nationkey"), "left")
    return n.select(F.col("n_nationkey").alias("point_id"), F.col("n_regionkey").alias("label"), *[F.coalesce(x, F.lit(0.0)).alias(x) for x in NATION_FEATURES])


def nation_tiny(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W13: per-nation aggregates, label = region."""
    return points(standardized(nation_columns(spark, sf_dir), NATION_FEATURES, ["point_id", "label"]), "point_id", F.array(*NATION_FEATURES), F.col("label"))


@dataclass(frozen=True)
class Workload:
    build: Callable[[SparkSession, str], DataFrame]
    table: str
    attributes: int


WORKLOADS = {
    "li_rev": Workload(lineitem_points, "lineitem", 5),
    "li_unit": Workload(lambda s, d: lineitem_points(s, d, "unit"), "lineitem", 5),
    "li_flag": Workload(lambda s, d: lineitem_points(s, d, "flag"), "lineitem", 5),
    "doc_lang": Workload(doc_lang, "documents", 39),
    "doc_quality": Workload(doc_quality, "documents", 8),
    "doc_toxic": Workload(lambda s, d: doc_quality(s, d, "toxic"), "documents", 8),
    "conv_role": Workload(conv_role, "conversations", 5),
    "emb": Workload(embeddings, "embeddings", 64),
    "orders_num": Workload(orders_num, "orders", 12),
    "part_num": Workload(part_num, "part", 8),
    "event_num": Workload(event_num, "events", 5),
    "page_num": Workload(page_num, "pages", 5),
    "nation_tiny": Workload(nation_tiny, "nation", 4),
}
