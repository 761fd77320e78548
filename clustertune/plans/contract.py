"""The catalogue of queries over the given tables: (Spark function, DuckDB text or None) by name."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from clustertune.functions.vectors import fold_of, l2, r6
from clustertune.operators import assign as A
from clustertune.operators import centers as C
from clustertune.operators import features as X
from clustertune.operators import kernels
from clustertune.operators import kmeans as K
from clustertune.operators import metrics as M
from clustertune.plans import oracle as O
from clustertune.plans import search as S
from clustertune.plans.local import FAST, NONE, PAPER, LocalData, pca, shape_of
from clustertune.plans.scaled import SparkTrials, trials
from clustertune.sources import tables as T

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(fn):
        name = fn.__name__
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def rows(spark: SparkSession, data: list, schema: str) -> DataFrame:
    return spark.createDataFrame(data, schema)


def start(e: DataFrame, k: int, seed: int = 42, skip: int = 0) -> np.ndarray:
    return C.init_random(e, k, seed, skip=skip)


def found(df: DataFrame) -> DataFrame:
    return df.select("point_id", "cid", r6(F.col("dist")).alias("dist"))


FOUND = "SELECT id AS point_id, cid, round(dist, 6) AS dist FROM "

# Workloads and features

_STATS = " UNION ALL ".join(
    f"SELECT '{w}' AS workload, {n} AS n, {a} AS attributes, {c} AS classes"
    for w, n, a, c in (
        ("li_rev", "(SELECT count(*) FROM lineitem)", 5, 4), ("li_unit", "(SELECT count(*) FROM lineitem)", 5, 3), ("li_flag", "(SELECT count(*) FROM lineitem)", 5, "(SELECT count(DISTINCT l_returnflag) FROM lineitem)"),
        ("doc_lang", "(SELECT count(*) FROM documents)", 39, "(SELECT count(DISTINCT lang) FROM documents)"),
        ("doc_quality", "(SELECT count(*) FROM labels JOIN documents USING (doc_id))", 8, "(SELECT count(DISTINCT quality) FROM labels)"), ("doc_toxic", "(SELECT count(*) FROM labels JOIN documents USING (doc_id))", 8, "(SELECT count(DISTINCT toxic) FROM labels)"),
        ("conv_role", "(SELECT count(*) FROM conversations)", 5, "(SELECT count(DISTINCT role) FROM conversations)"), ("emb", "(SELECT count(*) FROM embeddings)", 64, "(SELECT count(DISTINCT label) FROM embeddings)"),
        ("orders_num", "(SELECT count(*) FROM orders)", 12, "(SELECT count(DISTINCT c_mktsegment) FROM orders JOIN customer ON o_custkey = c_custkey)"), ("part_num", "(SELECT count(*) FROM part)", "2 + (SELECT count(DISTINCT p_type) FROM part)", "(SELECT count(DISTINCT p_brand) FROM part)"),
        ("event_num", "(SELECT count(*) FROM events)", 5, "(SELECT count(DISTINCT event_type) FROM events)"), ("page_num", "(SELECT count(*) FROM pages)", 5, 0), ("nation_tiny", "(SELECT count(*) FROM nation)", 4, "(SELECT count(DISTINCT n_regionkey) FROM nation)"),
    )
)


@query(f"SELECT workload, CAST(n AS BIGINT) AS n, CAST(attributes AS INT) AS attributes, CAST(classes AS BIGINT) AS classes FROM ({_STATS})")
def data_statistics(spark, d):
    out = None
    for name, w in T.WORKLOADS.items():
        one = w.build(spark, d).agg(F.count(F.lit(1)).alias("n"), F.max(F.size("features")).alias("attributes"), F.count_distinct("label").alias("classes")).select(F.lit(name).alias("workload"), "n", "attributes", "classes")
        out = one if out is None else out.unionByName(one)
    return out


@query(f"WITH {O.LI} SELECT CAST(t.j - 1 AS INT) AS feature, round(avg(x[t.j]), 6) + 0.0 AS mean, round(stddev_pop(x[t.j]), 6) AS sd FROM li, range(1, 6) t(j) GROUP BY t.j")
def standardized_profile(spark, d):
    e = T.lineitem_points(spark, d).select(F.posexplode("features").alias("feature", "v"))
    return e.groupBy("feature").agg(r6(F.avg("v")).alias("mean"), r6(F.stddev_pop("v")).alias("sd"))


@query("SELECT f, CAST(count(*) AS BIGINT) AS n FROM (SELECT unnest([o_orderpriority, o_orderstatus]) AS f FROM orders) GROUP BY f")
def one_hot_counts(spark, d):
    o = T.read_table(spark, d, "orders", ["o_orderpriority", "o_orderstatus"])
    p, s = T.distinct_values(o, "o_orderpriority"), T.distinct_values(o, "o_orderstatus")
    o = T.one_hot(T.one_hot(o, "o_orderpriority", p, "p"), "o_orderstatus", s, "s")
    names = [f"p{i}" for i in range(len(p))] + [f"s{i}" for i in range(len(s))]
    tot = o.agg(*[F.sum(n).cast("long").alias(n) for n in names])
    return tot.selectExpr("stack({}, {}) as (f, n)".format(len(names), ", ".join(f"'{v}', {n}" for v, n in zip(p + s, names))))


@query(f"WITH {O.emb('e', 2)} SELECT CAST(({O.h(17)}) % 5 AS INT) AS fold, label, CAST(count(*) AS BIGINT) AS n FROM e GROUP BY ALL")
def fold_sizes(spark, d):
    return X.with_folds(T.embeddings(spark, d, 2), 5).groupBy("fold", "label").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 8)} {O.melt('c', 8)}")
def init_sample(spark, d):
    return C.melted(spark, start(T.embeddings(spark, d, 8), 8))


# Filter

@query(f"WITH {O.emb('e', 64)}, {O.centers('c', 'e', 8)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def assign_exact(spark, d):
    e = T.embeddings(spark, d)
    return found(A.assign_exact(e, start(e, 8)))


@query(f"WITH {O.emb('e', 16)}, {O.centers('c', 'e', 6)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def assign_exact_sql(spark, d):
    e = T.embeddings(spark, d, 16)
    return found(A.assign_exact(e, start(e, 6), "sql"))


@query(f"WITH {O.emb('e', 8)}, {O.centers('a', 'e', 6)}, {O.centers('b', 'e', 9, 7)} SELECT a.cid AS cid_prev, b.cid AS cid, round(list_distance(a.x, b.x), 6) AS dcc FROM a, b")
def center_distances(spark, d):
    e = T.embeddings(spark, d, 8)
    a, b = C.centers_df(spark, start(e, 6)), C.centers_df(spark, start(e, 9, 7))
    return a.select(F.col("cid").alias("cid_prev"), F.col("center").alias("x")).crossJoin(F.broadcast(b)).select("cid_prev", "cid", r6(l2(F.col("x"), F.col("center"))).alias("dcc"))


def _filtered(spark, d, old_d, old_k, new_d, new_k, mode, **kw):
    e = T.embeddings(spark, d, max(old_d, new_d))
    olds, news = start(e, old_k)[:, :old_d], start(e, new_k, 7)[:, :new_d]
    state = A.as_state(A.assign_exact(e, olds))
    return e, olds, news, state, A.assign_filtered(e, state, olds, news, mode, **kw)


_K = f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 9, 7)}, {O.assign('a', 'e', 'c')} "


@query(_K + FOUND + "a")
def filter_across_k(spark, d):
    return found(_filtered(spark, d, 8, 6, 8, 9, "across_k")[-1])


@query(_K + FOUND + "a")
def filter_listed_order(spark, d):
    return found(_filtered(spark, d, 8, 6, 8, 9, "across_k", start="first", order="given")[-1])


@query(_K + FOUND + "a")
def filter_sorted_stop(spark, d):
    return found(_filtered(spark, d, 8, 6, 8, 9, "across_k", order="by_dcc")[-1])


@query(_K + FOUND + "a")
def filter_two_sided(spark, d):
    return found(_filtered(spark, d, 8, 6, 8, 9, "across_k", two_sided=True)[-1])


@query(f"WITH {O.LI}, {O.centers('c', 'li', 8, 7)}, {O.assign('a', 'li', 'c')} SELECT cid, CAST(count(*) AS BIGINT) AS n, round(sum(dist), 4) AS dist FROM a GROUP BY cid")
def filter_across_k_lineitem(spark, d):
    p = T.lineitem_points(spark, d)
    olds, news = start(p, 5), start(p, 8, 7)
    a = A.assign_filtered(p, A.as_state(A.assign_exact(p, olds)), olds, news)
    return a.groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("dist"), 4).alias("dist"))


@query(f"WITH {O.emb('f', 16)}, {O.cut('e', 'f', 8)}, {O.centers('c', 'e', 8, 7)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def filter_across_features(spark, d):
    return found(_filtered(spark, d, 16, 8, 8, 8, "across_features")[-1])


@query(f"WITH {O.emb('f', 16)}, {O.cut('e', 'f', 8)}, {O.centers('c', 'e', 6, 7)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def filter_both(spark, d):
    return found(_filtered(spark, d, 16, 8, 8, 6, "both")[-1])


@query(_K + FOUND + "a")
def filter_sql_form(spark, d):
    e, olds, news, state, _ = _filtered(spark, d, 8, 6, 8, 9, "across_k")
    return found(A.assign_filtered_sql(e, state, olds, news))


_D = f"WITH {O.emb('e', 8)}, {O.centers('o', 'e', 6)}, {O.centers('c', 'e', 9, 7)}, {O.assign('s', 'e', 'o')}, dcc AS (SELECT o.cid AS p, c.cid AS j, list_distance(o.x, c.x) AS v FROM o, c)"


@query(_D + """, j0 AS (SELECT p, j FROM (SELECT p, j, row_number() OVER (PARTITION BY p ORDER BY v, j) AS r FROM dcc) WHERE r = 1),
 u AS (SELECT e.id, s.cid AS p, s.dist AS r, list_distance(e.x, c.x) AS u FROM e JOIN s USING (id) JOIN j0 ON j0.p = s.cid JOIN c ON c.cid = j0.j)
 SELECT u.id AS point_id, CAST(count(*) AS BIGINT) AS survivors FROM u JOIN dcc ON dcc.p = u.p AND dcc.v <= (u.r + u.u) * (1 + 1e-9) + 1e-9 GROUP BY u.id""")
def filter_survivor_counts(spark, d):
    e, olds, news, state, _ = _filtered(spark, d, 8, 6, 8, 9, "across_k")
    return A.assign_filtered_sql(e, state, olds, news).select("point_id", "survivors")


@query(_D.replace("WITH", "WITH RECURSIVE", 1) + """, w AS (SELECT e.id, 0 AS j, list_distance(e.x, c.x) AS ub, 1 AS n FROM e JOIN c ON c.cid = 0
 UNION ALL SELECT w.id, w.j + 1, CASE WHEN q.v - s.dist - 1e-9 * (1 + q.v + s.dist) <= w.ub THEN least(w.ub, list_distance(e.x, c.x)) ELSE w.ub END,
   w.n + CASE WHEN q.v - s.dist - 1e-9 * (1 + q.v + s.dist) <= w.ub THEN 1 ELSE 0 END
 FROM w JOIN e USING (id) JOIN s USING (id) JOIN c ON c.cid = w.j + 1 JOIN dcc q ON q.p = s.cid AND q.j = w.j + 1)
 SELECT id AS point_id, CAST(n AS BIGINT) AS evals, CAST(9 - n AS BIGINT) AS skipped FROM w WHERE j = 8""")
def filter_skipped_counts(spark, d):
    return _filtered(spark, d, 8, 6, 8, 9, "across_k", start="first", order="given")[-1].select("point_id", "evals", "skipped")


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 9)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def filter_known_incumbent(spark, d):
    e = T.embeddings(spark, d, 8)
    olds = start(e, 6)
    news = C.grow_centers(olds, 9, e)
    return found(A.assign_filtered(e, A.as_state(A.assign_exact(e, olds)), olds, news, known_exact=True))


@query(f"WITH {O.emb('e', 16)}, {O.centers('c', 'e', 8, 7)}, {O.assign('a', 'e', 'c')} {FOUND} a")
def filter_anchor_growing(spark, d):
    return found(_filtered(spark, d, 8, 8, 16, 8, "anchor")[-1])


@query(_K + FOUND + "a")
def filter_across_folds(spark, d):
    e = X.with_folds(T.embeddings(spark, d, 8), 3)
    olds, news = start(e, 6), start(e, 9, 7)
    state = A.as_state(A.assign_exact(e.where("fold <> 0"), olds)).unionByName(A.as_state(A.assign_exact(e.where("fold = 0"), olds)))
    return found(A.assign_filtered(e, state, olds, news, "across_folds"))


@query("SELECT * FROM (VALUES ('across_k', 0), ('across_features', 0), ('two_sided_across_k', 0)) t(mode, violations), (SELECT CAST(count(*) * 9 AS BIGINT) AS pairs FROM embeddings)".replace("SELECT *", "SELECT mode, CAST(violations AS BIGINT) AS violations, pairs"))
def bound_audit(spark, d):
    e = T.embeddings(spark, d, 16)
    big, small, news = start(e, 6), start(e, 6)[:, :8], start(e, 9, 7)[:, :8]
    s16, s8 = A.as_state(A.assign_exact(e, big)), A.as_state(A.assign_exact(e, small))
    parts = [("across_k", A.audit_bounds(e, s8, small, news)), ("across_features", A.audit_bounds(e, s16, big, news)), ("two_sided_across_k", A.audit_bounds(e, s8, small, news, True))]
    out = [p.select(F.lit(m).alias("mode"), "violations", "pairs") for m, p in parts]
    return out[0].unionByName(out[1]).unionByName(out[2])


@query("SELECT CAST(count(*) AS BIGINT) AS valid FROM embeddings")
def inflated_state(spark, d):
    e = T.embeddings(spark, d, 8)
    before = start(e, 6)
    a = A.assign_exact(e, before)
    n, s = K.wave_sums(e, [K.Job(before)])[0]
    after = kernels.updated(before, n, s)
    st = A.finalize_state(e, a, before, after, "inflate").join(e, "point_id").join(F.broadcast(C.centers_df(spark, after)), F.col("cid_prev") == F.col("cid"))
    return st.agg(F.count_if(F.col("d_prev") >= l2(F.col("features"), F.col("center")) - 1e-9).alias("valid"))


# Centre reuse

@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 9)} {O.melt('c', 8)}")
def grow_centers(spark, d):
    e = T.embeddings(spark, d, 8)
    return C.melted(spark, C.grow_centers(start(e, 5), 9, e))


_SHRINK_BASE = f"{O.emb('e', 8)}, {O.centers('p0', 'e', 9)}, p AS (SELECT cid AS id, x FROM p0)"


def _shrunk(dims: int, pts: str, k: int = 4, rounds: int = 5) -> str:
    steps, last = O.lloyd("s", pts, "g", dims, rounds)
    return f"""g AS (SELECT id AS cid, x FROM {pts} WHERE id < {k}), {steps}, {O.assign('fa', pts, last)},
      fo AS (SELECT CAST(row_number() OVER (ORDER BY coalesce(m, 1000 + c.cid)) - 1 AS INT) AS cid, x FROM {last} c LEFT JOIN (SELECT cid, min(id) AS m FROM fa GROUP BY cid) USING (cid))"""


@query(f"WITH {_SHRINK_BASE}, {_shrunk(8, 'p')} {O.melt('fo', 8)}")
def shrink_centers(spark, d):
    return C.melted(spark, C.shrink_centers(start(T.embeddings(spark, d, 8), 9), 4, rounds=5))


_PROJECT = f"{O.emb('e', 12)}, {O.centers('c', 'e', 9)}, mn AS (SELECT list(v ORDER BY j) AS m FROM (SELECT t.j, avg(x[t.j]) AS v FROM e, range(9, 13) t(j) GROUP BY t.j)), q AS (SELECT cid AS id, list_concat(x[5:8], m) AS x FROM c, mn)"


@query(f"WITH {_PROJECT}, r AS (SELECT id AS cid, x FROM q) {O.melt('r', 8)}")
def project_centers(spark, d):
    e = T.embeddings(spark, d, 12)
    return C.melted(spark, C.project_centers(start(e, 9)[:, :8], list(range(8)), list(range(4, 12)), C.feature_means(e)[4:12]))


@query(f"WITH {_PROJECT}, {_shrunk(8, 'q', 4, 10)} {O.melt('fo', 8)}")
def reuse_centers(spark, d):
    e = T.embeddings(spark, d, 12)
    return C.melted(spark, C.reuse_centers(start(e, 9)[:, :8], list(range(8)), list(range(4, 12)), 4, None, C.feature_means(e)[4:12]))


@query(f"WITH {O.emb('e', 8)}, f AS (SELECT *, ({O.h(17)}) % 3 AS fold FROM e), t0 AS (SELECT * FROM f WHERE fold <> 0), t1 AS (SELECT * FROM f WHERE fold <> 1), {O.centers('c', 'e', 6)}, "
       f"{O.lloyd('u', 't0', 'c', 8, 3)[0]}, {O.lloyd('v', 't1', 'uc2', 8, 3)[0]} {O.melt('vc2', 8)}")
def reuse_across_folds(spark, d):
    e = X.with_folds(T.embeddings(spark, d, 8), 3)
    first = K.run_wave(e, [K.Job(start(e, 6), 0)], 3)[0]
    return C.melted(spark, K.run_wave(e, [K.Job(first.centers, 1)], 3)[0].centers)


# The grid of a search over the embeddings: feature sets of 2, 4, 8, ... features up to all, 20, 30, ... clusters while k * k <= 5 n.
_SHAPE = "sh AS (SELECT count(*) AS n, max(len(embedding)) AS w FROM embeddings), ds AS (SELECT CAST(2 * 2 ** i AS INT) AS d, i FROM sh, range(0, 30) a(i) WHERE 2 * 2 ** i <= w), ks AS (SELECT CAST(k AS INT) AS k, row_number() OVER (ORDER BY k DESC) - 1 AS j FROM (SELECT unnest(range(20, CAST(sqrt(5 * n) AS INT) + 2, 10)) AS k, n FROM sh) WHERE k * k <= 5 * n)"
_LATTICE = f"{_SHAPE}, g AS (SELECT d, k, i, j, (SELECT count(*) FROM ds) AS nd FROM ds, ks)"


def _lattice(spark, d) -> tuple[list[int], list[int]]:
    n, width = shape_of(T.embeddings(spark, d))
    return [x for x in (2 << i for i in range(30)) if x <= width], list(range(20, math.isqrt(5 * n) + 1, 10))


@query(f"""WITH {_LATTICE}
 SELECT d, k, CASE WHEN lk IS NOT NULL THEN d ELSE ld END AS src_d, CASE WHEN lk IS NOT NULL THEN lk WHEN ld IS NOT NULL THEN k END AS src_k,
  CASE WHEN lk IS NOT NULL THEN 'k' WHEN ld IS NOT NULL THEN 'features' ELSE 'none' END AS reuse_kind
 FROM (SELECT d, k, lag(k) OVER (PARTITION BY d ORDER BY k DESC) AS lk, lag(d) OVER (PARTITION BY k ORDER BY d DESC) AS ld FROM g)""")
def reuse_plan(spark, d):
    return rows(spark, [tuple(r.values()) for r in S.reuse_plan(*_lattice(spark, d))], "d int, k int, src_d int, src_k int, reuse_kind string")


# Exact k-means

_L5 = f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.lloyd('l', 'e', 'c', 8, 5)[0]}, {O.assign('a', 'e', 'lc4')} "


@query(_L5 + FOUND + "a")
def lloyd_assign(spark, d):
    e = T.embeddings(spark, d, 8)
    return found(A.assign_exact(e, K.lloyd(e, start(e, 6), 5).centers))


@query(f"WITH {O.LI}, {O.centers('c', 'li', 6)}, {O.lloyd('l', 'li', 'c', 5, 3)[0]} {O.melt('lc2', 5)}")
def lloyd_centers_lineitem(spark, d):
    p = T.lineitem_points(spark, d)
    return C.melted(spark, K.lloyd(p, start(p, 6), 3).centers)


@query(_L5 + FOUND + "a")
def yinyang_assign(spark, d):
    e = T.embeddings(spark, d, 8)
    return found(A.assign_exact(e, K.yinyang(e, start(e, 6), 2, 5)[0].centers))


@query(_L5 + FOUND + "a")
def yinyang_filtered_assign(spark, d):
    e = T.embeddings(spark, d, 8)
    olds = start(e, 4, 7)
    state = A.as_state(A.assign_exact(e, olds))
    return found(A.assign_exact(e, K.yinyang(e, start(e, 6), 2, 5, state=state, old=olds)[0].centers))


@query()
def mllib_kmeans(spark, d):
    return K.mllib_kmeans(T.embeddings(spark, d, 8), 6)


# Classification and metrics

def _letters(spark, d, dims=8, folds=3):
    return X.with_folds(T.doc_lang(spark, d, T.FEW_LETTERS[:dims]), folds)


_W4 = f"{O.few_letters('w', 8)}, f AS (SELECT *, ({O.h(17)}) % 3 AS fold FROM w), tr AS (SELECT * FROM f WHERE fold <> 0), te AS (SELECT * FROM f WHERE fold = 0), {O.centers('c', 'tr', 6)}, {O.lloyd('l', 'tr', 'c', 8, 2)[0]}"


def _trained(spark, d):
    p = K.stored(_letters(spark, d), "points")
    train, test = p.where("fold <> 0"), p.where("fold = 0")
    c = K.run_wave(train, [K.Job(start(train, 6))], 2)[0].centers
    cls = M.label_clusters(A.assign_exact(train, c), train)
    return train, test, c, cls, M.overall_majority(train)


@query(f"WITH {_W4}, {O.assign('a', 'tr', 'lc1')}, {O.classes('k', 'a', 'tr')} SELECT cid, CAST(class AS INT) AS class, CAST(votes AS BIGINT) AS votes FROM k")
def cluster_classes(spark, d):
    return _trained(spark, d)[3]


_HELD = f"WITH {_W4}, {O.assign('a', 'tr', 'lc1')}, {O.classes('k', 'a', 'tr')}, {O.assign('b', 'te', 'lc1')}, mj AS (SELECT label FROM tr GROUP BY label ORDER BY count(*) DESC, label LIMIT 1), pr AS (SELECT id, te.label, coalesce(class, (SELECT label FROM mj)) AS predicted FROM b JOIN te USING (id) LEFT JOIN k USING (cid))"


@query(_HELD + " SELECT CAST(id AS BIGINT) AS point_id, CAST(predicted AS INT) AS predicted FROM pr")
def classify_holdout(spark, d):
    _, test, c, cls, top = _trained(spark, d)
    return M.classify(A.assign_exact(test, c), cls, top)


@query(_HELD + " SELECT CAST(label AS INT) AS label, " + ", ".join(f"CAST(count(*) FILTER (predicted = {i}) AS BIGINT) AS p{i}" for i in range(4)) + " FROM pr GROUP BY label")
def confusion_matrix(spark, d):
    _, test, c, cls, top = _trained(spark, d)
    return M.confusion(M.classify(A.assign_exact(test, c), cls, top), test, [0, 1, 2, 3])


def _cv_sql(d: int, k: int, fold: int, t: int = 3) -> str:
    return f"""(WITH {O.few_letters('w', d)}, f AS (SELECT *, ({O.h(17)}) % 3 AS fold FROM w), tr AS (SELECT * FROM f WHERE fold <> {fold}), te AS (SELECT * FROM f WHERE fold = {fold}), {O.centers('c', 'tr', k)}, {O.lloyd('l', 'tr', 'c', d, t)[0]},
      {O.assign('a', 'tr', f'lc{t - 1}')}, {O.classes('q', 'a', 'tr')}, {O.assign('b', 'te', f'lc{t - 1}')}, mj AS (SELECT label FROM tr GROUP BY label ORDER BY count(*) DESC, label LIMIT 1)
      SELECT {d} AS d, {k} AS k, avg(CASE WHEN coalesce(class, (SELECT label FROM mj)) <> te.label THEN 1.0 ELSE 0.0 END) AS e FROM b JOIN te USING (id) LEFT JOIN q USING (cid))"""


def cv_errors(spark, pts: DataFrame, grid: list[tuple[int, int]], folds: int, max_iter: int) -> list[tuple[int, int, float]]:
    """Cross-validated errors of all configs, trained as one wave: one scan an iteration for all configs and folds."""
    pts = K.stored(pts.select("point_id", "label", "features", "fold"), "points")  # scanned in each iteration
    most = {f: start(pts.where(F.col("fold") != f), max(k for _, k in grid)) for f in range(folds)}  # smaller k: its first rows
    starts = {(d, k, f): most[f][:k, :d] for d, k in grid for f in range(folds)}
    jobs = {key: K.Job(c, key[2]) for key, c in starts.items()}
    K.run_wave(pts, list(jobs.values()), max_iter)
    keys = list(jobs)
    cents = [jobs[x].centers for x in keys]

    def run(batches):
        import pyarrow as pa

        for b in batches:
            x = A.matrix(b.column(0), max(c.shape[1] for c in cents))
            lab, fold = b.column(1).to_numpy(zero_copy_only=False), b.column(2).to_numpy(zero_copy_only=False)
            for i, c in enumerate(cents):
                cid, _ = kernels.nearest(x[:, : c.shape[1]], c)
                t = np.stack([cid, lab, (fold == keys[i][2]).astype(int)], axis=1)
                u, n = np.unique(t, axis=0, return_counts=True) if len(t) else (np.empty((0, 3), int), np.empty(0, int))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(u), i), pa.int32()), pa.array(u[:, 0], pa.int32()), pa.array(u[:, 1], pa.int32()), pa.array(u[:, 2], pa.int32()), pa.array(n, pa.int64())], ["job", "cid", "label", "held", "n"])

    counts = pts.select("features", "label", "fold").mapInArrow(run, "job int, cid int, label int, held int, n long").groupBy("job", "cid", "label", "held").agg(F.sum("n").alias("n")).collect()  # jobs x k x classes rows
    out: dict[tuple[int, int], list[float]] = {}
    for i, (d, k, f) in enumerate(keys):
        own = [r for r in counts if r["job"] == i]
        votes: dict[int, dict[int, int]] = {}
        total: dict[int, int] = {}
        for r in own:
            if not r["held"]:
                votes.setdefault(r["cid"], {})[r["label"]] = r["n"]
                total[r["label"]] = total.get(r["label"], 0) + r["n"]
        top = lambda v: min(v, key=lambda x: (-v[x], x))
        guess = {c: top(v) for c, v in votes.items()}
        held = [(r, guess.get(r["cid"], top(total))) for r in own if r["held"]]
        out.setdefault((d, k), []).append(sum(r["n"] for r, g in held if g != r["label"]) / max(1, sum(r["n"] for r, _ in held)))
    return [(d, k, float(np.mean(e))) for (d, k), e in out.items()]


@query("SELECT CAST(d AS INT) AS d, CAST(k AS INT) AS k, round(avg(e), 6) AS error FROM (" + " UNION ALL ".join(_cv_sql(d, k, f) for d in (2, 4) for k in (4, 8) for f in range(3)) + ") GROUP BY d, k")
def cv_error_grid(spark, d):
    out = cv_errors(spark, _letters(spark, d), [(a, k) for a in (2, 4) for k in (4, 8)], 3, 3)
    return rows(spark, out, "d int, k int, error double").withColumn("error", r6(F.col("error")))


_C6 = f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.lloyd('l', 'e', 'c', 8, 3)[0]}, {O.assign('a', 'e', 'lc2')}"


def _clustered(spark, d):
    e = T.embeddings(spark, d, 8)
    c = K.lloyd(e, start(e, 6), 3).centers
    return e, A.assign_exact(e, c), c


@query(_C6 + " SELECT cid, CAST(count(*) AS BIGINT) AS n, round(sum(dist * dist), 6) AS wcss FROM a GROUP BY cid")
def wcss_by_cluster(spark, d):
    return M.wcss(_clustered(spark, d)[1]).withColumn("wcss", r6(F.col("wcss")))


@query(_C6 + ", s AS (SELECT cid, avg(dist) AS s, any_value(lc2.x) AS x FROM a JOIN lc2 USING (cid) GROUP BY cid) SELECT round(avg(m), 6) AS davies_bouldin FROM (SELECT p.cid, max((p.s + q.s) / list_distance(p.x, q.x)) AS m FROM s p JOIN s q ON p.cid <> q.cid GROUP BY p.cid)")
def davies_bouldin(spark, d):
    _, a, c = _clustered(spark, d)
    return M.davies_bouldin(a, c).select(r6(F.col("davies_bouldin")).alias("davies_bouldin"))


_PAIR = ", p AS (SELECT id, x, cid FROM e JOIN a USING (id))"


@query(_C6 + _PAIR + " SELECT round(min(CASE WHEN u.cid <> v.cid THEN list_distance(u.x, v.x) END) / max(CASE WHEN u.cid = v.cid THEN list_distance(u.x, v.x) END), 6) AS dunn FROM p u JOIN p v ON u.id < v.id")
def dunn_pairwise(spark, d):
    return M.dunn(*_clustered(spark, d)).select(r6(F.col("dunn")).alias("dunn"))


@query(_C6 + " SELECT round((SELECT min(list_distance(u.x, v.x)) FROM lc2 u JOIN lc2 v ON u.cid < v.cid) / (SELECT 2 * max(dist) FROM a), 6) AS dunn")
def dunn_centroid(spark, d):
    return M.dunn(*_clustered(spark, d), "centroid").select(r6(F.col("dunn")).alias("dunn"))


@query(_C6 + _PAIR + ", m AS (SELECT u.id, u.cid AS own, v.cid AS other, avg(list_distance(u.x, v.x)) AS m FROM p u JOIN p v ON u.id <> v.id GROUP BY ALL), s AS (SELECT id, min(CASE WHEN own = other THEN m END) AS a, min(CASE WHEN own <> other THEN m END) AS b FROM m GROUP BY id) SELECT round(avg(coalesce((b - a) / greatest(a, b), 0)), 6) AS silhouette FROM s WHERE true")
def silhouette_exact(spark, d):
    e, a, _ = _clustered(spark, d)
    return M.silhouette(e, a).select(r6(F.col("silhouette")).alias("silhouette"))


@query(_C6 + _PAIR + ", m AS (SELECT u.id, u.cid AS own, v.cid AS other, avg(list_distance(u.x, v.x) * list_distance(u.x, v.x)) AS m FROM p u JOIN p v ON u.id <> v.id GROUP BY ALL), s AS (SELECT id, min(CASE WHEN own = other THEN m END) AS a, min(CASE WHEN own <> other THEN m END) AS b FROM m GROUP BY id) SELECT round(avg(coalesce((b - a) / greatest(a, b), 0)), 6) AS silhouette FROM s WHERE true")
def silhouette_squared(spark, d):
    e, a, _ = _clustered(spark, d)
    return M.silhouette(e, a, "squared").select(r6(F.col("silhouette")).alias("silhouette"))


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.centers('b', 'e', 6, 7)}, {O.assign('x1', 'e', 'c')}, {O.assign('x2', 'e', 'b')}, w AS (SELECT cid, sum(dist * dist) AS v FROM x1 GROUP BY cid), o AS (SELECT cid, sum(dist * dist) AS v FROM x2 GROUP BY cid) SELECT round(avg(100 * (w.v - o.v) / o.v), 6) AS signed, round(avg(abs(100 * (w.v - o.v) / o.v)), 6) AS absolute, CAST(count(*) FILTER (o.v = 0) AS BIGINT) AS left_out FROM w JOIN o USING (cid)")
def mpe_table(spark, d):
    e = T.embeddings(spark, d, 8)
    a, b = (M.wcss(A.assign_exact(e, start(e, 6, s))) for s in (42, 7))
    return M.mpe(a, b, ["cid"], "wcss").select(r6(F.col("signed")).alias("signed"), r6(F.col("absolute")).alias("absolute"), "left_out")


# Two phases

def _one_step_sql(k: int) -> str:
    return f"""(WITH {O.few_letters('w', 4)}, f AS (SELECT *, ({O.h(17)}) % 3 AS fold FROM w), tr AS (SELECT * FROM f WHERE fold <> 0), te AS (SELECT * FROM f WHERE fold = 0), {O.centers('c', 'tr', k)},
      {O.assign('a', 'tr', 'c')}, {O.classes('q', 'a', 'tr')}, {O.assign('b', 'te', 'c')}, mj AS (SELECT label FROM tr GROUP BY label ORDER BY count(*) DESC, label LIMIT 1)
      SELECT {k} AS k, avg(CASE WHEN coalesce(class, (SELECT label FROM mj)) <> te.label THEN 1.0 ELSE 0.0 END) AS error FROM b JOIN te USING (id) LEFT JOIN q USING (cid))"""


CURVE_KS = [2, 4, 6, 8, 10, 12]
_CURVE = "cv AS (" + " UNION ALL ".join(_one_step_sql(k) for k in CURVE_KS) + ")"


def _curve(spark, d) -> DataFrame:
    """One-step errors of the first fold for all k: centres are not moved, one scan for all k."""
    p = K.stored(_letters(spark, d, 4), "points")
    train, test = p.where("fold <> 0"), p.where("fold = 0")
    most = start(train, max(CURVE_KS))  # the starts for smaller k are its first rows
    top = M.overall_majority(train)
    out = None
    for k in CURVE_KS:
        cls = M.label_clusters(A.assign_exact(train, most[:k]), train)
        one = M.classification_error(M.classify(A.assign_exact(test, most[:k]), cls, top), test).select(F.lit(k).alias("k"), "error")
        out = one if out is None else out.unionByName(one)
    return rows(spark, [(r["k"], r["error"]) for r in out.collect()], "k int, error double")  # a row per k


@query(f"WITH {_CURVE} SELECT CAST(k AS INT) AS k, round(error, 6) AS error FROM cv")
def one_step_curve(spark, d):
    return _curve(spark, d).withColumn("error", r6(F.col("error")))


_ELBOW = f"WITH {_CURVE}, n AS (SELECT k, error, (k - min(k) OVER ()) / CAST(max(k) OVER () - min(k) OVER () AS DOUBLE) AS x, (error - min(error) OVER ()) / greatest(max(error) OVER () - min(error) OVER (), 1e-12) AS y FROM cv), g AS (SELECT k, error, round(abs(y - (first_value(y) OVER w + (last_value(y) OVER w - first_value(y) OVER w) * x)), 9) AS gap FROM n WINDOW w AS (ORDER BY k ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)), el AS (SELECT k FROM g ORDER BY gap DESC, k LIMIT 1), sel AS (SELECT k, error FROM (SELECT *, min(k) OVER () AS a, max(k) OVER () AS b FROM cv) WHERE k IN (a, b) OR abs(k - (SELECT k FROM el)) <= 2)"


def _elbow(spark, d) -> DataFrame:
    c = _curve(spark, d)
    allw = Window.orderBy("k").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)  # a row per k
    n = c.withColumns({"x": (F.col("k") - F.min("k").over(allw)) / (F.max("k").over(allw) - F.min("k").over(allw)), "y": (F.col("error") - F.min("error").over(allw)) / F.greatest(F.max("error").over(allw) - F.min("error").over(allw), F.lit(1e-12))})
    line = F.first("y").over(allw) + (F.last("y").over(allw) - F.first("y").over(allw)) * F.col("x")
    return n.withColumn("gap", F.round(F.abs(F.col("y") - line), 9))


@query(_ELBOW + " SELECT CAST(k AS INT) AS k FROM el")
def elbow_of_curve(spark, d):
    return _elbow(spark, d).orderBy(F.desc("gap"), "k").limit(1).select("k")


def _selected(spark, d) -> DataFrame:
    g = _elbow(spark, d)
    ends = g.agg(F.min("k").alias("a"), F.max("k").alias("b"), F.max_by("k", F.struct("gap", -F.col("k"))).alias("e"))
    return g.join(F.broadcast(ends)).where(F.col("k").isin(CURVE_KS[0], CURVE_KS[-1]) | (F.abs(F.col("k") - F.col("e")) <= 2)).select("k", "error")


@query(_ELBOW + " SELECT CAST(k AS INT) AS k, round(error, 6) AS error FROM sel")
def selected_ks(spark, d):
    return _selected(spark, d).withColumn("error", r6(F.col("error")))


@query(_ELBOW + f" SELECT round(1 - count(*) / {len(CURVE_KS)}.0, 6) AS k_saving FROM sel".replace("count(*) /", "CAST(count(*) AS DOUBLE) /"))
def k_saving(spark, d):
    return _selected(spark, d).agg(r6(1 - F.count(F.lit(1)) / len(CURVE_KS)).alias("k_saving"))


_INTER = ", nb AS (SELECT cv.k, s.error AS own, (SELECT max(k) FROM sel WHERE sel.k <= cv.k) AS a, (SELECT min(k) FROM sel WHERE sel.k >= cv.k) AS b FROM cv LEFT JOIN sel s USING (k))"


@query(_ELBOW + _INTER + " SELECT CAST(nb.k AS INT) AS k, round(CASE WHEN own IS NOT NULL THEN own ELSE p.error + (q.error - p.error) * (nb.k - a) / CAST(b - a AS DOUBLE) END, 6) AS error, CASE WHEN own IS NOT NULL THEN 'measured' ELSE 'interpolated' END AS source FROM nb JOIN sel p ON p.k = a JOIN sel q ON q.k = b")
def interpolated_curve(spark, d):
    j = _curve(spark, d).select("k").join(_selected(spark, d), "k", "left")
    w1, w2 = Window.orderBy("k").rowsBetween(Window.unboundedPreceding, 0), Window.orderBy("k").rowsBetween(0, Window.unboundedFollowing)  # a row per k
    known = F.when(F.col("error").isNotNull(), F.struct("k", "error"))
    j = j.withColumns({"a": F.last(known, True).over(w1), "b": F.first(known, True).over(w2)})
    mid = F.col("a.error") + (F.col("b.error") - F.col("a.error")) * (F.col("k") - F.col("a.k")) / F.greatest(F.col("b.k") - F.col("a.k"), F.lit(1))
    return j.select("k", r6(F.coalesce("error", mid)).alias("error"), F.when(F.col("error").isNotNull(), "measured").otherwise("interpolated").alias("source"))


def _local(spark, d, name="doc_lang", folds=3) -> S.Trials:
    return trials(T.WORKLOADS[name].build(spark, d), folds)


@query()
def two_phase_surface(spark, d):
    s, _ = S.two_phase(_local(spark, d), [2, 4, 6], [4, 6, 8, 10, 12, 14], PAPER, max_iter=20)
    return rows(spark, [(r["d"], r["k"], r["error"], r["source"]) for r in s], "d int, k int, error double, source string")


@query()
def surface_gap(spark, d):
    data, ks = _local(spark, d), [4, 6, 8, 10, 12, 14]
    s, _ = S.two_phase(data, [2, 4], ks, PAPER, max_iter=20)
    g = S.surface_gap(s, S.uniform_search(data, [2, 4], ks, PAPER, max_iter=20))
    return rows(spark, [(g["max"], g["mean"])], "max_gap double, mean_gap double")


_LOG = "policy string, d int, k int, iters long, evals_first long, evals_later long, evals_overhead long, evals_state long, skipped long, full_first long, seconds double, error double"


def _log(spark, log):
    names = [c.split()[0] for c in _LOG.split(", ")]
    return rows(spark, [tuple(r[n] for n in names) for r in log], _LOG)


@query()
def cv_error_with_reuse(spark, d):
    return _log(spark, S.uniform_search(_local(spark, d), [2, 4], [4, 8], PAPER, max_iter=20))


@query()
def uniform_search_fast(spark, d):
    return _log(spark, S.uniform_search(_local(spark, d), [2, 4], [4, 8], FAST, max_iter=20))


@query()
def uniform_search_baseline(spark, d):
    return _log(spark, S.uniform_search(_local(spark, d), [2, 4], [4, 8], NONE, max_iter=20))


def _spread(spark, d, name="conv_role", folds=3) -> SparkTrials:
    """A workload as a distributed table, however small it is."""
    return trials(T.WORKLOADS[name].build(spark, d), folds, limit=0)


@query()
def distributed_uniform_search(spark, d):
    return _log(spark, S.uniform_search(_spread(spark, d), [2, 3], [4, 8], FAST, max_iter=10))


@query()
def distributed_two_phase(spark, d):
    s, _ = S.two_phase(_spread(spark, d), [2, 3], [4, 6, 8, 10], FAST, max_iter=10)
    return rows(spark, [(r["d"], r["k"], r["error"], r["source"]) for r in s], "d int, k int, error double, source string")


_SPREAD = [(2, 4), (2, 8), (4, 4), (4, 8)]


@query("SELECT CAST(d AS INT) AS d, CAST(k AS INT) AS k, round(avg(e), 6) AS error FROM (" + " UNION ALL ".join(_cv_sql(d, k, f) for d, k in _SPREAD for f in range(3)) + ") GROUP BY d, k")
def distributed_errors(spark, d):
    """Trials of the distributed engine without reuse: three passes of each config and fold from the first points in hash order."""
    pts = _letters(spark, d).select("point_id", "label", "features")
    engine = SparkTrials(pts, 3)
    same = lambda seed, fold, count: start(engine.pts.where(F.col("fold") != fold), count)  # noqa: E731  the oracle draws alike in all folds
    engine.first_points = same
    out = [(c, k, S.summary(engine.run_config((c, k), NONE, None, max_iter=3))["error"]) for c, k in _SPREAD]
    return rows(spark, out, "d int, k int, error double").withColumn("error", r6(F.col("error")))


@query()
def random_search_trace(spark, d):
    return _log(spark, S.random_search(_local(spark, d), [2, 3, 4, 5], [4, 6, 8, 10], 0.9, FAST, max_configs=8, max_iter=20)[1])


@query("WITH s AS (SELECT label, count(*) AS n, max(len(embedding)) AS w FROM embeddings GROUP BY label) SELECT CAST(label AS INT) AS label, CAST(d AS INT) AS d, CAST(k AS INT) AS k, CAST(n * d * k AS BIGINT) AS response_cost FROM s, range(2, 6) a(d), (SELECT unnest([20, 30, 40]) AS k) WHERE d <= w")
def response_costs(spark, d):
    """Multiplications to classify the points of each class, for each config of a grid."""
    grid = spark.range(2, 6).select(F.col("id").cast("int").alias("d")).join(spark.createDataFrame([(k,) for k in (20, 30, 40)], "k int"))
    sizes = T.embeddings(spark, d).groupBy("label").agg(F.count(F.lit(1)).alias("n"), F.max(F.size("features")).alias("w"))
    return sizes.join(F.broadcast(grid), F.col("d") <= F.col("w")).select("label", "d", "k", (F.col("n") * S.response_cost(F.col("d"), F.col("k"))).alias("response_cost"))


@query()
def hill_climb_trace(spark, d):
    return _log(spark, S.hill_climb(_local(spark, d), [2, 3, 4, 5], [4, 6, 8, 10], 0.9, PAPER, max_iter=20)[1])


@query()
def ablation_speedups(spark, d):
    out = S.speedups(_local(spark, d, "conv_role"), [2, 3], [5, 10, 15], max_iter=30)
    return rows(spark, [(n, v["first_evals"], v["iterations"], v["seconds"], v["error"]) for n, v in out.items()], "policy string, first_evals double, iterations double, seconds double, error double")


@query()
def parallel_lanes(spark, d):
    return S.run_lanes(spark, _local(spark, d, "conv_role"), [2, 3], [5, 10, 15], 4, PAPER, max_iter=20)


@query()
def lane_imbalance(spark, d):
    return M.lane_balance(S.run_lanes(spark, _local(spark, d, "conv_role"), [2, 3], [5, 10], 2, PAPER, max_iter=20))


@query()
def quality_study(spark, d):
    q = S.quality_study(_local(spark, d, "conv_role"), 3, 5, 3, max_iter=30)
    return rows(spark, [(m, v["with"], v["without"], v["percent_error"]) for m, v in q.items()], "metric string, with_reuse double, without_reuse double, percent_error double")


@query(f"WITH {_LATTICE} SELECT d, k, CAST(i % 2 AS INT) AS lane FROM g")
def lane_schedule(spark, d):
    return rows(spark, [(r["d"], r["k"], r["lane"]) for r in S.lanes(*_lattice(spark, d), 2)], "d int, k int, lane int")


@query(f"WITH {_LATTICE} SELECT d, k, CAST(CASE WHEN nd >= 10 THEN i % 10 ELSE i + nd * (j % (10 // nd + CASE WHEN i < 10 % nd THEN 1 ELSE 0 END)) END AS INT) AS lane FROM g")
def lane_schedule_wide(spark, d):
    return rows(spark, [(r["d"], r["k"], r["lane"]) for r in S.lanes(*_lattice(spark, d), 10)], "d int, k int, lane int")


@query(f"WITH {_LATTICE} SELECT d, k, CAST(i % 2 AS INT) AS lane, CAST((SELECT count(*) FROM ds o WHERE o.i % 2 = g.i % 2 AND o.d > g.d) + j AS INT) AS wave FROM g")
def lane_waves(spark, d):
    return rows(spark, [(r["d"], r["k"], r["lane"], r["wave"]) for r in S.schedule(*_lattice(spark, d), 2)], "d int, k int, lane int, wave int")


# Principal components

@query(f"WITH {O.LI} SELECT CAST(i - 1 AS INT) AS i, CAST(j - 1 AS INT) AS j, round(covar_pop(x[i], x[j]), 6) + 0.0 AS v FROM li, range(1, 6) a(i), range(1, 6) b(j) GROUP BY i, j")
def pca_covariance(spark, d):
    _, c, _ = X.covariance(T.lineitem_points(spark, d))
    return rows(spark, [(i, j, float(c[i, j])) for i in range(5) for j in range(5)], "i int, j int, v double").withColumn("v", r6(F.col("v")))


@query(f"WITH {O.LI} SELECT round(sum(v), 4) AS total, true AS falling, 1.0 AS share FROM (SELECT var_pop(x[j]) AS v FROM li, range(1, 6) b(j) GROUP BY j)".replace("1.0 AS share", "CAST(1 AS DOUBLE) AS share"))
def pca_explained(spark, d):
    p = T.lineitem_points(spark, d)
    m = X.fit_pca(p)
    total = float(np.trace(X.covariance(p)[1]))
    r = M.explained(rows(spark, [(i, float(v)) for i, v in enumerate(m.ratios)], "component int, ratio double"))
    w = Window.orderBy("component")  # a row per component
    r = r.withColumn("ok", F.coalesce(F.lag("ratio").over(w) >= F.col("ratio") - 1e-12, F.lit(True)))
    return r.agg(F.lit(round(total, 4)).alias("total"), F.bool_and("ok").alias("falling"), F.round(F.max("cumulative"), 6).alias("share"))


_NATION = """nc AS (SELECT n_nationkey AS id, n_regionkey AS label, coalesce(c.n, 0) AS a, coalesce(c.b, 0) AS b, coalesce(s.n, 0) AS c, coalesce(s.b, 0) AS e FROM nation
  LEFT JOIN (SELECT c_nationkey AS k, CAST(count(*) AS DOUBLE) AS n, avg(c_acctbal) AS b FROM customer GROUP BY 1) c ON c.k = n_nationkey LEFT JOIN (SELECT s_nationkey AS k, CAST(count(*) AS DOUBLE) AS n, avg(s_acctbal) AS b FROM supplier GROUP BY 1) s ON s.k = n_nationkey)"""


@query(f"WITH {_NATION}, z AS (SELECT id, [(a - avg(a) OVER ()) / stddev_pop(a) OVER (), (b - avg(b) OVER ()) / stddev_pop(b) OVER (), (c - avg(c) OVER ()) / stddev_pop(c) OVER (), (e - avg(e) OVER ()) / stddev_pop(e) OVER ()] AS x FROM nc) SELECT CAST(p.id AS BIGINT) AS a, CAST(q.id AS BIGINT) AS b, round(list_distance(p.x, q.x), 5) AS dist FROM z p JOIN z q ON p.id < q.id")
def pca_distance_preserved(spark, d):
    p = T.nation_tiny(spark, d)
    y = X.project(p, X.fit_pca(p), 4)
    a, b = y.alias("a"), y.alias("b")
    return a.join(b, F.col("a.point_id") < F.col("b.point_id")).select(F.col("a.point_id").alias("a"), F.col("b.point_id").alias("b"), F.round(l2(F.col("a.features"), F.col("b.features")), 5).alias("dist"))


@query(f"WITH {O.few_letters('w', 8)} SELECT id AS point_id, CAST(t.j - 1 AS INT) AS dim, round(x[t.j], 6) AS value FROM w, range(1, 9) t(j)")
def doc_letter_features(spark, d):
    return T.doc_lang(spark, d, T.FEW_LETTERS).select("point_id", F.posexplode("features").alias("dim", "value")).withColumn("value", r6(F.col("value")))


_TXT = {
    "log_length": "ln(1 + length(text))", "words": "CAST(len(string_split_regex(trim(text, ' '), '[ \\n]+')) AS DOUBLE)", "digits": "length(regexp_replace(text, '[^0-9]', '', 'g')) / CAST(greatest(length(text), 1) AS DOUBLE)",
    "uppers": "length(regexp_replace(text, '[^A-Z]', '', 'g')) / CAST(greatest(length(text), 1) AS DOUBLE)", "symbols": "length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) / CAST(greatest(length(text), 1) AS DOUBLE)", "newlines": "length(regexp_replace(text, '[^\\n]', '', 'g')) / CAST(greatest(length(text), 1) AS DOUBLE)",
}


@query("SELECT doc_id AS point_id, quality AS label, " + ", ".join(f"round({v}, 6) AS {k}" for k, v in _TXT.items()) + " FROM documents JOIN labels USING (doc_id)")
def doc_quality_features(spark, d):
    j = T.read_table(spark, d, "documents", ["doc_id", "text"]).join(T.read_table(spark, d, "labels"), "doc_id")
    cols = dict(zip(T.TEXT_STATISTICS, T.text_statistics(F.col("text"))))
    return j.select(F.col("doc_id").alias("point_id"), F.col("quality").alias("label"), *[r6(cols[k]).alias(k) for k in _TXT])


@query("SELECT conv_id * 1000 + turn AS point_id, CASE role WHEN 'assistant' THEN 0 WHEN 'system' THEN 1 ELSE 2 END AS label, round(ln(1 + length(text)), 6) AS log_length, " + ", ".join(f"round(length(regexp_replace(text, '[^{c}]', '', 'g')) / CAST(greatest(length(text), 1) AS DOUBLE), 6) AS {n}" for n, c in (("questions", "?"), ("stops", "."), ("digits", "0-9"))) + " FROM conversations")
def conv_role_features(spark, d):
    c = T.conv_role_columns(spark, d)
    return c.select("point_id", "label", *[r6(F.col(x)).alias(x) for x in ("log_length", "questions", "stops", "digits")])


@query("SELECT page_id AS point_id, " + ", ".join(f"CAST((length(html) - length(replace(html, '{s}', ''))) / {len(s)} AS DOUBLE) AS {n}" for n, s in (("tags", "<"), ("links", "<a "), ("scripts", "<script"))) + ", CAST(length(html) AS DOUBLE) AS html_length, CAST(length(url) AS DOUBLE) AS url_length FROM pages")
def page_features(spark, d):
    return T.page_columns(spark, d)


@query("SELECT event_id AS point_id, event_type, round(value, 6) AS value, round(sin(hour(ts) * (2 * 3.141592653589793 / 24)), 6) + 0.0 AS hour_sin, round(cos(hour(ts) * (2 * 3.141592653589793 / 24)), 6) + 0.0 AS hour_cos, CAST(day(ts) AS DOUBLE) AS day, CAST(json_extract_string(props, '$.k') AS DOUBLE) AS k FROM events")
def event_features(spark, d):
    e = T.event_columns(T.read_table(spark, d, "events"))
    return e.select("point_id", "event_type", *[r6(F.col(c)).alias(c) for c in T.EVENT_FEATURES])


_PRI = ", ".join(f"CASE WHEN o_orderpriority = p[{i + 1}] THEN CAST(1 AS DOUBLE) ELSE 0 END AS priority_{i}" for i in range(5))
_STA = ", ".join(f"CASE WHEN o_orderstatus = '{s}' THEN CAST(1 AS DOUBLE) ELSE 0 END AS status_{i}" for i, s in enumerate("FOP"))


@query(f"SELECT o_orderkey AS point_id, c_mktsegment, o_totalprice, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS DOUBLE) AS order_day, c_acctbal, CAST(n_nationkey AS DOUBLE) AS nation, {_PRI}, {_STA} FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey, (SELECT list(DISTINCT o_orderpriority ORDER BY o_orderpriority) AS p FROM orders)")
def orders_features(spark, d):
    return T.orders_columns(spark, d)


@query("SELECT p_partkey AS point_id, CAST(p_size AS DOUBLE) AS size, p_retailprice, p_type, p_brand FROM part")
def part_features(spark, d):
    return T.part_columns(spark, d).select("point_id", "size", "p_retailprice", "p_type", "p_brand")


@query(f"WITH {_NATION} SELECT id AS point_id, label, CAST(a AS DOUBLE) AS customers, round(b, 6) AS customer_balance, CAST(c AS DOUBLE) AS suppliers, round(e, 6) AS supplier_balance FROM nc")
def nation_features(spark, d):
    return T.nation_columns(spark, d).select("point_id", "label", "customers", r6(F.col("customer_balance")).alias("customer_balance"), "suppliers", r6(F.col("supplier_balance")).alias("supplier_balance"))


@query(f"WITH {O.few_letters('w', 8)}, {O.centers('c', 'w', 6)}, {O.few_letters('b', 8, 'benchmark', 'item_id', 'NULL')}, {O.assign('a', 'b', 'c')} {FOUND} a")
def score_benchmark_texts(spark, d):
    c = start(T.doc_lang(spark, d, T.FEW_LETTERS), 6)
    b = T.read_table(spark, d, "benchmark")
    return found(A.assign_exact(T.points(b, "item_id", F.array(*T.letter_shares(F.col("text"), T.FEW_LETTERS))), c))


# Relational surface

# First passes over the embeddings, in distance evaluations: all distances, the filter in listed order after 10 centres of the
# same features, and the same where the 10 centres stay and only the new ones are compared. Config (d, 20) is a part of (d, 30).
_PASSES = f"""{O.emb('e', 4)}, {O.centers('o', 'e', 10)}, {O.centers('m', 'e', 30)}, {O.centers('f', 'e', 30, 7)},
 dm AS (SELECT unnest([2, 3, 4]) AS d), pe AS (SELECT id, d, x[1:d] AS x FROM e, dm), po AS (SELECT cid AS p, d, x[1:d] AS x FROM o, dm),
 c AS (SELECT 'filter' AS t, cid AS j, d, x[1:d] AS x FROM f, dm UNION ALL SELECT 'reuse', cid, d, x[1:d] FROM m, dm),
 s AS (SELECT id, d, p, r FROM (SELECT pe.id, pe.d, p, list_distance(pe.x, po.x) AS r, row_number() OVER (PARTITION BY pe.id, pe.d ORDER BY list_distance(pe.x, po.x), p) AS b FROM pe JOIN po USING (d)) WHERE b = 1),
 q AS (SELECT t, c.d, p, j, list_distance(po.x, c.x) AS v FROM po JOIN c USING (d)),
 w AS (SELECT 'filter' AS t, pe.d, pe.id, 0 AS j, list_distance(pe.x, c.x) AS ub, 1 AS n FROM pe JOIN c ON c.t = 'filter' AND c.d = pe.d AND c.j = 0
  UNION ALL SELECT 'reuse', d, id, 9, r, 0 FROM s
  UNION ALL SELECT w.t, w.d, w.id, w.j + 1, CASE WHEN q.v - s.r - 1e-9 * (1 + q.v + s.r) <= w.ub THEN least(w.ub, list_distance(pe.x, c.x)) ELSE w.ub END,
    w.n + CASE WHEN q.v - s.r - 1e-9 * (1 + q.v + s.r) <= w.ub THEN 1 ELSE 0 END
   FROM w JOIN pe ON pe.id = w.id AND pe.d = w.d JOIN s ON s.id = w.id AND s.d = w.d JOIN c ON c.t = w.t AND c.d = w.d AND c.j = w.j + 1 JOIN q ON q.t = w.t AND q.d = w.d AND q.p = s.p AND q.j = w.j + 1),
 co AS (SELECT t AS technique, CAST(d AS INT) AS d, CAST(j + 1 AS INT) AS k, CAST(sum(n) AS BIGINT) AS evals FROM w WHERE j IN (19, 29) GROUP BY ALL
  UNION ALL SELECT 'none', CAST(d AS INT), CAST(k AS INT), CAST(count(*) * k AS BIGINT) FROM pe, (SELECT unnest([20, 30]) AS k) GROUP BY d, k)"""


def _passes(spark, d):
    e = T.embeddings(spark, d, 4)
    kept, fresh = start(e, 30), start(e, 30, 7)

    def run(batches):
        import pyarrow as pa

        total: dict[tuple[str, int, int], int] = {}
        for b in batches:
            for a in (2, 3, 4):
                x, olds = A.matrix(b.column(0), a), kept[:10, :a]
                own, dist = kernels.nearest(x, olds)
                for k in (20, 30):
                    found = {"none": len(x) * k}
                    for name, c, same in (("filter", fresh[:k, :a], 0), ("reuse", kept[:k, :a], len(olds))):
                        found[name] = int(kernels.filtered(x, own, dist, kernels.center_distances(olds, c), c, "first", "given", kept=same)[2].sum())
                    for name, n in found.items():
                        total[name, a, k] = total.get((name, a, k), 0) + n
        if total:
            yield pa.RecordBatch.from_arrays([pa.array([t for t, _, _ in total]), pa.array([a for _, a, _ in total], pa.int32()), pa.array([k for _, _, k in total], pa.int32()), pa.array(list(total.values()), pa.int64())], ["technique", "d", "k", "evals"])

    return e.select("features").mapInArrow(run, "technique string, d int, k int, evals long")


@query(f"WITH RECURSIVE {_PASSES} SELECT technique, d, k, CAST(sum(evals) AS BIGINT) AS evals FROM co GROUP BY ROLLUP (technique, d, k)")
def cost_rollup(spark, d):
    return _passes(spark, d).rollup("technique", "d", "k").agg(F.sum("evals").alias("evals"))


@query(f"WITH RECURSIVE {_PASSES} SELECT technique, d, CAST(sum(evals) AS BIGINT) AS evals, CAST(grouping(technique) * 2 + grouping(d) AS BIGINT) AS level FROM co GROUP BY CUBE (technique, d)")
def cost_cube(spark, d):
    return _passes(spark, d).cube("technique", "d").agg(F.sum("evals").alias("evals"), F.grouping_id().alias("level"))


@query(f"WITH RECURSIVE {_PASSES} SELECT technique, k, CAST(sum(evals) AS BIGINT) AS evals FROM co GROUP BY GROUPING SETS ((technique), (k), ())")
def cost_grouping_sets(spark, d):
    return _passes(spark, d).groupingSets([[F.col("technique")], [F.col("k")], []], "technique", "k").agg(F.sum("evals").alias("evals"))


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 8)} SELECT point_id, rank, cid, dist FROM (SELECT e.id AS point_id, CAST(row_number() OVER (PARTITION BY e.id ORDER BY list_distance(e.x, c.x), cid) AS INT) AS rank, cid, round(list_distance(e.x, c.x), 6) AS dist FROM e, c) WHERE rank <= 2")
def nearest_two_centers(spark, d):
    e = T.embeddings(spark, d, 8)
    return M.nearest_m(e, start(e, 8), 2).withColumn("dist", r6(F.col("dist")))


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.lloyd('l', 'e', 'c', 8, 1)[0]}, {O.assign('a', 'e', 'c')}, {O.assign('b', 'e', 'lc0')} SELECT a.cid AS before, b.cid AS after, CAST(count(*) AS BIGINT) AS n FROM a FULL JOIN b USING (id) WHERE a.cid <> b.cid GROUP BY ALL")
def assignment_changes(spark, d):
    e = T.embeddings(spark, d, 8)
    c = start(e, 6)
    a, b = A.assign_exact(e, c).select("point_id", "cid"), A.assign_exact(e, K.lloyd(e, c, 1).centers).select("point_id", "cid")
    moved = b.exceptAll(a).withColumnRenamed("cid", "after")
    return moved.join(a.withColumnRenamed("cid", "before"), "point_id", "full_outer").where("before <> after").groupBy("before", "after").agg(F.count(F.lit(1)).alias("n"))


# The events as a trial log: an event is a trial of config (day, k), a purchase the end of one.
_LOGGED = "lg AS (SELECT CAST(day(ts) AS INT) AS d, CAST(json_extract_string(props, '$.k') AS INT) AS k, event_type FROM events), gr AS (SELECT DISTINCT d, k FROM lg), dn AS (SELECT DISTINCT d, k FROM lg WHERE event_type = 'purchase')"


def _logged(spark, d):
    log = T.read_table(spark, d, "events").select(F.dayofmonth("ts").alias("d"), F.get_json_object("props", "$.k").cast("int").alias("k"), "event_type")
    return log.select("d", "k").distinct(), log.where("event_type = 'purchase'").select("d", "k").distinct()


@query(f"WITH {_LOGGED} SELECT * FROM gr ANTI JOIN dn USING (d, k)")
def untested_configs(spark, d):
    g, done = _logged(spark, d)
    return g.join(done, ["d", "k"], "left_anti")


@query(f"WITH {_LOGGED} SELECT * FROM gr SEMI JOIN dn USING (d, k)")
def tested_configs(spark, d):
    g, done = _logged(spark, d)
    return g.join(done, ["d", "k"], "left_semi")


@query("WITH m AS (SELECT TIMESTAMP '2024-01-01' + INTERVAL (5 * i) DAY AS at, CAST(i AS INT) AS model FROM range(0, 6) t(i)) SELECT m.model, CAST(count(*) AS BIGINT) AS n, round(sum(value), 4) AS value FROM events e ASOF JOIN m ON e.ts >= m.at GROUP BY m.model")
def asof_model(spark, d):
    """The latest model before each event, by the union-and-carry pattern over a fixed key."""
    e = T.read_table(spark, d, "events", ["ts", "value", "user_id"])
    models = spark.range(6).select((F.lit("2024-01-01").cast("timestamp_ntz") + F.make_dt_interval(F.col("id").cast("int") * 5)).alias("at"), F.col("id").cast("int").alias("model"))
    spans = models.withColumn("until", F.lead("at").over(Window.orderBy("at")))  # a row per model
    j = e.join(F.broadcast(spans), (F.col("ts") >= F.col("at")) & (F.col("until").isNull() | (F.col("ts") < F.col("until"))))
    return j.groupBy("model").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("value"))


@query("SELECT time_bucket(INTERVAL 1 DAY, ts) AS at, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY ALL")
def window_counts_tumbling(spark, d):
    e = T.read_table(spark, d, "events").groupBy(F.window("ts", "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return e.select(F.col("w.start").cast("timestamp_ntz").alias("at"), "event_type", "n")


@query("SELECT w AS \"at\", CAST(count(*) AS BIGINT) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY w")
def window_counts_sliding(spark, d):
    e = T.read_table(spark, d, "events").groupBy(F.window("ts", "1 day", "12 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return e.select(F.col("w.start").cast("timestamp_ntz").alias("at"), "n")


@query("WITH g AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), s AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM g) SELECT user_id, CAST(count(DISTINCT s) AS BIGINT) AS sessions, CAST(count(*) AS BIGINT) AS n FROM s GROUP BY user_id")
def window_counts_session(spark, d):
    e = T.read_table(spark, d, "events").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return e.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("n"))


_SCORED = "SELECT cid, CAST(count(*) AS BIGINT) AS n, round(sum(dist), 4) AS dist FROM (SELECT id, cid, dist FROM (SELECT e.id, c.cid, abs(e.v - c.v) AS dist, row_number() OVER (PARTITION BY e.id ORDER BY abs(e.v - c.v), c.cid) AS r FROM (SELECT event_id AS id, value AS v FROM events) e, (SELECT CAST(i AS INT) AS cid, CAST(20 + 60 * i AS DOUBLE) AS v FROM range(0, 5) t(i)) c) WHERE r = 1) GROUP BY cid"


@query(_SCORED)
def stream_scored(spark, d):
    from clustertune.streaming.scoring import score_available

    return score_available(spark, d, np.array([[20.0 + 60 * i] for i in range(5)])).groupBy("cid").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("dist"), 4).alias("dist"))


@query(f"WITH {O.LI} SELECT l_returnflag AS flag, CAST(t.j - 1 AS INT) AS dim, round(avg(x[t.j]), 6) + 0.0 AS mean FROM li, range(1, 6) t(j) GROUP BY ALL")
def means_by_summarizer(spark, d):
    from pyspark.ml.functions import array_to_vector, vector_to_array
    from pyspark.ml.stat import Summarizer

    p = T.lineitem_points(spark, d, "flag").select("label", array_to_vector("features").alias("v"))
    m = p.groupBy("label").agg(Summarizer.mean(F.col("v")).alias("m"))
    return m.select(F.element_at(F.array(F.lit("A"), F.lit("N"), F.lit("R")), F.col("label") + 1).alias("flag"), F.posexplode(vector_to_array("m")).alias("dim", "mean")).withColumn("mean", r6(F.col("mean")))


@query(f"WITH {O.LI}, q AS (SELECT quantile_cont(rev, 0.25) AS a, quantile_cont(rev, 0.5) AS b, quantile_cont(rev, 0.75) AS c FROM li) SELECT CAST(CAST(rev > a AS INT) + CAST(rev > b AS INT) + CAST(rev > c AS INT) AS INT) AS label, CAST(count(*) AS BIGINT) AS n FROM li, q GROUP BY 1")
def quantile_bands(spark, d):
    return T.lineitem_points(spark, d).groupBy("label").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {O.LI}, {O.centers('c', 'li', 4)}, {O.assign('a', 'li', 'c')} SELECT cid, " + ", ".join(f"CAST(count(*) FILTER (l_returnflag = '{f}') AS BIGINT) AS \"{i}\"" for i, f in enumerate("ANR")) + " FROM a JOIN li USING (id) GROUP BY cid")
def cluster_profile(spark, d):
    p = T.lineitem_points(spark, d, "flag")
    a = A.assign_exact(p, start(p, 4)).join(p.select("point_id", "label"), "point_id")
    return a.groupBy("cid").pivot("label", [0, 1, 2]).agg(F.count(F.lit(1)))


@query("SELECT event_type, CAST(count(DISTINCT user_id) AS BIGINT) AS users, round(avg(value), 6) AS mean, round(stddev_pop(value), 6) AS sd, round(quantile_cont(value, 0.5), 6) AS median FROM events WHERE value BETWEEN 1 AND 400 AND event_type IN ('click', 'view', 'purchase') GROUP BY event_type")
def event_statistics(spark, d):
    e = T.read_table(spark, d, "events").where(F.col("value").between(1, 400) & F.col("event_type").isin("click", "view", "purchase"))
    return e.groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), r6(F.avg("value")).alias("mean"), r6(F.stddev_pop("value")).alias("sd"), r6(F.percentile("value", 0.5)).alias("median"))


@query("SELECT user_id, event_id, CAST(r AS INT) AS r, round(v, 6) AS running FROM (SELECT user_id, event_id, row_number() OVER w AS r, sum(value) OVER (PARTITION BY user_id ORDER BY value DESC, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS v FROM events WINDOW w AS (PARTITION BY user_id ORDER BY value DESC, event_id)) WHERE r <= 3")
def top_events_by_user(spark, d):
    w = Window.partitionBy("user_id").orderBy(F.desc("value"), "event_id")
    e = T.read_table(spark, d, "events", ["user_id", "event_id", "value"])
    return e.withColumn("r", F.row_number().over(w)).withColumn("running", r6(F.sum("value").over(w.rowsBetween(Window.unboundedPreceding, 0)))).where("r <= 3").select("user_id", "event_id", "r", "running")


# Functions for SQL text, and more of the experiments

@query("WITH s AS (SELECT label, max(len(embedding)) AS w, CAST(floor(sqrt(count(*))) AS INT) AS m FROM embeddings GROUP BY label), a AS (SELECT label, unnest(range(2, w + 1, 16)) AS d, m FROM s) SELECT CAST(label AS INT) AS label, CAST(d AS INT) AS d, CAST(k AS INT) AS k FROM (SELECT label, d, unnest(range(2, 2 * m + 1, 2)) AS k FROM a)")
def config_grid_function(spark, d):
    """The grid of each class's own search: feature sets in steps of 16, and as many cluster counts as the root of its points."""
    from clustertune.functions import udx

    udx.register(spark)
    T.embeddings(spark, d).createOrReplaceTempView("ct_classes")
    return spark.sql("SELECT s.label, g.d, g.k FROM (SELECT label, max(size(features)) AS w, CAST(floor(sqrt(count(*))) AS INT) AS m FROM ct_classes GROUP BY label) s, LATERAL config_grid(2, s.w, 16, 2, s.m, 2) g")


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.assign('a', 'e', 'c')} SELECT id AS point_id, cid FROM a")
def nearest_center_function(spark, d):
    from clustertune.functions import udx

    e = T.embeddings(spark, d, 8)
    udx.register(spark, start(e, 6))
    e.createOrReplaceTempView("ct_points")
    return spark.sql("SELECT point_id, nearest_center(features) AS cid FROM ct_points")


@query(f"WITH {O.emb('e', 8)} SELECT label, CAST(t.j - 1 AS INT) AS dim, round(avg(x[t.j]), 6) + 0.0 AS value FROM e, range(1, 9) t(j) GROUP BY ALL")
def vector_means_function(spark, d):
    from clustertune.functions.udx import vec_avg

    m = T.embeddings(spark, d, 8).groupBy("label").agg(vec_avg("features").alias("m"))
    return m.select("label", F.posexplode("m").alias("dim", "value")).withColumn("value", r6(F.col("value")))


@query(f"WITH {O.emb('e', 8)}, {O.centers('c', 'e', 6)}, {O.assign('a', 'e', 'c')}, m AS (SELECT cid, t.j, avg(x[t.j]) AS v FROM e JOIN a USING (id), range(1, 9) t(j) GROUP BY ALL) SELECT cid, CAST(j - 1 AS INT) AS dim, round(v, 6) + 0.0 AS value FROM m")
def fill_by_cluster_means(spark, d):
    e = T.embeddings(spark, d, 8)
    return C.melted(spark, C.cluster_means(e, A.assign_exact(e, start(e, 6)), 6))


@query(f"WITH {O.emb('e', 8)} SELECT CAST(t.j - 1 AS INT) AS dim, round(min(x[t.j]), 6) + 0.0 AS lo, round(max(x[t.j]), 6) + 0.0 AS hi FROM e, range(1, 9) t(j) GROUP BY t.j")
def box_of_features(spark, d):
    lo, hi = C.feature_box(T.embeddings(spark, d, 8))
    return rows(spark, [(i, float(a), float(b)) for i, (a, b) in enumerate(zip(lo, hi))], "dim int, lo double, hi double").select("dim", r6(F.col("lo")).alias("lo"), r6(F.col("hi")).alias("hi"))


@query(f"WITH {O.emb('e', 16)} SELECT id AS point_id, round(x[9], 6) + 0.0 AS f9, CAST(12 AS INT) AS width FROM e")
def banded_features(spark, d):
    b = X.banded(T.embeddings(spark, d, 16), 8, 16)
    return X.from_bands(b, 12).select("point_id", r6(F.get("features", F.lit(8))).alias("f9"), F.size("features").alias("width"))


@query("WITH f AS (SELECT event_id, user_id, ts, value FROM events) SELECT user_id, CAST(count(*) AS BIGINT) AS n, round(sum(m), 4) AS s FROM (SELECT user_id, avg(value) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 DAY PRECEDING AND CURRENT ROW) AS m FROM f) GROUP BY user_id")
def trailing_day_means(spark, d):
    e = T.read_table(spark, d, "events", ["user_id", "ts", "value"]).withColumn("_s", F.unix_micros(F.col("ts").cast("timestamp")))
    w = Window.partitionBy("user_id").orderBy("_s").rangeBetween(-86_400_000_000, 0)
    return e.withColumn("m", F.avg("value").over(w)).groupBy("user_id").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("m"), 4).alias("s"))


@query("SELECT n_name, CAST(count(o_orderkey) AS BIGINT) AS n FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders) WHERE EXISTS (SELECT 1 FROM region WHERE r_regionkey = n_regionkey AND r_name LIKE '%A%') GROUP BY n_name")
def orders_above_mean(spark, d):
    T.register(spark, d)
    return spark.sql("SELECT n_name, count(o_orderkey) AS n FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > (SELECT avg(o_totalprice) FROM orders) WHERE EXISTS (SELECT 1 FROM region WHERE r_regionkey = n_regionkey AND r_name LIKE '%A%') GROUP BY n_name")


@query()
def hill_climb_speedups(spark, d):
    """Each technique alone on the same hill climb, against no reuse."""
    data = _local(spark, d, "conv_role")
    from clustertune.plans.local import ABLATIONS

    tot = {}
    for p in (NONE, *ABLATIONS.values(), PAPER):
        _, trace = S.hill_climb(data, [2, 3], [5, 10, 15, 20], 0.75, p, max_configs=8, max_iter=30)
        tot[p.name] = [sum(r[k] for r in trace) for k in ("evals_first", "evals_later", "iters")]
    base = tot["none"]
    return rows(spark, [(n, base[0] / max(1, v[0]), base[2] / max(1, v[2])) for n, v in tot.items()], "policy string, first_pass double, iterations double")


@query()
def first_iteration_share(spark, d):
    """Share of a trial's distance evaluations that its first pass takes, without reuse."""
    log = S.uniform_search(_local(spark, d, "conv_role"), [2, 3], [10, 20], NONE, max_iter=100)
    return rows(spark, [(r["d"], r["k"], r["evals_first"] / (r["evals_first"] + r["evals_later"])) for r in log], "d int, k int, share double")


@query()
def negative_control(spark, d):
    """Labels that are noise: the error must stay near the prior's."""
    data = _local(spark, d, "emb")
    log = S.uniform_search(data, [4, 8], [5, 10], PAPER, max_iter=20)
    prior = 1 - np.bincount(data.label).max() / len(data.label)
    return rows(spark, [(r["d"], r["k"], r["error"], float(prior)) for r in log], "d int, k int, error double, prior double")


@query()
def stepwise_features(spark, d):
    data = LocalData.of(T.doc_quality(spark, d), 3)

    def error(f):
        sub = LocalData(data.x[:, f], data.label, data.ids, data.fold)
        return S.summary(S.run_config(sub, (len(f), 5), PAPER, None, max_iter=10))["error"]

    s = S.Stepwise(error)
    return rows(spark, [("forward", i, f) for i, f in enumerate(s.forward(list(range(8)), 3))] + [("backward", i, f) for i, f in enumerate(s.backward(list(range(8)), 6))], "direction string, rank int, feature int")


@query()
def bisecting_kmeans(spark, d):
    return K.mllib_kmeans(T.embeddings(spark, d, 8), 4, bisecting=True)


_NEAR = "(SELECT *, CASE WHEN abs(value - 20) <= abs(value - 200) THEN 0 ELSE 1 END AS cid, least(abs(value - 20), abs(value - 200)) AS dist FROM events)"


@query(f"SELECT time_bucket(INTERVAL 1 DAY, ts) AS start, CAST(cid AS INT) AS cid, CAST(count(*) AS BIGINT) AS n, round(avg(dist), 6) AS mean_dist FROM {_NEAR} GROUP BY ALL")
def stream_windows(spark, d):
    from clustertune.streaming import scoring as Z

    s = Z.scored(Z.events_stream(spark, d), np.array([[20.0], [200.0]]))
    return Z.run_to_table(Z.windowed(s), "complete").select(F.col("w.start").cast("timestamp_ntz").alias("start"), "cid", "n", r6(F.col("mean_dist")).alias("mean_dist"))


@query(f"SELECT CAST(cid AS INT) AS cid, CAST(count(*) AS BIGINT) AS n, round(avg(dist), 6) AS mean_dist, avg(dist) > 75 AS alarm FROM {_NEAR} GROUP BY cid")
def stream_drift(spark, d):
    from clustertune.streaming import scoring as Z

    s = Z.scored(Z.events_stream(spark, d), np.array([[20.0], [200.0]]))
    return Z.run_to_table(Z.drift_monitor(s.select("cid", "dist"), [50.0, 50.0]), "update").withColumn("mean_dist", r6(F.col("mean_dist")))


@query(f"SELECT CAST(0 AS INT) AS batch, CAST(cid AS INT) AS cid, CAST(20 + 180 * cid AS DOUBLE) AS value FROM range(2) r(cid) UNION ALL SELECT CAST(1 AS INT), CAST(cid AS INT), round(avg(value), 6) FROM {_NEAR} GROUP BY cid")
def stream_minibatch_centers(spark, d):
    from clustertune.streaming import scoring as Z

    steps = Z.minibatch_centers(Z.events_stream(spark, d), np.array([[20.0], [200.0]]))
    return rows(spark, [(i, j, float(v)) for i, c in enumerate(steps) for j, v in enumerate(c[:, 0])], "batch int, cid int, value double").withColumn("value", r6(F.col("value")))


@query("SELECT CAST(count(*) AS BIGINT) AS n FROM events v JOIN events c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts >= v.ts AND c.ts <= v.ts + INTERVAL 1 HOUR")
def stream_clicks_after_views(spark, d):
    from clustertune.streaming import scoring as Z

    return Z.run_to_table(Z.clicks_after_views(Z.events_stream(spark, d))).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT CAST(count(DISTINCT event_id) AS BIGINT) AS n FROM events")
def stream_deduplicated(spark, d):
    from clustertune.streaming import scoring as Z

    return Z.run_to_table(Z.deduplicated(Z.events_stream(spark, d)).select("event_id")).agg(F.count(F.lit(1)).alias("n"))
