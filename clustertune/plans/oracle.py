"""DuckDB text for the contract queries: brute force only, nothing shared with the engine's code."""

from __future__ import annotations


def h(seed: int, key: str = "id") -> str:
    return f"(({key} % 1000003) * 7919 + {seed * 104729 + 12345}) % 1000003"


def emb(name: str, d: int) -> str:
    return f"{name} AS (SELECT vec_id AS id, CAST(embedding[1:{d}] AS DOUBLE[]) AS x, CAST(label AS INT) AS label FROM embeddings)"


def few_letters(name: str, d: int, source: str = "documents", key: str = "doc_id", label: str = "CASE lang WHEN 'de' THEN 0 WHEN 'en' THEN 1 WHEN 'es' THEN 2 ELSE 3 END") -> str:
    parts = ", ".join(f"(length(lower(text)) - length(replace(lower(text), '{c}', ''))) / CAST(greatest(length(text), 1) AS DOUBLE)" for c in "etaoinsr"[:d])
    return f"{name} AS (SELECT {key} AS id, [{parts}] AS x, {label} AS label FROM {source})"


LI = """li0 AS (SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) AS id, l_quantity AS a, l_extendedprice AS b, l_discount AS c, l_tax AS e,
   CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS DOUBLE) AS f, l_returnflag, l_extendedprice * (1 - l_discount) AS rev, l_extendedprice / l_quantity AS unit FROM lineitem),
 lim AS (SELECT avg(a) AS ma, stddev_pop(a) AS sa, avg(b) AS mb, stddev_pop(b) AS sb, avg(c) AS mc, stddev_pop(c) AS sc, avg(e) AS me, stddev_pop(e) AS se, avg(f) AS mf, stddev_pop(f) AS sf FROM li0),
 li AS (SELECT id, [(a - ma) / sa, (b - mb) / sb, (c - mc) / sc, (e - me) / se, (f - mf) / sf] AS x, l_returnflag, rev FROM li0, lim)"""


def centers(name: str, pts: str, k: int, seed: int = 42, where: str = "true") -> str:
    return f"{name} AS (SELECT CAST(row_number() OVER (ORDER BY {h(seed)}, id) - 1 AS INT) AS cid, x FROM {pts} WHERE {where} ORDER BY {h(seed)}, id LIMIT {k})"


def assign(name: str, pts: str, cen: str) -> str:
    return f"""{name} AS (SELECT id, cid, dist FROM (SELECT p.id, c.cid, list_distance(p.x, c.x) AS dist, row_number() OVER (PARTITION BY p.id ORDER BY list_distance(p.x, c.x), c.cid) AS r
   FROM {pts} p, {cen} c) WHERE r = 1)"""


def update(name: str, pts: str, asg: str, cen: str, d: int) -> str:
    return f"""{name} AS (SELECT c.cid, coalesce(m.x, c.x) AS x FROM {cen} c LEFT JOIN (SELECT cid, list(v ORDER BY j) AS x FROM
   (SELECT a.cid, t.j, avg(p.x[t.j]) AS v FROM {asg} a JOIN {pts} p USING (id), range(1, {d + 1}) t(j) GROUP BY a.cid, t.j) GROUP BY cid) m USING (cid))"""


def lloyd(prefix: str, pts: str, cen: str, d: int, rounds: int) -> tuple[str, str]:
    """(CTEs, name of the final centres)."""
    parts, c = [], cen
    for i in range(rounds):
        parts += [assign(f"{prefix}a{i}", pts, c), update(f"{prefix}c{i}", pts, f"{prefix}a{i}", c, d)]
        c = f"{prefix}c{i}"
    return ", ".join(parts), c


def melt(cen: str, d: int) -> str:
    return f"SELECT cid, CAST(t.j - 1 AS INT) AS dim, round(x[t.j], 6) + 0.0 AS value FROM {cen}, range(1, {d + 1}) t(j)"


def classes(name: str, asg: str, lab: str) -> str:
    return f"""{name} AS (SELECT cid, label AS class, votes FROM (SELECT cid, label, count(*) AS votes, row_number() OVER (PARTITION BY cid ORDER BY count(*) DESC, label) AS r
   FROM {asg} JOIN {lab} USING (id) GROUP BY cid, label) WHERE r = 1)"""


def cut(name: str, pts: str, d: int) -> str:
    return f"{name} AS (SELECT id, x[1:{d}] AS x, label FROM {pts})"
