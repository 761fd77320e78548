"""Substring deduplication by sliding sentence spans: every run of several consecutive sentences is hashed
(128 bits), runs are joined globally, and each sentence that lies in a run whose first occurrence is elsewhere
is removed. Order of occurrences: document id (null first), then position.

* A sentence ends after a word that ends in ``.``, ``!`` or ``?`` (ASCII symbols may follow these), before a line
  feed, and with the text. Where no sentence ends within ``REACH`` words on either side, it also ends after a word
  longer (in bytes) than the ``REACH`` words before and no shorter than the ``REACH`` words after it: lists, tables
  and long sentences fall apart by their own words, wherever a passage of them begins.
* A run is the shortest one from its first sentence on with at least two sentences and ``SPAN_WORDS`` words. Runs are
  the same if their words are; white space doesn't count.
* A removed sentence goes with the white space after it. What is left comes back byte for byte.

Runs are counted with map-side sums; runs that occur twice are written, and the join back has a plain exchange on
each side, so adaptive execution splits a passage that a third of all rows holds.

Defined results: null, empty or short texts without a run lose nothing (null stays null); rows that share an id and
a text are one document and get equal results; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clustertune.llm.common import releasing, saved
from clustertune.llm.words import Words, groups, mix

SPAN_WORDS = 24
REACH = 6
_WORDLIKE = np.zeros(256, dtype=bool)
_WORDLIKE[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_STOP = np.zeros(256, dtype=bool)
_STOP[[ord("."), ord("!"), ord("?")]] = True
_A, _B = np.uint64(0xD6E8FEB86659FD93), np.uint64(0xA0761D6478BD642F)


def _closing(w: Words) -> np.ndarray:
    """Whether each word is the last of a sentence."""
    n = len(w.start)
    closes = np.zeros(n, dtype=bool)
    if not n:
        return closes
    # The last stop of a word closes it if nothing word-like follows.
    size = len(w.data)
    index = np.arange(size)
    stop = np.maximum.accumulate(np.where(_STOP[w.data], index, -1))[w.end - 1]
    word = np.maximum.accumulate(np.where(_WORDLIKE[w.data], index, -1))[w.end - 1]
    closes |= (stop >= w.start) & (stop > word)
    feeds = np.cumsum(w.data == 10)
    following = np.append(w.start[1:], len(w.raw))
    closes |= feeds[following - 1] > feeds[w.end - 1]  # each text ends with a line feed here
    length = w.end - w.start
    near = np.cumsum(np.concatenate([[0], closes]))
    lo, hi = np.maximum(np.arange(n) - REACH, 0), np.minimum(np.arange(n) + REACH + 1, n)
    free = near[hi] == near[lo]
    most = np.zeros(n, dtype=bool) | free
    at = np.flatnonzero(most)  # no end within reach, so no text begins or ends there either
    at = at[(at >= REACH) & (at < n - REACH)]
    for j in range(1, REACH + 1):
        at = at[(length[at] > length[at - j]) & (length[at] >= length[at + j])]
    closes[at] = True
    return closes


class Sentences:
    """Of texts: the first word ``first`` and the number of words ``count`` of each sentence, ``bounds`` (sentences
    before the end of each text), and the words ``w``."""

    def __init__(self, texts: list[bytes]):
        self.w = Words(texts)
        last = np.flatnonzero(_closing(self.w))
        self.first = np.concatenate([[0], last[:-1] + 1]) if len(last) else last
        self.count = last - self.first + 1
        self.bounds = np.searchsorted(last, self.w.bounds)

    def runs(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Of each run: its first sentence, its number of sentences and the halves of its hash."""
        n = len(self.first)
        if not n:
            return (np.empty(0, np.int64),) * 2 + (np.empty(0, np.uint64),) * 2
        before = np.concatenate([[0], np.cumsum(self.count)])
        stop = np.maximum(np.searchsorted(before, before[:-1] + SPAN_WORDS), np.arange(n) + 2)
        own = np.repeat(self.bounds, np.diff(np.concatenate([[0], self.bounds])))  # end of the sentence's text
        at = np.flatnonzero(stop <= own)
        h = self.w.hashes()
        from_, to = before[at], before[stop[at]]
        a, b = np.zeros(len(at), np.uint64), np.zeros(len(at), np.uint64)
        size = (to - from_).astype(np.uint64)
        live = np.arange(len(at))
        for j in range(int(size.max(initial=0))):
            live = live[from_[live] + j < to[live]] if j >= SPAN_WORDS else live
            x = h[from_[live] + j]
            a[live] = (a[live] ^ x) * _A
            a[live] ^= a[live] >> np.uint64(29)
            b[live] = (b[live] + x) * _B
            b[live] ^= b[live] >> np.uint64(32)
        return at, stop[at] - at, mix(a + size), mix(b ^ size)

    def without(self, i: int, cut: list[int]) -> bytes:
        """Text ``i`` without its sentences ``cut``, which are numbered from 0 and sorted."""
        base = int(self.bounds[i - 1]) if i else 0
        at, end = (int(self.w.ends[i - 1]) + 1 if i else 0), int(self.w.ends[i])
        out = []
        for c in cut:
            out.append(self.w.raw[at : self.w.start[self.first[base + c]]])
            at = int(self.w.start[self.first[base + c + 1]]) if base + c + 1 < self.bounds[i] else end
        return b"".join(out) + self.w.raw[at:end]


def _small(batches):
    for b in releasing(batches):
        for lo in range(0, b.num_rows, 1000):
            yield b.slice(lo, 1000)


def spans(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id, _h`` (hash of id and text), ``_at`` (first sentence), ``_z`` (sentences), ``_a, _b`` (hash) of every run."""
    rows = df.select(F.col(id_col).alias("_id"), F.xxhash64(F.col(id_col), F.col(text_col)).alias("_h"), F.col(text_col).alias("_t"))

    def cut(batches):
        for batch in _small(batches):
            done = 0
            for texts in groups(batch.column(2).to_pylist(), False):
                s = Sentences(texts)
                at, z, a, b = s.runs()
                text = np.searchsorted(s.bounds, at, side="right")
                rows = pa.array(text + done, pa.int64())
                at = at - np.concatenate([[0], s.bounds])[text]
                yield pa.RecordBatch.from_arrays(
                    [batch.column(0).take(rows), batch.column(1).take(rows), pa.array(at, pa.int32()), pa.array(z, pa.int32()), pa.array(a.view(np.int64), pa.int64()), pa.array(b.view(np.int64), pa.int64())],
                    ["_id", "_h", "_at", "_z", "_a", "_b"],
                )
                done += len(texts)

    return rows.mapInArrow(cut, f"_id {rows.schema['_id'].dataType.simpleString()}, _h long, _at int, _z int, _a long, _b long")


def removed_sentences(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``_id, _h, _cut``: per document with a repeated run, the sorted numbers of its sentences to remove."""
    all_ = spans(df, id_col, text_col)
    place = F.struct("_id", "_h", "_at")
    first = all_.groupBy("_a", "_b").agg(F.min(place).alias("_first"), F.max(place).alias("_last")).where("_first <> _last")
    first = saved(first.select("_a", "_b", "_first"), "spans")  # apart from the join, so that skew in it can be split
    again = all_.join(first, ["_a", "_b"]).where(place != F.col("_first"))
    cut = again.groupBy("_id", "_h").agg(F.collect_set(F.struct("_at", "_z")).alias("_s"))
    each = F.flatten(F.transform("_s", lambda s: F.sequence(s["_at"], s["_at"] + s["_z"] - 1)))
    return cut.select("_id", "_h", F.array_sort(F.array_distinct(each)).alias("_cut"))


def without_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, ``n_sentences, n_removed, removed`` (their numbers) and the remaining ``text``."""
    docs = df.select(F.col(id_col).alias("_id"), F.xxhash64(F.col(id_col), F.col(text_col)).alias("_h"), F.col(text_col).alias("_t"))
    cut = removed_sentences(df, id_col, text_col).select(F.col("_id").alias("_ci"), F.col("_h").alias("_ch"), "_cut")
    both = docs.join(cut, (F.col("_h") == F.col("_ch")) & F.col("_id").eqNullSafe(F.col("_ci")), "left")
    both = both.select("_id", "_t", F.coalesce("_cut", F.array().cast("array<int>")).alias("_cut"))

    def rest(batches):
        for batch in _small(batches):
            texts, cuts = batch.column(1).to_pylist(), batch.column(2)
            sizes, kept, done = [], [], 0
            for part in groups(texts, False):
                s = Sentences(part)
                sizes.append(np.diff(np.concatenate([[0], s.bounds])))
                for i in range(len(part)):
                    gone = cuts[done + i].as_py()
                    kept.append(s.without(i, gone).decode("utf-8", "surrogatepass") if gone else texts[done + i])
                done += len(part)
            n = pa.array(np.concatenate(sizes) if sizes else [], pa.int64())
            yield pa.RecordBatch.from_arrays([batch.column(0), n, cuts.value_lengths().cast(pa.int64()), cuts, pa.array(kept, pa.string())], [id_col, "n_sentences", "n_removed", "removed", "text"])

    return both.mapInArrow(rest, f"`{id_col}` {docs.schema['_id'].dataType.simpleString()}, n_sentences long, n_removed long, removed array<int>, text string")


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    out = without_repeats(documents(spark, sf_dir))
    return out.select("doc_id", "n_sentences", "n_removed", F.array_join("removed", ",").alias("removed"), F.sha2("text", 256).alias("kept_sha256"))


ORACLE_SQL = rf"""
WITH t AS (SELECT doc_id, regexp_extract_all(text, '[^\x20\x09-\x0D]+[\x20\x09-\x0D]*') AS p, regexp_extract(text, '^[\x20\x09-\x0D]*') AS lead_space FROM documents),
 w AS (SELECT doc_id, unnest(p) AS x, generate_subscripts(p, 1) AS i, len(p) AS n FROM t),
 v AS (SELECT *, regexp_extract(x, '^[^\x20\x09-\x0D]+') AS k FROM w),
 e AS (SELECT *, strlen(k) AS l, i = n OR contains(x, chr(10)) OR regexp_matches(k, '[.!?][\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]*$') AS closing FROM v),
 f AS (SELECT *, bool_or(closing) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {REACH} PRECEDING AND {REACH} FOLLOWING) AS near,
              max(l) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {REACH} PRECEDING AND 1 PRECEDING) AS pre, count(*) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN {REACH} PRECEDING AND 1 PRECEDING) AS npre,
              max(l) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN 1 FOLLOWING AND {REACH} FOLLOWING) AS post FROM e),
 c AS (SELECT doc_id, i, x, k, closing OR (NOT near AND npre = {REACH} AND l > pre AND l >= post) AS closing FROM f),
 o AS (SELECT *, CAST(coalesce(sum(CASE WHEN closing THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS pos FROM c),
 s AS (SELECT doc_id, pos, max(i) AS upto, min(i) - 1 AS before, string_agg(k, ' ' ORDER BY i) AS k, string_agg(x, '' ORDER BY i) AS x FROM o GROUP BY doc_id, pos),
 j AS (SELECT a.doc_id, a.pos, min(b.pos) AS until FROM s a JOIN s b ON a.doc_id = b.doc_id AND b.pos > a.pos AND b.pos <= a.pos + {SPAN_WORDS} AND b.upto - a.before >= {SPAN_WORDS} GROUP BY ALL),
 r AS (SELECT j.doc_id, j.pos, j.until, string_agg(s.k, ' ' ORDER BY s.pos) AS key FROM j JOIN s ON s.doc_id = j.doc_id AND s.pos BETWEEN j.pos AND j.until GROUP BY ALL),
 n AS (SELECT doc_id, pos, until, row_number() OVER (PARTITION BY key ORDER BY doc_id, pos) AS occ FROM r),
 g AS (SELECT DISTINCT doc_id, unnest(range(pos, until + 1)) AS pos FROM n WHERE occ > 1),
 a AS (SELECT s.doc_id, count(*) AS ns, string_agg(CASE WHEN g.pos IS NULL THEN s.x ELSE '' END, '' ORDER BY s.pos) AS kept FROM s LEFT JOIN g ON s.doc_id = g.doc_id AND s.pos = g.pos GROUP BY s.doc_id),
 b AS (SELECT doc_id, count(*) AS nr, string_agg(CAST(pos AS VARCHAR), ',' ORDER BY pos) AS l FROM g GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(a.ns, 0) AS BIGINT) AS n_sentences, CAST(coalesce(b.nr, 0) AS BIGINT) AS n_removed, coalesce(b.l, '') AS removed,
       CASE WHEN d.text IS NOT NULL THEN sha256(t.lead_space || coalesce(a.kept, '')) END AS kept_sha256
FROM documents d LEFT JOIN t USING (doc_id) LEFT JOIN a USING (doc_id) LEFT JOIN b USING (doc_id)"""
