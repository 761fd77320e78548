"""Removal of repeated byte strings by merged Burrows-Wheeler transforms.

A byte goes if it lies in a string of ``LENGTH`` bytes that also starts anywhere else in the table.

1. Every window of ``LENGTH`` bytes selects one anchor, its least ``K``-gram by hash, so equal windows select
   equal anchors. Anchors that occur once leave; what is left of a text are contexts: an anchor and the bytes
   of the windows that selected it.
2. Equal contexts are counted and stand for each other from here on: all their windows repeat.
3. The different contexts of an anchor, aligned at it, are cut into shards. Each shard's transform is built
   column by column from the right, and the shards' transforms are merged by refining their interleave with
   each column; only the transforms' symbols are read, no suffix is sorted again. Common-prefix lengths follow
   along by range minima, and neighbours that share ``LENGTH`` symbols at a window's start are repeats.
4. An anchor with more than ``HOT_CONTEXTS`` different contexts (one that a share of all texts holds, say) is
   too large for one task: its windows are counted by 128-bit hashes, pre-aggregated before their shuffle.
5. Repeated windows go back to their texts as byte intervals.

Defined results: null or empty text and text shorter than ``LENGTH`` loses nothing; repeated rows repeat each
other; null ids are carried; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clustertune.llm.common import saved
from clustertune.llm.words import mix

LENGTH = 200
K = 32
HOT_CONTEXTS = 100_000
SHARDS = 2
BLOCK_ROWS = 8_000
GROUP_BYTES = 1_000_000
_BASE = 0x9E3779B97F4A7C15
PAD = 0xFF  # in no UTF-8 text


def _powers(base: int, n: int) -> np.ndarray:
    p = np.full(n, base, dtype=np.uint64)
    p[0] = 1
    return np.cumprod(p, dtype=np.uint64)


class Anchors:
    def __init__(self, length: int = LENGTH, k: int = K):
        self.length, self.k, self.width = length, k, length - k + 1
        self.value = mix(np.arange(1, 257, dtype=np.uint64))
        self.pow = self.inv = np.empty(0, np.uint64)

    def find(self, texts: list[bytes]) -> list[tuple[int, np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
        """For texts of ``length`` bytes at least: number, then hash, place, first and last window of each anchor."""
        out, held, size = [], [], 0
        for at, t in enumerate(texts):
            if len(t) >= self.length:
                if held and size + len(t) > GROUP_BYTES:
                    out += self._group(held)
                    held, size = [], 0
                held.append((at, t))
                size += len(t)
        return out + self._group(held) if held else out

    def _group(self, held: list[tuple[int, bytes]]) -> list[tuple]:
        data = np.frombuffer(b"".join(t for _, t in held), dtype=np.uint8)
        n, w = len(data), self.width
        if len(self.pow) < n + 1:
            self.pow, self.inv = _powers(_BASE, n + 1), _powers(pow(_BASE, -1, 1 << 64), n + 1)
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(self.value[data] * self.pow[:n], dtype=np.uint64)])
        m = n - self.k + 1
        h = mix((total[self.k :] - total[:m]) * self.inv[:m])
        bits = np.uint64(max(1, int(m).bit_length()))
        key = (h >> bits << bits) | np.arange(m, dtype=np.uint64)
        blocks = -(-m // w)
        grid = np.full(blocks * w, np.iinfo(np.uint64).max, dtype=np.uint64)
        grid[:m] = key
        grid = grid.reshape(blocks, w)
        ahead = np.minimum.accumulate(grid, axis=1).reshape(-1)
        behind = np.minimum.accumulate(grid[:, ::-1], axis=1)[:, ::-1].reshape(-1)
        starts = n - self.length + 1
        place = (np.minimum(behind[:starts], ahead[w - 1 : w - 1 + starts]) & np.uint64((1 << int(bits)) - 1)).astype(np.int64)
        out, base = [], 0
        for at, t in held:
            p = place[base : base + len(t) - self.length + 1]
            first = np.flatnonzero(np.concatenate([[True], p[1:] != p[:-1]]))
            last = np.append(first[1:], len(p)) - 1
            spot = p[first]
            out.append((at, h[spot], spot - base, first, last))
            base += len(t)
        return out


def merged_repeats(groups: np.ndarray, contexts: list[bytes], lead: np.ndarray, windows: np.ndarray, length: int = LENGTH, shards: int = SHARDS) -> np.ndarray:
    """Which windows of aligned contexts occur in another context of their group.

    ``lead``: bytes before the anchor; ``windows``: windows of each context, from its first byte on. Rows must
    be sorted by group. Returns a boolean matrix (context, window's column); column 0 is the farthest lead.
    """
    rows, reach = len(contexts), int(lead.max())
    width = int(max(reach - a + len(c) for a, c in zip(lead, contexts)))
    m = np.full((rows, width), PAD, dtype=np.uint8)
    for i, c in enumerate(contexts):
        a = reach - int(lead[i])
        m[i, a : a + len(c)] = np.frombuffer(c, dtype=np.uint8)
    m = np.ascontiguousarray(m.T)
    first, last = reach - lead, reach - lead + windows - 1
    found = np.zeros((rows, int(last.max()) + 1), dtype=bool)
    shard = np.arange(rows) % shards
    order = [np.flatnonzero(shard == s) for s in range(shards)]  # each shard's rows, by suffix within their group
    mingled = shard.copy()  # the interleave: the shard of each rank of the merged order
    group = groups.astype(np.int64) * 256
    common = np.zeros(rows + 1, dtype=np.int32)  # common prefix of each rank with the rank before
    edge = np.concatenate([[True], groups[1:] != groups[:-1]])
    common[:-1][edge] = -1
    common[rows] = -1
    group_at = group.copy()  # a rank's group never changes
    ranks = np.arange(rows)
    symbol = np.empty(rows, dtype=np.int64)
    own = np.empty(rows, dtype=np.int64)
    for column in range(width - 1, -1, -1):
        line = m[column]
        for s in range(shards):  # the column of each shard's transform, then the shard's next order
            here = line[order[s]]
            symbol[mingled == s] = here
            order[s] = order[s][np.argsort(group[order[s]] + here, kind="stable")]
        key = group_at + symbol
        go = np.argsort(key, kind="stable")
        mingled = mingled[go]
        sorted_key = key[go]
        same = np.concatenate([[False], sorted_key[1:] == sorted_key[:-1]])
        grown = np.where(edge, -1, 0).astype(np.int32)
        next_to = same & (np.concatenate([[-1], go[:-1]]) + 1 == go)
        grown[next_to] = common[go[next_to]] + 1
        apart = np.flatnonzero(same & ~next_to)
        if len(apart):
            bounds = np.stack([go[apart - 1] + 1, go[apart] + 1], axis=1).reshape(-1)
            grown[apart] = np.minimum.reduceat(common, bounds)[::2] + 1
        common[:-1] = grown
        if column < found.shape[1]:
            hit = common >= length
            either = hit[:-1] | hit[1:]
            if either.any():
                for s in range(shards):
                    own[mingled == s] = order[s]
                at = own[ranks[either]]
                found[at[(first[at] <= column) & (column <= last[at])], column] = True
    return found


def intervals(starts: np.ndarray, length: int = LENGTH) -> list[tuple[int, int]]:
    """Maximal byte intervals covered by windows at sorted ``starts``."""
    if not len(starts):
        return []
    cut = np.flatnonzero(np.diff(starts) > length)
    a = starts[np.concatenate([[0], cut + 1])]
    b = starts[np.append(cut, len(starts) - 1)] + length
    return list(zip(a.tolist(), b.tolist()))


def _anchor_rows(texts: DataFrame, length: int, k: int) -> DataFrame:
    def run(batches):
        tool = Anchors(length, k)
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                c = b.slice(lo, 1000)
                keys = c.column(0).to_numpy(zero_copy_only=False)
                found = tool.find([(t or "").encode("utf-8", "surrogatepass") for t in c.column(1).to_pylist()])
                if found:
                    cols = [np.concatenate(x) for x in zip(*((np.full(len(f[1]), keys[f[0]], dtype=np.int64), f[1].view(np.int64), f[2], f[3], f[4]) for f in found))]
                    yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in cols[:2]] + [pa.array(x.astype(np.int32), pa.int32()) for x in cols[2:]], ["_k", "_h", "_p", "_s", "_e"])

    return texts.select("_k", "_t").mapInArrow(run, "_k long, _h long, _p int, _s int, _e int")


def _contexts(listed: DataFrame, length: int) -> DataFrame:
    """Of ``_t`` and its anchors ``_l``: ``_h, _c, _k, _p, _s, _e, _x`` with digest ``_c`` and bytes ``_x`` of each context."""

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 500):
                c = b.slice(lo, 500)
                out = []
                for k, t, places in zip(*(c.column(i).to_pylist() for i in range(3))):
                    data = (t or "").encode("utf-8", "surrogatepass")
                    for a in places:
                        x = data[a["_s"] : a["_e"] + length]
                        d = hashlib.blake2b(x, digest_size=16, salt=(a["_p"] - a["_s"]).to_bytes(8, "little")).digest()
                        out.append((a["_h"], d, k, a["_p"], a["_s"], a["_e"], x))
                if out:
                    kinds = (pa.int64(), pa.binary(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.binary())
                    yield pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(zip(*out), kinds)], ["_h", "_c", "_k", "_p", "_s", "_e", "_x"])

    return listed.select("_k", "_t", "_l").mapInArrow(run, "_h long, _c binary, _k long, _p int, _s int, _e int, _x binary")


def _merged(different: DataFrame, length: int) -> DataFrame:
    """``_h, _c, _r``: the repeated intervals of each context, counted from its first byte."""

    def run(batches):
        held: list[tuple] = []

        def done(rows):
            groups = np.cumsum([0] + [a[0] != b[0] for a, b in zip(rows, rows[1:])])
            lead = np.array([r[2] for r in rows])
            found = merged_repeats(groups, [r[4] for r in rows], lead, np.array([r[3] for r in rows]), length)
            reach = int(lead.max())
            spans = [intervals(np.flatnonzero(found[i]) - (reach - int(lead[i])), length) for i in range(len(rows))]
            return pa.RecordBatch.from_arrays(
                [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.binary()), pa.array([[{"a": a, "b": b} for a, b in s] for s in spans], pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())])))],
                ["_h", "_c", "_r"],
            )

        for b in batches:  # sorted by anchor
            for row in zip(*(b.column(i).to_pylist() for i in range(5))):
                if len(held) >= BLOCK_ROWS and row[0] != held[-1][0]:
                    yield done(held)
                    held = []
                held.append(row)
        if held:
            yield done(held)

    return different.select("_h", "_c", "_lead", "_w", "_x").mapInArrow(run, "_h long, _c binary, _r array<struct<a:int,b:int>>")


def _counted(hot: DataFrame, length: int) -> DataFrame:
    """As ``_merged``, for anchors with very many contexts: windows counted by hash."""

    def run(batches):
        for b in batches:
            for h, c, lead, w, x in zip(*(b.column(i).to_pylist() for i in range(5))):
                d = [hashlib.blake2b(x[i : i + length], digest_size=16).digest() for i in range(w)]
                yield pa.RecordBatch.from_arrays([pa.array([h] * w, pa.int64()), pa.array([c] * w, pa.binary()), pa.array(list(range(w)), pa.int32()), pa.array([lead - i for i in range(w)], pa.int32()), pa.array(d, pa.binary())], ["_h", "_c", "_i", "_o", "_d"])

    rows = hot.select("_h", "_c", "_lead", "_w", "_x").mapInArrow(run, "_h long, _c binary, _i int, _o int, _d binary")
    twice = rows.groupBy("_h", "_o", "_d").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").drop("_n")
    hits = rows.join(twice, ["_h", "_o", "_d"]).groupBy("_h", "_c").agg(F.array_sort(F.collect_list("_i")).alias("_i"))
    return hits.select("_h", "_c", F.transform("_i", lambda i: F.struct(i.alias("a"), (i + length).alias("b"))).alias("_r"))


def repeated_spans(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, k: int = K, hot: int = HOT_CONTEXTS) -> DataFrame:
    """Per text with repeats: its key ``_k`` and the byte intervals ``_r`` (may overlap)."""
    texts = df.select(F.xxhash64(id_col, text_col).alias("_k"), F.col(text_col).alias("_t"))
    rows = saved(_anchor_rows(texts, length, k), "anchors")
    again = rows.groupBy("_h").agg(F.count(F.lit(1)).alias("_n")).where("_n > 1").select("_h")
    again = saved(again, "again")  # apart from the join, so that adaptive execution can split a hot anchor in it
    listed = rows.join(again, "_h").groupBy("_k").agg(F.collect_list(F.struct("_h", "_p", "_s", "_e")).alias("_l"))  # a text's own anchors
    cut = saved(_contexts(texts.join(listed, "_k"), length), "contexts")
    each = cut.groupBy("_h", "_c").agg(F.count(F.lit(1)).alias("_n"), F.min(F.struct("_k", "_p")).alias("_rep"))
    each = saved(each, "distinct")
    wide = each.groupBy("_h").agg(F.count(F.lit(1)).alias("_m")).where("_m > 1")
    needed = each.join(wide, "_h").select("_h", "_c", "_m", F.col("_rep._k").alias("_k"), F.col("_rep._p").alias("_p"))
    different = cut.join(needed, ["_h", "_c", "_k", "_p"]).dropDuplicates(["_h", "_c"])
    different = different.select("_h", "_c", (F.col("_p") - F.col("_s")).alias("_lead"), (F.col("_e") - F.col("_s") + 1).alias("_w"), "_x", "_m")
    different = saved(different, "different")
    blocks = max(8, int(different.count() // (4 * BLOCK_ROWS)))
    found = _merged(different.where(F.col("_m") <= hot).repartition(blocks, "_h").sortWithinPartitions("_h"), length)
    found = found.unionByName(_counted(different.where(F.col("_m") > hot), length))
    marks = each.select("_h", "_c", "_n").join(found, ["_h", "_c"], "left").where("_n > 1 OR size(_r) > 0")
    places = cut.select("_h", "_c", "_k", "_s", "_e").join(saved(marks, "marks"), ["_h", "_c"])  # one join of two exchanges: a hot context can be split
    whole = F.array(F.struct(F.lit(0).alias("a"), (F.col("_e") - F.col("_s") + 1 + length - 1).alias("b")))
    places = places.withColumn("_r", F.when(F.col("_n") > 1, whole).otherwise(F.col("_r"))).where(F.size("_r") > 0)
    return places.groupBy("_k").agg(F.flatten(F.collect_list(F.transform("_r", lambda x: F.struct((x["a"] + F.col("_s")).alias("a"), (x["b"] + F.col("_s")).alias("b"))))).alias("_r"))


def without_repeats(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, k: int = K, hot: int = HOT_CONTEXTS) -> DataFrame:
    """Per row: id, ``n_bytes, n_removed, n_spans, removed`` (intervals) and the remaining bytes ``kept``."""
    spans = repeated_spans(df, id_col, text_col, length, k, hot)
    rows = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_t"), F.xxhash64(id_col, text_col).alias("_k")).join(spans, "_k", "left").select("_id", "_t", "_r")

    def run(batches):
        for b in batches:
            for lo in range(0, b.num_rows, 1000):
                c = b.slice(lo, 1000)
                out = []
                for t, r in zip(c.column(1).to_pylist(), c.column(2).to_pylist()):
                    data, last, kept, runs = (t or "").encode("utf-8", "surrogatepass"), 0, [], []
                    for x in sorted((x["a"], x["b"]) for x in r or []):
                        if runs and x[0] <= runs[-1][1]:
                            runs[-1][1] = max(runs[-1][1], x[1])
                        else:
                            runs.append([*x])
                    for a, z in runs:
                        kept.append(data[last:a])
                        last = z
                    kept.append(data[last:])
                    left = b"".join(kept)
                    out.append((len(data), len(data) - len(left), len(runs), [{"a": a, "b": z} for a, z in runs], left))
                kinds = (pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.struct([("a", pa.int32()), ("b", pa.int32())])), pa.binary())
                yield pa.RecordBatch.from_arrays([c.column(0)] + [pa.array(v, t) for v, t in zip(zip(*out), kinds)], ["_id", "n_bytes", "n_removed", "n_spans", "removed", "kept"])

    done = rows.mapInArrow(run, f"_id {rows.schema['_id'].dataType.simpleString()}, n_bytes long, n_removed long, n_spans long, removed array<struct<a:int,b:int>>, kept binary")
    return done.withColumnRenamed("_id", id_col)


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    out = without_repeats(documents(spark, sf_dir))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
