"""N-gram Jaccard join by vertical partitioning.

The n-grams' global order (their hashes, very frequent ones last) is cut into fragments. Candidates come from
prefixes in that order; a candidate pair's overlap is counted fragment by fragment, and the partial counts are
summed per pair and compared with the threshold. No pair is left out: every pair that reaches the threshold shares an n-gram of both prefixes. N-grams
are told apart by 64-bit hashes, scrambled word by word; sets are equal if 128-bit digests of all their hashes are.

1. Texts with equal n-gram sets form a class; only one text of a class goes on.
2. Sets that link share several n-grams of their (slightly lengthened) hash prefixes. Classes that share
   fewer with all others together leave. (n-grams that several classes of one batch share are sent on once,
   so a very frequent one costs one row per batch.)
3. For the classes left, frequent n-grams are counted and move to the end of the order; the new prefixes make
   buckets, and buckets with the same members are kept once.
4. Rounds: each bucket's members are compared with the bucket's hub, the member that is in most buckets (of a
   text and its copies, the text); then, in buckets that still hold several components, those outside the
   largest one with a few more hubs. What is left outside is compared with all members of other components,
   unless the bucket's place in their orders or the overlaps of both with the hub rule the pair out: they share
   nothing before their first common bucket, and outside the hub no more than the smaller of their rests. A large group of near copies thus costs about one comparison a member, not one for
   each pair, and no link between components is lost.
5. Components of the links, by repeated star contraction.

Defined results: null, empty or wordless texts have no n-grams and stand alone; fewer words than ``n`` make one
n-gram of all of them; repeated rows are in one class; null ids take part (a component's id is the smallest
id that isn't null, and ``one_of_each`` keeps a row of a group whose ids are all null); an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from clustertune.llm.common import release_memory, releasing, saved
from clustertune.llm.shingles import Shingler, digest

SIMILAR = (80, 100)  # intersection * 100 >= 80 * union
FRAGMENTS = 8  # of a set when partial overlaps are counted
HEAVY = 200_000  # n-grams moved to the end of the order; their number is a matter of speed, not of results
HEAVY_FROM = 8
HUBS = (1, 4, 16, 0)
FEW = 1_000_000  # rows of a few numbers that may be broadcast; more are joined by a shuffle
PART_HASHES = 150_000


def required(n: int) -> int:
    """Least overlap of a set of ``n`` with any set that it links with."""
    return -(-n * SIMILAR[0] // SIMILAR[1])


def prefix_length(n: int) -> int:
    return n - required(n) + 1


@functools.lru_cache(maxsize=4)
def _shingler(words: int, salt: int) -> Shingler:
    return Shingler(words, salt)


def small(df: DataFrame) -> DataFrame:
    """``df``, to be broadcast if it is counted and small. The choice isn't left to the optimizer, which would shuffle
    whole texts to spare a few MB of keys."""
    return F.broadcast(df) if df.count() <= FEW else df


def _texts(df: DataFrame, id_col: str, text_col: str) -> DataFrame:
    return df.select(F.col(id_col).alias("_id"), F.xxhash64(F.col(id_col), F.col(text_col)).alias("_k"), F.col(text_col).alias("_t"))


def _by_thousand(batches):
    for b in releasing(batches):
        for lo in range(0, b.num_rows, 1000):
            yield b.slice(lo, 1000)


def classes(texts: DataFrame, words: int, salt: int) -> DataFrame:
    """``_id, _k, _n`` (n-grams) and the two halves of each set's digest, ``_g`` and ``_g2``."""

    def run(batches):
        s = _shingler(words, salt)
        for b in _by_thousand(batches):
            sets = s.sets(b.column(2).to_pylist())
            d = [digest(x) for x in sets]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([len(x) for x in sets], pa.int64()), pa.array([x[0] for x in d], pa.int64()), pa.array([x[1] for x in d], pa.int64())], ["_id", "_k", "_n", "_g", "_g2"])

    return texts.mapInArrow(run, f"_id {texts.schema['_id'].dataType.simpleString()}, _k long, _n long, _g long, _g2 long")


def spare(n: int) -> int:
    """By how much prefixes are longer here than they need be, so that a link shares more of them."""
    return n // 12


def least_shared(n: int) -> int:
    """n-grams of its longer prefix that a set of ``n`` shares with any set it links with."""
    return spare(required(n)) + 1


def _fragment(h: np.ndarray, fragments: int) -> tuple[np.ndarray, np.ndarray]:
    """Each hash's fragment of the order and 32 bits of its place there. Hashes that only these bits confuse are taken
    for one where that keeps too much at worst; overlaps are counted on whole hashes."""
    step = (1 << 64) // fragments + 1
    frag = h // np.uint64(step)
    return frag.astype(np.int64), ((h - frag * np.uint64(step)) >> np.uint64(max(0, step.bit_length() - 32))).astype(np.uint32)


def _meeting(texts: DataFrame, words: int, salt: int, fragments: int) -> DataFrame:
    """``_g, _c``: how many n-grams of a class's longer prefix another class has in its own (rows of ``_g`` add up)."""

    def cut(batches):
        s = _shingler(words, salt)
        for at, b in enumerate(_by_thousand(batches)):
            sets = {digest(x)[0]: x for x in s.sets(b.column(2).to_pylist()) if len(x)}
            if not sets:
                continue
            parts = [x[: prefix_length(len(x)) + spare(len(x))] for x in sets.values()]
            h = np.concatenate(parts)
            g = np.repeat(np.array(list(sets), dtype=np.int64), [len(p) for p in parts])
            order = np.argsort(h, kind="stable")
            h, g = h[order], g[order]
            starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            size = np.diff(np.append(starts, len(h)))
            met, times = np.unique(g[np.repeat(size > 1, size)], return_counts=True)
            h, g = h[starts], g[starts]
            known = (size > 1).astype(np.uint8)  # shared in this batch and counted here
            frag, h = _fragment(h, fragments)
            cuts = np.searchsorted(frag, np.arange(fragments + 1))
            size = size.astype(np.uint32)
            rows = [(f, h[i:j].tobytes(), g[i:j].tobytes(), known[i:j].tobytes(), size[i:j].tobytes()) for f, i, j in zip(range(fragments), cuts, cuts[1:]) if i < j]
            if len(met):
                rows.append((-1 - at % fragments, b"", met.tobytes(), b"", times.astype(np.uint32).tobytes()))
            columns = list(zip(*rows))
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int32())] + [pa.array(c, pa.binary()) for c in columns[1:]], ["_f", "_hs", "_gs", "_ks", "_zs"])

    def meet(table: pa.Table) -> pa.Table:
        read = lambda name, kind: np.frombuffer(b"".join(table.column(name).to_pylist()), dtype=kind)
        g, z = read("_gs", np.int64), read("_zs", np.uint32).astype(np.int64)
        if table.column("_f")[0].as_py() >= 0:
            h, known = read("_hs", np.uint32), read("_ks", np.uint8)
            order = np.argsort(h, kind="stable")
            h, g, known = h[order], g[order], known[order]
            starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
            several = (np.minimum.reduceat(g, starts) != np.maximum.reduceat(g, starts)) | (np.maximum.reduceat(known, starts) > 0)
            new = np.repeat(several, np.diff(np.append(starts, len(h)))) & (known == 0)
            g, z = np.unique(g[new], return_counts=True)
        out = pa.table({"_g": pa.array(g, pa.int64()), "_c": pa.array(z, pa.int64())})
        release_memory()
        return out

    blobs = texts.mapInArrow(cut, "_f int, _hs binary, _gs binary, _ks binary, _zs binary")
    return blobs.groupBy("_f").applyInArrow(meet, "_g long, _c long")


def _frequent(left: DataFrame, words: int, salt: int, fragments: int) -> np.ndarray:
    """Codes (fragment and place) of the most frequent n-grams of the classes left, by frequency; ``HEAVY`` at most.
    Counted fragment by fragment."""

    def cut(batches):
        s = _shingler(words, salt)
        for b in _by_thousand(batches):
            sets = [x for x in s.sets(b.column(2).to_pylist()) if len(x)]
            if sets:
                h, z = np.unique(np.concatenate(sets), return_counts=True)
                frag, h = _fragment(h, fragments)
                cuts = np.searchsorted(frag, np.arange(fragments + 1))
                rows = [(f, h[i:j].tobytes(), z[i:j].astype(np.uint32).tobytes()) for f, i, j in zip(range(fragments), cuts, cuts[1:]) if i < j]
                f, hs, zs = zip(*rows)
                yield pa.RecordBatch.from_arrays([pa.array(f, pa.int32()), pa.array(hs, pa.binary()), pa.array(zs, pa.binary())], ["_f", "_hs", "_zs"])

    def total(table: pa.Table) -> pa.Table:
        h = np.frombuffer(b"".join(table.column("_hs").to_pylist()), dtype=np.uint32)
        z = np.frombuffer(b"".join(table.column("_zs").to_pylist()), dtype=np.uint32).astype(np.int64)
        order = np.argsort(h, kind="stable")
        h, z = h[order], z[order]
        starts = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        c = np.add.reduceat(z, starts)
        often = c >= HEAVY_FROM
        out = pa.table({"_h": pa.array(h[starts[often]].astype(np.int64) + (table.column("_f")[0].as_py() << 32), pa.int64()), "_c": pa.array(c[often], pa.int64())})
        release_memory()
        return out

    counts = left.mapInArrow(cut, "_f int, _hs binary, _zs binary").groupBy("_f").applyInArrow(total, "_h long, _c long")
    top = counts.orderBy(F.desc("_c"), "_h").limit(HEAVY).toPandas()  # HEAVY rows at most
    top = top.sort_values(["_c", "_h"], kind="stable")
    return top["_h"].to_numpy(dtype=np.int64)


def _buckets(left: DataFrame, heavy: np.ndarray, fragments: int, words: int, salt: int) -> DataFrame:
    """``_b, _g, _i``: members of the buckets and the bucket's place in their order; buckets with the same members
    are one, at the first's place."""
    by_hash = np.argsort(heavy, kind="stable")
    known, rank = heavy[by_hash], by_hash

    def cut(batches):
        s = _shingler(words, salt)
        for b in _by_thousand(batches):
            hs, gs, at_ = [], [], []
            for x in s.sets(b.column(2).to_pylist()):
                if not len(x):
                    continue
                g, p = digest(x)[0], prefix_length(len(x))
                if len(known):
                    frag, place = _fragment(x, fragments)
                    code = (frag << 32) + place
                    at = np.minimum(np.searchsorted(known, code), len(known) - 1)
                    is_heavy = known[at] == code
                    light = x[~is_heavy]
                    if len(light) < p:
                        light = np.concatenate([light, x[is_heavy][np.argsort(rank[at[is_heavy]], kind="stable")]])
                    x = light
                hs.append(x[:p])
                gs.append(np.full(p, g, dtype=np.int64))
                at_.append(np.arange(p, dtype=np.int32))
            if hs:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(hs).view(np.int64), pa.int64()), pa.array(np.concatenate(gs), pa.int64()), pa.array(np.concatenate(at_), pa.int32())], ["_h", "_g", "_i"])

    rows = left.mapInArrow(cut, "_h long, _g long, _i int")
    rows = saved(rows, "prefixes")
    sizes = rows.groupBy("_h").agg(F.count(F.lit(1)).alias("_c"), F.expr("bit_xor(xxhash64(_g))").alias("_b")).where(F.col("_c") > 1).select("_h", F.xxhash64("_b", "_c").alias("_b"))
    return rows.join(sizes, "_h").groupBy("_b", "_g").agg(F.min("_i").alias("_i"))


def _segments(left: DataFrame, words: int, salt: int) -> DataFrame:
    """``_g, _f, _x``: each set's hashes in fragment ``_f`` of the order."""

    def cut(batches):
        s = _shingler(words, salt)
        step = (1 << 64) // FRAGMENTS
        marks = np.array([k * step for k in range(1, FRAGMENTS)], dtype=np.uint64)
        for b in _by_thousand(batches):
            g, f, x = [], [], []
            for h in s.sets(b.column(2).to_pylist()):
                if len(h):
                    key = digest(h)[0]
                    for k, part in enumerate(np.split(h, np.searchsorted(h, marks))):
                        if len(part):
                            g.append(key)
                            f.append(k)
                            x.append(part.view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(g, pa.int64()), pa.array(f, pa.int32()), pa.array(x, pa.list_(pa.int64()))], ["_g", "_f", "_x"])

    return left.mapInArrow(cut, "_g long, _f int, _x array<long>")


def compared(pairs: DataFrame, segments: DataFrame, sizes: DataFrame) -> DataFrame:
    """The pairs ``_a, _c`` with their overlap ``_o`` and whether they link, ``_ok``: partial overlaps by fragment,
    summed per pair. Segments of classes in no pair stay out of the shuffle."""
    ids = pairs.select(F.col("_a").alias("_g")).unionByName(pairs.select(F.col("_c").alias("_g"))).distinct()
    segments = segments.join(small(ids), "_g", "left_semi")
    one = segments.select(F.col("_g").alias("_a"), F.col("_f").alias("_fc"), F.col("_x").alias("_xa"))
    two = segments.select(F.col("_g").alias("_c"), F.col("_f").alias("_fc"), F.col("_x").alias("_xc"))
    part = one.join(small(pairs), "_a").join(two, ["_c", "_fc"], "left")
    total = part.groupBy("_a", "_c").agg(F.sum(F.coalesce(F.size(F.array_intersect("_xa", "_xc")), F.lit(0))).alias("_o"))
    n = sizes.select("_g", "_n")
    total = total.join(n.select(F.col("_g").alias("_a"), F.col("_n").alias("_na")), "_a").join(n.select(F.col("_g").alias("_c"), F.col("_n").alias("_nc")), "_c")
    union = F.col("_na") + F.col("_nc") - F.col("_o")
    return total.select("_a", "_c", F.col("_o").cast("long").alias("_o"), (SIMILAR[1] * F.col("_o") >= SIMILAR[0] * union).alias("_ok"))


def components(edges: DataFrame) -> DataFrame:
    """``_g, _l``: every node of ``edges (_a, _c)`` with the least node it is connected to, by star contraction."""
    e = saved(edges.select("_a", "_c").where("_a <> _c").distinct(), "edges")
    while True:
        both = e.unionByName(e.select(F.col("_c").alias("_a"), F.col("_a").alias("_c")))
        least = both.groupBy("_a").agg(F.least(F.min("_c"), F.col("_a")).alias("_m"))
        large = both.join(least, "_a").where("_c > _a").select(F.col("_c").alias("_a"), F.col("_m").alias("_c")).where("_a <> _c")
        large = large.unionByName(least.where("_a <> _m").select("_a", F.col("_m").alias("_c"))).distinct()
        down = large.select(F.greatest("_a", "_c").alias("_a"), F.least("_a", "_c").alias("_c"))
        least = down.groupBy("_a").agg(F.min("_c").alias("_m"))
        small = down.join(least, "_a").where("_c <> _m").select(F.col("_c").alias("_a"), F.col("_m").alias("_c")).unionByName(least.select("_a", F.col("_m").alias("_c")))
        new = saved(small.select(F.greatest("_a", "_c").alias("_a"), F.least("_a", "_c").alias("_c")).where("_a <> _c").distinct(), "edges")
        same = new.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(_a, _c))")).first() == e.agg(F.count(F.lit(1)), F.expr("bit_xor(xxhash64(_a, _c))")).first()
        e = new
        if same:
            return e.select(F.col("_a").alias("_g"), F.col("_c").alias("_l"))


def _open(members: DataFrame, state: DataFrame) -> DataFrame:
    """Members of the buckets that hold several components, with their component ``_l`` and the bucket's largest ``_big``."""
    m = members.join(state, "_g", "left").withColumn("_l", F.coalesce("_l", "_g"))
    per = m.groupBy("_b", "_l").agg(F.count(F.lit(1)).alias("_z"))
    top = per.groupBy("_b").agg(F.max_by("_l", F.struct("_z", "_l")).alias("_big"), F.count(F.lit(1)).alias("_k")).where("_k > 1").select("_b", "_big")
    return m.join(top, "_b")


def _near_size(n, other):
    return SIMILAR[1] * F.least(n, other) >= SIMILAR[0] * F.greatest(n, other)


def _possible(n, o, i, other_n, other_o, other_i):
    """Whether two sets can link with this bucket's n-gram as their first common one (if an earlier one is common, its
    bucket decides). They share nothing before it, and outside the hub no more than the smaller of their rests."""
    after = F.least(n - i, other_n - other_i)
    most = F.least(after, F.coalesce(F.least(o, other_o) + F.least(n - o, other_n - other_o), after))
    return SIMILAR[1] * most >= SIMILAR[0] * (n + other_n - most)


def _with_hubs(opened: DataFrame, hubs: int) -> DataFrame:
    """Pairs of each member outside its bucket's largest component (all members at first) and the ``hubs`` members
    that are in most buckets: copies of one text differ from each other but agree with the text they were made from."""
    h = F.struct(F.col("_g").alias("g"), F.col("_l").alias("l"), F.col("_n").alias("n"), F.col("_ho").alias("o"), F.col("_i").alias("i"))
    first = hubs == 1
    place = F.row_number().over(Window.partitionBy("_b").orderBy(F.desc("_w"), "_g"))  # limited before its shuffle
    best = opened.withColumn("_place", place).where(F.col("_place") <= hubs).select("_b", h.alias("h"))
    pairs = opened.where(F.lit(first) | (F.col("_l") != F.col("_big"))).join(best, "_b")
    pairs = pairs.where(F.col("_l") != F.col("h.l"))
    pairs = pairs.where(_near_size(F.col("_n"), F.col("h.n")) & _possible(F.col("_n"), F.col("_ho"), F.col("_i"), F.col("h.n"), F.col("h.o"), F.col("h.i")))
    return pairs.select(F.least("_g", F.col("h.g")).alias("_a"), F.greatest("_g", F.col("h.g")).alias("_c")).distinct()


def _all_left(opened: DataFrame) -> DataFrame:
    """Pairs of each member outside its bucket's largest component and every member of another component, unless
    their overlaps with the bucket's hub rule the pair out."""
    u = opened.where(F.col("_l") != F.col("_big")).select("_b", F.col("_g").alias("_u"), F.col("_l").alias("_ul"), F.col("_n").alias("_un"), F.col("_ho").alias("_uo"), F.col("_i").alias("_ui"))
    can = (F.col("_l") != F.col("_ul")) & _near_size(F.col("_n"), F.col("_un")) & _possible(F.col("_n"), F.col("_ho"), F.col("_i"), F.col("_un"), F.col("_uo"), F.col("_ui"))
    return opened.join(u, "_b").where(can).select(F.least("_g", "_u").alias("_a"), F.greatest("_g", "_u").alias("_c")).distinct()


def similar_components(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", words: int = 5) -> DataFrame:
    """Per row: id, ``n_shingles``, ``component_id`` (least id reachable by links), ``class_id`` (least id of an equal set)."""
    rows, state = _rows_and_state(df, id_col, text_col, words)
    labelled = _labelled(rows, state)
    ids = labelled.where("_n > 0").groupBy("_l").agg(F.min("_id").alias("_least"))
    same = rows.where("_n > 0").groupBy("_g").agg(F.min("_id").alias("_same"))
    out = labelled.join(ids, "_l", "left").join(same, "_g", "left")
    alone = F.col("_n") == 0
    return out.select(F.col("_id").alias(id_col), F.col("_n").alias("n_shingles"), F.when(alone, F.col("_id")).otherwise(F.col("_least")).alias("component_id"), F.when(alone, F.col("_id")).otherwise(F.col("_same")).alias("class_id"))


def _labelled(rows: DataFrame, state: DataFrame) -> DataFrame:
    """``rows`` with their component ``_l``, which says nothing where ``_n`` is 0."""
    return rows.join(state, "_g", "left").withColumn("_l", F.coalesce("_l", "_g"))


def _rows_and_state(df: DataFrame, id_col: str, text_col: str, words: int = 5) -> tuple[DataFrame, DataFrame]:
    """The rows as ``classes`` has them, and the component ``_l`` of each linked class ``_g``."""
    conf, name = df.sparkSession.conf, "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = conf.get(name)
    conf.set(name, "1000")  # texts in small batches: workers and JVM share the executor's memory
    try:
        return _linked(df, id_col, text_col, words)
    finally:
        conf.set(name, before)


def _linked(df: DataFrame, id_col: str, text_col: str, words: int) -> tuple[DataFrame, DataFrame]:
    texts = _texts(df, id_col, text_col)
    salt = 0
    while True:  # until no two sets share the first half of their digests
        rows = saved(classes(texts, words, salt), "classes")
        sets = rows.where("_n > 0").groupBy("_g").agg(F.min("_k").alias("_k"), F.min("_n").alias("_n"), F.min("_g2").alias("_lo"), F.max("_g2").alias("_hi"))
        if sets.where("_lo <> _hi").isEmpty():
            break
        salt += 1
    total = rows.agg(F.coalesce(F.sum("_n"), F.lit(0)).alias("n")).first()["n"]
    met = saved(_meeting(texts, words, salt, int(total // (4 * PART_HASHES)) + 8), "met")
    shared = met.groupBy("_g").agg(F.sum("_c").alias("_c"))
    few = F.floor(F.ceil(F.col("_n") * SIMILAR[0] / SIMILAR[1]) / 12) + 1  # least_shared(_n)
    sizes = saved(sets.join(shared, "_g").where(F.col("_c") >= few).select("_g", "_k", "_n"), "sizes")
    one = texts.join(small(sizes.select("_k", F.col("_g").alias("_own"))), "_k").select("_own", "_k", "_t")
    if not rows.groupBy("_k").agg(F.count(F.lit(1)).alias("_z")).where("_z > 1").isEmpty():  # repeated rows
        one = one.dropDuplicates(["_own"])
    left = saved(one.select(F.col("_own").alias("_id"), "_k", "_t"), "left")
    fragments = int(total // (10 * PART_HASHES)) + 8
    members = _buckets(left, _frequent(left, words, salt, fragments), fragments, words, salt)
    weight = members.groupBy("_g").agg(F.count(F.lit(1)).alias("_w"))
    members = saved(members.join(sizes.select("_g", "_n"), "_g").join(weight, "_g"), "members")
    segments = saved(_segments(left, words, salt), "segments")
    state = df.sparkSession.createDataFrame([], "_g long, _l long")
    members, tried = members.withColumn("_ho", F.lit(None).cast("long")), None
    for hubs in HUBS:  # the last, 0, compares whatever is left
        opened = _open(members, state)
        pairs = _with_hubs(opened, hubs) if hubs else _all_left(opened)
        if tried is not None:
            pairs = pairs.join(tried.select("_a", "_c"), ["_a", "_c"], "left_anti")
        pairs = saved(pairs, "pairs")
        if pairs.isEmpty():
            continue
        new = saved(compared(pairs, segments, sizes), "compared")
        if hubs == 1:  # each member's overlap with its bucket's hub
            hub = members.groupBy("_b").agg(F.min(F.struct((-F.col("_w")).alias("w"), F.col("_g").alias("g"))).alias("_h")).select("_b", F.col("_h.g").alias("_h"))
            ends = members.drop("_ho").join(hub, "_b").withColumns({"_a": F.least("_g", "_h"), "_c": F.greatest("_g", "_h")})
            own = F.when(F.col("_g") == F.col("_h"), F.col("_n")).otherwise(F.col("_o"))
            members = saved(ends.join(new.select("_a", "_c", "_o"), ["_a", "_c"], "left").select("_b", "_g", "_i", "_n", "_w", own.alias("_ho")), "members")
        tried = new if tried is None else tried.unionByName(new)
        if not new.where("_ok").isEmpty():
            state = components(tried.where("_ok").select("_a", "_c"))
    return rows, state


def one_of_each(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row of each group of near duplicates: the one with the least id, null ids last; among rows of that id, which
    may be repeated, the one with the least hash. Rows without n-grams are in no group, so all of them stay."""
    rows = _labelled(*_rows_and_state(df, id_col, text_col)).where("_n > 0")
    times = saved(rows.groupBy("_l", "_id", "_k").agg(F.count(F.lit(1)).alias("_z")), "times")
    best = times.groupBy("_l").agg(F.min(F.struct(F.col("_id").isNull().alias("none"), F.col("_id").alias("id"), F.col("_k").alias("k"))).alias("_s"))
    chosen = (F.col("_s.k") == F.col("_k")) & F.col("_s.id").eqNullSafe(F.col("_id"))
    times = saved(times.join(best, "_l").select(F.col("_id").alias("_own"), F.col("_k").alias("_own_k"), "_z", chosen.alias("_chosen")).where("_z > 1 or not _chosen"), "copies")
    same = (F.xxhash64(F.col(id_col), F.col(text_col)) == F.col("_own_k")) & F.col(id_col).eqNullSafe(F.col("_own"))
    out, several = df.join(small(times), same, "left_anti"), times.where("_chosen")
    return out if several.isEmpty() else out.unionByName(df.join(small(several), same, "left_semi").dropDuplicates([id_col, text_col]))


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune.llm.common import documents

    return similar_components(documents(spark, sf_dir))


def groups_sql(source: str) -> str:
    """DuckDB CTEs up to ``grp(doc_id, n_shingles, component_id)`` over ``source(doc_id, text)``."""
    return rf"""
      sw AS (SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda w: w <> '') AS w FROM {source}),
      sh AS (SELECT DISTINCT doc_id, array_to_string(w[i + 1:i + 5], ' ') AS k FROM (SELECT doc_id, w, unnest(range(0, greatest(len(w) - 4, 1))) AS i FROM sw WHERE len(w) > 0)),
      sn AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id),
      so AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS o FROM sh a JOIN sh b ON a.k = b.k AND a.doc_id < b.doc_id GROUP BY ALL),
      sl AS (SELECT x, y FROM so JOIN sn p ON p.doc_id = x JOIN sn q ON q.doc_id = y WHERE 100 * o >= 80 * (p.n + q.n - o)),
      se AS (SELECT x, y FROM sl UNION ALL SELECT y, x FROM sl),
      sr AS (SELECT doc_id AS x, doc_id AS y FROM sn UNION SELECT sr.x, se.y FROM sr JOIN se ON sr.y = se.x),
      grp AS (SELECT s.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, coalesce(m, s.doc_id) AS component_id
              FROM sw s LEFT JOIN sn USING (doc_id) LEFT JOIN (SELECT x AS doc_id, min(y) AS m FROM sr GROUP BY x) USING (doc_id))"""


ORACLE_SQL = f"""WITH RECURSIVE {groups_sql("documents")},
  cl AS (SELECT doc_id, min(doc_id) OVER (PARTITION BY l) AS class_id FROM (SELECT doc_id, list_sort(list(k)) AS l FROM sh GROUP BY doc_id))
  SELECT doc_id, n_shingles, component_id, coalesce(class_id, doc_id) AS class_id FROM grp LEFT JOIN cl USING (doc_id)"""
