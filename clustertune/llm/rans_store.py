"""Token-id files coded by a static range asymmetric numeral system (rANS).

A segment is a self-contained file image: whole documents in order, one frequency table shared by all its
blocks, and blocks that decode independently. A block interleaves ``lanes`` coder states (id i belongs to
lane i mod lanes), stores its decoder's states at the start and at every ``CHECKPOINT`` steps with the offset
in the word stream, and carries a crc32. Segments are rows of a Parquet dataset, written by Spark's committer
to any file system, so a retried or lost task leaves nothing half-written.

Layout of a segment, little-endian: magic, counts, zlib'd tables (symbols, frequencies, document lengths),
then per block its header, checkpoints and 32-bit words.

Defined results: a null or empty text has only the end id; null ids sort first; repeated rows are kept, in
any order among themselves; an empty table gives an empty dataset; extra columns are ignored.
"""

from __future__ import annotations

import json
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from clustertune.llm.common import releasing

MAGIC = b"RNS1"
PRECISION = 20  # bits of the frequency scale
LOWEST = 1 << 31
LANES = 1024
STEPS = 256
CHECKPOINT = 128
SEGMENT_IDS = 1_500_000
PART_BYTES = 24_000_000
END_ID = 2
MAX_WORDS = 1_500_000  # remembered by a worker; a matter of speed
BATCH_BYTES = 12_000_000  # of text looked up at a time
FEW_SEGMENTS = 100_000  # offsets of 16 bytes each that may be broadcast
_SYMBOLS = re.compile(r"(?<=[A-Za-z])[!\"#$%&()*+,\-./:;=?@\[\\\]^_`{|}~]+\Z")
_DEPENDS = r"[^\x{0}-\x{2FF}]|<"
MARKS = "\u00a7\u00b6\u00a4\u00a6\u00ac"  # candidates to part words by


def scaled(counts: np.ndarray) -> np.ndarray:
    """Frequencies of used symbols that sum to 2**PRECISION, each at least 1."""
    total = 1 << PRECISION
    f = np.maximum(1, np.floor(counts * (total / counts.sum())).astype(np.int64))
    order = np.argsort(-f, kind="stable")
    off = total - int(f.sum())
    if off > 0:
        f[order[0]] += off
    for i in order:
        if off >= 0:
            break
        cut = min(int(f[i]) - 1, -off)
        f[i] -= cut
        off += cut
    return f


def _pack(a: np.ndarray) -> bytes:
    z = zlib.compress(a.tobytes(), 1)
    return struct.pack("<I", len(z)) + z


def _unpack(buf: memoryview, at: int, dtype: str) -> tuple[np.ndarray, int]:
    (n,) = struct.unpack_from("<I", buf, at)
    return np.frombuffer(zlib.decompress(buf[at + 4 : at + 4 + n]), dtype=dtype), at + 4 + n


def _encode_block(sym: np.ndarray, freq: np.ndarray, cum: np.ndarray, lanes: int) -> bytes:
    n = len(sym)
    steps = -(-n // lanes)
    grid = np.full(steps * lanes, int(np.argmax(freq)), dtype=np.int32)
    grid[:n] = sym
    grid = grid.reshape(steps, lanes)
    x = np.full(lanes, LOWEST, dtype=np.uint64)
    shift, mask = np.uint64(32), np.uint64(0xFFFFFFFF)
    room, scale = np.uint64(31 - PRECISION + 32), np.uint64(PRECISION)
    chunks, points, written = [], [], 0
    for t in range(steps - 1, -1, -1):
        f, c = freq[grid[t]], cum[grid[t]]
        full = x >= (f << room)
        if full.any():
            chunks.append((x[full] & mask).astype("<u4"))
            written += len(chunks[-1])
            x = np.where(full, x >> shift, x)
        q = x // f
        x = (q << scale) + (x - q * f) + c
        if t % CHECKPOINT == 0:
            points.append((t, written, x.astype("<u8").tobytes()))
    words = np.concatenate(chunks[::-1]) if chunks else np.empty(0, "<u4")
    body = struct.pack("<IIII", n, lanes, written, len(points)) + b"".join(struct.pack("<II", t, written - w) + s for t, w, s in reversed(points)) + words.tobytes()
    return struct.pack("<II", len(body), zlib.crc32(body)) + body


def _decode_parts(bodies: list[memoryview], symbol_at: np.ndarray, freq: np.ndarray, cum: np.ndarray) -> list[np.ndarray]:
    """Symbols of blocks of one lane count. Every part between two checkpoints of every block is decoded at the same
    time: each starts from its own states and reads its own words."""
    heads = [struct.unpack_from("<IIII", x, 0) for x in bodies]
    lanes = heads[0][1]
    entry = 8 + 8 * lanes
    streams, states, at, todo, base = [], [], [], [], 0
    for body, (n, _, written, points) in zip(bodies, heads):
        steps = -(-n // lanes)
        table = [struct.unpack_from("<II", body, 16 + k * entry) for k in range(points)]
        for k, (t, word) in enumerate(table):
            at.append(base + word)
            todo.append((table[k + 1][0] if k + 1 < points else steps) - t)
            states.append(np.frombuffer(body[16 + k * entry + 8 : 16 + (k + 1) * entry], dtype="<u8"))
        streams.append(np.frombuffer(body[16 + points * entry :], dtype="<u4"))
        base += written
    words = np.append(np.concatenate(streams), np.uint32(0)).astype(np.uint64)
    x, at, todo = np.stack(states).astype(np.uint64), np.array(at, dtype=np.int64), np.array(todo, dtype=np.int64)
    out = np.empty((int(todo.max()), len(todo), lanes), dtype=np.int32)
    mask, scale, low, shift = np.uint64((1 << PRECISION) - 1), np.uint64(PRECISION), np.uint64(LOWEST), np.uint64(32)
    for t in range(len(out)):
        slot = x & mask
        s = symbol_at[slot.astype(np.int64)]
        out[t] = s
        x = freq[s] * (x >> scale) + slot - cum[s]
        row, lane = np.nonzero((x < low) & (todo > t)[:, None])
        if len(row):
            taken = np.bincount(row, minlength=len(at))
            x[row, lane] = (x[row, lane] << shift) | words[np.repeat(at - (np.cumsum(taken) - taken), taken) + np.arange(len(row))]
            at += taken
    each, k = [], 0
    for n, _, _, points in heads:
        each.append(np.concatenate([out[: todo[j], j].reshape(-1) for j in range(k, k + points)])[:n])
        k += points
    return each


def encode_segment(ids: np.ndarray, lengths: np.ndarray) -> bytes:
    """One file image of the documents whose ids follow each other in ``ids``."""
    counts = np.bincount(ids) if len(ids) else np.empty(0, np.int64)
    symbols = np.flatnonzero(counts)
    place = np.zeros(len(counts), dtype=np.int32)
    place[symbols] = np.arange(len(symbols), dtype=np.int32)
    f = scaled(counts[symbols].astype(np.float64)) if len(ids) else np.empty(0, np.int64)
    freq = f.astype(np.uint64)
    cum = np.concatenate([[0], np.cumsum(f)[:-1]]).astype(np.uint64) if len(f) else freq
    lanes = int(min(LANES, max(8, len(ids) // 512)))
    size = lanes * STEPS
    blocks = [_encode_block(place[ids[i : i + size]], freq, cum, lanes) for i in range(0, len(ids), size)]
    head = MAGIC + struct.pack("<QII", len(ids), len(lengths), len(blocks))
    return head + _pack(symbols.astype("<u4")) + _pack(f.astype("<u4")) + _pack(lengths.astype("<u8")) + b"".join(blocks)


def decode_segment(data: bytes) -> tuple[np.ndarray, np.ndarray]:
    """(ids, lengths) of a file image; a damaged block raises ValueError."""
    buf = memoryview(data)
    if bytes(buf[:4]) != MAGIC:
        raise ValueError("not a token segment")
    n, _, n_blocks = struct.unpack_from("<QII", buf, 4)
    symbols, at = _unpack(buf, 20, "<u4")
    f, at = _unpack(buf, at, "<u4")
    lengths, at = _unpack(buf, at, "<u8")
    freq = f.astype(np.uint64)
    cum = np.concatenate([[0], np.cumsum(f.astype(np.int64))[:-1]]).astype(np.uint64) if len(f) else freq
    symbol_at = np.repeat(np.arange(len(f), dtype=np.int32), f)
    bodies = []
    for _ in range(n_blocks):
        size, crc = struct.unpack_from("<II", buf, at)
        bodies.append(buf[at + 8 : at + 8 + size])
        if zlib.crc32(bodies[-1]) != crc:
            raise ValueError("block checksum differs")
        at += 8 + size
    out = _decode_parts(bodies, symbol_at, freq, cum) if bodies else []
    ids = symbols[np.concatenate(out)] if out else np.empty(0, "<u4")
    if len(ids) != n:
        raise ValueError("segment length differs")
    return ids, lengths.astype(np.int64)


class WordIds:
    """The ids of stretches between spaces. The tokenizer drops white space and nothing in it reaches across.

    New stretches are tokenized many at a time, parted by a character that none of them holds and that is one
    token; stretches with special tokens, or for which there is no such character, are tokenized one by one.
    """

    def __init__(self, path: str):
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        self.dtype = np.dtype("<u2" if self.tokenizer.get_vocab_size() <= 1 << 16 else "<u4")
        added = self.tokenizer.get_added_tokens_decoder()
        self.specials = [t.content for t in added.values()]
        marks = [(f" {c} ", self._ids([f"a {c} a"])[0]) for c in MARKS]
        self.marks = [(m, ids[1]) for m, ids in marks if len(ids) == 3]

        kinds = [n["type"] for n in (json.loads(self.tokenizer.to_str()).get("normalizer") or {}).get("normalizers", [])]
        self.folds = "NFC" in kinds and "Lowercase" in kinds
        self.words = pa.array([], pa.string())  # those remembered; ``begin`` and ``end`` delimit their ids in ``flat``
        self.flat, self.begin, self.end = np.empty(0, self.dtype), np.empty(0, np.int64), np.empty(0, np.int64)

    def _ids(self, texts: list[str]) -> list[list[int]]:
        return [e.ids for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learned(self, words: list[str]) -> dict[str, bytes]:
        out: dict[str, bytes] = {}
        plain = [w for w in words if "<" not in w or not any(x in w for x in self.specials)] if all("<" in x for x in self.specials) else []
        for lo in range(0, len(plain), 2000):
            part = plain[lo : lo + 2000]
            whole = "".join(part)
            mark = next((m for m in self.marks if m[0][1] not in whole), None)
            if mark is None:
                continue
            ids = np.array(self._ids([mark[0].join(part)])[0], dtype=self.dtype)
            at = np.flatnonzero(ids == mark[1]).tolist()
            if len(at) != len(part) - 1:
                continue
            raw, size = ids.tobytes(), self.dtype.itemsize
            for w, i, j in zip(part, [-1, *at], [*at, len(ids)]):
                out[w] = raw[(i + 1) * size : j * size]
        rest = [w for w in words if w not in out]
        for w, ids in zip(rest, self._ids(rest)):
            out[w] = np.array(ids, dtype=self.dtype).tobytes()
        return out

    def _places(self, words: pa.Array) -> np.ndarray:
        """The place of each word among those remembered, or -1."""
        return pc.fill_null(pc.index_in(words, value_set=self.words), -1).to_numpy(zero_copy_only=False).astype(np.int64)

    def _fresh(self, words: list[str]) -> list[bytes]:
        """The ids of words that are not remembered."""
        # ASCII symbols at a word's end, after an ASCII letter, are tokens of their own: the word before them is looked up
        # alone. Other letters may gain a mark, which is no letter, when composed or lowered; that mark and the symbols are
        # then tokenized as one. Apostrophes begin shortened forms, angle brackets special tokens.
        cuts = [len(w) - len(m[0]) if (m := _SYMBOLS.search(w)) else 0 for w in words]
        stems = [w[:n] for w, n in zip(words, cuts) if n]
        new = {}
        for w, k in zip(stems, self._places(pa.array(stems, pa.string())).tolist()):
            if k >= 0:
                new[w] = self.flat[self.begin[k] : self.end[k]].tobytes()
        plain = dict.fromkeys(w[:n] if n else w for w, n in zip(words, cuts)) | dict.fromkeys(w[n:] for w, n in zip(words, cuts) if n)
        new |= self.learned([w for w in plain if w not in new])
        return [new[w[:n]] + new[w[n:]] if n else new[w] for w, n in zip(words, cuts)]

    def encode(self, texts: pa.Array, end: int) -> tuple[np.ndarray, np.ndarray]:
        """The ids of all texts in their order, ``end`` after each, and each text's number of ids."""
        parts = pc.split_pattern(pc.replace_substring(pc.fill_null(texts, ""), "\n", " "), " ")
        coded = parts.flatten().dictionary_encode()
        words, which = coded.dictionary, coded.indices.to_numpy()
        if self.folds:  # A-Z by a-z where nothing depends on it: no mark to compose with, no special token
            kept = pc.match_substring_regex(words, _DEPENDS)
            lowered = pc.if_else(kept, words, pc.ascii_lower(words)).dictionary_encode()
            words, which = lowered.dictionary, lowered.indices.to_numpy()[which]
        slots = self._places(words)
        missing = np.flatnonzero(slots < 0)
        flat, begin, stop = self.flat, self.begin, self.end
        if len(missing):
            slots[missing] = len(begin) + np.arange(len(missing))
            words = words.take(pa.array(missing))
            new = self._fresh(words.to_pylist())
            sizes = np.fromiter(map(len, new), np.int64, len(new)) // self.dtype.itemsize
            ends = len(flat) + np.cumsum(sizes)
            flat = np.concatenate([flat, np.frombuffer(b"".join(new), self.dtype)])
            begin, stop = np.concatenate([begin, ends - sizes]), np.concatenate([stop, ends])
            if len(stop) <= MAX_WORDS:
                self.words, self.flat, self.begin, self.end = pa.concat_arrays([self.words, words]), flat, begin, stop
        size = (stop - begin)[slots][which]
        upto = np.cumsum(size)
        ids = flat[np.repeat(begin[slots][which] - upto + size, size) + np.arange(upto[-1] if len(upto) else 0)]
        text_end = np.concatenate([[0], upto])[np.cumsum(parts.value_lengths().to_numpy())]
        return np.insert(ids, text_end, end), np.diff(np.concatenate([[0], text_end])) + 1


_WORDS: dict[str, WordIds] = {}


def word_ids(path: str) -> WordIds:
    if path not in _WORDS:
        _WORDS[path] = WordIds(path)
    return _WORDS[path]


def segments(df: DataFrame, path: str, end: int = END_ID, id_col: str = "doc_id", text_col: str = "text", part_bytes: int = PART_BYTES) -> DataFrame:
    """Rows ``part, seg, n_docs, n_ids, doc_ids, payload`` of the documents in ascending id order."""
    rows = df.select(F.col(id_col).cast("long").alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_t"))
    total = rows.agg(F.coalesce(F.sum(F.octet_length("_t")), F.lit(0)).alias("b")).first()["b"]
    n = int(total // part_bytes) + 1
    ordered = rows.repartitionByRange(n, "_id").sortWithinPartitions("_id").withColumn("_p", F.spark_partition_id())

    def encode(batches):
        known = word_ids(path)
        docs, held, lengths, size, seg, part = [], [], [], 0, 0, -1

        def flush():
            ids = np.concatenate(held)
            own = pa.concat_arrays(docs)
            return pa.RecordBatch.from_arrays(
                [pa.array([part], pa.int32()), pa.array([seg], pa.int32()), pa.array([len(own)], pa.int64()), pa.array([len(ids)], pa.int64()), pa.ListArray.from_arrays([0, len(own)], own).cast(pa.list_(pa.int64())), pa.array([encode_segment(ids, np.concatenate(lengths))], pa.binary())],
                ["part", "seg", "n_docs", "n_ids", "doc_ids", "payload"],
            )

        for b in releasing(batches):
            group = np.cumsum(pc.binary_length(b.column(1)).to_numpy(zero_copy_only=False)) // BATCH_BYTES
            cuts = np.concatenate([[0], np.flatnonzero(np.diff(group)) + 1, [b.num_rows]]).tolist()
            for lo, hi in zip(cuts, cuts[1:]):
                c = b.slice(lo, hi - lo)
                if not c.num_rows:
                    continue
                part = c.column(2)[0].as_py()
                ids, own = known.encode(c.column(1), end)
                docs.append(c.column(0))
                held.append(ids)
                lengths.append(own)
                size += len(ids)
                if size >= SEGMENT_IDS:
                    yield flush()
                    docs, held, lengths, size, seg = [], [], [], 0, seg + 1
        if docs:
            yield flush()

    return ordered.mapInArrow(encode, "part int, seg int, n_docs long, n_ids long, doc_ids array<long>, payload binary")


def write(df: DataFrame, path: str, out: str, **kw) -> None:
    segments(df, path, **kw).write.option("compression", "none").parquet(out)


def read(spark: SparkSession, stored: DataFrame, with_ids: bool = True) -> DataFrame:
    """Per document of a segment dataset: doc_id, start, n_tokens, ids_crc32 and, unless only digests are wanted, its ids."""
    each = stored.select("part", "seg", "n_ids", F.shiftright("part", 10).alias("_g"))
    far = Window.orderBy("_g").rowsBetween(Window.unboundedPreceding, -1)  # a row per 1,024 file parts
    before = each.groupBy("_g").agg(F.sum("n_ids").alias("_n")).select("_g", F.coalesce(F.sum("_n").over(far), F.lit(0)).alias("_before"))
    within = F.sum("n_ids").over(Window.partitionBy("_g").orderBy("part", "seg")) - F.col("n_ids")
    offsets = each.withColumn("_within", within).join(before, "_g").select("part", "seg", (F.col("_before") + F.col("_within")).alias("_start"))
    few = stored.count() <= FEW_SEGMENTS
    rows = stored.join(F.broadcast(offsets) if few else offsets, ["part", "seg"])

    def decode(batches):
        for b in batches:
            for start, docs, payload in zip(*(b.column(k).to_pylist() for k in range(3))):
                ids, lengths = decode_segment(payload)
                ends = np.cumsum(lengths)
                begins = ends - lengths
                raw = memoryview(ids.astype("<u4").tobytes())
                for lo in range(0, len(docs), 2000):
                    part = slice(lo, lo + 2000)
                    own = [raw[4 * i : 4 * j] for i, j in zip(begins[part].tolist(), ends[part].tolist())]
                    columns = [pa.array(docs[part], pa.int64()), pa.array(start + begins[part], pa.int64()), pa.array(lengths[part], pa.int64()), pa.array(list(map(zlib.crc32, own)), pa.int64())]
                    columns += [pa.array([bytes(x) for x in own], pa.binary())] if with_ids else []
                    yield pa.RecordBatch.from_arrays(columns, ["doc_id", "start", "n_tokens", "ids_crc32", "ids"][: len(columns)])

    return rows.select("_start", "doc_ids", "payload").mapInArrow(decode, "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids binary" * with_ids)


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune import _tokenizer_assets

    from clustertune.llm.common import documents, shared_dir

    out = shared_dir(spark, "tokens")
    write(documents(spark, sf_dir), _tokenizer_assets.path("word_bpe_49k.json"), out)
    return read(spark, spark.read.parquet(out), with_ids=False)
