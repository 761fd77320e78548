"""Byte-level BPE encoding and decoding from a rank file.

A pre-token's merges are ordered by a hierarchical-bitmap rank queue: one bucket of linked-list positions
per merge rank, three bitmap levels of 64 above the ranks, find-first-set for the lowest rank with a bucket,
stale entries skipped when popped. Work is near-linear in the pre-token, so one of megabytes is no problem.

Between a non-space and a space followed by a non-space no pre-token of the pattern continues, so texts are
cut there and each piece's ids are kept for its next occurrence in the worker; other texts are matched whole.

Defined results: null or empty text has no ids and decodes to no bytes; repeated rows give repeated rows;
null ids are carried; extra columns are ignored; special strings are ordinary text.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from array import array

import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from clustertune.llm.common import releasing

MAX_PIECES = 600_000
BITS = 6
LOW = (1 << BITS) - 1


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}


class Codec:
    def __init__(self, path: str, pattern: str, keep: int = MAX_PIECES):
        self.keep = keep  # stretches and pre-tokens whose ids are kept
        self.ranks = read_ranks(path)
        self.bytes_of = [b""] * (max(self.ranks.values()) + 1)
        for token, rank in self.ranks.items():
            self.bytes_of[rank] = token
        self.match = regex.compile(pattern).findall
        self.pieces: dict[str, bytes] = {}
        self.first = Pieces(self, "")
        self.rest = Pieces(self, " ")

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one pre-token."""
        ranks = self.ranks
        if piece in ranks:
            return [ranks[piece]]
        n = len(piece)
        get = ranks.get
        end, prv = list(range(1, n + 1)), list(range(-1, n - 1))
        now = [get(piece[i : i + 2], -1) for i in range(n - 1)]  # the rank of each live pair, -1 where there is none
        now.append(-1)
        # The queue: positions by rank (a heap, so the leftmost comes first), and bitmaps of the ranks that have any.
        buckets: dict[int, list[int]] = {}
        leaf: dict[int, int] = {}
        mid: dict[int, int] = {}
        top = 0
        fresh = [i for i in range(n) if now[i] >= 0]
        while True:
            for i in fresh:
                r = now[i]
                bucket = buckets.get(r)
                if bucket:
                    heapq.heappush(bucket, i)
                else:
                    buckets[r] = [i]
                    a, b = r >> BITS, r >> 2 * BITS
                    leaf[a] = leaf.get(a, 0) | 1 << (r & LOW)
                    mid[b] = mid.get(b, 0) | 1 << (a & LOW)
                    top |= 1 << b
            fresh = ()
            if not top:
                break
            b = (top & -top).bit_length() - 1
            m = mid[b]
            a = b << BITS | (m & -m).bit_length() - 1
            w = leaf[a]
            r = a << BITS | (w & -w).bit_length() - 1
            bucket = buckets[r]
            i = heapq.heappop(bucket) if len(bucket) > 1 else bucket.pop()
            if not bucket:
                leaf[a] = w = w & (w - 1)
                if not w:
                    mid[b] = m = m & (m - 1)
                    if not m:
                        top &= top - 1
            if now[i] != r:  # stale
                continue
            j = end[i]
            k = end[i] = end[j]
            now[j] = -1
            fresh = []
            h = prv[i]
            if h >= 0:
                now[h] = get(piece[h:k], -1)
                if now[h] >= 0:
                    fresh.append(h)
            if k < n:
                prv[k] = i
                now[i] = get(piece[i : end[k]], -1)
                if now[i] >= 0:
                    fresh.append(i)
            else:
                now[i] = -1
        out, i = [], 0
        while i < n:
            out.append(ranks[piece[i : end[i]]])
            i = end[i]
        return out

    def packed(self, text: str) -> bytes:
        """Ids of a whole stretch of text as native 32-bit integers."""
        out = []
        for p in self.match(text):
            ids = self.pieces.get(p)
            if ids is None:
                ids = array("I", self.merge(p.encode("utf-8"))).tobytes()
                if len(self.pieces) < self.keep and len(p) < 64:
                    self.pieces[p] = ids
            out.append(ids)
        return b"".join(out)

    def encode(self, text: str) -> bytes:
        if not text:
            return b""
        head, *words = text.split(" ")
        try:
            return self.first[head] + b"".join(map(self.rest.__getitem__, words))
        except LookupError:
            return self.packed(text)

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.bytes_of.__getitem__, array("I", ids)))


class Pieces(dict):
    """Stretch between spaces -> its ids, with the space before it; LookupError if its edges aren't safe."""

    def __init__(self, codec: Codec, lead: str):
        super().__init__()
        self.codec, self.lead = codec, lead

    def __missing__(self, word: str) -> bytes:
        if not word or not word[0].isprintable() or not word[-1].isprintable() or word[0].isspace() or word[-1].isspace():
            raise LookupError
        ids = self.codec.packed(self.lead + word)
        if len(self) < self.codec.keep and len(word) < 64:
            self[word] = ids
        return ids


_CODECS: dict[tuple[str, str, int], Codec] = {}


def codec(path: str, pattern: str, keep: int = MAX_PIECES) -> Codec:
    if (path, pattern, keep) not in _CODECS:
        _CODECS[path, pattern, keep] = Codec(path, pattern, keep)
    return _CODECS[path, pattern, keep]


def encode_documents(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: id, ``ids`` (little-endian unsigned 32-bit integers) and ``n_tokens``."""

    def run(batches):
        c = codec(path, pattern)
        for b in batches:
            ids = [c.encode(t) if t else b"" for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.binary()), pa.array([len(x) // 4 for x in ids], pa.int64())], [id_col, "ids", "n_tokens"])

    rows = df.select(F.col(id_col), F.col(text_col))
    return rows.mapInArrow(run, f"`{id_col}` {rows.schema[id_col].dataType.simpleString()}, ids binary, n_tokens long")


def decode_documents(encoded: DataFrame, path: str, pattern: str, id_col: str = "doc_id") -> DataFrame:
    """Per row of ``encode_documents``: its columns and ``decoded`` (bytes)."""

    def run(batches):
        c = codec(path, pattern)
        for b in batches:
            yield b.append_column("decoded", pa.array([c.decode(x or b"") for x in b.column(1).to_pylist()], pa.binary()))

    return encoded.select(id_col, "ids", "n_tokens").mapInArrow(run, f"`{id_col}` {encoded.schema[id_col].dataType.simpleString()}, ids binary, n_tokens long, decoded binary")


def digests(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text", keep: int = MAX_PIECES) -> DataFrame:
    """Encodes and decodes every text in one pass; per row: id, n_tokens, ids_sha256, decoded_sha256.

    ``keep`` bounds what a worker remembers between its tasks: less memory for more time.
    """

    def run(batches):
        c = codec(path, pattern, keep)
        for b in releasing(batches):
            n, coded, decoded = [], [], []
            for t in b.column(1).to_pylist():
                ids = c.encode(t) if t else b""
                n.append(len(ids) // 4)
                coded.append(hashlib.sha256(ids).hexdigest())
                decoded.append(hashlib.sha256(c.decode(ids)).hexdigest())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array(coded, pa.string()), pa.array(decoded, pa.string())], [id_col, "n_tokens", "ids_sha256", "decoded_sha256"])

    rows = df.select(F.col(id_col), F.col(text_col))
    return rows.mapInArrow(run, f"`{id_col}` {rows.schema[id_col].dataType.simpleString()}, n_tokens long, ids_sha256 string, decoded_sha256 string")


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune import _tokenizer_assets

    from clustertune.llm.common import documents

    return digests(documents(spark, sf_dir), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
