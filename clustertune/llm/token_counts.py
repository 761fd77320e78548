"""Token counts by a finite-state transducer compiled from a sentencepiece BPE vocabulary.

Merge-based BPE has one valid last token for every prefix of a word, and whether a token may follow another
depends on that pair alone. The pieces that end at each of the last few positions therefore are a finite
state; each transition on a character is annotated with how many tokens it adds (it may be negative when
pieces fuse). States and transitions are compiled on first use and kept; whole words become arcs from the
start state back to it.

A run of text between two places where a space follows a non-space cannot be joined by any piece, so a
chunk's state map is (text before its first such place, tokens between, text after its last): composing two
maps runs the middle text once. Long texts are cut into chunks, mapped in parallel and composed by a balanced
scan over the chunks' order.

Defined results: null or empty text has 0 tokens; repeated rows give repeated rows; null ids are carried;
extra columns are ignored; special strings are ordinary text, as the library's default has it.
"""

from __future__ import annotations

import heapq
import re
import struct
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHUNK = 65_536
LIMIT = 4096
MAX_STATES = 150_000
MAX_WORDS = 400_000
SPACE = " "


def read_pieces(path: str) -> list[tuple[str, float, int]]:
    """(piece, score, type) of a sentencepiece model file, from its protobuf wire format."""
    data, out, at = open(path, "rb").read(), [], 0

    def varint(buf: bytes, i: int) -> tuple[int, int]:
        n = shift = 0
        while True:
            b = buf[i]
            i += 1
            n |= (b & 127) << shift
            if b < 128:
                return n, i
            shift += 7

    def fields(buf: bytes) -> Iterator[tuple[int, object]]:
        i = 0
        while i < len(buf):
            tag, i = varint(buf, i)
            wire = tag & 7
            if wire == 0:
                v, i = varint(buf, i)
            elif wire == 1:
                v, i = buf[i : i + 8], i + 8
            elif wire == 5:
                v, i = buf[i : i + 4], i + 4
            else:
                n, i = varint(buf, i)
                v, i = buf[i : i + n], i + n
            yield tag >> 3, v

    for field, value in fields(data[at:]):
        if field == 1:
            piece, score, kind = "", 0.0, 1
            for f, v in fields(value):
                if f == 1:
                    piece = v.decode("utf-8")
                elif f == 2:
                    score = struct.unpack("<f", v)[0]
                elif f == 3:
                    kind = v
            out.append((piece, score, kind))
    return out


class Transducer:
    """Lazily compiled counting transducer over the characters of one unit (spaces, then non-spaces)."""

    def __init__(self, pieces: list[tuple[str, float, int]]):
        self.score = {p.replace("▁", SPACE): s for p, s, kind in pieces if kind == 1}
        self.prefixes = {p[:i] for p in self.score for i in range(1, len(p))}
        self.runs = {0: 0, 1: 1}
        self.longest_run = max((len(p) for p in self.score if not p.strip(SPACE)), default=1)
        self.own: dict[str, bool] = {}
        self.pair: dict[tuple[str, str], bool] = {}
        self.reset()

    def reset(self) -> None:
        self.ids: dict[tuple, int] = {}
        self.states: list[tuple] = []
        self.arcs: list[dict[str, tuple[int, int]]] = []
        self._state(("", ((None, 0),)))

    def _state(self, s: tuple) -> int:
        if s not in self.ids:
            self.ids[s] = len(self.states)
            self.states.append(s)
            self.arcs.append({})
        return self.ids[s]

    def merged(self, text: str) -> list[str]:
        """The pieces of ``text`` by merging the best-scored pair, leftmost first."""
        part = list(text)
        nxt, prv = list(range(1, len(part) + 1)), list(range(-1, len(part) - 1))
        heap: list[tuple[float, int, str]] = []

        def push(i: int) -> None:
            if i >= 0 and nxt[i] < len(part) and (p := part[i] + part[nxt[i]]) in self.score:
                heapq.heappush(heap, (-self.score[p], i, p))

        for i in range(len(part) - 1):
            push(i)
        while heap:
            _, i, p = heapq.heappop(heap)
            j = nxt[i]
            if not part[i] or j >= len(part) or part[i] + part[j] != p:
                continue
            part[i], part[j], nxt[i] = p, "", nxt[j]
            if nxt[j] < len(part):
                prv[nxt[j]] = i
            push(prv[i])
            push(i)
        return [p for p in part if p]

    def _is_own(self, p: str) -> bool:
        if p not in self.own:
            self.own[p] = len(p) == 1 or self.merged(p) == [p]
        return self.own[p]

    def _fits(self, a: str | None, b: str) -> bool:
        if a is None:
            return True
        if (a, b) not in self.pair:
            self.pair[a, b] = self.merged(a + b) == [a, b]
        return self.pair[a, b]

    def _step(self, state: int, ch: str) -> tuple[int, int]:
        context, past = self.states[state]
        if ch not in self.score:  # bytes of a character without a piece; no piece spans it
            arc = (0, len(ch.encode("utf-8", "surrogatepass")))
            self.arcs[state][ch] = arc
            return arc
        grown = context + ch
        last, count = None, None
        for size in range(len(grown), 0, -1):
            p = grown[-size:]
            if p in self.score and self._is_own(p):
                before, n = past[len(past) - size]
                if self._fits(before, p):
                    last, count = p, n + 1
                    break
        keep = len(grown)
        while keep and grown[-keep:] not in self.prefixes:
            keep -= 1
        hist = (*past, (last, count))[-(keep + 1) :]
        arc = (self._state((grown[len(grown) - keep :], tuple((t, n - count) for t, n in hist))), count)
        self.arcs[state][ch] = arc
        return arc

    def count(self, unit: str) -> int:
        """Tokens of one unit: at most one space, then non-spaces."""
        if len(self.states) > MAX_STATES:
            self.reset()
        arcs, state, n = self.arcs, 0, 0
        for ch in unit:
            arc = arcs[state].get(ch) or self._step(state, ch)
            state = arc[0]
            n += arc[1]
        return n

    def first_is_space(self, unit: str) -> bool:
        return self.merged(unit)[0] == SPACE

    def run(self, m: int) -> int:
        """Tokens of ``m`` spaces that join nothing else."""
        if m not in self.runs:
            self.runs[m] = len(self.merged(SPACE * m))
        return self.runs[m]


class Counter(dict):
    """Word -> tokens of a space and that word; the arcs from the start state back to it."""

    def __init__(self, path: str):
        super().__init__()
        self.auto = Transducer(read_pieces(path))
        self.units = re.compile(" +[^ ]*")

    def __missing__(self, word: str) -> int:
        n = self.auto.count(SPACE + word)
        if len(self) < MAX_WORDS:
            self[word] = n
        return n

    def unit(self, u: str) -> int:
        word = u.lstrip(SPACE)
        extra = len(u) - len(word) - 1
        if extra <= 0:
            return self[word]
        if not word:
            return self.auto.run(extra + 1)
        if self.auto.first_is_space(SPACE + word):
            return self[word] - 1 + self.auto.run(extra + 1)
        return self[word] + self.auto.run(extra)

    def text(self, t: str) -> int:
        """Tokens of a text that starts with a space (the dummy prefix included)."""
        words = t[1:].split(SPACE)
        if "" in words:
            return sum(map(self.unit, self.units.findall(t)))
        return sum(map(self.__getitem__, words))

    def chunk_map(self, t: str) -> tuple[str, int, str | None]:
        """(head, tokens between, tail); the tail is None where the chunk has no place to cut."""
        first = re.search("(?<=[^ ]) ", t)
        if not first:
            return t, 0, None
        last = first.start()
        i = len(t)
        while (i := t.rfind(SPACE, 0, i)) > last:
            if t[i - 1] != SPACE:
                last = i
                break
        mid = t[first.start() : last]
        return t[: first.start()], self.text(mid) if mid else 0, t[last:]

    def compose(self, a: tuple, b: tuple) -> tuple:
        if a[2] is None:
            return self._lead(a[0] + b[0], b)
        if b[2] is None:
            joined = self.chunk_map(a[2] + b[0])
            return (a[0], a[1], joined[0]) if joined[2] is None else (a[0], a[1] + self.text(joined[0]) + joined[1], joined[2])
        return a[0], a[1] + b[1] + self.text(a[2] + b[0]), b[2]

    def _lead(self, head: str, b: tuple) -> tuple:
        m = self.chunk_map(head)
        if m[2] is None:
            return head, b[1], b[2]
        if b[2] is None:
            return m
        return m[0], m[1] + self.text(m[2]) + b[1], b[2]

    def scan(self, maps: list[tuple]) -> int:
        """Tokens of the whole text from its chunks' maps, composed in a balanced tree."""
        while len(maps) > 1:
            maps = [self.compose(maps[i], maps[i + 1]) if i + 1 < len(maps) else maps[i] for i in range(0, len(maps), 2)]
        head, n, tail = maps[0]
        return (self.text(head) if head else 0) + n + (self.text(tail) if tail else 0)


_COUNTERS: dict[str, Counter] = {}


def counter(path: str) -> Counter:
    if path not in _COUNTERS:
        _COUNTERS[path] = Counter(path)
    return _COUNTERS[path]


def clean(t: str) -> str:
    return t.replace("▁", SPACE)


def count_tokens(df: DataFrame, path: str, id_col: str = "doc_id", text_col: str = "text", limit: int = LIMIT, chunk: int = CHUNK) -> DataFrame:
    """Per row: id, n_bytes, n_tokens, over_limit. Texts up to ``chunk`` characters need no shuffle."""
    rows = df.select(F.col(id_col).alias("_id"), F.coalesce(F.col(text_col), F.lit("")).alias("_t")).withColumn("_n", F.octet_length("_t").cast("long"))
    id_type = rows.schema["_id"].dataType.simpleString()
    short = rows.where(F.length("_t") <= chunk)
    long = rows.where(F.length("_t") > chunk)

    def whole(batches):
        c = counter(path)
        for b in batches:
            n = [c.text(SPACE + clean(t)) if t else 0 for t in b.column(1).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], ["_id", "_n", "_k"])

    def mapped(batches):
        c = counter(path)
        for b in batches:
            maps = [c.chunk_map((SPACE if not at else "") + clean(t)) for at, t in zip(b.column(2).to_pylist(), b.column(3).to_pylist())]
            head, mid, tail = zip(*maps) if maps else ((), (), ())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), pa.array(head, pa.string()), pa.array(mid, pa.int64()), pa.array(tail, pa.string()), b.column(4)], ["_rid", "_n", "_at", "_head", "_mid", "_tail", "_id"])

    def composed(batches):
        c = counter(path)
        for b in batches:
            n = [c.scan([(m["_head"], m["_mid"], m["_tail"]) for m in maps]) for maps in b.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(n, pa.int64())], ["_id", "_n", "_k"])

    done = short.mapInArrow(whole, f"_id {id_type}, _n long, _k long")
    pieces = long.withColumn("_rid", F.monotonically_increasing_id()).select(
        "_rid", "_n", F.explode(F.sequence(F.lit(0), F.ceil(F.length("_t") / chunk).cast("int") - 1)).alias("_at"), "_t", "_id"
    ).select("_rid", "_n", "_at", F.substring("_t", F.col("_at") * chunk + 1, F.lit(chunk)).alias("_t"), "_id")
    maps = pieces.mapInArrow(mapped, f"_rid long, _n long, _at int, _head string, _mid long, _tail string, _id {id_type}")
    order = F.array_sort(F.collect_list(F.struct("_at", "_head", "_mid", "_tail")))  # the chunks of one text
    scanned = maps.groupBy("_rid", "_id", "_n").agg(order.alias("_m")).select("_id", "_n", "_m").mapInArrow(composed, f"_id {id_type}, _n long, _k long")
    return done.unionByName(scanned).select(F.col("_id").alias(id_col), F.col("_n").alias("n_bytes"), F.col("_k").alias("n_tokens"), (F.col("_k") > limit).alias("over_limit"))


def query(spark, sf_dir: str) -> DataFrame:
    from clustertune import _tokenizer_assets

    from clustertune.llm.common import documents

    return count_tokens(documents(spark, sf_dir), _tokenizer_assets.path("piece_bpe_32k.model"))
