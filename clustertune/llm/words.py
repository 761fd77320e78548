"""Words of batches of texts and their 64-bit hashes, vectorised. A word is a stretch without ASCII white space."""

from __future__ import annotations

import hashlib

import numpy as np

GROUP_BYTES = 500_000
LANES = 8  # words of more than 8 * LANES bytes are hashed one by one
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_STEP = np.uint64(0x9E3779B97F4A7C15)
_FOLD = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def mix(x: np.ndarray) -> np.ndarray:
    """A bijective scramble of 64-bit numbers."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def chained(h: np.ndarray, x: np.ndarray) -> np.ndarray:
    """The hash of what ``h`` stands for, followed by ``x``. Scrambled at each step, so no pattern of values cancels out."""
    return mix(h * _STEP ^ x)


def groups(texts: list[str | None], fold: bool):
    """The texts as bytes, in lists of about ``GROUP_BYTES``; with ``fold`` A-Z is lower-cased."""
    held: list[bytes] = []
    size = 0
    for t in texts:
        b = (t or "").encode("utf-8", "surrogatepass")
        b = b.translate(_FOLD) if fold else b
        if held and size + len(b) > GROUP_BYTES:
            yield held
            held, size = [], 0
        held.append(b)
        size += len(b) + 1
    if held:
        yield held


class Words:
    """Of texts: ``data`` (each text and a line feed, then padding), and of their words ``start``, ``end`` in it.

    ``bounds`` has the number of words before the end of each text, ``ends`` each text's end in ``data``.
    """

    def __init__(self, texts: list[bytes]):
        self.raw = b"\n".join(texts) + b"\n"
        self.data = np.frombuffer(self.raw + bytes(8), dtype=np.uint8)
        edge = np.flatnonzero(np.diff(_SPACE[self.data[:-8]].astype(np.int8), prepend=1, append=1))
        self.start, self.end = edge[0::2], edge[1::2]
        if len(self.end) > len(self.start):
            self.end = self.end[: len(self.start)]
        self.ends = np.cumsum([len(t) + 1 for t in texts]) - 1
        self.bounds = np.searchsorted(self.start, self.ends)

    def hashes(self, salt: int = 0) -> np.ndarray:
        size = self.end - self.start
        lanes = np.ndarray((len(self.data) - 7,), dtype="<u8", buffer=self.data, strides=(1,))
        h = mix(size.astype(np.uint64) + np.uint64(1 + (salt << 40)))
        live = np.arange(len(size))
        for k in range(LANES):
            live = live[size[live] > 8 * k] if k else live
            if not len(live):
                break
            part = lanes[self.start[live] + 8 * k]
            spare = np.maximum(8 * (k + 1) - size[live], 0).astype(np.uint64) * np.uint64(8)
            h[live] = chained(h[live], part & (np.uint64(0xFFFFFFFFFFFFFFFF) >> spare))
        for i in np.flatnonzero(size > 8 * LANES).tolist():
            d = hashlib.blake2b(self.raw[self.start[i] : self.end[i]], digest_size=8, key=salt.to_bytes(4, "little")).digest()
            h[i] = int.from_bytes(d, "little")
        return h
