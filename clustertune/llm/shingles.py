"""Word-shingle sets as sorted arrays of 64-bit hashes, vectorised over batches of texts."""

from __future__ import annotations

import hashlib

import numpy as np

from clustertune.llm.words import Words, chained, groups

WORDS = 5


class Shingler:
    """Sets of shingles of ``words`` words, A-Z lower-cased; a text of fewer words is one shingle."""

    def __init__(self, words: int = WORDS, salt: int = 0):
        self.words, self.salt = words, salt

    def sets(self, texts: list[str | None]) -> list[np.ndarray]:
        """For each text the sorted distinct hashes of its shingles; empty where it has no word."""
        return [x for part in groups(texts, True) for x in self._group(part)]

    def _group(self, texts: list[bytes]) -> list[np.ndarray]:
        w = Words(texts)
        h = w.hashes(self.salt)
        run = np.full(max(0, len(h) - self.words + 1), self.words, dtype=np.uint64)
        for j in range(self.words if len(run) else 0):
            run = chained(run, h[j : j + len(run)])
        out, a = [], 0
        for b in w.bounds.tolist():
            n = b - a
            if n >= self.words:
                own = np.sort(run[a : b - self.words + 1])
                out.append(own[np.concatenate([[True], own[1:] != own[:-1]])])
            elif n:
                whole = np.full(1, n, dtype=np.uint64)
                for x in h[a:b]:
                    whole = chained(whole, x)
                out.append(whole)
            else:
                out.append(np.empty(0, dtype=np.uint64))
            a = b
        return out


def digest(hashes: np.ndarray) -> tuple[int, int]:
    """Two signed 64-bit halves of a 128-bit digest of a set."""
    d = hashlib.blake2b(hashes.tobytes(), digest_size=16).digest()
    return int.from_bytes(d[:8], "little", signed=True), int.from_bytes(d[8:], "little", signed=True)
