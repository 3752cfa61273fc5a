"""Distinct word shingles of whole texts as 64-bit hashes, vectorised."""

from __future__ import annotations

import numpy as np

U = np.uint64


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits that spreads every input bit (xor-shift-multiply rounds)."""
    h = (h ^ (h >> U(30))) * U(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> U(27))) * U(0x94D049BB133111EB)
    return h ^ (h >> U(31))


class Words(dict):
    """word -> 63-bit hash, kept up to a bound."""

    def __init__(self, keep: int = 300_000):
        import xxhash

        self.hash, self.keep = xxhash.xxh3_64_intdigest, keep

    def __missing__(self, word: bytes) -> int:
        h = self.hash(word) >> 1
        if len(self) < self.keep and len(word) < 100:
            self[word] = h
        return h


def shingle_set(text: str | None, width: int, known: Words) -> np.ndarray:
    """Sorted distinct shingles. A-Z are lower-cased; ASCII white space parts words, as bytes.split() does.

    Fewer words than width make one shingle of the whole sequence; no words make none.
    """
    found = (text or "").encode("utf-8", "surrogatepass").lower().split()
    if not found:
        return np.empty(0, U)
    w = np.array([known[x] for x in found], np.int64).view(U)
    span = min(width, len(w))
    h = np.full(len(w) - span + 1, U(span))
    for i in range(span):
        h = mix(h * U(0x9E3779B97F4A7C15) + w[i : len(w) - span + 1 + i])
    return np.unique(h)


#: An odd multiplier for word hashes, and its inverse modulo 2^64.
_P = 0x9E3779B97F4A7C15 | 1
_Q = pow(_P, -1, 1 << 64)
_powers: list[np.ndarray] = []


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    if not _powers or len(_powers[0]) < n:
        size = max(n, 1 << 21)
        _powers[:] = [np.concatenate([np.ones(1, U), np.cumprod(np.full(size - 1, x, U), dtype=U)]) for x in (_P, _Q)]
    return _powers[0], _powers[1]


def word_hashes(data: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(64-bit hash, start, line) of every word of a buffer, without an object a word; lines count the newlines before.

    Hashes are differences of a running polynomial over the bytes, shifted back to the word's start, and mixed.
    """
    raw = np.frombuffer(data, np.uint8)
    space = np.ones(len(raw) + 2, bool)
    space[1:-1] = (raw == 32) | (raw - np.uint8(9) <= 4)  # 9 to 13: less wraps round
    edge = np.flatnonzero(space[1:] != space[:-1])
    start, end = edge[::2], edge[1::2]
    up, down = _power(len(raw) + 1)
    total = np.zeros(len(raw) + 1, U)
    np.cumsum((raw.astype(U) + U(1)) * up[: len(raw)], out=total[1:])
    h = mix((total[end] - total[start]) * down[start])
    line = np.cumsum(raw == 10, dtype=np.int32)[start] if len(start) else start
    return h, start, line
