"""Vectorised hashing of words and shingles over UTF-8 buffers."""

from __future__ import annotations

import numpy as np

_R = 0x9E3779B97F4A7C15 | 1
_R_INV = pow(_R, -1, 1 << 64)
_A, _B, _C = 0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB
_MASK = (1 << 64) - 1

_SPACE = np.zeros(256, np.bool_)
_SPACE[[32, *range(9, 14)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(h: np.ndarray) -> np.ndarray:
    """Spreads the bits of 64-bit values (a bijection)."""
    h = h ^ (h >> np.uint64(32))
    h = h * np.uint64(_A)
    h ^= h >> np.uint64(29)
    h *= np.uint64(_B)
    h ^= h >> np.uint64(32)
    return h


class Powers:
    """Powers of the hash base and of its inverse, grown on demand and kept."""

    def __init__(self):
        self.up = np.ones(1, np.uint64)
        self.down = np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = -(-n // 65536) * 65536
            for name, base in (("up", _R), ("down", _R_INV)):
                p = np.full(size, base, np.uint64)
                p[0] = 1
                setattr(self, name, np.multiply.accumulate(p))
        return self.up, self.down


def prefix_sums(data: np.ndarray, powers: Powers) -> np.ndarray:
    """S with S[j] - S[i] times base^-i the polynomial hash of bytes i..j-1."""
    up, _ = powers.upto(len(data) + 1)
    s = np.zeros(len(data) + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], out=s[1:])
    return s


def span_hashes(sums: np.ndarray, start: np.ndarray, stop: np.ndarray, powers: Powers) -> np.ndarray:
    _, down = powers.upto(len(sums))
    return mix((sums[stop] - sums[start]) * down[start] + (stop - start).astype(np.uint64) * np.uint64(_C))


def word_hashes(data: np.ndarray, offsets: np.ndarray, powers: Powers) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word (split at the six ASCII blanks, A-Z lowered) and the first word of each text (and the end)."""
    base = int(offsets[0])
    d = _LOWER[data[base : int(offsets[-1])]]
    o = offsets - base
    if not len(d):
        return np.zeros(0, np.uint64), np.zeros(len(o), np.int64)
    ink = ~_SPACE[d]
    edge = np.zeros(len(d) + 1, np.bool_)
    edge[o] = True
    before = np.concatenate(([False], ink[:-1])) & ~edge[:-1]
    after = np.concatenate((ink[1:], [False])) & ~edge[1:]
    start = np.flatnonzero(ink & ~before)
    stop = np.flatnonzero(ink & ~after) + 1
    return span_hashes(prefix_sums(d, powers), start, stop, powers), np.searchsorted(start, o)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int, powers: Powers):
    """For each text its distinct shingle hashes in ascending order; shorter texts are one shingle, empty ones none."""
    words, at = word_hashes(data, offsets, powers)
    n = len(words)
    rolled = np.zeros(max(0, n - width + 1), np.uint64)
    for k in range(width):
        rolled += mix(words[k : n - width + 1 + k] + np.uint64(((k + 1) * _C) & _MASK)) if len(rolled) else 0
    rolled = mix(rolled)
    for i, j in zip(at[:-1].tolist(), at[1:].tolist()):
        if j - i >= width:
            u = np.sort(rolled[i : j - width + 1])
            keep = np.ones(len(u), np.bool_)
            np.not_equal(u[1:], u[:-1], out=keep[1:])
            yield u[keep]
        elif j > i:
            h = np.uint64(((j - i) * _A) & _MASK)
            for k in range(i, j):
                h = mix(words[k : k + 1] * np.uint64(_B) + h)[0]
            yield np.array([h], np.uint64)
        else:
            yield np.zeros(0, np.uint64)
