"""Minimal perfect hash over a shard of distinct 64-bit keys: cascaded bit vectors with rank counts."""

from __future__ import annotations

import numpy as np

_GOLDEN = 0x9E3779B97F4A7C15


def _place(keys: np.ndarray, level: int, size: int) -> np.ndarray:
    x = keys + np.uint64((level + 1) * _GOLDEN & (1 << 64) - 1)
    x ^= x >> np.uint64(31)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return (x % np.uint64(size)).astype(np.int64)


class MinimalPerfectHash:
    """Maps each of n distinct keys to its own number in 0..n-1; other keys map to any number or to -1.

    On each level a key whose bit nobody else wants gets that bit; the others go on to a smaller level. What the last
    level leaves over is kept as a sorted list. About three bits a key.
    """

    def __init__(self, levels: list[np.ndarray], rest: np.ndarray):
        self.levels, self.rest, self.ranks, at = levels, rest, [], 0
        for words in levels:
            counts = np.bitwise_count(words).astype(np.int64)
            self.ranks.append(at + np.concatenate([[0], np.cumsum(counts)[:-1]]))
            at += int(counts.sum())
        self.before_rest = at

    @classmethod
    def build(cls, keys: np.ndarray, gamma: float = 2.0, max_levels: int = 24) -> MinimalPerfectHash:
        left, levels = np.unique(keys), []
        while len(left) and len(levels) < max_levels:
            size = max(64, -(-int(gamma * len(left)) // 64) * 64)
            at = _place(left, len(levels), size)
            alone = np.bincount(at, minlength=size)[at] == 1
            bits = np.zeros(size, np.uint8)
            bits[at[alone]] = 1
            levels.append(np.packbits(bits, bitorder="little").view("<u8").copy())
            left = left[~alone]
        return cls(levels, left)

    def __len__(self) -> int:
        return self.before_rest + len(self.rest)

    def index(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(len(keys), -1, np.int64)
        todo = np.arange(len(keys))
        for level, (words, ranks) in enumerate(zip(self.levels, self.ranks, strict=True)):
            at = _place(keys[todo], level, len(words) * 64)
            word, bit = at >> 6, (at & 63).astype(np.uint64)
            hit = (words[word] >> bit) & np.uint64(1) == 1
            w, b = word[hit], bit[hit]
            out[todo[hit]] = ranks[w] + np.bitwise_count(words[w] & ((np.uint64(1) << b) - np.uint64(1)))
            todo = todo[~hit]
            if not len(todo):
                return out
        if len(self.rest):
            at = np.minimum(np.searchsorted(self.rest, keys[todo]), len(self.rest) - 1)
            hit = self.rest[at] == keys[todo]
            out[todo[hit]] = self.before_rest + at[hit]
        return out

    def to_bytes(self) -> bytes:
        head = np.array([len(self.levels), len(self.rest), *map(len, self.levels)], "<i8")
        return b"".join([head.tobytes(), *(x.astype("<u8").tobytes() for x in (*self.levels, self.rest))])

    @classmethod
    def from_bytes(cls, data: bytes) -> MinimalPerfectHash:
        n, rest = (int(x) for x in np.frombuffer(data, "<i8", 2))
        sizes = [int(x) for x in np.frombuffer(data, "<i8", n, 16)] + [rest]
        at, parts = 16 + 8 * n, []
        for size in sizes:
            parts.append(np.frombuffer(data, "<u8", size, at).astype(np.uint64))
            at += 8 * size
        return cls(parts[:-1], parts[-1])
