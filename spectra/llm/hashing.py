"""Word, window and line hashes, vectorised over arrays of word hashes."""

from __future__ import annotations

import numpy as np
import xxhash

_P1, _P2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_S32, _S29 = np.uint64(32), np.uint64(29)
#: Words remembered by a worker before it starts afresh; a bound on memory only.
CACHE_WORDS = 400_000


class WordHashes(dict):
    """Word bytes to 64-bit hash, remembered."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= CACHE_WORDS:
            self.clear()
        value = self[word] = xxhash.xxh3_64_intdigest(word)
        return value

    def of(self, words: list[bytes]) -> np.ndarray:
        return np.fromiter(map(self.__getitem__, words), np.uint64, len(words))


def mix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each ordered pair."""
    x = a * _P1
    x ^= x >> _S32
    x += b
    x *= _P2
    x ^= x >> _S29
    return x


def windows(words: np.ndarray, size: int) -> np.ndarray:
    """Hash of every window of ``size`` consecutive words (none if there are fewer), by doubling."""
    n = len(words) - size + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    power, span, done, out = words, 1, 0, None
    rest = size
    while rest:
        if rest & 1:
            part = power[done : done + n]
            out = mix(np.full(n, span, np.uint64), part) if out is None else mix(out, part)
            done += span
        rest >>= 1
        if rest:
            power = mix(power[: len(power) - span], power[span:])
            span *= 2
    return out


def ascii_lower_words(text: str | None) -> list[bytes]:
    """Runs of other than space and U+0009 to U+000D, with A-Z in lower case (bytes methods know only those)."""
    return text.encode("utf-8", "surrogatepass").lower().split() if text else []


def plain_words(text: str | None) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").split() if text else []


def shingle_set(words: list[bytes], size: int, cache: WordHashes) -> np.ndarray:
    """Sorted distinct hashes of the shingles; shorter texts count as one shingle, empty ones have none."""
    if not words:
        return np.empty(0, np.uint64)
    w = cache.of(words)
    if len(w) < size:
        short = w[:1]
        for i in range(1, len(w)):
            short = mix(short, w[i : i + 1])
        return mix(short, np.full(1, len(w), np.uint64))
    return np.unique(windows(w, size))
