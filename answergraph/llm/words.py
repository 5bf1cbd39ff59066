"""Vectorised word and shingle hashing over whole batches of UTF-8 text."""

from __future__ import annotations

import numpy as np

_B = 0x9E3779B97F4A7C15 | 1
_MASK = (1 << 64) - 1


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (bijective)."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xA3B195354A39B70D)
    return x ^ (x >> np.uint64(29))


def _powers(base: int, n: int) -> np.ndarray:
    out = np.empty(max(n, 1), dtype=np.uint64)
    out[0] = 1
    k = 1
    step = base & _MASK
    while k < n:  # doubling: out[k:2k] = out[:k] * base^k
        m = min(k, n - k)
        out[k:k + m] = out[:m] * np.uint64(step)
        step = step * step & _MASK
        k *= 2
    return out


class WordHasher:
    """Offsets and 64-bit hashes of the words in a byte buffer; a word is a maximal run of bytes outside the separators."""

    def __init__(self, separators: np.ndarray):
        self.table = separators
        self.grown = 0

    def _grow(self, n: int) -> None:
        if n > self.grown:
            self.grown = max(n, 2 * self.grown, 1 << 16)
            self.up = _powers(_B, self.grown)
            self.down = _powers(pow(_B, -1, 1 << 64), self.grown)

    def spans(self, data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        inside = np.concatenate(([False], ~self.table[data], [False]))
        edge = np.flatnonzero(inside[1:] != inside[:-1])
        return edge[0::2], edge[1::2]

    def hashes(self, data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        self._grow(len(data) + 1)
        sums = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum((data.astype(np.uint64) + np.uint64(1)) * self.up[: len(data)], out=sums[1:])
        return mix((sums[ends] - sums[starts]) * self.down[starts] + (ends - starts).astype(np.uint64))


def whitespace() -> np.ndarray:
    """Separators: the six ASCII white-space characters."""
    t = np.zeros(256, dtype=bool)
    t[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
    return t


def not_letters() -> np.ndarray:
    """Separators: every ASCII character that is neither a letter nor a digit."""
    t = np.zeros(256, dtype=bool)
    t[:128] = [not chr(i).isalnum() for i in range(128)]
    return t


def shingles(words: np.ndarray, n: int) -> np.ndarray:
    """Sorted distinct hashes of the n-word shingles; with fewer words, the whole sequence is the one shingle."""
    if not len(words):
        return words
    width = min(n, len(words))
    count = len(words) - width + 1
    acc = np.full(count, width, dtype=np.uint64)
    for k in range(width):
        acc = mix(acc * np.uint64(0xC2B2AE3D27D4EB4F) + words[k:k + count])
    return np.unique(acc)


def shingle_sets(texts: list[str | None], n: int, hasher: WordHasher):
    """For each text its shingle set; A-Z count as a-z.  Texts are taken in turn so that memory follows the longest."""
    for text in texts:
        if not text:
            yield np.empty(0, dtype=np.uint64)
            continue
        data = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), dtype=np.uint8)
        starts, ends = hasher.spans(data)
        yield shingles(hasher.hashes(data, starts, ends), n) if len(starts) else np.empty(0, dtype=np.uint64)
