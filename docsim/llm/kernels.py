"""NumPy kernels over one flat buffer of many texts: polynomial hashes, words, window minima."""

from __future__ import annotations

import numpy as np

U64 = np.uint64
BASE = U64(0x9E3779B97F4A7C15)  # odd, so it has an inverse modulo 2**64
BASE_INVERSE = U64(pow(int(BASE), -1, 1 << 64))
_M1, _M2 = U64(0xBF58476D1CE4E5B9), U64(0x94D049BB133111EB)
_powers: dict[int, np.ndarray] = {}

#: True for the bytes that separate words.
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, *range(9, 14)]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser: neighbouring inputs become unrelated."""
    x = x ^ (x >> U64(30))
    x = x * _M1
    x ^= x >> U64(27)
    x *= _M2
    x ^= x >> U64(31)
    return x


def powers(base: np.uint64, n: int) -> np.ndarray:
    """base**0 to base**(n - 1) modulo 2**64, kept between calls in steps of a power of two."""
    held = _powers.get(int(base))
    if held is None or len(held) < n:
        size = max(1 << 16, 1 << int(n - 1).bit_length())
        steps = np.full(size, base, U64)
        steps[0] = 1
        held = _powers[int(base)] = np.multiply.accumulate(steps)
    return held[:n]


def forget() -> None:
    """Drop the powers held."""
    _powers.clear()


class PrefixHash:
    """Hashes of any byte range of a buffer in constant time, from one prefix sum and the base's inverse powers."""

    def __init__(self, raw: np.ndarray):
        n = len(raw)
        self.sums = np.zeros(n + 1, U64)
        terms = raw.astype(U64)
        terms += U64(1)
        terms *= powers(BASE, n)
        np.cumsum(terms, out=self.sums[1:])
        self.back = powers(BASE_INVERSE, n + 1)

    def ranges(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Equal for equal bytes wherever they stand; not mixed."""
        return (self.sums[end] - self.sums[start]) * self.back[start]

    def windows(self, width: int) -> np.ndarray:
        """The hash of every ``width`` adjacent bytes."""
        n = len(self.sums) - width
        if n <= 0:
            return np.zeros(0, U64)
        return (self.sums[width:] - self.sums[:n]) * self.back[:n]


def sliding(op: np.ufunc, x: np.ndarray, width: int) -> np.ndarray:
    """``op`` (minimum or maximum) of every ``width`` adjacent values, by doubling."""
    out, have = x, 1
    while have < width:
        step = min(have, width - have)
        out = op(out[:-step], out[step:])
        have += step
    return out


def words(raw: np.ndarray, offsets: np.ndarray, space: np.ndarray = IS_SPACE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, text) of every word: maximal runs of bytes outside ``space`` within a text."""
    if len(raw) == 0:
        z = np.zeros(0, np.int64)
        return z, z, z
    inside = ~space[raw]
    first = inside.copy()
    first[1:] &= ~inside[:-1]
    last = inside.copy()
    last[:-1] &= ~inside[1:]
    edges = offsets[1:-1][(offsets[1:-1] > 0) & (offsets[1:-1] < len(raw))]
    first[edges] = inside[edges]
    last[edges - 1] = inside[edges - 1]
    start = np.flatnonzero(first)
    end = np.flatnonzero(last) + 1
    return start, end, np.searchsorted(offsets, start, side="right") - 1


def word_hashes(raw: np.ndarray, offsets: np.ndarray, space: np.ndarray = IS_SPACE) -> tuple[np.ndarray, np.ndarray]:
    """(hash of each word, first word of each text, with the count of words at the end)."""
    start, end, text = words(raw, offsets, space)
    h = mix64(PrefixHash(raw).ranges(start, end) + (end - start).astype(U64))
    first = np.searchsorted(text, np.arange(len(offsets)), side="left")
    return h, first


def shingles(h: np.ndarray, first: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text) of every k adjacent words; a text of fewer words has one shingle of them all."""
    n_words = np.diff(first)
    count = np.where(n_words >= k, n_words - k + 1, (n_words > 0).astype(np.int64))
    text = np.repeat(np.arange(len(n_words)), count)
    at = np.arange(len(text)) - np.repeat(np.cumsum(count) - count, count) + first[:-1][text]
    left = np.minimum(n_words[text], k)
    padded = np.concatenate([h, np.zeros(k, U64)])
    out = np.zeros(len(text), U64)
    for j in range(k):
        w = padded[at + j]
        if j:
            w[left <= j] = 0
        out = (out ^ w) * _M1
        out ^= out >> U64(29)
    return mix64(out + left.astype(U64)), text


def segments(keys: np.ndarray) -> np.ndarray:
    """Where runs of equal values begin in a sorted array."""
    if len(keys) == 0:
        return np.zeros(0, np.int64)
    return np.concatenate([[0], np.flatnonzero(keys[1:] != keys[:-1]) + 1])
