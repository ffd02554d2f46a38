"""Signatures of many texts in one flat buffer, from one pass of fingerprints."""

from __future__ import annotations

import hashlib
from dataclasses import dataclass
from functools import lru_cache

import numpy as np

from .fingerprint import MERSENNE_31, MULTIPLIER_1, U64, affine_family, fingerprints, mix64, ranges, rehash, seeded_table

METHODS = ("exact", "modsample", "bottomk", "minhash", "chunkmin", "chunkhash")
#: Method: (signature size, whether similarity can be told from it, whether containment can).
PROPERTIES = {"modsample": ("variable", True, True), "bottomk": ("fixed", True, False), "minhash": ("fixed", True, False), "chunkmin": ("variable", True, True), "chunkhash": ("variable", True, True), "exact": ("variable", True, True)}
WIDE = 20
CONTAINMENT = frozenset(m for m, p in PROPERTIES.items() if p[2])


@dataclass(frozen=True)
class Spec:
    """A method with its window width ``w`` and parameter ``n``: a size for bottomk and minhash, else a rate.

    ``fingerprint`` is ``poly``, ``roll`` or ``auto``: the table of ``poly`` costs a step for each byte of a window, so wider
    windows than WIDE take ``roll``, whose cost does not depend on the width.
    """

    method: str
    w: int = 20
    n: int = 100
    family: str = "affine"
    rehash: bool = True
    fingerprint: str = "auto"

    def __post_init__(self):
        if self.method not in METHODS:
            raise ValueError(f"unknown method {self.method!r}: one of {', '.join(METHODS)}")
        if self.w < 1 or self.n < 1:
            raise ValueError("w and n start at 1")
        if self.family not in ("affine", "remix", "independent"):
            raise ValueError("family is affine, remix or independent")
        if self.fingerprint == "auto":
            object.__setattr__(self, "fingerprint", "poly" if self.w <= WIDE else "roll")

    @property
    def name(self) -> str:
        return f"{self.method}_w{self.w}" + ("" if self.method == "exact" else f"_n{self.n}")


class Windows:
    """The windows of each text: fingerprints in text order, with the text that each belongs to."""

    def __init__(self, raw: np.ndarray, offsets: np.ndarray, width: int, kind: str = "poly"):
        self.raw, self.offsets, self.width = raw, offsets, width
        self.counts = np.maximum(np.diff(offsets) - width + 1, 0)
        every = fingerprints(raw, width, kind)
        text = np.repeat(np.arange(len(offsets) - 1), self.counts)
        self.first = np.cumsum(self.counts) - self.counts
        self.at = np.arange(len(text)) - self.first[text] + offsets[:-1][text]
        self.text, self.fp = text, every[self.at]
        self._distinct: tuple[np.ndarray, np.ndarray] | None = None

    @property
    def distinct(self) -> tuple[np.ndarray, np.ndarray]:
        """(fingerprint, text), sorted by text and fingerprint, each once."""
        if self._distinct is None:
            self._distinct = distinct_runs(self.fp, self.text)
        return self._distinct

    def runs(self) -> np.ndarray:
        return np.flatnonzero(self.counts)


def distinct_runs(values: np.ndarray, text: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.lexsort((values, text))
    v, t = values[order], text[order]
    if len(v):
        keep = np.concatenate([[True], (v[1:] != v[:-1]) | (t[1:] != t[:-1])])
        v, t = v[keep], t[keep]
    return v, t


#: Windows that a function of the vector is computed on at a time, so that its arrays stay in a core's cache.
TILE = 1 << 14


def min_vector(win: Windows, spec: Spec) -> tuple[np.ndarray, np.ndarray]:
    """One minimum for each function: rows of n for the texts that have windows."""
    own = win.runs()
    at = win.first[own]
    out = np.full((spec.n, len(own)), np.iinfo(np.int64).max)
    if not len(own):
        return out.T, own
    if spec.family == "affine":
        a, b = (x.view(U64) for x in affine_family(spec.n))
        x = (win.fp % MERSENNE_31).view(U64)
        functions = [lambda v, f=f, g=g: _affine(v, f, g) for f, g in zip(a, b, strict=True)]
    elif spec.family == "remix":
        x = win.fp.view(U64)
        functions = [lambda v, k=U64((i + 1) * 0x9E3779B97F4A7C15 % (1 << 64)): (mix64(v ^ k) >> U64(1)).view(np.int64) for i in range(spec.n)]
    else:
        return _independent(win, spec.n), own
    for begin in range(0, len(x), TILE):
        part = x[begin : begin + TILE]
        first = np.searchsorted(at, begin, side="right") - 1
        last = np.searchsorted(at, begin + len(part), side="left")
        cuts = np.maximum(at[first:last] - begin, 0)
        for i, f in enumerate(functions):
            np.minimum(out[i, first:last], np.minimum.reduceat(f(part), cuts), out=out[i, first:last])
    return out.T, own


#: Windows whose values under all functions are in memory at a time, by their high bits and, where these are least, in full.
ROWS = 1 << 11


@lru_cache(maxsize=4)
def _high_tables(width: int, n: int) -> np.ndarray:
    """(place, byte, function): the 16 high bits of what each byte at each place adds to each of n independent functions."""
    return np.stack([(seeded_table(width, i) >> U64(48)).astype(np.uint16) for i in range(n)], axis=2)


def _independent(win: Windows, n: int) -> np.ndarray:
    """The least value of each of n functions with tables of their own: rows of n for the texts that have windows.

    A row holds the 16 high bits of all functions for a pair of bytes, for the pairs that occur, so a window takes a row for each two
    bytes. Only windows whose high bits are the least of their text, about one for each text and function, are computed in full.
    """
    own, width, raw = win.runs(), win.width, win.raw
    at = win.first[own]
    pair = raw[:-1].astype(np.int64) << 8 | raw[1:]
    seen = np.zeros(1 << 16, bool)
    seen[pair] = True
    code = np.cumsum(seen) - 1
    x, y = np.flatnonzero(seen) >> 8, np.flatnonzero(seen) & 255
    pair = code[pair]
    high = _high_tables(width, n)
    tables = [high[j, x] ^ high[j + 1, y] for j in range(0, width - 1, 2)]

    full = np.stack([seeded_table(width, i) for i in range(n)])
    out = np.full((len(own), n), np.iinfo(np.uint64).max)
    held, more = np.empty((2, ROWS, n), np.uint16)
    for begin in range(0, len(win.at), ROWS):
        p = win.at[begin : begin + ROWS]
        v, u = held[: len(p)], more[: len(p)]
        if tables:
            np.take(tables[0], pair[p], axis=0, out=v, mode="clip")
        else:
            np.take(high[0], raw[p], axis=0, out=v, mode="clip")
        for j in range(1, len(tables)):
            v ^= np.take(tables[j], pair[p + 2 * j], axis=0, out=u, mode="clip")
        if tables and width % 2:
            v ^= np.take(high[width - 1], raw[p + width - 1], axis=0, out=u, mode="clip")
        first = int(np.searchsorted(at, begin, side="right")) - 1
        last = int(np.searchsorted(at, begin + len(p), side="left"))
        cuts = [*np.maximum(at[first:last] - begin, 0).tolist(), len(p)]
        for k, (i, j) in enumerate(zip(cuts[:-1], cuts[1:], strict=True), first):  # a text that goes on in the next block is looked at in both
            w, f = np.divmod(np.flatnonzero(v[i:j] == v[i:j].min(axis=0)), n)
            q = p[i:j][w]
            h = full[f, 0, raw[q]]
            for c in range(1, width):
                h ^= full[f, c, raw[q + c]]
            np.minimum.at(out[k], f, h)
    return (out >> U64(1)).view(np.int64)


def _affine(x: np.ndarray, a: np.uint64, b: np.uint64) -> np.ndarray:
    """(a * x + b) mod (2**31 - 1) of values below the modulus: one fold leaves less than twice the modulus, and the smaller
    of a value and its wrapped difference is the rest.
    """
    h = x * a
    h += b
    low = h.astype(np.uint32)
    low &= np.uint32(MERSENNE_31)
    h >>= U64(31)
    low += h.astype(np.uint32)
    return np.minimum(low, low - np.uint32(MERSENNE_31))


def smallest(win: Windows, n: int) -> tuple[np.ndarray, np.ndarray]:
    """The n smallest distinct fingerprints of each text. Values are spread evenly, so few above the share that holds n are
    sorted; texts whose repeats leave too few below it are sorted whole.
    """
    count = win.counts
    share = (n + 6 * np.sqrt(n) + 8) / np.maximum(count, 1)
    limit = np.where(share < 1, share * float(1 << 63), float(1 << 63))
    near = win.fp < limit[win.text]
    v, t = distinct_runs(win.fp[near], win.text[near])
    short = (np.bincount(t, minlength=len(count)) < n) & (share < 1)
    if short.any():
        again = short[win.text]
        w, u = distinct_runs(win.fp[again], win.text[again])
        keep = ~short[t]
        v, t = np.concatenate([v[keep], w]), np.concatenate([t[keep], u])
        order = np.argsort(t, kind="stable")
        v, t = v[order], t[order]
    held = np.bincount(t, minlength=len(count))
    rank = np.arange(len(t)) - (np.cumsum(held) - held)[t]
    return v[rank < n], t[rank < n]


def chunk_bounds(win: Windows, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(first window, text) of each chunk. A window whose fingerprint divides by n ends one; a rest is one too."""
    if not len(win.fp):
        z = np.zeros(0, np.int64)
        return z, z
    cut = win.fp % n == 0
    begins = np.concatenate([[True], cut[:-1] | (win.text[1:] != win.text[:-1])])
    at = np.flatnonzero(begins)
    return at, win.text[at]


def chunk_table(win: Windows, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, number, start byte, length, hash) of chunks: the first also owns the bytes before its first window's end."""
    at, text = chunk_bounds(win, n)
    if not len(at):
        z = np.zeros(0, np.int64)
        return z, z, z, z, z
    first = np.concatenate([[True], text[1:] != text[:-1]])
    last = np.concatenate([text[1:] != text[:-1], [True]])
    local = at - win.first[text]
    start = np.where(first, 0, local + win.width - 1)
    end = np.where(last, np.diff(win.offsets)[text], np.concatenate([local[1:], [0]]) + win.width - 1)
    number = np.arange(len(at)) - np.maximum.accumulate(np.where(first, np.arange(len(at)), 0))
    base = win.offsets[:-1][text]
    whole = win.raw.tobytes()
    digest = [int(hashlib.md5(whole[a:b]).hexdigest()[:15], 16) for a, b in zip((base + start).tolist(), (base + end).tolist(), strict=True)]
    return text, number, start, end - start, np.array(digest, np.int64)


def signature(win: Windows, spec: Spec) -> tuple[np.ndarray, np.ndarray]:
    """(values, count for each text): sets in rising order, a vector for minhash."""
    n_texts = len(win.counts)
    if spec.method == "minhash":
        out, own = min_vector(win, spec)
        counts = np.zeros(n_texts, np.int64)
        counts[own] = spec.n
        return out.ravel(), counts
    if spec.method == "exact":
        v, t = win.distinct
    elif spec.method == "modsample":
        hit = win.fp % spec.n == 0
        v, t = distinct_runs(win.fp[hit], win.text[hit])
    elif spec.method == "bottomk":
        v, t = smallest(win, spec.n)
    elif spec.method == "chunkmin":
        at, t = chunk_bounds(win, spec.n)
        least = np.minimum.reduceat(win.fp, at) if len(at) else win.fp
        v, t = distinct_runs(rehash(least) if spec.rehash else least, t)
    else:
        t, _, _, _, v = chunk_table(win, spec.n)
        v, t = distinct_runs(v, t)
    return v, np.bincount(t, minlength=n_texts)


def word_windows(raw: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingles of k adjacent words, as 63 bits of hash, with their number for each text.

    Words are runs of bytes other than space and 9 to 13. A word's hash comes from a prefix sum over its bytes, a shingle's from its words in turn.
    """
    n_texts = len(offsets) - 1
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(n_texts, np.int64)
    inside = ~((raw == 32) | ((raw >= 9) & (raw < 14)))
    cut = np.zeros(len(raw) + 1, bool)
    cut[offsets] = True
    begins = np.flatnonzero(inside & np.concatenate([[True], ~inside[:-1]]) | inside & cut[:-1])
    ends = np.flatnonzero(inside & np.concatenate([~inside[1:], [True]]) | inside & cut[1:]) + 1
    text = np.searchsorted(offsets, begins, side="right") - 1
    h = mix64(ranges(raw, begins, ends) + (ends - begins).astype(U64))
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, np.int64), np.zeros(n_texts, np.int64)
    out = np.zeros(n, U64)
    for j in range(k):
        out = mix64(out * U64(MULTIPLIER_1) + h[j : j + n])
    same = text[:n] == text[k - 1 :]
    v, t = distinct_runs((out[same] >> U64(1)).view(np.int64), text[:n][same])
    return v, np.bincount(t, minlength=n_texts)
