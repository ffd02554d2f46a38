"""Fingerprints of all byte windows of a buffer.

``poly`` takes a window as a polynomial over GF(2), first byte highest, modulo an irreducible polynomial of
degree 64; it is XOR-linear, so it is read from one table for each byte of the window. ``roll`` is a
polynomial modulo 2**64 from one prefix sum, whose cost does not depend on the width. Both go through a
bijective finaliser, and one bit is dropped, so that values are ordered alike as signed numbers everywhere.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np

U64 = np.uint64
# The low part of the modulus x^64 + x^4 + x^3 + x + 1, and the multipliers and shifts of a public mixer.
MODULUS_LOW = 0x1B
MULTIPLIER_1, MULTIPLIER_2 = 0xBF58476D1CE4E5B9, 0x94D049BB133111EB
SHIFTS = (30, 27, 31)
REHASH_MULTIPLIER = 0x2545F4914F6CDD1D
MERSENNE_31 = (1 << 31) - 1

_MASK = (1 << 64) - 1
_BASE = ROLL_BASE = 0x9E3779B97F4A7C15
_BACK = ROLL_BACK = pow(_BASE, -1, 1 << 64)


def powers_of_x(n: int) -> list[int]:
    """x**0 to x**(n - 1) modulo the polynomial."""
    out, v = [], 1
    for _ in range(n):
        out.append(v)
        v = ((v << 1) & _MASK) ^ (MODULUS_LOW if v >> 63 else 0)
    return out


@lru_cache(maxsize=32)
def poly_table(width: int) -> np.ndarray:
    """``width`` x 256: what each byte at each place adds."""
    x = np.array(powers_of_x(8 * width), U64)
    bit = (np.arange(256)[:, None] >> np.arange(8)) & 1
    rows = [np.bitwise_xor.reduce(np.where(bit.astype(bool), x[8 * (width - 1 - j) : 8 * (width - j)], U64(0)), axis=1) for j in range(width)]
    return np.stack(rows)


def mix64(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> U64(SHIFTS[0]))) * U64(MULTIPLIER_1)
    x = (x ^ (x >> U64(SHIFTS[1]))) * U64(MULTIPLIER_2)
    return x ^ (x >> U64(SHIFTS[2]))


def table_windows(raw: np.ndarray, table: np.ndarray) -> np.ndarray:
    n = len(raw) - len(table) + 1
    if n <= 0:
        return np.zeros(0, U64)
    out = table[0][raw[:n]]
    for j in range(1, len(table)):
        out ^= table[j][raw[j : j + n]]
    return out


def _powers(base: int, n: int) -> np.ndarray:
    steps = np.full(n, U64(base))
    steps[:1] = 1
    return np.multiply.accumulate(steps)


def rolled_windows(raw: np.ndarray, width: int) -> np.ndarray:
    n = len(raw) - width + 1
    if n <= 0:
        return np.zeros(0, U64)
    sums = np.zeros(len(raw) + 1, U64)
    np.cumsum((raw.astype(U64) + U64(1)) * _powers(_BASE, len(raw)), out=sums[1:])
    return (sums[width:] - sums[:n]) * _powers(_BACK, n)


def ranges(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """A polynomial hash modulo 2**64 of each byte range, not mixed; equal for equal bytes wherever they stand."""
    sums = np.zeros(len(raw) + 1, U64)
    np.cumsum((raw.astype(U64) + U64(1)) * _powers(_BASE, len(raw)), out=sums[1:])
    return (sums[end] - sums[start]) * _powers(_BACK, len(raw) + 1)[start]


def fingerprints(raw: np.ndarray, width: int, kind: str = "poly") -> np.ndarray:
    """A number in [0, 2**63) for every window of the buffer, also those across texts."""
    if width < 1:
        raise ValueError("a window has at least one byte")
    if kind == "poly":
        windows = table_windows(raw, poly_table(width))
    elif kind == "roll":
        windows = rolled_windows(raw, width)
    else:
        raise ValueError(f"unknown fingerprint {kind!r}: poly or roll")
    return (mix64(windows) >> U64(1)).view(np.int64)


def rehash(fp: np.ndarray) -> np.ndarray:
    """A bijection of 63-bit values."""
    x = fp.view(U64)
    x = (x ^ (x >> U64(32))) * U64(REHASH_MULTIPLIER) & U64((1 << 63) - 1)
    return (x ^ (x >> U64(32))).view(np.int64)


def affine_family(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Multipliers and offsets of n functions (a * x + b) mod (2**31 - 1)."""
    seeds = mix64(np.arange(1, 2 * n + 1, dtype=U64) * U64(_BASE))
    a, b = seeds[0::2], seeds[1::2]
    return 1 + (a % U64(MERSENNE_31 - 1)).astype(np.int64), (b % U64(MERSENNE_31)).astype(np.int64)


@lru_cache(maxsize=256)
def seeded_table(width: int, seed: int) -> np.ndarray:
    """Random byte tables of one independent function."""
    return mix64(np.arange(width * 256, dtype=U64).reshape(width, 256) + U64((seed + 1) * 0x9E3779B97F4A7C15 & _MASK))
