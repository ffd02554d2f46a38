"""Similarity measures as column expressions over signature arrays."""

from __future__ import annotations

import difflib

import numpy as np
import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _c(x: str | Column) -> Column:
    return F.col(x) if isinstance(x, str) else x


def shared(a: str | Column, b: str | Column) -> Column:
    return F.size(F.array_intersect(_c(a), _c(b))).cast("long")


def resemblance(a: str | Column, b: str | Column) -> Column:
    """Shared over united entries; null where both are empty."""
    inter = shared(a, b)
    united = F.size(_c(a)) + F.size(_c(b)) - inter
    return F.when(united > 0, inter / united)


def containment(inside: str | Column, of: str | Column) -> Column:
    """Share of the first's entries that the second has; null where the first is empty. Only for methods that can tell it."""
    n = F.size(_c(inside))
    return F.when(n > 0, shared(inside, of) / n)


def vector_agreement(a: str | Column, b: str | Column) -> Column:
    """Share of places at which two vectors agree; null where either is empty."""
    same = F.aggregate(F.zip_with(_c(a), _c(b), lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, x: s + x)
    return F.when((F.size(_c(a)) > 0) & (F.size(_c(b)) > 0), same / F.size(_c(a)))


def bottomk_union_estimate(a: str | Column, b: str | Column, n: int) -> Column:
    """Of the n smallest entries of both together, the share that both hold: unbiased for bottom-k sets."""
    low = F.slice(F.array_sort(F.array_union(_c(a), _c(b))), 1, n)
    both = F.size(F.array_intersect(low, F.array_intersect(_c(a), _c(b))))
    return F.when(F.size(low) > 0, both / F.size(low))


def edit_distance(a: str | Column, b: str | Column, cap: int | None = None) -> Column:
    """Levenshtein distance of characters; -1 beyond ``cap``."""
    return F.levenshtein(_c(a), _c(b)) if cap is None else F.levenshtein(_c(a), _c(b), cap)


def levenshtein(a: str, b: str) -> int:
    """The same distance by bit vectors: a row of the table is two whole numbers of one bit for each character, so a step
    of the longer text costs a few operations on a 64th of the shorter. What both begin and end with is left out first.
    """
    if len(a) > len(b):
        a, b = b, a
    x, y = (np.frombuffer(t.encode("utf-32-le", "surrogatepass"), np.uint32) for t in (a, b))
    n = len(x)
    unlike = np.flatnonzero(x != y[:n])
    front = int(unlike[0]) if len(unlike) else n
    unlike = np.flatnonzero(x[front:][::-1] != y[front:][::-1][: n - front])
    back = int(unlike[0]) if len(unlike) else n - front
    a, b = a[front : n - back], b[front : len(b) - back]
    if not a:
        return len(b)
    places: dict[str, int] = {}
    for c in set(a):
        digits = np.packbits(x[front : n - back] == ord(c), bitorder="little").tobytes()
        places[c] = int.from_bytes(digits, "little")
    near = max(BAND, len(b) - len(a))
    while (far := _banded(places, len(a), b, near)) > near:
        near *= 4
    return far


#: Characters that two texts may be shifted against each other in the first attempt.
BAND = 64


def _banded(places: dict[str, int], m: int, b: str, near: int) -> int:
    """The distance if it is at most ``near``, else a number above ``near``; ``near`` is at least the difference of lengths.

    A way of that cost stays within ``near`` characters of the diagonal, so for a run of the longer text only the characters of
    the shorter around it are in the vectors. What lies outside counts as one step away from its neighbour, which is never too little.
    """
    run = max(256, near)
    low, high = 0, min(m, run + near)
    more, less, far = (1 << high) - 1, 0, high
    for start in range(0, len(b), run):
        part = b[start : start + run]
        first, last = max(0, start - near), min(m, start + len(part) + near)
        more, less = more >> (first - low), less >> (first - low)
        if last > high:
            more |= ((1 << (last - high)) - 1) << (high - first)
            far += last - high
            high = last
        low = first
        every, top = (1 << (high - low)) - 1, 1 << (high - low - 1)
        own = {c: (places.get(c, 0) >> low) & every for c in set(part)}
        for c in part:
            same = own[c]
            level = (((same & more) + more) ^ more) | same | less
            up, down = less | (every & ~(level | more)), more & level
            if up & top:
                far += 1
            elif down & top:
                far -= 1
            up, down = (up << 1) | 1, down << 1
            less = up & level
            more = (down | ~(level | up)) & every
    return far


@F.pandas_udf(T.StructType([T.StructField(c, T.IntegerType()) for c in ("added", "removed", "common")]))
def line_diff(a: pd.Series, b: pd.Series) -> pd.DataFrame:
    """Lines that a line comparison adds, removes and keeps. For pairs that were found, not for finding them."""
    rows = []
    for x, y in zip(a, b, strict=True):
        one, two = (x or "").split("\n"), (y or "").split("\n")
        m = sum(k.size for k in difflib.SequenceMatcher(None, one, two, autojunk=False).get_matching_blocks())
        rows.append((len(two) - m, len(one) - m, m))
    return pd.DataFrame(rows, columns=["added", "removed", "common"], dtype="int32")
