"""Quality by naive Bayes support vectors.

A text is a set of indicators: its words and pairs of adjacent words, in lower case; beside these n-grams of words the same of
their shapes (case, the symbols they end on, whether they repeat the word before) up to three in a row, whether
lines repeat, and its length class.
Each indicator is scaled by the logarithm of the ratio of its smoothed shares in the two classes; on these a linear
model with hinge loss is fitted by dual coordinate descent and drawn towards the mean size of its
weights. Margins become probabilities by a logistic curve fitted on rows that the model did not see.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import learning
from .common import table
from .kernels import LOWER, U64, PrefixHash, mix64, words
from .toxicity import sigmoid

DIMS = 1 << 20
SMOOTH, C, BLEND, EPOCHS = 1.0, 0.1, 0.9, 12
FOLDS, HELD_OUT = 4, 2
_LETTER = np.array([48 <= b < 58 or 65 <= b < 91 or 97 <= b < 123 or b >= 128 for b in range(256)])
_CAPITAL = np.array([65 <= b < 91 for b in range(256)])
_SMALL = np.array([97 <= b < 123 or b >= 128 for b in range(256)])
_NEWLINE = np.array([b == 10 for b in range(256)])
_K1, _K2, _K3, _K4 = U64(0x9E3779B97F4A7C15), U64(0xC2B2AE3D27D4EB4F), U64(0x165667B19E3779F9), U64(0xD6E8FEB86659FD93)


def _count(flags: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    run = np.zeros(len(flags) + 1, np.int32)
    np.cumsum(flags, out=run[1:])
    return run[end] - run[start]


def quality_features(raw: np.ndarray, offsets: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, place) of the indicators."""
    start, end, text = words(raw, offsets)
    lower = LOWER[raw]
    ph = PrefixHash(lower)
    h = mix64(ph.ranges(start, end) + (end - start).astype(U64))
    n_letters, n_capitals, n_small = (_count(t[raw], start, end) for t in (_LETTER, _CAPITAL, _SMALL))
    last = raw[np.maximum(end - 1, 0)].astype(U64) if len(end) else np.zeros(0, U64)
    before = raw[np.maximum(end - 2, start)].astype(U64) if len(end) else np.zeros(0, U64)
    ends_on = np.where(_LETTER[last.astype(np.int64)], U64(0), last * U64(256) + np.where(_LETTER[before.astype(np.int64)], U64(0), before))
    repeats = np.zeros(len(h), bool)
    repeats[1:] = (h[1:] == h[:-1]) & (text[1:] == text[:-1])
    case = np.where(n_letters == 0, 0, np.where((n_capitals > 1) & (n_small == 0), 1, 2)).astype(U64)
    shape = mix64(ends_on * U64(64) + case * U64(4) + repeats.astype(U64) * U64(2) + U64(1))
    keys, texts = [h, shape], [text, text]
    if len(h) > 1:
        same = text[1:] == text[:-1]
        keys.append(mix64(h[:-1][same] * _K4 + h[1:][same]))
        texts.append(text[1:][same])
    for span, k in ((1, _K1), (2, _K2)):
        if len(h) > span:
            same = text[span:] == text[:-span]
            joined = shape[:-span] * k + shape[span:] + (shape[1:-1] * _K3 if span == 2 else U64(0))
            keys.append(mix64(joined[same]))
            texts.append(text[span:][same])
    l_start, l_end, l_text = words(raw, offsets, _NEWLINE)
    line = mix64(ph.ranges(l_start, l_end) ^ (l_text.astype(U64) * _K4))
    order = np.argsort(line, kind="stable")
    twice = order[1:][line[order[1:]] == line[order[:-1]]] if len(line) else np.zeros(0, np.int64)
    per_text = np.bincount(text, minlength=len(offsets) - 1)
    share = np.bincount(l_text[twice], minlength=len(offsets) - 1) * 8 // np.maximum(np.bincount(l_text, minlength=len(offsets) - 1), 1)
    every = np.arange(len(offsets) - 1)
    keys += [mix64(_K3 + np.log2(per_text + 1.0).astype(U64)), mix64(_K4 + share.astype(U64))]
    texts += [every, every]
    keys, texts = np.concatenate(keys), np.concatenate(texts)
    if wanted is not None:
        hit = wanted[(keys & U64(DIMS - 1)).astype(np.int64)]
        keys, texts = keys[hit], texts[hit]
    return learning.indicators(keys, texts, DIMS)


def log_count_ratio(rows: list[np.ndarray], y: np.ndarray) -> np.ndarray:
    share = []
    for label in (1, 0):
        own = [r for r, t in zip(rows, y, strict=True) if t == label]
        c = SMOOTH + np.bincount(np.concatenate(own) if own else np.zeros(0, np.int64), minlength=DIMS)
        share.append(c / c.sum())
    return np.log(share[0] / share[1])


def dual_descent(rows: list[np.ndarray], y: np.ndarray, r: np.ndarray) -> tuple[np.ndarray, float]:
    """Weights on the scaled indicators and bias: L1 hinge loss, the rarer class weighed up to balance."""
    sign = np.where(y > 0, 1.0, -1.0)
    good = max(float((sign > 0).mean()), 1e-9) if len(sign) else 0.5
    upper = np.where(sign > 0, C * 0.5 / good, C * 0.5 / max(1 - good, 1e-9))
    w, b, a = np.zeros(DIMS), 0.0, np.zeros(len(rows))
    values = [r[x] for x in rows]
    norm = [float(v @ v) + 1.0 for v in values]
    shuffle = np.random.default_rng(7)
    for _ in range(EPOCHS):
        for i in shuffle.permutation(len(rows)).tolist():
            x, v = rows[i], values[i]
            slope = sign[i] * (float(w[x] @ v) + b) - 1
            new = min(max(a[i] - slope / norm[i], 0.0), upper[i])
            if new != a[i]:
                step = (new - a[i]) * sign[i]
                w[x] += step * v
                b += step
                a[i] = new
    size = np.abs(w[w != 0]).mean() if (w != 0).any() else 0.0
    return BLEND * w + (1 - BLEND) * size * (w != 0), b  # the mean size on the scaled indicators is naive Bayes itself


def train(rows: list[np.ndarray], y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(places, weights, [bias, slope, offset]) of the logistic curve of the margin."""
    if not len(rows):
        return np.zeros(0, np.int64), np.zeros(0), np.array([0.0, 0.0, 0.0])
    margins, truth = [], []
    for part in range(3):  # margins of rows that a model of the other two thirds has not seen
        inside = np.arange(len(rows)) % 3 != part
        own = [r for r, u in zip(rows, inside, strict=True) if u]
        ratio = log_count_ratio(own, y[inside])
        w, b = dual_descent(own, y[inside], ratio)
        scaled = w * ratio
        margins += [float(scaled[r].sum()) + b for r, u in zip(rows, inside, strict=True) if not u]
        truth += y[~inside].tolist()
    slope, offset = logistic_curve(np.array(margins), np.array(truth))
    ratio = log_count_ratio(rows, y)
    w, b = dual_descent(rows, y, ratio)
    scaled = w * ratio
    at = np.flatnonzero(scaled)
    return at, scaled[at], np.array([b, slope, offset])


def logistic_curve(m: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset by damped Newton steps, with smoothed targets so that separable margins stay finite."""
    good, bad = y.sum(), len(y) - y.sum()
    t = np.where(y > 0, (good + 1) / (good + 2), 1 / (bad + 2))
    x = np.stack([m, np.ones_like(m)], axis=1)
    v = np.array([1.0, 0.0])
    loss = lambda v: float(np.logaddexp(0, x @ v).sum() - t @ (x @ v))
    for _ in range(50):
        p = sigmoid(x @ v)
        g = x.T @ (p - t)
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-6 * np.eye(2)
        step, rate = np.linalg.solve(h, g), 1.0
        while rate > 1e-6 and loss(v - rate * step) > loss(v):
            rate /= 2
        v = v - rate * step
        if np.abs(rate * step).max() < 1e-9:
            break
    return float(v[0]), float(v[1])


def quality_scores(docs: DataFrame, labels: DataFrame, *, columns: list[str] | None = None, max_labels: int = learning.MAX_LABELS) -> DataFrame:
    """``columns`` of ``docs`` (default doc_id) and ``score``, from 0 to 1.

    Learns from labels outside the held-out quarter, from at most ``max_labels`` of them; other labels than 0 and 1 and those
    of null ids count as none. A null text scores as an empty one, and equal texts score alike. Rows that repeat come out as often;
    an empty table gives an empty one. A column ``score`` of ``docs`` is replaced. Without labels all scores are 0.5.
    """
    sample = learning.labelled_texts(docs, labels, "quality", ~learning.held_out(FOLDS, HELD_OUT), max_labels)
    places, weights, rest = learning.fit(sample, quality_features, train)
    bias, slope, offset = (float(x) for x in (*rest, 0.0, 0.0, 0.0)[:3])
    return learning.score(docs.drop("score"), quality_features, places, weights, DIMS, lambda m: sigmoid(slope * (m + bias) + offset), columns or ["doc_id"])


def op10_nb_support_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's quality score."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scores = quality_scores(docs, table(spark, sf_dir, "labels"))
    return scores.select("doc_id", learning.held_out(FOLDS, HELD_OUT).alias("held_out"), "score", (F.col("score") >= 0.7).cast("int").alias("predicted"))
