"""Toxicity by FTRL-proximal logistic regression over hashed word n-grams and skip-grams.

A text is the set of its words and word stems (with how often they come), adjacent word pairs and pairs with
one word between, lower-cased, hashed to ``DIMS`` places. Each place has its own learning rate, which falls with the gradients it has seen,
and L1 keeps a place at exactly 0 until its gradients have added up to more than ``L1``: what one or two
texts hold never gets a weight, and the model that is sent out is a few hundred numbers.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import learning
from .common import table
from .kernels import LOWER, U64, PrefixHash, mix64, words

DIMS = 1 << 20
ALPHA, BETA, L1, L2 = 0.3, 1.0, 2.0, 0.5
EPOCHS = 4
FOLDS, HELD_OUT = 5, 0
#: Everything but ASCII letters, digits and bytes of longer characters separates words.
NOT_WORD = np.array([not (48 <= b < 58 or 65 <= b < 91 or 97 <= b < 123 or b >= 128) for b in range(256)])
_K1, _K2 = U64(0x9E3779B97F4A7C15), U64(0xC2B2AE3D27D4EB4F)


STEMS = range(4, 11)  # bytes at the front of a word that stand for its inflections
COUNTS, SHARES = (1, 2, 3, 5), (0.005, 0.01, 0.02, 0.04)
_OFFSETS = [(7919 * (i + 1)) for i in range(len(COUNTS) + len(SHARES))]


def _places(keys: np.ndarray) -> np.ndarray:
    return (keys & U64(DIMS - 1)).astype(np.int64)


def word_features(raw: np.ndarray, offsets: np.ndarray, wanted: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, place) of words and stems by how often they come, of pairs and of skip pairs; only ``wanted`` places where given.

    A word or stem sets one place for each count in COUNTS, and each share of the text's words in SHARES, that it
    reaches (a share only from two on), so that a chance compound weighs less than a habit.
    """
    lower = LOWER[raw]
    start, end, text = words(raw, offsets, NOT_WORD)
    ph = PrefixHash(lower)
    whole = mix64(ph.ranges(start, end) + (end - start).astype(U64))
    n_words = np.bincount(text, minlength=len(offsets) - 1)
    single, single_text = [whole], [text]
    for n in STEMS:
        long = end - start > n
        single.append(mix64(ph.ranges(start[long], start[long] + n) ^ U64(n * int(_K1) % 2**64)))
        single_text.append(text[long])
    keys, texts = [], []
    for gap, k in ((1, _K1), (2, _K2)):
        if len(whole) > gap:
            same = text[gap:] == text[:-gap]
            keys.append(mix64(whole[:-gap][same] * k + whole[gap:][same]))
            texts.append(text[gap:][same])
    base, base_text = np.concatenate(single), np.concatenate(single_text)
    if wanted is not None:
        near = np.zeros(DIMS, bool)
        for o in _OFFSETS:
            near |= np.roll(wanted, -o)
        hit = near[_places(base)]
        base, base_text = base[hit], base_text[hit]
    both, count = np.unique((base_text.astype(U64) << U64(32)) | _places(base).astype(U64), return_counts=True)
    at, of = (both & U64(0xFFFFFFFF)).astype(np.int64), (both >> U64(32)).astype(np.int64)
    share = count / np.maximum(n_words[of], 1)
    for o, ok in zip(_OFFSETS, [*(count >= c for c in COUNTS), *((share >= s) & (count > 1) for s in SHARES)], strict=True):
        keys.append((at[ok] + o).astype(U64))
        texts.append(of[ok])
    keys, texts = np.concatenate(keys), np.concatenate(texts)
    if wanted is not None:
        hit = wanted[_places(keys)]
        keys, texts = keys[hit], texts[hit]
    return learning.indicators(keys, texts, DIMS)


def sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -35, 35)))


def ftrl(rows: list[np.ndarray], y: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per-coordinate FTRL-proximal in EPOCHS passes: (places, weights, [bias])."""
    z, n = np.zeros(DIMS), np.zeros(DIMS)
    bias_z = bias_n = bias = 0.0
    for _ in range(EPOCHS):
        for x, t in zip(rows, y.tolist(), strict=True):
            zx, nx = z[x], n[x]
            root = np.sqrt(nx)
            w = np.where(np.abs(zx) > L1, (np.sign(zx) * L1 - zx) / ((BETA + root) / ALPHA + L2), 0.0)
            g = float(sigmoid(w.sum() + bias)) - t
            gg = g * g
            z[x] = zx + g - (np.sqrt(nx + gg) - root) / ALPHA * w
            n[x] = nx + gg
            step = (np.sqrt(bias_n + gg) - np.sqrt(bias_n)) / ALPHA
            bias_z, bias_n = bias_z + g - step * bias, bias_n + gg
            bias = -bias_z / ((BETA + np.sqrt(bias_n)) / ALPHA)
    at = np.flatnonzero(np.abs(z) > L1)
    w = (np.sign(z[at]) * L1 - z[at]) / ((BETA + np.sqrt(n[at])) / ALPHA + L2)
    return at, w, np.array([bias])


def toxicity_scores(docs: DataFrame, labels: DataFrame, *, columns: list[str] | None = None, max_labels: int = learning.MAX_LABELS) -> DataFrame:
    """``columns`` of ``docs`` (default doc_id) and ``score``, from 0 to 1.

    Learns from labels outside the held-out fifth, from at most ``max_labels`` of them; other labels than 0 and 1 and those of
    null ids count as none. A null text scores as an empty one, which is what the bias gives, and equal texts score alike.
    Rows that repeat come out as often; an empty table gives an empty one. A column ``score`` of ``docs`` is replaced.
    Without labels all scores are 0.5.
    """
    sample = learning.labelled_texts(docs, labels, "toxic", ~learning.held_out(FOLDS, HELD_OUT), max_labels)
    places, weights, rest = learning.fit(sample, word_features, ftrl)
    bias = float(rest[0])
    return learning.score(docs.drop("score"), word_features, places, weights, DIMS, lambda m: sigmoid(m + bias), columns or ["doc_id"])


def drop_toxic(docs: DataFrame, labels: DataFrame, threshold: float = 0.5) -> DataFrame:
    """The rows of ``docs`` whose score is below ``threshold``, with the columns that they had, also one named score."""
    held = {c: f"__kept_{c}" for c in docs.columns if c == "score"}
    rows = docs.withColumnsRenamed(held)
    out = toxicity_scores(rows, labels, columns=rows.columns).filter(F.col("score") < threshold).drop("score")
    return out.withColumnsRenamed({v: k for k, v in held.items()}).select(*docs.columns)


def op8_ftrl_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document's toxicity score."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scores = toxicity_scores(docs, table(spark, sf_dir, "labels"))
    return scores.select("doc_id", learning.held_out(FOLDS, HELD_OUT).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
