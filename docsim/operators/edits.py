"""Controlled edits: twins of documents after a known number of known changes.

Random places depend on the seed and the document alone, not on partitions or on any library's generator: they come from
MD5 digests, so that SQL can make the same ones. The places of i edits are among those of more, so that
curves over i are smooth.
"""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator, Sequence

import pyarrow as pa
from pyspark.sql import DataFrame

from docsim.functions.arrow import text_slices

WORDS = ("alpha", "beta", "gamma", "delta", "omega")


def uniform_places(length: int, edits: int) -> list[int]:
    """Places 1 to ``edits`` that cut ``length`` into equal parts, rounded down."""
    return [length * k // (edits + 1) for k in range(1, edits + 1)]


def draw(seed: int, key: int, k: int) -> int:
    """60 random bits for the k-th draw of a document."""
    return int(hashlib.md5(f"{seed}/{key}/{k}".encode()).hexdigest()[:15], 16)


def random_places(length: int, edits: int, seed: int, key: int) -> list[int]:
    """The first ``edits`` of one endless row of places for this seed and document."""
    return sorted(draw(seed, key, k) % (length + 1) for k in range(1, edits + 1))


def edit_text(text: str, kind: str, edits: int, *, spread: str = "random", seed: int = 0, key: int = 0, token: str = "a ", words: Sequence[str] = WORDS) -> str:
    """The twin of a text. ``insert`` puts ``token`` before characters, ``add`` puts words, ``remove`` takes words out."""
    if kind not in ("insert", "add", "remove") or spread not in ("random", "uniform"):
        raise ValueError("kind is insert, add or remove; spread is random or uniform")
    if edits < 1 or not text:
        return text
    if kind == "remove":
        parts = text.split(" ")
        if spread == "uniform":
            gone = {min(p, len(parts) - 1) for p in uniform_places(len(parts), edits)}
        else:
            gone = set(heapq.nsmallest(edits, range(len(parts)), key=lambda j: (draw(seed, key, j), j)))
        return " ".join(w for i, w in enumerate(parts) if i not in gone)
    places = uniform_places(len(text), edits) if spread == "uniform" else random_places(len(text), edits, seed, key)
    out, last = [], 0
    for i, p in enumerate(places):
        out += [text[last:p], token if kind == "insert" else words[(key + i) % len(words)] + " "]
        last = p
    return "".join([*out, text[last:]])


def edit(docs: DataFrame, kind: str, edits: int | Sequence[int], *, spread: str = "random", seed: int = 0, token: str = "a ", words: Sequence[str] = WORDS) -> DataFrame:
    """(doc_id, kind, spread, edits, seed, text_orig, text_edit): a twin of each document for each number of edits.

    A null text stays null on both sides; fewer words than removals leave an empty text.
    """
    steps = [edits] if isinstance(edits, int) else list(edits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text", (1 << 20) // len(steps) + 1):
                ids, texts = part.column("doc_id").to_pylist(), part.column("text").to_pylist()
                for i in steps:
                    twins = [t if t is None else edit_text(t, kind, i, spread=spread, seed=seed, key=k or 0, token=token, words=words) for k, t in zip(ids, texts, strict=True)]
                    n = len(ids)
                    columns = [pa.array(ids, pa.int64()), pa.array([kind] * n), pa.array([spread] * n), pa.array([i] * n, pa.int32()), pa.array([seed] * n, pa.int32()), part.column("text"), pa.array(twins, pa.string())]
                    yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "kind", "spread", "edits", "seed", "text_orig", "text_edit"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, kind string, spread string, edits int, seed int, text_orig string, text_edit string")
