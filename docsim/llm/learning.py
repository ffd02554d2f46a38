"""What the two trained scorers share: labelled samples, hashed indicators, training in one task."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import text_buffer, text_slices, tidy

#: Labelled rows that a model is fitted on at most, the first by a hash of doc_id. A task holds them all.
MAX_LABELS = 8_000
#: Text bytes that features are made of at a time: a byte takes up to 70 bytes of keys while they are sorted.
FEATURE_BYTES = 1 << 18

Features = Callable[[np.ndarray, np.ndarray], tuple[np.ndarray, np.ndarray]]


def id_remainder(parts: int) -> Column:
    return F.crc32(F.col("doc_id").cast("string")) % parts


def held_out(parts: int, remainder: int) -> Column:
    """Whether a document is kept from training; a null id is not."""
    return F.coalesce(id_remainder(parts) == remainder, F.lit(False))


def labelled_texts(docs: DataFrame, labels: DataFrame, label: str, learn: Column, max_labels: int = MAX_LABELS) -> DataFrame:
    """(order, text, y) of at most ``max_labels`` labelled documents that satisfy ``learn``.

    An id labelled more than once counts once, with its highest label. The ids are a bounded broadcast.
    """
    chosen = labels.filter(F.col(label).isin(0, 1) & F.col("doc_id").isNotNull()).filter(learn).groupBy("doc_id").agg(F.max(label).alias("y"))
    chosen = chosen.withColumn("order", F.xxhash64("doc_id")).orderBy("order", "doc_id").limit(max_labels)
    met = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    one = met.groupBy("doc_id", "order", "y").agg(F.min("text").alias("text"))  # repeated rows count once: the bound holds for texts too
    return one.select("order", "text", F.col("y").cast("int").alias("y"))


def indicators(keys: np.ndarray, text: np.ndarray, dims: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (text, place) of hashed features; dims is a power of two."""
    both = np.unique((text.astype(np.uint64) << np.uint64(32)) | (keys & np.uint64(dims - 1)))
    return (both >> np.uint64(32)).astype(np.int64), (both & np.uint64(0xFFFFFFFF)).astype(np.int64)


def fit(sample: DataFrame, features: Features, train: Callable[[list[np.ndarray], np.ndarray], tuple[np.ndarray, np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Train in one task of bounded input, in an order that does not depend on partitions.

    ``train`` gets each text's feature places and the labels, and gives places, weights and a few
    numbers beside; only these come to the driver.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[np.ndarray] = []
        y: list[int] = []
        order: list[int] = []
        for batch in batches:
            for part in text_slices(batch, "text", FEATURE_BYTES):
                if part.num_rows == 0:
                    continue
                text, place = features(*text_buffer(part.column("text")))
                cuts = np.searchsorted(text, np.arange(part.num_rows + 1))
                rows += [place[a:b].astype(np.int32) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]
                y += part.column("y").to_pylist()
                order += part.column("order").to_pylist()
        ranked = sorted(range(len(rows)), key=lambda i: (order[i], y[i], len(rows[i])))
        places, weights, rest = train([rows[i] for i in ranked], np.array([y[i] for i in ranked], np.float64))
        yield pa.RecordBatch.from_arrays([pa.array([x.tobytes()], pa.binary()) for x in (places.astype(np.int64), weights.astype(np.float64), rest.astype(np.float64))], names=["places", "weights", "rest"])

    got = sample.repartition(1).mapInArrow(tidy(run), "places binary, weights binary, rest binary").collect()
    if not got:
        return np.zeros(0, np.int64), np.zeros(0), np.zeros(2)
    return np.frombuffer(got[0]["places"], np.int64), np.frombuffer(got[0]["weights"]), np.frombuffer(got[0]["rest"])


def score(docs: DataFrame, features: Features, places: np.ndarray, weights: np.ndarray, dims: int, finish: Callable[[np.ndarray], np.ndarray], columns: list[str], name: str = "score") -> DataFrame:
    """``columns`` of ``docs`` and the score of each text; weights travel with the task, sparse."""
    kept = docs.select(*columns, "text") if "text" not in columns else docs.select(*columns)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.zeros(dims)
        table[places] = weights
        wanted = table != 0
        for batch in batches:
            for part in text_slices(batch, "text", FEATURE_BYTES):
                text, place = features(*text_buffer(part.column("text")), wanted)
                margin = np.bincount(text, weights=table[place], minlength=part.num_rows) if len(text) else np.zeros(part.num_rows)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in columns), pa.array(finish(margin))], names=[*columns, name])

    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in kept.select(*columns).schema.fields)
    return kept.mapInArrow(tidy(run), f"{fields}, {name} double")
