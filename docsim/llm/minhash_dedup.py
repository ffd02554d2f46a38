"""Near-duplicates by MinHash bands, odd sketches and a check on whole shingle sets.

A document is the set of its distinct five-word shingles. Documents with equal sets form one class: sets are told equal by their
size and two independent 64-bit sums over all their shingles, so by 128 bits beside the size.
Each class gets ``SAMPLES`` MinHash values: the first ``BANDS * ROWS`` are its band keys, and all of
them are folded into an *odd sketch*, a bitmap in which each (place, value) flips one bit. The XOR of
two sketches has about ``bits / 2 * (1 - exp(-4 * samples * (1 - J) / bits))`` ones, which
tells high similarities apart well, so a pair is compared in full only where the count of ones
is within what similarity ``threshold - MARGIN`` gives.

Links are wanted for their components, so pairs are tried in steps. First each class meets
the one before it and the first one in each bucket. Then, in buckets that still hold several components,
each class meets the nearest few from other components by its sketches, then more of them, and at last
all that are near; pairs in one component can add nothing. No pairs within groups of copies are listed, and no bucket is cut off.
A bucket of more than BLOCK classes is cut into blocks, and each pair of blocks is a task's unit of work, so a hot bucket spreads
over the cluster.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.operators.clusters import connected_components
from docsim.session import drop_scratch, write_scratch

from .common import table, text_buffer, text_slices, tidy
from .kernels import LOWER, U64, mix64, segments, shingles, word_hashes

SHINGLE = 5
THRESHOLD = 75  # percent
BANDS, ROWS = 24, 3  # a pair at 0.75 shares no band with probability (1 - 0.75**3)**24, about 2e-6
SAMPLES = 1280
SKETCH_BITS = 5120
MARGIN = 0.068  # about 4.4 standard deviations of the estimate at 0.75
NEAREST = (4, None)  # candidates of other components for each class and bucket, step by step; at last all
BLOCK = 1024  # classes of a bucket that meet in one unit of work
_STEP = U64(0x9E3779B97F4A7C15)
_A = (mix64(np.arange(1, SAMPLES + 1, dtype=U64) * _STEP) >> U64(32)).astype(np.uint32) | np.uint32(1)
_B = mix64(np.arange(SAMPLES + 1, 2 * SAMPLES + 1, dtype=U64) * _STEP).astype(np.uint32)

FEATURES = "doc_id long, text_hash long, n_shingles long, node long, twin long, bands array<long>, sketch array<long>"


def most_ones(threshold: float = THRESHOLD / 100 - MARGIN) -> int:
    """The most ones that the XOR of two sketches has, on average, at this similarity."""
    return math.ceil(SKETCH_BITS / 2 * (1 - math.exp(-4 * SAMPLES * (1 - threshold) / SKETCH_BITS)))


def estimated_similarity(ones: np.ndarray) -> np.ndarray:
    rest = np.maximum(1 - 2 * np.asarray(ones) / SKETCH_BITS, 1e-9)
    return 1 + SKETCH_BITS / (4 * SAMPLES) * np.log(rest)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(hash, text) of the distinct shingles of each text, by text and hash."""
    h, text = shingles(*word_hashes(LOWER[raw], offsets), SHINGLE)
    order = np.lexsort((h, text))
    h, text = h[order], text[order]
    if len(h):
        keep = np.concatenate([[True], (h[1:] != h[:-1]) | (text[1:] != text[:-1])])
        h, text = h[keep], text[keep]
    return h, text


def min_hashes(h: np.ndarray, at: np.ndarray) -> np.ndarray:
    """SAMPLES minima for each run of ``h`` that begins at ``at``."""
    x = (h ^ (h >> U64(32))).astype(np.uint32)
    out = np.empty((SAMPLES, len(at)), np.uint32)
    for i in range(SAMPLES):
        out[i] = np.minimum.reduceat(x * _A[i] + _B[i], at)
    return out.T


def band_keys(mins: np.ndarray) -> np.ndarray:
    m = mins[:, : BANDS * ROWS].astype(U64).reshape(len(mins), BANDS, ROWS)
    key = np.broadcast_to(np.arange(1, BANDS + 1, dtype=U64) * _STEP, m.shape[:2]).copy()
    for r in range(ROWS):
        key = mix64(key ^ (m[:, :, r] + U64(r << 32)))
    return key


def odd_sketches(mins: np.ndarray) -> np.ndarray:
    """A row of SKETCH_BITS / 64 words for each row of minima."""
    bit = mix64(mins.astype(U64) + (np.arange(SAMPLES, dtype=U64) << U64(32))) % U64(SKETCH_BITS)
    at = np.arange(len(mins), dtype=np.int64)[:, None] * SKETCH_BITS + bit.astype(np.int64)
    odd = (np.bincount(at.ravel(), minlength=len(mins) * SKETCH_BITS) & 1).astype(np.uint8)
    return np.packbits(odd.reshape(len(mins), SKETCH_BITS), axis=1).view(U64)


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    words = SKETCH_BITS // 64
    for batch in batches:
        for part in text_slices(batch, "text"):
            n = part.num_rows
            h, text = shingle_sets(*text_buffer(part.column("text")))
            at = segments(text)
            count = np.zeros(n, np.int64)
            count[text[at]] = np.diff(np.concatenate([at, [len(h)]]))
            usable = np.zeros(n, bool)
            usable[text[at]] = True
            usable &= part.column("doc_id").is_valid().to_numpy(zero_copy_only=False)
            node, twin, bands, sketch = np.zeros(n, U64), np.zeros(n, U64), np.zeros((n, BANDS), U64), np.zeros((n, words), U64)
            if len(at):
                mins = min_hashes(h, at)
                where = text[at]
                node[where] = mix64(np.add.reduceat(mix64(h + _STEP), at) + count[where].astype(U64))
                twin[where] = mix64(np.add.reduceat(mix64(h * _STEP + U64(1)), at))
                bands[where], sketch[where] = band_keys(mins), odd_sketches(mins)
            off = lambda k: pa.array(np.arange(n + 1, dtype=np.int32) * k)
            yield pa.RecordBatch.from_arrays(
                [
                    part.column("doc_id"), part.column("text_hash"), pa.array(count), pa.array(node.view(np.int64), mask=~usable), pa.array(twin.view(np.int64), mask=~usable),
                    pa.ListArray.from_arrays(off(BANDS), pa.array(bands.view(np.int64).ravel())), pa.ListArray.from_arrays(off(words), pa.array(sketch.view(np.int64).ravel())),
                ],
                names=["doc_id", "text_hash", "n_shingles", "node", "twin", "bands", "sketch"],
            )


def sketch_ones(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: F.bit_count(x.bitwiseXOR(y))), F.lit(0), lambda s, x: s + x)


def _verify(percent: int):
    """Pairs with both texts in; the linked ones out."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text_b"):
                if part.num_rows == 0:
                    continue
                a, b = part.column("a").to_numpy(), part.column("b").to_numpy()
                nodes, first, inverse = np.unique(np.concatenate([a, b]), return_index=True, return_inverse=True)
                both = pa.concat_arrays([part.column("text_a"), part.column("text_b")]).take(pa.array(first))
                h, text = shingle_sets(*text_buffer(both))
                begin = np.searchsorted(text, np.arange(len(nodes) + 1))
                size = np.diff(begin)
                x, y = inverse[: len(a)], inverse[len(a) :]
                inter = np.array([np.isin(h[begin[i] : begin[i + 1]], h[begin[j] : begin[j + 1]], assume_unique=True, kind="sort").sum() for i, j in zip(x.tolist(), y.tolist(), strict=True)], np.int64)
                ok = 100 * inter >= percent * (size[x] + size[y] - inter)
                yield pa.RecordBatch.from_arrays([pa.array(a[ok]), pa.array(b[ok])], names=["a", "b"])

    return run


def _cross_pairs(limit: int, nearest: int | None):
    """(key, cell, side, node, component, sketch, bands) sorted by key and cell in; pairs of unlike components whose sketches are near out.

    A cell is a pair of blocks of a bucket, or one block alone; in a pair of blocks only classes of unlike ``side`` meet.
    ``nearest``: only so many for each class and cell, those with the fewest ones; None: all.
    """

    def ones(x: np.ndarray, y: np.ndarray) -> np.ndarray:
        return np.bitwise_count(x ^ y).sum(axis=-1, dtype=np.int32)

    def pairs(key, side, node, comp, sketch, bands):
        """One bucket: the largest component meets the others, and the others meet each other.

        A pair that shares several buckets comes from the first band that it shares.
        """
        names, inverse, size = np.unique(comp, return_inverse=True, return_counts=True)
        order = np.argsort(-size[inverse], kind="stable")
        side, node, inverse, sketch, bands = side[order], node[order], inverse[order], sketch[order], bands[order]
        split = bool((side != side[0]).any())
        rest = np.flatnonzero(inverse != inverse[0])
        step = max(1, (1 << 16) // len(node))
        for i in range(0, len(rest), step):
            r = rest[i : i + step]
            apart = ones(sketch[r][:, None, :], sketch[None, :, :])
            hit = (apart <= limit) & (inverse[r][:, None] != inverse[None, :])
            if split:
                hit &= side[r][:, None] != side[None, :]
            if nearest is None:
                hit &= np.arange(len(node))[None, :] < r[:, None]
            u, v = np.nonzero(hit)
            far, u = apart[u, v], r[u]
            common = bands[u] == bands[v]
            own = bands[u, common.argmax(axis=1)] == key
            u, v, far = u[own], v[own], far[own]
            if nearest is not None:
                order = np.lexsort((v, far, u))
                u, v = u[order], v[order]
                at = segments(u)
                rank = np.arange(len(u)) - np.repeat(at, np.diff(np.append(at, len(u))))
                u, v = u[rank < nearest], v[rank < nearest]
            yield node[u], node[v]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = None
        for batch in (*batches, None):
            if batch is not None:
                got = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(5)]
                got += [batch.column(i).flatten().to_numpy().view(U64).reshape(batch.num_rows, -1) for i in (5, 6)]
                held = got if held is None else [np.concatenate(p) for p in zip(held, got, strict=True)]
            if held is None or len(held[0]) == 0:
                continue
            at = np.flatnonzero(np.concatenate([[True], (held[0][1:] != held[0][:-1]) | (held[1][1:] != held[1][:-1])]))
            end = len(held[0]) if batch is None else int(at[-1])  # the last bucket may go on in the next batch
            out_a, out_b = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
            for i, j in zip(at.tolist(), [*at.tolist()[1:], len(held[0])], strict=True):
                if j <= end:
                    for u, v in pairs(held[0][i].view(U64), *(x[i:j] for x in held[2:])):
                        out_a.append(np.minimum(u, v))
                        out_b.append(np.maximum(u, v))
            held = [x[end:] for x in held]
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(out_a)), pa.array(np.concatenate(out_b))], names=["a", "b"])

    return run


def _told_apart(features: DataFrame, classes: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Both tables with nodes that stand for one class each: of several sets that share 64 bits, all but the first get another node."""
    shared = classes.groupBy("node").agg(F.count("*").alias("n")).filter("n > 1").select("node")
    if shared.isEmpty():
        return features, classes
    place = F.row_number().over(Window.partitionBy("node").orderBy("twin", "n_shingles"))
    names = classes.join(shared, "node").select("node", "twin", "n_shingles", F.when(place > 1, F.xxhash64("node", "twin", "n_shingles")).otherwise(F.col("node")).alias("__node"))
    given = lambda t: t.join(names, ["node", "twin", "n_shingles"], "left").withColumn("node", F.coalesce("__node", "node")).drop("__node").select(*t.columns)
    return write_scratch(given(features), "features"), write_scratch(given(classes), "classes")


def _cells(open_: DataFrame, sizes: DataFrame) -> DataFrame:
    """Rows of open buckets, one for each cell that the row's block takes part in. Buckets of one block have one cell."""
    blocks = F.ceil(F.col("n") / BLOCK).cast("int")
    rows = open_.join(sizes, "key").withColumn("m", blocks).withColumn("own", F.pmod(F.xxhash64("node"), F.col("m")).cast("int"))
    rows = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("m") - 1)))
    cell = F.least("own", "other") * F.col("m").cast("long") + F.greatest("own", "other")
    return rows.withColumn("cell", cell).withColumn("side", (F.col("own") > F.col("other")).cast("int")).drop("n", "m", "own", "other")


def near_duplicates(docs: DataFrame, *, percent: int = THRESHOLD) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) for each row of ``docs`` (``doc_id`` long, ``text``).

    Words are runs of anything but white space, A-Z in lower case. A null or empty text has the empty
    set and no links; with fewer than five words the whole sequence is the one shingle. Rows with equal
    sets are one component. A row without doc_id links with nothing: its component_id is
    null and it is kept. Repeated rows are kept or dropped alike, as doc_id says. An empty table
    gives an empty one. Shingles are compared as 64-bit hashes.
    """
    base = docs.select("doc_id", "text", F.xxhash64("text").alias("text_hash"))
    features = write_scratch(base.mapInArrow(tidy(_features), FEATURES), "features")
    first = F.min(F.struct("doc_id", "text_hash"))
    classes = features.filter("node is not null").groupBy("node", "twin", "n_shingles").agg(first.alias("f"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch"))
    classes = write_scratch(classes.select("node", "twin", "n_shingles", F.col("f.doc_id").alias("doc_id"), F.col("f.text_hash").alias("text_hash"), "bands", "sketch"), "classes")
    features, classes = _told_apart(features, classes)
    bucket = Window.partitionBy("key").orderBy("node")
    rows = classes.select("node", F.explode("bands").alias("key"))
    rows = rows.withColumn("prev", F.lag("node").over(bucket)).withColumn("next", F.lead("node").over(bucket)).filter("prev is not null or next is not null")
    members = write_scratch(rows.withColumn("head", F.min("node").over(bucket)).select("key", "node", "prev", "head"), "buckets")

    limit = most_ones(percent / 100 - MARGIN)
    tried = members.filter("prev is not null").select(F.explode(F.array("prev", "head")).alias("a"), F.col("node").alias("b")).distinct()
    sketches = classes.select("node", "sketch")
    tried = (
        tried.join(sketches.toDF("a", "sketch_a"), "a").join(sketches.toDF("b", "sketch_b"), "b")
        .filter(sketch_ones(F.col("sketch_a"), F.col("sketch_b")) <= limit).select("a", "b")
    )
    tried = write_scratch(tried, "tried")
    wanted = members.select("node").distinct().join(classes.select("node", "doc_id", "text_hash"), "node")
    texts = write_scratch(base.join(wanted, ["doc_id", "text_hash"]).select("node", "text"), "texts")

    def verified(pairs: DataFrame) -> DataFrame:
        joined = pairs.join(texts.toDF("b", "text_b"), "b").join(texts.toDF("a", "text_a"), "a").select("a", "b", "text_a", "text_b")
        return joined.mapInArrow(tidy(_verify(percent)), "a long, b long")

    links = write_scratch(connected_components(verified(tried), "a", "b"), "links")
    for nearest in NEAREST:
        labelled = members.select("key", "node").join(links, "node", "left").select("key", "node", F.coalesce("component", "node").alias("component"))
        mixed = labelled.groupBy("key").agg(F.min("component").alias("x"), F.max("component").alias("y"), F.count("*").alias("n")).filter("x < y").select("key", "n")
        open_ = _cells(labelled, mixed).join(classes, "node").select("key", "cell", "side", "node", "component", "sketch", "bands")
        crossing = open_.repartition("key", "cell").sortWithinPartitions("key", "cell").mapInArrow(tidy(_cross_pairs(limit, nearest)), "a long, b long").distinct()
        crossing = write_scratch(crossing.join(tried, ["a", "b"], "left_anti"), "crossing")
        tried = tried.union(crossing)
        more = write_scratch(verified(crossing), "more")
        if more.isEmpty():
            continue
        edges = links.select(F.col("node").alias("a"), F.col("component").alias("b")).union(more)
        before, links = links, write_scratch(connected_components(edges, "a", "b"), "links")
        drop_scratch(before)
        drop_scratch(more)
    for done in (members, texts, tried):  # the result reads features, classes and links alone
        drop_scratch(done)

    owner = classes.select("node", "doc_id").join(links, "node", "left").select("node", "doc_id", F.coalesce("component", "node").alias("component"))
    smallest = owner.groupBy("component").agg(F.min("doc_id").alias("component_id"))
    owner = owner.select("node", "component").join(smallest, "component").select("node", "component_id")
    out = features.select("doc_id", "n_shingles", "node").join(owner, "node", "left")
    component = F.coalesce("component_id", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), (component.eqNullSafe(F.col("doc_id"))).alias("kept"))


def op3_odd_sketch_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Components of documents with at least three quarters of their shingles in common."""
    return near_duplicates(table(spark, sf_dir, "documents"))
