"""Signatures of documents: one narrow Arrow pass over (id, text), however many methods are asked for."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docsim.functions.arrow import list_array, text_buffer, text_slices
from docsim.functions.kernels import PROPERTIES, Spec, Windows, chunk_table, signature, word_windows


def multi_signatures(docs: DataFrame, specs: Sequence[Spec], *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, n_bytes, and for each spec its sorted ``sig`` column named by ``Spec.name``).

    Windows are fingerprinted once for each width. A null text, or one shorter than the width, has an
    empty signature. Filters belong before this call: nothing is pushed through an Arrow pass.
    """
    specs = list(specs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, text_col):
                raw, offsets = text_buffer(part.column(text_col))
                columns = {id_col: part.column(id_col), "n_bytes": pa.array(np.diff(offsets))}
                held: dict[tuple[int, str], Windows] = {}
                for s in specs:
                    win = held.get((s.w, s.fingerprint)) or held.setdefault((s.w, s.fingerprint), Windows(raw, offsets, s.w, s.fingerprint))
                    columns[s.name] = list_array(*signature(win, s))
                yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    kind = docs.schema[id_col].dataType.simpleString()
    schema = f"`{id_col}` {kind}, n_bytes long, " + ", ".join(f"`{s.name}` array<long>" for s in specs)
    return docs.select(id_col, text_col).mapInArrow(run, schema)


def signatures(docs: DataFrame, method: str, w: int = 20, n: int = 100, *, id_col: str = "doc_id", text_col: str = "text", unit: str = "byte", fingerprint: str = "auto", **options) -> DataFrame:
    """(doc_id, n_windows, sig) by one method; ``unit='word'`` takes w adjacent words and the method exact."""
    if unit == "word":
        if method != "exact":
            raise ValueError("word shingles are offered as full sets")
        return word_shingles(docs, w, id_col=id_col, text_col=text_col)
    spec = Spec(method, w, n, fingerprint=fingerprint, **options)
    out = multi_signatures(docs, [spec], id_col=id_col, text_col=text_col)
    return out.select(id_col, F.greatest(F.col("n_bytes") - w + 1, F.lit(0)).alias("n_windows"), F.col(spec.name).alias("sig"))


def word_shingles(docs: DataFrame, k: int = 5, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, n_windows, sig): the distinct runs of k adjacent words. Null texts and those of fewer words have none."""
    if k < 1:
        raise ValueError("a shingle has at least one word")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, text_col):
                v, c = word_windows(*text_buffer(part.column(text_col)), k)
                yield pa.RecordBatch.from_arrays([part.column(id_col), pa.array(c), list_array(v, c)], names=[id_col, "n_windows", "sig"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, n_windows long, sig array<long>")


def chunks(docs: DataFrame, w: int = 20, n: int = 100, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(doc_id, chunk_no, start, len, hash): content-defined chunks, which cover the text's bytes in order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, text_col):
                raw, offsets = text_buffer(part.column(text_col))
                text, number, start, size, digest = chunk_table(Windows(raw, offsets, w), n)
                ids = part.column(id_col).take(pa.array(text))
                yield pa.RecordBatch.from_arrays([ids, pa.array(number.astype(np.int32)), pa.array(start), pa.array(size), pa.array(digest)], names=[id_col, "chunk_no", "start", "len", "hash"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {kind}, chunk_no int, start long, len long, hash long")


def aligned_chunks(cut: DataFrame, pairs: DataFrame) -> DataFrame:
    """(doc_a, doc_b, start_a, start_b, len): byte ranges of two documents that are equal because their chunk hashes are.

    ``cut`` is a chunk table, ``pairs`` names the documents to align.
    """
    a = cut.select(F.col("doc_id").alias("doc_a"), F.col("start").alias("start_a"), "len", "hash")
    b = cut.select(F.col("doc_id").alias("doc_b"), F.col("start").alias("start_b"), "len", "hash")
    return pairs.select("doc_a", "doc_b").join(a, "doc_a").join(b, ["doc_b", "len", "hash"]).select("doc_a", "doc_b", "start_a", "start_b", "len")


def exact_copies(docs: DataFrame) -> DataFrame:
    """(doc_id, copy_id, members): copy_id is the smallest id with the same bytes.

    A null text counts as an empty one. Rows that repeat an id count each; null ids make no copy_id but are counted.
    """
    keyed = docs.select("doc_id", F.sha2(F.coalesce("text", F.lit("")), 256).alias("digest"))
    groups = keyed.groupBy("digest").agg(F.min("doc_id").alias("copy_id"), F.count("*").alias("members"))
    return keyed.join(groups, "digest").select("doc_id", "copy_id", "members")


def catalyst_signature(docs: DataFrame, w: int, *, modulo: int | None = None, digest: str = "xxhash64") -> DataFrame:
    """(doc_id, n_windows, sig) in JVM expressions alone: windows are slices of BINARY, hashed by xxhash64 or MD5.

    For SQL users and as a check: some thirty times slower than the Arrow pass.
    """
    data = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    size = F.octet_length(data)
    def value(i):
        window = F.substring(F.col("__b"), i, F.lit(w))
        if digest == "md5":
            return F.conv(F.substring(F.md5(window), 1, 15), 16, 10).cast("long")
        return F.shiftrightunsigned(F.xxhash64(window), 1)

    all_ = F.array_distinct(F.transform(F.sequence(F.lit(1), F.col("__n").cast("int")), value))
    rows = docs.select("doc_id", data.alias("__b"), F.greatest(size - w + 1, F.lit(0)).cast("long").alias("__n"))
    sig = F.when(F.col("__n") > 0, all_).otherwise(F.array().cast("array<bigint>"))
    if modulo:
        sig = F.filter(sig, lambda x: x % modulo == 0)
    return rows.select("doc_id", F.col("__n").alias("n_windows"), F.array_sort(sig).alias("sig"))


def corpus_signature(sigs: DataFrame, group: str, n: int) -> DataFrame:
    """The bottom-n signature of the union of each group's documents, from their own: sets merge without their texts."""
    fps = sigs.select(group, F.explode("sig").alias("fp")).distinct()
    from pyspark.sql import Window

    low = fps.withColumn("r", F.row_number().over(Window.partitionBy(group).orderBy("fp"))).filter(F.col("r") <= n)
    return low.groupBy(group).agg(F.array_sort(F.collect_list("fp")).alias("sig"))


def corpus_vector(sigs: DataFrame, group: str) -> DataFrame:
    """(group, pos, val): the min-hash vector of the union of each group's documents, by the least value at each place."""
    return sigs.select(group, F.posexplode("sig").alias("pos", "val")).groupBy(group, "pos").agg(F.min("val").alias("val"))


def method_properties(docs: DataFrame, w: int = 20, n: int = 10) -> DataFrame:
    """(method, docs, signature_size, similarity, containment): what the signatures of whole documents and of their first quarters show.

    ``docs`` counts documents with at least n windows in the first quarter. Over these, ``signature_size`` is fixed if all signatures have one size,
    ``similarity`` holds if there are signatures to compare, ``containment`` if on average at least
    three quarters of a first quarter's signature are in the whole one's. Null texts count as empty ones.
    """
    specs = [Spec(m, w, n) for m in PROPERTIES]
    text = F.coalesce("text", F.lit(""))
    quarter = F.substring(text, F.lit(1), F.floor(F.char_length(text) / 4).cast("int"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text"):
                whole, first = (Windows(*text_buffer(part.column(c)), w) for c in ("text", "quarter"))
                distinct = np.bincount(first.distinct[1], minlength=part.num_rows)
                columns: list[list] = [[], [], [], []]
                for s in specs:
                    (x, nx), (y, ny) = signature(whole, s), signature(first, s)
                    ends_x, ends_y = np.cumsum(nx), np.cumsum(ny)
                    for i in np.flatnonzero(distinct >= n).tolist():
                        one, two = x[ends_x[i] - nx[i] : ends_x[i]], y[ends_y[i] - ny[i] : ends_y[i]]
                        held = int((one == two).sum()) if s.method == "minhash" else len(np.intersect1d(one, two, assume_unique=True))
                        for column, value in zip(columns, (s.method, len(one), len(two), held), strict=True):
                            column.append(value)
                yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.string()), *(pa.array(c, pa.int64()) for c in columns[1:])], names=["method", "size", "part", "held"])

    seen = docs.select(text.alias("text"), quarter.alias("quarter")).mapInArrow(run, "method string, size long, part long, held long")
    fixed = F.when(F.min("size") == F.max("size"), "fixed").otherwise("variable")
    return seen.groupBy("method").agg(F.count("*").alias("docs"), fixed.alias("signature_size"), (F.max("size") > 0).alias("similarity"), (F.avg(F.try_divide("held", "part")) >= 0.75).alias("containment"))


def recommend(docs: DataFrame, target: int = 100, w: int = 20) -> DataFrame:
    """One row of parameters: width w, rate n so that a mean document keeps about ``target`` fingerprints, size n."""
    mean = F.avg(F.octet_length("text"))
    rate = F.greatest(F.lit(1), F.round(mean / target)).cast("long")
    return docs.agg(F.round(mean, 3).alias("mean_bytes"), F.lit(w).alias("w"), rate.alias("rate_n"), F.lit(target).alias("size_n"))
