"""Pairs looked at on their whole texts: windows in common and edit distances, each pair of different texts once.

Window sets take eight bytes for each byte of text, so they are never stored or shuffled: the texts are, and sets are made
where two texts meet. Documents of equal text form a class, and a pair of classes is looked at once, however many
pairs of documents it stands for.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docsim.functions.arrow import text_buffer, text_slices
from docsim.functions.kernels import Spec, Windows
from docsim.functions.measures import bottomk_union_estimate, levenshtein
from docsim.session import drop_scratch, write_scratch

from .pairs import SCORED, candidates, expand, with_signatures
from .signatures import multi_signatures


def text_heads(pairs: DataFrame, docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """((doc_id, head) of the documents of ``pairs``, (head, text)): head is the smallest of them that has the same text.

    Of rows that repeat a doc_id the least text counts. Texts are told equal by 128 bits.
    """
    ids = pairs.select(F.col("doc_a").alias("doc_id")).union(pairs.select("doc_b")).distinct()
    own = docs.join(ids, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    own = write_scratch(own.withColumns({"k1": F.xxhash64("text"), "k2": F.xxhash64(F.lit(1), "text")}), "texts")
    first = own.groupBy("k1", "k2").agg(F.min("doc_id").alias("head"))
    heads = write_scratch(own.select("doc_id", "k1", "k2").join(first, ["k1", "k2"]).select("doc_id", "head"), "heads")
    texts = own.select(F.col("doc_id").alias("head"), "text").join(heads.filter("doc_id = head").select("head"), "head")
    return heads, texts


def compared(met: DataFrame, texts: DataFrame, run, schema: str) -> DataFrame:
    """``met`` (a, b) with their texts given to ``run`` as (a, b, text_a, text_b), in order of a.

    Only the text of b travels with the pair; that of a is sent once to where its pairs are.
    """
    held = met.join(texts.toDF("b", "text_b"), "b").join(texts.toDF("a", "text_a"), "a").select("a", "b", "text_a", "text_b")
    return held.mapInArrow(run, schema)


def on_heads(pairs: DataFrame, docs: DataFrame, run, schema: str) -> DataFrame:
    """``pairs`` with ``a`` and ``b``, the heads of their texts, and what ``run`` tells of each two unlike texts, nulls for equal ones."""
    heads, texts = text_heads(pairs, docs)
    x, y = (heads.select(F.col("doc_id").alias(f"doc_{n}"), F.col("head").alias(f"head_{n}")) for n in "ab")
    both = pairs.join(x, "doc_a").join(y, "doc_b").withColumns({"a": F.least("head_a", "head_b"), "b": F.greatest("head_a", "head_b")}).drop("head_a", "head_b")
    both = write_scratch(both, "pairs")
    told = write_scratch(compared(both.filter("a <> b").select("a", "b").distinct(), texts, run, schema), "told")
    drop_scratch(texts)
    return both.join(told, ["a", "b"], "left")


WINDOWS_TOLD = "a long, b long, inter long, size_a long, size_b long"


def windows_in_common(w: int):
    """(a, b, text_a, text_b) in; numbers of distinct windows of both, of a and of b out."""

    def sets(column: pa.Array) -> list[np.ndarray]:
        win = Windows(*text_buffer(column), w)
        out = []
        for i, n in zip(win.first.tolist(), win.counts.tolist(), strict=True):
            fp = np.sort(win.fp[i : i + n])
            out.append(fp[np.concatenate([[True], fp[1:] != fp[:-1]])] if n else fp)
        return out

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text_b"):
                if part.num_rows == 0:
                    continue
                b, left, texts_a = sets(part.column("text_b")), part.column("a").to_numpy(), part.column("text_a")
                inter, size, own, last = [], [], np.zeros(0, np.int64), None
                for i, (name, other) in enumerate(zip(left.tolist(), b, strict=True)):
                    if name != last:  # pairs of one text follow each other
                        own, last = sets(texts_a.slice(i, 1))[0], name
                    inter.append(len(np.intersect1d(own, other, assume_unique=True)))
                    size.append(len(own))
                columns = [part.column("a"), part.column("b"), pa.array(inter, pa.int64()), pa.array(size, pa.int64()), pa.array([len(x) for x in b], pa.int64())]
                yield pa.RecordBatch.from_arrays(columns, names=["a", "b", "inter", "size_a", "size_b"])

    return run


def edit_distances(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(a, b, text_a, text_b) in, (a, b, distance) out; null where a text is."""
    for batch in batches:
        for part in text_slices(batch, "text_b"):
            texts = zip(part.column("text_a").to_pylist(), part.column("text_b").to_pylist(), strict=True)
            far = [None if x is None or y is None else levenshtein(x, y) for x, y in texts]
            yield pa.RecordBatch.from_arrays([part.column("a"), part.column("b"), pa.array(far, pa.int64())], names=["a", "b", "distance"])


#: Entries of the signatures that tell which texts have their full sets compared, and how rarely a pair may miss that.
SKETCH, MISS = 100, 1e-9


def least_estimate(t: float, k: int = SKETCH, miss: float = MISS) -> float:
    """The share of k entries that a pair of resemblance t or more has in common but for a probability of at most ``miss``."""
    below, m = 0.0, 0
    while m < k and (below := below + math.comb(k, m) * t**m * (1 - t) ** (k - m)) <= miss:
        m += 1
    return m / k


def exact_pairs(docs: DataFrame, t: float, *, w: int = 20) -> DataFrame:
    """(doc_a, doc_b, inter, size_a, size_b, sim) of documents with at least t of all their windows in common.

    Texts meet by their SKETCH smallest fingerprints, at a share below t that a pair at t falls short of with a probability of at
    most MISS (two texts of at most SKETCH windows together are told exactly), and what meets is counted on full sets. Of rows that repeat a
    doc_id the text of the least hash counts; null ids and texts without windows are in no pair.
    """
    keys = {"k1": F.xxhash64("text"), "k2": F.xxhash64(F.lit(1), "text")}
    base = docs.filter("doc_id is not null").select("doc_id", "text").withColumns(keys)
    spec = Spec("bottomk", w, SKETCH)
    sigs = multi_signatures(base.select(F.struct("doc_id", "k1", "k2").alias("id"), "text"), [spec], id_col="id")
    sigs = write_scratch(sigs.select("id.*", F.col(spec.name).alias("sig")).filter(F.size("sig") > 0), "signatures")
    own = sigs.groupBy("doc_id").agg(F.min(F.struct("k1", "k2")).alias("k")).select("doc_id", "k.k1", "k.k2")
    first = own.groupBy("k1", "k2").agg(F.min("doc_id").alias("head"), F.count("*").alias("n"))
    members = write_scratch(own.join(first, ["k1", "k2"]).select("head", "doc_id", "k1", "k2", "n"), "members")
    heads = members.filter("doc_id = head")
    one = write_scratch(sigs.join(heads.select("doc_id", "k1", "k2"), ["doc_id", "k1", "k2"]).select("doc_id", "sig").dropDuplicates(["doc_id"]), "classes")
    drop_scratch(sigs)

    low = least_estimate(t)
    near = with_signatures(candidates(one, low), one).filter(bottomk_union_estimate("sig_a", "sig_b", SKETCH) >= low - 1e-9)
    several = heads.filter("n > 1").select(F.col("doc_id").alias("a"), F.col("doc_id").alias("b"))  # for their sizes
    met = write_scratch(near.select(F.col("doc_a").alias("a"), F.col("doc_b").alias("b")).union(several), "met")
    drop_scratch(one)
    wanted = met.select(F.col("a").alias("doc_id")).union(met.select("b")).distinct().join(heads.select("doc_id", "k1", "k2"), "doc_id")
    texts = base.join(wanted, ["doc_id", "k1", "k2"]).select(F.col("doc_id").alias("head"), "text").dropDuplicates(["head"])
    texts = write_scratch(texts, "texts")
    told = write_scratch(compared(met, texts, windows_in_common(w), WINDOWS_TOLD), "told")
    for done in (met, texts):
        drop_scratch(done)

    sim = F.round(F.try_divide(F.col("inter"), F.col("size_a") + F.col("size_b") - F.col("inter")), 6)
    scored = told.withColumn("sim", sim)
    found = scored.filter((F.col("a") != F.col("b")) & (F.col("sim") >= t)).withColumnsRenamed({"a": "doc_a", "b": "doc_b"})
    same = scored.filter("a = b").select(F.col("a").alias("head"), F.col("size_a").alias("size"), "inter", "sim")
    return expand(found.select(*SCORED), members.select("head", "doc_id"), same).select(*SCORED)
