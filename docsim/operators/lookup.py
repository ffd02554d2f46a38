"""From one document to all that are like it, and to those who hold them."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docsim.functions.arrow import text_buffer, text_slices
from docsim.functions.kernels import Windows, distinct_runs

from .pairs import one_each, postings
from .signatures import signatures

#: Fingerprints of a query that are broadcast at most; a larger set of queries is joined by shuffle.
MAX_QUERY_ENTRIES = 1_000_000


def find_similar(index: DataFrame, query: DataFrame, t: float, *, sig: str = "sig") -> DataFrame:
    """(query_id, doc_id, inter, sim, cont): documents of ``index`` with resemblance or containment of at least t.

    ``query`` has the signatures looked for. They are broadcast while they are few, after a count; the index is not shuffled
    then. Rows that repeat a query's id count once (the signature of the least hash); where rows of the index repeat an
    id, the one most alike counts. Null ids and empty signatures find nothing.
    """
    asked = one_each(query, sig)
    wanted = asked.select(F.col("doc_id").alias("query_id"), F.size("sig").cast("long").alias("size_q"), F.explode("sig").alias("fp"))
    n = asked.agg(F.sum(F.size("sig")).alias("n")).first()["n"] or 0
    wanted = F.broadcast(wanted) if n <= MAX_QUERY_ENTRIES else wanted
    rows = index.filter(F.col("doc_id").isNotNull()).select("doc_id", F.xxhash64(sig).alias("row"), F.size(sig).cast("long").alias("size"), F.explode(sig).alias("fp"))
    met = rows.join(wanted, "fp").filter("doc_id <> query_id").dropDuplicates(["query_id", "doc_id", "row", "fp"])
    met = met.groupBy("query_id", "doc_id", "row").agg(F.count("*").alias("inter"), F.first("size").alias("size"), F.first("size_q").alias("size_q"))
    met = met.withColumn("sim", F.round(F.col("inter") / (F.col("size") + F.col("size_q") - F.col("inter")), 6)).withColumn("cont", F.round(F.col("inter") / F.col("size_q"), 6))
    best = met.groupBy("query_id", "doc_id").agg(F.max(F.struct("sim", "cont", "inter")).alias("b")).select("query_id", "doc_id", "b.inter", "b.sim", "b.cont")
    return best.filter((F.col("sim") >= t) | (F.col("cont") >= t))


def held_passages(docs: DataFrame, passages: DataFrame, t: float, *, w: int = 20) -> DataFrame:
    """(item_id, doc_id, inter, size_in, cont): documents that hold at least t of a passage's windows.

    ``passages`` has doc_id and text. While their windows number at most MAX_QUERY_ENTRIES they are sent to the tasks that
    fingerprint the documents, and only windows that some passage has leave a task; more of them are met by a shuffle.
    """
    own = one_each(signatures(passages, "exact", w))
    rows = own.select(F.col("doc_id").alias("item_id"), F.size("sig").cast("long").alias("size_in"), F.explode("sig").alias("fp"))
    n = own.agg(F.sum(F.size("sig")).alias("n")).first()["n"] or 0
    if n <= MAX_QUERY_ENTRIES:
        held = np.unique(np.array([r["fp"] for r in rows.select("fp").distinct().collect()], np.int64))
        found = filtered_windows(docs, held, w)
        rows = F.broadcast(rows)
    else:
        found = postings(signatures(docs, "exact", w)).select("doc_id", "fp")
    met = found.distinct().join(rows, "fp").groupBy("item_id", "doc_id").agg(F.count("*").alias("inter"), F.first("size_in").alias("size_in"))
    return met.withColumn("cont", F.round(F.col("inter") / F.col("size_in"), 6)).filter((F.col("cont") >= t) & F.col("doc_id").isNotNull())


def filtered_windows(docs: DataFrame, wanted: np.ndarray, w: int) -> DataFrame:
    """(doc_id, fp) of the documents' windows that are among ``wanted``, which is sorted."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text"):
                win = Windows(*text_buffer(part.column("text")), w)
                at = np.minimum(np.searchsorted(wanted, win.fp), max(len(wanted) - 1, 0))
                hit = wanted[at] == win.fp if len(wanted) else np.zeros(len(win.fp), bool)
                fp, text = distinct_runs(win.fp[hit], win.text[hit])
                yield pa.RecordBatch.from_arrays([part.column("doc_id").take(pa.array(text)), pa.array(fp)], names=["doc_id", "fp"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id long, fp long")


def holders(clusters: DataFrame, ownership: DataFrame, doc_id: int) -> DataFrame:
    """(user_id, doc_id): who owns the document or any member of its cluster."""
    own = clusters.filter(F.col("doc_id") == doc_id).select("cluster_id")
    members = clusters.join(own, "cluster_id", "left_semi").select("doc_id")
    wanted = members.union(clusters.sparkSession.range(1).select(F.lit(doc_id).cast("long").alias("doc_id"))).distinct()
    return ownership.join(wanted, "doc_id").select("user_id", "doc_id").distinct()
