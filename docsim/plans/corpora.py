"""Corpora for the experiments, taken from the table of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.operators.pairs import limit_df, matched, one_each, postings
from docsim.operators.signatures import signatures
from docsim.sources.tables import documents

#: The research corpus: at most so many documents, picked from the longest distinct texts, read so many at a time.
SIZE, LONGEST, OVERLAP, WINDOW = 100, 220, 0.2, 20


def research_ids(spark: SparkSession, sf_dir: str) -> list[int]:
    """Longest distinct texts first, each kept if at most a fifth of its windows, or of those of a kept one, are in both.

    The pick depends on its own earlier picks, so it is made on the driver, over LONGEST documents at a time until SIZE are
    kept or the table ends; the driver sees ids and which of them clash, never texts or windows. Null texts and
    null ids are left out.
    """
    docs = documents(spark, sf_dir).select("doc_id", "text").filter("doc_id is not null and text is not null")
    keyed = docs.select("doc_id", F.octet_length("text").alias("bytes"), F.sha2("text", 256).alias("digest"))
    distinct = keyed.groupBy("digest", "bytes").agg(F.min("doc_id").alias("doc_id")).filter(F.col("bytes") >= WINDOW)
    kept: list[int] = []
    after = F.lit(True)
    while True:
        top = distinct.filter(after).orderBy(F.desc("bytes"), "doc_id").limit(LONGEST).collect()
        ids = [r["doc_id"] for r in top]
        if not ids:
            return kept
        sets = one_each(signatures(docs.filter(F.col("doc_id").isin(kept + ids)), "exact", WINDOW))
        met = matched(limit_df(postings(sets), None)).filter(F.col("inter") > OVERLAP * F.least("size_a", "size_b"))
        clash: dict[int, set[int]] = {}
        for r in met.select("doc_a", "doc_b").collect():  # at most (SIZE + LONGEST) ** 2 / 2
            clash.setdefault(r["doc_a"], set()).add(r["doc_b"])
            clash.setdefault(r["doc_b"], set()).add(r["doc_a"])
        for i in ids:
            if len(kept) < SIZE and not clash.get(i, set()).intersection(kept):
                kept.append(i)
        if len(kept) == SIZE or len(top) < LONGEST:
            return kept
        last = top[-1]
        after = (F.col("bytes") < last["bytes"]) | ((F.col("bytes") == last["bytes"]) & (F.col("doc_id") > last["doc_id"]))


def research_corpus(spark: SparkSession, sf_dir: str, ids: list[int] | None = None) -> DataFrame:
    """(rank, doc_id, bytes, text): unlike documents, rank rising with size; ``ids`` where they were picked before."""
    docs = documents(spark, sf_dir).filter(F.col("doc_id").isin(research_ids(spark, sf_dir) if ids is None else ids)).dropDuplicates(["doc_id"]).select("doc_id", F.octet_length("text").cast("long").alias("bytes"), "text")
    return docs.withColumn("rank", F.row_number().over(Window.orderBy("bytes", "doc_id"))).select("rank", "doc_id", "bytes", "text")


#: The few longer documents of the short collection: a band of sizes that holds about one in 33 of them.
LONGER = (5000, 5250)


def short_collection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents of 600 to 1500 bytes and some longer ones, those of LONGER bytes."""
    docs = documents(spark, sf_dir, min_bytes=600, max_bytes=LONGER[1])
    return docs.filter((F.octet_length("text") <= 1500) | (F.octet_length("text") >= LONGER[0])).select("doc_id", "text")


def mid_collection(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents of 2 to 4 KB and those above 10 KB."""
    docs = documents(spark, sf_dir, min_bytes=2000)
    return docs.filter((F.octet_length("text") <= 4000) | (F.octet_length("text") > 10000)).select("doc_id", "text")


def size_ranks(docs: DataFrame) -> DataFrame:
    """(rank, doc_id, bytes): places by size, then id, without bringing the collection into one task.

    Sizes are few against rows: rows are counted by size, running totals of these counts say where each size begins, and
    rows are numbered within their size, in buckets of ids so that a size that very many documents have is split too.
    """
    rows = docs.select("doc_id", F.octet_length("text").cast("long").alias("bytes")).withColumn("b", F.shiftright("doc_id", 16))
    cells = rows.groupBy("bytes", "b").agg(F.count("*").alias("n"))
    within = Window.partitionBy("bytes").orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    sizes = rows.groupBy("bytes").agg(F.count("*").alias("n"))
    ahead = sizes.select("bytes", F.coalesce(F.sum("n").over(Window.orderBy("bytes").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    cells = cells.select("bytes", "b", F.coalesce(F.sum("n").over(within), F.lit(0)).alias("ahead")).join(ahead, "bytes")
    own = F.row_number().over(Window.partitionBy("bytes", "b").orderBy("doc_id"))
    return rows.withColumn("own", own).join(cells, ["bytes", "b"]).select((F.col("before") + F.col("ahead") + F.col("own")).cast("int").alias("rank"), "doc_id", "bytes")


def quarters(docs: DataFrame) -> DataFrame:
    """(doc_id, part, text): four parts of each document by characters."""
    n = F.char_length("text")
    cut = lambda k: F.floor(n * k / 4).cast("int")
    parts = F.array(*[F.struct(F.lit(k).alias("part"), F.substring(F.col("text"), cut(k) + 1, cut(k + 1) - cut(k)).alias("text")) for k in range(4)])
    return docs.select("doc_id", F.explode(parts).alias("p")).select("doc_id", "p.part", "p.text")


def long_corpus(spark: SparkSession, sf_dir: str, max_bytes: int | None = None) -> DataFrame:
    """(doc_id, source, text): the documents of each source joined, to see how cost grows with size."""
    docs = documents(spark, sf_dir).groupBy("source").agg(F.min("doc_id").alias("doc_id"), F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("doc_id", "text"))), lambda x: x["text"]), "\n").alias("text"))
    return docs.withColumn("text", F.substring("text", 1, max_bytes)) if max_bytes else docs
