"""Sources: tables of documents, web pages as text, conversations as documents, a store of signatures."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def documents(spark: SparkSession, sf_dir: str, *, min_bytes: int | None = None, max_bytes: int | None = None) -> DataFrame:
    """(doc_id, text) with a size band in bytes. ``n_chars`` bounds that follow from it reach the Parquet reader."""
    docs = read_table(spark, sf_dir, "documents")
    if min_bytes is not None:
        docs = docs.filter(F.col("n_chars") >= -(-min_bytes // 4)).filter(F.octet_length("text") >= min_bytes)
    if max_bytes is not None:
        docs = docs.filter(F.col("n_chars") <= max_bytes).filter(F.octet_length("text") <= max_bytes)
    return docs


def text_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, path, text) of whole text files; ids are hashes of paths."""
    return spark.read.text(path, wholetext=True).select(F.shiftrightunsigned(F.xxhash64(F.input_file_name()), 1).alias("doc_id"), F.input_file_name().alias("path"), F.col("value").alias("text"))


#: Named character references of plain pages, the ampersand last.
REFERENCES = {"&nbsp;": " ", "&lt;": "<", "&gt;": ">", "&quot;": '"', "&#39;": "'", "&apos;": "'", "&copy;": "©", "&middot;": "·", "&amp;": "&"}


def page_texts(pages: DataFrame) -> DataFrame:
    """(doc_id, text): pages without scripts, styles, comments and tags, REFERENCES decoded, white space joined. A null page has a null text."""
    text = F.regexp_replace("html", r"(?is)<(script|style)\b.*?</\1\s*>|<!--.*?-->", " ")
    text = F.regexp_replace(text, r"(?s)<[^>]*>", " ")
    for name, sign in REFERENCES.items():
        text = F.replace(text, F.lit(name), F.lit(sign))
    return pages.select(F.col("page_id").alias("doc_id"), F.trim(F.regexp_replace(text, r"[ \t\n\r\f\x0B]+", " ")).alias("text"))


def binary_files(spark: SparkSession, path: str) -> DataFrame:
    """(doc_id, path, text) of files read as bytes and taken as UTF-8 (null where they are not), for sets of files that need a glob or a modification time. Empty files give no row."""
    files = spark.read.format("binaryFile").load(path)
    return files.select(F.shiftrightunsigned(F.xxhash64("path"), 1).alias("doc_id"), "path", F.try_validate_utf8(F.col("content").cast("string")).alias("text"))


def conversation_texts(turns: DataFrame) -> DataFrame:
    """(doc_id, text): a document for each conversation, turns in order."""
    ordered = F.array_sort(F.collect_list(F.struct("turn", "text")))
    return turns.groupBy(F.col("conv_id").alias("doc_id")).agg(F.array_join(F.transform(ordered, lambda x: x["text"]), "\n").alias("text"))


def write_index(sigs: DataFrame, path: str, *, method: str, w: int, n: int, partitions: int = 16) -> None:
    """Store signatures as postings by method, width and rate, in ranges of fingerprints."""
    rows = sigs.select("doc_id", F.size("sig").cast("long").alias("size"), F.explode("sig").alias("fp"))
    rows = rows.repartitionByRange(partitions, "fp").sortWithinPartitions("fp")
    rows.write.mode("append").parquet(f"{path}/method={method}/w={w}/n={n}")


def read_index(spark: SparkSession, path: str, *, method: str, w: int, n: int) -> DataFrame:
    """(doc_id, size, fp): only the folders of this method are read."""
    stored = spark.read.parquet(path)
    return stored.filter((F.col("method") == method) & (F.col("w") == w) & (F.col("n") == n)).select("doc_id", "size", "fp")
