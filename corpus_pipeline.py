"""The corpus pipeline: toxicity, near duplicates, repeated passages, source mix, tokens.

``STAGES`` lists (name, function); each function takes (spark, docs, sf_dir) and returns what the next one
reads as ``docs``. All but the last return the columns of ``documents``. Every stage takes null and empty texts, null and repeated
ids, rows that repeat and empty tables as the operator that it calls does; what that comes to is said at each.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docsim.llm.bpe import encode_texts
from docsim.llm.common import table
from docsim.llm.minhash_dedup import near_duplicates
from docsim.llm.mixing import mixed_rows
from docsim.llm.suffix_dedup import remove_repeats
from docsim.llm.toxicity import drop_toxic
from docsim.session import drop_scratch, ship_package, write_scratch


def reject_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the toxicity scorer, learned from these documents' labels, puts below one half.

    A null text is scored as an empty one, by the bias alone; equal texts stay or go together, and so do rows that repeat.
    """
    ship_package(spark)
    return drop_toxic(docs, table(spark, sf_dir, "labels"))


def keep_one_of_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The document of smallest doc_id of each group of near duplicates.

    Rows without doc_id stay, as do null and empty texts, which are like nothing. Rows that repeat an id are one document: all
    stay or all go.
    """
    ship_package(spark)
    gone = near_duplicates(docs).filter(~F.col("kept")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)


def cut_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document without the strings of 50 bytes that a smaller doc_id holds too; a document may end up empty.

    A null text comes out as an empty one. Rows without doc_id lose nothing, and rows of one id do not cut each other. Where a cut
    splits a character, its other bytes go too.
    """
    ship_package(spark)
    cut = remove_repeats(docs, kept_text=True)
    return cut.withColumn("n_chars", F.char_length("text").cast("long")).select(*docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mix's rows in mix order: a document comes once for each pass over it.

    Documents without words (null, empty or white texts) have nothing to take and go; a null source is a source of its own; rows
    that repeat are taken each.
    """
    ship_package(spark)
    return mixed_rows(docs)


def encode_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token ids of each row, with the digest of the text that they decode to. A null or empty text has none; every row comes out."""
    ship_package(spark)
    coded = encode_texts(docs.select("doc_id", "lang", "source", "text"))
    return coded.select("doc_id", "lang", "source", "n_tokens", "ids", F.sha2("decoded", 256).alias("decoded_sha256"))


STAGES = [
    ("toxicity", reject_toxic),
    ("near_duplicates", keep_one_of_near_copies),
    ("repeated_passages", cut_repeated_passages),
    ("source_mix", mix_sources),
    ("tokens", encode_tokens),
]

#: SQL can express neither the learned scorer nor the tokenizer; tests hold each stage against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written to the shared scratch folder and read again."""
    docs = table(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        after = write_scratch(stage(spark, docs, sf_dir), name)
        if i:
            drop_scratch(docs)
        docs = after
    return docs
