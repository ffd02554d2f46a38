"""A second, costly look at pairs that were reported."""

from __future__ import annotations

import difflib

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import udtf

from docsim.functions.measures import line_diff
from docsim.session import write_scratch

from .texts import WINDOWS_TOLD, edit_distances, on_heads, windows_in_common


def with_texts(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """Pairs with ``text_a`` and ``text_b``; of rows that repeat a doc_id the least text counts."""
    ids = pairs.select(F.col("doc_a").alias("doc_id")).union(pairs.select("doc_b")).distinct()
    own = docs.join(ids, "doc_id", "left_semi").groupBy("doc_id").agg(F.min("text").alias("text"))
    a, b = (own.select(F.col("doc_id").alias(f"doc_{x}"), F.col("text").alias(f"text_{x}")) for x in "ab")
    return pairs.join(a, "doc_a").join(b, "doc_b")


def verify_pairs(pairs: DataFrame, docs: DataFrame, t_exact: float, *, w: int = 20) -> DataFrame:
    """(doc_a, doc_b, sim, exact, correct): reported pairs against the resemblance of all their windows.

    Texts that are in a pair meet, each two unlike ones once, and their full sets are made there.
    """
    told = on_heads(write_scratch(pairs.select("doc_a", "doc_b", "sim"), "found"), docs, windows_in_common(w), WINDOWS_TOLD)
    united = F.col("size_a") + F.col("size_b") - F.col("inter")
    exact = told.withColumn("exact", F.when(F.col("a") == F.col("b"), F.lit(1.0)).otherwise(F.round(F.try_divide(F.col("inter"), united), 6)))
    return exact.select("doc_a", "doc_b", "sim", "exact", F.coalesce(F.col("exact") >= t_exact, F.lit(False)).alias("correct"))


def diff_sizes(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """(doc_a, doc_b, added, removed, common): lines that differ."""
    return with_texts(pairs, docs).select("doc_a", "doc_b", line_diff("text_a", "text_b").alias("d")).select("doc_a", "doc_b", "d.*")


@F.pandas_udf(T.DoubleType())
def word_ratio(a: pd.Series, b: pd.Series) -> pd.Series:
    """Share of the words of both texts that a comparison of word runs finds in common, in order."""
    out = []
    for x, y in zip(a, b, strict=True):
        one, two = (x or "").split(), (y or "").split()
        m = sum(k.size for k in difflib.SequenceMatcher(None, one, two, autojunk=False).get_matching_blocks())
        out.append(2 * m / (len(one) + len(two)) if one or two else 1.0)
    return pd.Series(out, dtype="float64")


def same_by_diff(pairs: DataFrame, docs: DataFrame, t: float) -> DataFrame:
    """(doc_a, doc_b, ratio) of the pairs whose texts have at least t of their words in common, in order.

    Made for reported pairs: time grows with the product of two lengths. Equal texts are not compared.
    """
    both = with_texts(pairs.select("doc_a", "doc_b"), docs)
    ratio = F.when(F.col("text_a") == F.col("text_b"), F.lit(1.0)).otherwise(word_ratio("text_a", "text_b"))
    return both.select("doc_a", "doc_b", F.round(ratio, 6).alias("ratio")).filter(F.col("ratio") >= t)


def distances(pairs: DataFrame, docs: DataFrame, cap: int | None = None) -> DataFrame:
    """(doc_a, doc_b, distance) in characters, -1 beyond ``cap``; each two unlike texts are compared once."""
    told = on_heads(write_scratch(pairs.select("doc_a", "doc_b"), "found"), docs, edit_distances, "a long, b long, distance long")
    far = F.when(F.col("a") == F.col("b"), F.lit(0)).otherwise(F.col("distance"))
    return told.select("doc_a", "doc_b", (far if cap is None else F.when(far > cap, F.lit(-1)).otherwise(far)).cast("long").alias("distance"))


@udtf(returnType=T.StructType([T.StructField("line_no", T.IntegerType()), T.StructField("mark", T.StringType()), T.StructField("line", T.StringType())]))
class Highlight:
    """The lines that two texts do not share, in order: '-' only in the first, '+' only in the second."""

    def eval(self, a: str, b: str):
        one, two = (a or "").split("\n"), (b or "").split("\n")
        n = 0
        for kind, i, j, k, m in difflib.SequenceMatcher(None, one, two, autojunk=False).get_opcodes():
            if kind != "equal":
                for mark, lines in (("-", one[i:j]), ("+", two[k:m])):
                    for line in lines:
                        yield n, mark, line
                        n += 1


def highlight(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """(doc_a, doc_b, line_no, mark, line) for each line that differs."""
    rows = with_texts(pairs, docs)
    return rows.lateralJoin(Highlight(F.col("text_a").outer(), F.col("text_b").outer())).select("doc_a", "doc_b", "line_no", "mark", "line")
