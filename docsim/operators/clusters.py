"""Clusters of linked documents: connected components by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docsim.session import drop_scratch, write_scratch

from .pairs import similar_classes


def _state(edges: DataFrame) -> tuple[int, int]:
    row = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
    return row["n"], row["s"]


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    least = down.groupBy("u").agg(F.min("v").alias("m"))
    return down.join(least, "u").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v"))).filter("u <> v").distinct()


def connected_components(edges: DataFrame, left: str, right: str) -> DataFrame:
    """(node, component) for every node of an edge; component is the smallest node reachable.

    Each round hangs every node under the smallest node it knows; rounds grow with the logarithm of
    the longest path. Minima are aggregated before they meet the edges again, so a node with very many
    edges costs rows, not one task's memory. Rounds are written to the shared scratch folder, and
    the driver reads a count and a checksum from each. No edges give an empty table.
    """
    now = write_scratch(edges.select(F.col(left).alias("u"), F.col(right).alias("v")).filter("u <> v").distinct(), "edges")
    state = _state(now)
    while state[0]:
        after = write_scratch(_small_star(_large_star(now)), "edges")
        seen = _state(after)
        drop_scratch(now)
        now = after
        if seen == state:
            break
        state = seen
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).union(now.select("v", "v").distinct())


def cluster(pairs: DataFrame) -> DataFrame:
    """(doc_id, cluster_id) of documents in at least one pair; cluster_id is the smallest member."""
    return connected_components(pairs, "doc_a", "doc_b").select(F.col("node").alias("doc_id"), F.col("component").alias("cluster_id"))


def cluster_signatures(sigs: DataFrame, t: float, *, sig: str = "sig", vector: bool = False) -> DataFrame:
    """The clusters of :func:`cluster` straight from signatures: copies hang on one of their class, so no pairs of copies are made."""
    pairs, members = similar_classes(sigs, t, sig=sig, vector=vector)
    edges = pairs.select("doc_a", "doc_b").union(members.filter("head <> doc_id"))
    return cluster(edges)


def keep_representative(docs: DataFrame, clusters: DataFrame, order_by: list) -> DataFrame:
    """``docs`` with ``cluster_id`` and ``kept``: of each cluster the first by ``order_by`` stays, and all outside clusters.

    Rows that repeat a doc_id are kept or dropped alike; a null doc_id is a row of its own and stays.
    """
    tagged = docs.join(clusters, "doc_id", "left").withColumn("cluster_id", F.coalesce("cluster_id", "doc_id"))
    first = tagged.groupBy("cluster_id").agg(F.min_by("doc_id", F.struct(*order_by, "doc_id")).alias("__keep"))
    return tagged.join(first.withColumnRenamed("cluster_id", "__c"), F.col("cluster_id").eqNullSafe(F.col("__c"))).drop("__c").withColumn("kept", F.col("doc_id").eqNullSafe(F.col("__keep"))).drop("__keep")
