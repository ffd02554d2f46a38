"""Sharding by a consistent-hash ring with virtual nodes and bounded loads.

The ring has ``2**ring_bits`` cells. Every shard owns ``vnodes`` virtual nodes on it, a
key falls into the cell of its hash, and a cell belongs to the next virtual node
clockwise. No shard takes more than its quota: keys that reach a full shard continue
clockwise to the next shard with room. Only the number of keys in each cell is needed
to decide all this, so the driver sees ``2**ring_bits`` counts however many keys there
are, and the keys themselves are ranked cell by cell.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, text_or_empty

RING_BITS = 14
VNODES = 256


def ring_owners(n_shards: int, vnodes: int = VNODES, ring_bits: int = RING_BITS) -> np.ndarray:
    """The ring's cells in clockwise order as the shard that owns each.

    A shard's virtual nodes depend on its own number alone, so a shard that is added
    takes cells over and moves none between the others.
    """
    cells = 1 << ring_bits
    claims: dict[int, tuple[bytes, int]] = {}
    for shard in range(n_shards):
        for v in range(vnodes):
            digest = hashlib.md5(f"ring/{shard}/{v}".encode()).digest()
            cell = int.from_bytes(digest[:8], "big") % cells
            claim = (digest[8:], shard)
            if cell not in claims or claim < claims[cell]:
                claims[cell] = claim
    at = np.array(sorted(claims))
    shards = np.array([claims[c][1] for c in at.tolist()], np.int32)
    return shards[np.searchsorted(at, np.arange(cells)) % len(at)]


def quotas(total: int, n_shards: int, epsilon: float = 0.0) -> np.ndarray:
    """What each shard may hold. With ``epsilon`` 0 they add up to ``total``, so counts end at most one apart."""
    if epsilon > 0:
        return np.full(n_shards, int(np.ceil((1 + epsilon) * total / n_shards)), np.int64)
    return total // n_shards + (np.arange(n_shards) < total % n_shards).astype(np.int64)


def walk_ring(counts: np.ndarray, owners: np.ndarray, quota: np.ndarray) -> pd.DataFrame:
    """Deal the keys of each cell out, clockwise: one row for each run of a cell's keys that stays together.

    ``first`` is the rank within the cell of the run's first key, ``n`` its length,
    ``slot`` the place in the shard that its first key gets.
    """
    cells = len(owners)
    left, filled = quota.astype(np.int64).copy(), np.zeros(len(quota), np.int64)
    runs: list[tuple[int, int, int, int, int]] = []
    for cell in np.flatnonzero(counts).tolist():
        rest, rank, at = int(counts[cell]), 0, cell
        while rest:
            shard = int(owners[at])
            if left[shard]:
                n = min(rest, int(left[shard]))
                runs.append((cell, rank, n, shard, int(filled[shard])))
                left[shard] -= n
                filled[shard] += n
                rank, rest = rank + n, rest - n
            elif not left.any():
                raise ValueError("the quotas do not hold all keys")
            at = (at + 1) % cells
    return pd.DataFrame(runs, columns=["cell", "first", "n", "shard", "slot0"]).astype("int64")


def key_hash(*key: Column, seed: int = 0) -> Column:
    return F.shiftrightunsigned(F.xxhash64(F.lit(seed), *key), 1)


def assign_shards(
    df: DataFrame,
    key: str,
    n_shards: int,
    *,
    epsilon: float = 0.0,
    vnodes: int = VNODES,
    ring_bits: int = RING_BITS,
    ties: tuple[str, ...] = (),
) -> DataFrame:
    """``df`` with ``shard`` (0 to n_shards - 1) and ``slot`` (gapless from 0 within a shard).

    Rows in: any, with the column ``key``; null is a key like another. The hash is of the key and of
    ``ties``, so rows that repeat a key (or a null one) but differ in these spread over the ring; rows equal in all of them share a cell. Own columns take the names of equal ones of ``df``.
    An empty table gives an empty table. One narrow pass counts cells (a count for each
    cell and task is shuffled), the other ranks rows within cells: keys spread evenly over
    the cells, whatever sources or texts repeat. Carry no wide columns through it.
    """
    if n_shards < 1 or vnodes < 1 or not 1 <= ring_bits <= 20:
        raise ValueError("n_shards and vnodes start at 1, ring_bits goes from 1 to 20")
    spark = df.sparkSession
    df = df.drop("shard", "slot")
    hashed = df.withColumn("__h", key_hash(F.col(key), *[F.col(c) for c in ties]))
    cell = F.shiftright("__h", 63 - ring_bits)
    counted = hashed.groupBy(cell.alias("c")).count().toPandas()
    counts = np.zeros(1 << ring_bits, np.int64)
    counts[counted["c"].to_numpy(dtype=np.int64)] = counted["count"].to_numpy(dtype=np.int64)
    runs = walk_ring(counts, ring_owners(n_shards, vnodes, ring_bits), quotas(int(counts.sum()), n_shards, epsilon))
    # one run for each cell plus one for each time a shard fills up: bounded by the ring, not by the rows
    placed = spark.createDataFrame(runs, "c long, first long, n long, s long, slot0 long").select(F.col("c").alias("__c"), "first", "n", "s", "slot0")
    order = Window.partitionBy("__cell").orderBy("__h", key, *ties)
    ranked = hashed.withColumn("__cell", cell).withColumn("__rank", (F.row_number().over(order) - 1).cast("long"))
    joined = ranked.join(F.broadcast(placed), (F.col("__cell") == F.col("__c")) & (F.col("__rank") >= F.col("first")) & (F.col("__rank") < F.col("first") + F.col("n")))
    return joined.select(*[f"`{c}`" for c in df.columns], F.col("s").cast("int").alias("shard"), (F.col("slot0") + F.col("__rank") - F.col("first")).alias("slot"))


def moved_share(before: DataFrame, after: DataFrame, key: str) -> DataFrame:
    """One row: keys in both assignments, keys whose shard changed, and their share."""
    both = before.select(key, F.col("shard").alias("a")).join(after.select(key, F.col("shard").alias("b")), key)
    return both.agg(F.count("*").alias("keys"), F.sum((F.col("a") != F.col("b")).cast("long")).alias("moved")).withColumn("share", F.col("moved") / F.col("keys"))


def write_shards(assigned: DataFrame, path: str) -> None:
    """Sink: a folder for each shard, rows in slot order within each file."""
    assigned.repartition("shard").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op2_bounded_ring_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in 16 shards under the law ``rows``: counts at most one apart."""
    docs = table(spark, sf_dir, "documents")
    text = text_or_empty()
    keyed = docs.select("doc_id", (F.octet_length(text) + 1).cast("long").alias("size"), F.crc32(text).alias("text_crc32"))
    out = assign_shards(keyed, "doc_id", 16, ties=("size", "text_crc32"))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
