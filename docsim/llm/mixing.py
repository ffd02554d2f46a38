"""Mixing sources to target weights by a low-discrepancy schedule.

Every source owns a stretch of [0, 1) as long as its share of the targets. Its points are the multiples of ``2**-bits`` in that
stretch, and the slot of a point stands in the mix at the van der Corput position of the point: its bits mirrored behind
the binary point. So every stretch of the mix keeps the weights, and no slot is compared with any source. A rare source takes
more bits, so that each has slots enough. A source's slots are ranked by position; the r-th takes the r-th of as many equal
blocks of tokens as there are slots, from the source's tokens laid end to end in an order shuffled by a hash, over and over.

What the mix takes of a document is what the blocks of its slots hold of it: documents meet the schedule on (source,
rank), and the position of the slot tells where they come.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table, word_count

MAX_EPOCHS = 3
MIN_SLOT_BITS = 12
BLOCK_TOKENS = 1024
SOURCE_SLOTS = 64  # expected of each source at least
MAX_SLOT_BITS = 52  # beyond it, doubles cannot tell points apart
BUCKET_BITS = 10


def shuffle_key(key: Column, seed: int = 0) -> Column:
    """60 bits of an MD5 digest: the same in every SQL engine."""
    digest = F.md5(F.concat(F.lit(f"{seed}/"), F.coalesce(key.cast("string"), F.lit("null"))))
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")


def source_targets(sized: DataFrame, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """A row for each source: ``source_size``, ``weight`` (1, 2, 3, repeating by code point, null last), ``target``.

    A target is ``min(max_epochs * size, level * weight)`` with the one level at which the
    targets add up to all tokens: what resharing the excess over and over ends at. Sources
    are sorted by the level at which they are full; with the first k of them full, the rest
    share the remainder at a level that rises with k up to the right k and falls after it.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    per = per.withColumn("place", F.row_number().over(by_name)).withColumn("weight", ((F.col("place") - 1) % 3 + 1).cast("double"))
    full = (F.col("source_size") * max_epochs).cast("double")
    by_level = Window.orderBy("full_at", "place")
    before, after, whole = by_level.rowsBetween(Window.unboundedPreceding, -1), by_level.rowsBetween(0, Window.unboundedFollowing), Window.partitionBy()
    levels = (
        per.withColumn("full_at", full / F.col("weight"))
        .withColumn("total", F.sum("source_size").over(whole).cast("double"))
        .withColumn("level", (F.col("total") - F.coalesce(F.sum(full).over(before), F.lit(0.0))) / F.sum("weight").over(after))
        .withColumn("level", F.max("level").over(whole))
    )
    return levels.select("source", "place", "source_size", "weight", F.least(full, F.col("level") * F.col("weight")).alias("target"))


def source_slots(targets: DataFrame, *, block_tokens: int = BLOCK_TOKENS, min_slot_bits: int = MIN_SLOT_BITS, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """Adds ``tokens`` (the target in whole tokens), ``slot_bits``, and the points ``first_point`` to ``first_point + slots - 1`` of each source.

    Bits are such that a block has about ``block_tokens``, and more for a source that would have fewer than SOURCE_SLOTS slots.
    """
    whole, run = Window.partitionBy(), Window.orderBy("place").rowsBetween(Window.unboundedPreceding, 0)
    t = targets.withColumn("tokens", F.least(F.floor(F.col("target") + 0.5), F.col("source_size") * max_epochs).cast("long"))
    t = t.withColumn("total", F.greatest(F.sum("target").over(whole), F.lit(1.0))).withColumn("upto", F.sum("target").over(run) / F.col("total"))
    t = t.withColumn("from", F.coalesce(F.lag("upto").over(Window.orderBy("place")), F.lit(0.0)))
    bits = F.greatest(F.lit(min_slot_bits), F.ceil(F.log2(F.col("total") / F.lit(block_tokens))))
    own = F.ceil(F.log2(F.lit(float(SOURCE_SLOTS)) * F.col("total") / F.greatest(F.col("target"), F.lit(1e-9))))
    t = t.withColumn("slot_bits", F.least(F.greatest(bits, own), F.lit(MAX_SLOT_BITS)).cast("int"))
    n = F.pow(F.lit(2.0), F.col("slot_bits"))
    t = t.withColumn("first_point", F.ceil(F.col("from") * n).cast("long")).withColumn("to_point", F.ceil(F.col("upto") * n).cast("long"))
    slots = F.when(F.col("tokens") > 0, F.greatest(F.col("to_point") - F.col("first_point"), F.lit(1))).otherwise(0)
    return t.withColumn("slots", slots.cast("long")).drop("from", "upto", "to_point", "total")


def _source_key(source: Column) -> list[Column]:
    """A source as two columns that are equal by plain equality, also where it is null."""
    return [F.coalesce(source, F.lit("")).alias("__s"), source.isNull().alias("__n")]


def ranked(rows: DataFrame, keys: list[str], bucket: str, order: list[str], amount: Column, name: str) -> DataFrame:
    """Adds ``name``: the sum of ``amount`` over the rows of the same ``keys`` before a row, by ``bucket``, then ``order``.

    Bucket totals are summed along the keys, rows only within their bucket, so that a key with a third of all rows is
    spread over as many tasks as there are buckets. The join is a merge on the windows' own shuffle: rows that come of an
    ``explode`` look small to the optimizer, which would broadcast them.
    """
    at = [*keys, bucket]
    totals = rows.groupBy(*at).agg(F.sum(amount).alias("__t"))
    ahead = Window.partitionBy(*keys).orderBy(bucket).rowsBetween(Window.unboundedPreceding, -1)
    totals = totals.select(*at, F.coalesce(F.sum("__t").over(ahead), F.lit(0)).alias("__ahead"))
    own = Window.partitionBy(*at).orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    out = rows.withColumn("__own", F.coalesce(F.sum(amount).over(own), F.lit(0)))
    return out.join(totals, at).withColumn(name, (F.col("__ahead") + F.col("__own")).cast("long")).drop("__ahead", "__own")


def schedule(slots: DataFrame) -> DataFrame:
    """The mix's slots: ``source``, ``rank`` within it, ``position`` in the mix (0 to 1), and the tokens ``lo`` to ``hi`` - 1 of the source's endless row that it takes."""
    spread = slots.filter("slots > 0").select(*_source_key(F.col("source")), "source", "tokens", "slots", "slot_bits", F.explode(F.sequence(F.col("first_point"), F.col("first_point") + F.col("slots") - 1)).alias("point"))
    mirrored = F.expr("cast(conv(reverse(lpad(bin(point), slot_bits, '0')), 2, 10) as bigint)")
    spread = spread.withColumn("position", mirrored / F.pow(F.lit(2.0), F.col("slot_bits"))).withColumn("__b", F.floor(F.col("position") * (1 << BUCKET_BITS)).cast("int"))
    out = ranked(spread, ["__s", "__n"], "__b", ["position", "point"], F.lit(1), "rank")
    edge = lambda r: F.expr(f"cast(cast({r} as decimal(20,0)) * tokens div slots as bigint)")
    return out.select("__s", "__n", "source", "rank", "position", edge("rank").alias("lo"), edge("(rank + 1)").alias("hi"))


def lay_out(sized: DataFrame, *, key: str = "doc_id", seed: int = 0, bucket_bits: int = BUCKET_BITS) -> DataFrame:
    """Adds ``start``: the tokens before the row in its source's shuffled order, and the source's key. The hash's first bits deal each source into buckets."""
    h = sized.withColumn("__h", shuffle_key(F.col(key), seed)).withColumn("__b", F.shiftright("__h", 60 - bucket_bits))
    h = h.select("*", *_source_key(F.col("source")))
    return ranked(h, ["__s", "__n"], "__b", ["__h", key, "size"], F.col("size"), "start").drop("__h", "__b")


def passes(laid: DataFrame, slots: DataFrame, max_epochs: int = MAX_EPOCHS) -> DataFrame:
    """(source key, start, epoch, tokens, position): what the slots take of each row in each pass over its source, and where the first of it stands.

    A row's tokens in a pass lie in a run of blocks; row and schedule meet on (source, rank) of each of these.
    """
    per = slots.filter("slots > 0").select(*_source_key(F.col("source")), F.col("source_size").alias("__size"), F.col("tokens").alias("__tokens"), F.col("slots").alias("__slots"))
    rows = laid.filter("size > 0").select("__s", "__n", "start", "size").join(per, ["__s", "__n"])
    rows = rows.withColumn("epoch", F.explode(F.sequence(F.lit(0), F.lit(max_epochs - 1)))).withColumn("at", F.col("start") + F.col("epoch") * F.col("__size")).filter("at < __tokens")
    rank_of = lambda x: F.expr(f"cast((cast(({x}) + 1 as decimal(20,0)) * __slots + __tokens - 1) div __tokens - 1 as bigint)")
    last = "least(at + size, __tokens) - 1"
    pieces = rows.select("__s", "__n", "start", "size", "epoch", "at", F.explode(F.sequence(rank_of("at"), rank_of(last))).alias("rank"))
    met = pieces.join(schedule(slots).drop("source").hint("merge"), ["__s", "__n", "rank"])
    tokens = F.greatest(F.least(F.col("hi"), F.col("at") + F.col("size")) - F.greatest(F.col("lo"), F.col("at")), F.lit(0))
    met = met.withColumn("tokens", tokens).filter("tokens > 0")
    return met.groupBy("__s", "__n", "start", "epoch").agg(F.sum("tokens").alias("tokens"), F.min_by("position", "rank").alias("position"))


def mix(sized: DataFrame, *, key: str = "doc_id", seed: int = 0, block_tokens: int = BLOCK_TOKENS, min_slot_bits: int = MIN_SLOT_BITS, bucket_bits: int = BUCKET_BITS) -> DataFrame:
    """What the mix takes of each row: ``source_size``, ``target``, ``start``, ``taken``, and ``first_position`` (null where nothing is taken).

    Rows in: ``key``, ``source``, ``size`` and any others; null sources are one source, rows of size 0 take nothing, an
    empty table gives an empty one. Repeated rows count each for itself, and each comes out. Own columns take the place of
    equal ones. The table of sources has a few numbers for each source name; Spark broadcasts it only while it is under
    ``spark.sql.autoBroadcastJoinThreshold``.
    """
    slots = source_slots(source_targets(sized), block_tokens=block_tokens, min_slot_bits=min_slot_bits)
    laid = lay_out(sized.drop("start", "source_size", "target", "taken", "first_position"), key=key, seed=seed, bucket_bits=bucket_bits)
    got = passes(laid, slots).groupBy("__s", "__n", F.col("start").alias("__at")).agg(F.sum("tokens").alias("taken"), F.min("position").alias("first_position"))
    per = slots.select(*_source_key(F.col("source")), "source_size", "target")
    out = laid.withColumn("__at", F.when(F.col("size") > 0, F.col("start"))).join(got, ["__s", "__n", "__at"], "left").join(per, ["__s", "__n"])
    return out.withColumn("taken", F.coalesce("taken", F.lit(0)).cast("long")).drop("__s", "__n", "__at")


def mixed_rows(docs: DataFrame, **options) -> DataFrame:
    """The mix as rows with the columns of ``docs``, in mix order: a row for each pass over a document, where its first slot stands.

    Documents of which nothing is taken go, as do those without words (a null text has none). At most one document of each source is cut, to the
    words at its front that are taken; ``n_chars``, where there is such a column, is counted again. Repeated rows come as often as
    they are taken. Sizes and the schedule are worked out on narrow rows; texts are shuffled once to meet them and once into
    the order of the mix.
    """
    names = docs.columns
    cells = [F.col(c).cast("string") if c != "text" else F.col("text") for c in names]
    wide = docs.withColumns({"__r1": F.xxhash64(*cells), "__r2": F.xxhash64(F.lit(1), *cells)})
    sized = wide.groupBy("__r1", "__r2").agg(F.first("source").alias("source"), F.first(word_count()).alias("one"), F.count("*").alias("copies"))
    sized = sized.withColumn("size", F.col("one") * F.col("copies"))
    slots = source_slots(source_targets(sized), **options)
    laid = lay_out(sized, key="__r1")
    taken = passes(laid, slots).join(laid.filter("size > 0").select("__s", "__n", "start", "__r1", "__r2", "one"), ["__s", "__n", "start"])
    taken = taken.withColumn("__copy", F.explode(F.sequence(F.lit(0), F.expr("cast((tokens - 1) div one as int)"))))
    taken = taken.select("__r1", "__r2", "position", "epoch", "__copy", "one", F.least(F.col("one"), F.col("tokens") - F.col("__copy") * F.col("one")).alias("__take"))
    rows = wide.dropDuplicates(["__r1", "__r2"]).join(taken, ["__r1", "__r2"])
    front = F.array_join(F.slice(F.regexp_extract_all("text", F.lit(r"[\x20\x09-\x0D]*[^\x20\x09-\x0D]+"), F.lit(0)), 1, F.col("__take").cast("int")), "")
    rows = rows.withColumn("text", F.when(F.col("__take") < F.col("one"), front).otherwise(F.col("text")))
    if "n_chars" in names:
        rows = rows.withColumn("n_chars", F.char_length("text").cast("long"))
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = rows.repartitionById(parts, F.least(F.floor(F.col("position") * parts), F.lit(parts - 1)).cast("int"))
    return rows.sortWithinPartitions("position", "__r1", "__r2", "epoch", "__copy").select(*names)


def op6_low_discrepancy_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Words that the mix takes of every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", word_count().alias("size"))
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")
