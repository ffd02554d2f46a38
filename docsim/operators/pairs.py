"""Pairs of similar documents from their signatures.

Documents of equal signatures form a class, and only one of each class is compared with others, so that groups of copies
cost rows, not pairs. Classes meet by *rare-first prefixes*: with all entries in one order of rarity, two sets that share
``t`` of the larger one have one of the first ``size - ceil(t * size) + 1`` entries of each in common. A fingerprint that very
many documents share comes last in that order, so it joins only documents that have little else. What meets is counted on
whole signatures, so the result is exact.

Every operator takes rows that repeat a ``doc_id`` as one document: equal rows count once, and of different ones the
signature of the least hash counts. Rows with a null ``doc_id`` or an empty signature are in no pair. Each pair comes
once, and no similarity is above 1. Empty tables give empty ones.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from docsim.functions.kernels import CONTAINMENT
from docsim.functions.measures import bottomk_union_estimate, resemblance, shared, vector_agreement
from docsim.session import write_scratch

SCORED = ["doc_a", "doc_b", "inter", "size_a", "size_b", "sim"]
#: Documents that may share a fingerprint before ``max_df`` strategies leave it out.
HOT = 1000


def one_each(sigs: DataFrame, sig: str = "sig") -> DataFrame:
    """(doc_id, sig): one row for each document that has an id and entries."""
    rows = sigs.filter((F.size(sig) > 0) & F.col("doc_id").isNotNull()).select("doc_id", F.col(sig).alias("sig"))
    return rows.groupBy("doc_id").agg(F.min_by("sig", F.xxhash64("sig")).alias("sig"))


def classes(sigs: DataFrame, sig: str = "sig") -> tuple[DataFrame, DataFrame]:
    """((doc_id, sig) of the smallest id of each class of equal signatures, (head, doc_id) of all members).

    Signatures are told equal by 128 bits of hash. Signatures are written once to the shared scratch folder, so the kernels
    before do not run again; only keys of 24 bytes and one signature of each class are shuffled.
    """
    rows = sigs.filter((F.size(sig) > 0) & F.col("doc_id").isNotNull())
    rows = write_scratch(rows.select("doc_id", F.col(sig).alias("sig"), F.xxhash64(sig).alias("k1"), F.xxhash64(F.lit(1), sig).alias("k2")), "signatures")
    own = rows.groupBy("doc_id").agg(F.min(F.struct("k1", "k2")).alias("k")).select("doc_id", "k.k1", "k.k2")
    heads = own.groupBy("k1", "k2").agg(F.min("doc_id").alias("head"))
    members = write_scratch(own.join(heads, ["k1", "k2"]).select("head", "doc_id", "k1", "k2"), "members")
    first = members.filter("doc_id = head").select("doc_id", "k1", "k2")
    one = rows.join(first, ["doc_id", "k1", "k2"]).select("doc_id", "sig").dropDuplicates(["doc_id"])
    return write_scratch(one, "classes"), members.select("head", "doc_id")


def postings(sigs: DataFrame, sig: str = "sig") -> DataFrame:
    """(doc_id, size, fp): a row for each entry of each signature."""
    return sigs.select("doc_id", F.size(sig).cast("long").alias("size"), F.explode(sig).alias("fp"))


def entries(sigs: DataFrame, vector: bool) -> DataFrame:
    """Postings whose key is (fp) of a set, or (fp, pos) of a vector."""
    if vector:
        return sigs.select("doc_id", F.size("sig").cast("long").alias("size"), F.posexplode("sig").alias("pos", "fp"))
    return postings(sigs)


def limit_df(rows: DataFrame, max_df: int | None, key: tuple[str, ...] = ("fp",)) -> DataFrame:
    """Postings of fingerprints that at least two and at most ``max_df`` documents hold."""
    df = rows.groupBy(*key).agg(F.count("*").alias("df"))
    df = df.filter("df > 1") if max_df is None else df.filter((F.col("df") > 1) & (F.col("df") <= max_df))
    return rows.join(df, list(key))


def matched(rows: DataFrame, key: tuple[str, ...] = ("fp",)) -> DataFrame:
    """(doc_a, doc_b, size_a, size_b, inter): pairs counted over their common keys."""
    a = rows.select(*key, F.col("doc_id").alias("doc_a"), F.col("size").alias("size_a"))
    b = rows.select(*key, F.col("doc_id").alias("doc_b"), F.col("size").alias("size_b"))
    met = a.join(b, list(key)).filter("doc_a < doc_b")
    return met.groupBy("doc_a", "doc_b").agg(F.count("*").alias("inter"), F.first("size_a").alias("size_a"), F.first("size_b").alias("size_b"))


def _sim(rounded: int = 6) -> Column:
    return F.round(F.try_divide(F.col("inter"), F.col("size_a") + F.col("size_b") - F.col("inter")), rounded)


def _ranked(rows: DataFrame, key: list[str]) -> DataFrame:
    """Postings with ``df`` and their place ``r`` in the document, rarest first."""
    df = rows.groupBy(*key).agg(F.count("*").alias("df"))
    return rows.join(df, key).withColumn("r", F.row_number().over(Window.partitionBy("doc_id").orderBy("df", *key)))


def _front(t: float) -> Column:
    return F.col("r") <= F.col("size") - F.ceil(F.col("size") * t - 1e-9) + 1


def candidates(one: DataFrame, t: float, *, vector: bool = False) -> DataFrame:
    """(doc_a, doc_b) of signatures that may share t of the larger: those that meet in a prefix and agree in size within t."""
    key = ["pos", "fp"] if vector else ["fp"]
    front = _ranked(entries(one, vector), key).filter((F.col("df") > 1) & _front(t)).select(*key, "doc_id", "size")
    a, b = (front.select(*key, F.col("doc_id").alias(f"doc_{x}"), F.col("size").alias(f"size_{x}")) for x in "ab")
    near = (F.col("size_a") >= F.col("size_b") * t - 1e-9) & (F.col("size_b") >= F.col("size_a") * t - 1e-9)
    return a.join(b, key).filter((F.col("doc_a") < F.col("doc_b")) & near).select("doc_a", "doc_b").distinct()


def with_signatures(pairs: DataFrame, one: DataFrame) -> DataFrame:
    a, b = (one.select(F.col("doc_id").alias(f"doc_{x}"), F.col("sig").alias(f"sig_{x}")) for x in "ab")
    both = pairs.join(a, "doc_a").join(b, "doc_b")
    return both.withColumns({f"size_{x}": F.size(f"sig_{x}").cast("long") for x in "ab"})


def similar_classes(sigs: DataFrame, t: float, *, sig: str = "sig", vector: bool = False) -> tuple[DataFrame, DataFrame]:
    """(pairs of classes as ``SCORED``, (head, doc_id) of all members): the pairs of :func:`similar_pairs` with copies told once."""
    one, members = classes(sigs, sig)
    both = with_signatures(candidates(one, t, vector=vector), one)
    if vector:
        agree = F.aggregate(F.zip_with("sig_a", "sig_b", lambda x, y: F.when(x == y, 1).otherwise(0)), F.lit(0), lambda s, x: s + x)
        scored = both.withColumn("inter", agree.cast("long")).withColumn("sim", F.round(F.col("inter") / F.col("size_a"), 6))
    else:
        scored = both.withColumn("inter", shared("sig_a", "sig_b")).withColumn("sim", _sim())
    return scored.filter(F.col("sim") >= t).select(*SCORED), members


def expand(pairs: DataFrame, members: DataFrame, same: DataFrame | None = None) -> DataFrame:
    """Pairs of class heads as pairs of all their members, and with ``same`` (head, inter, sim), if given, those within a class."""
    one, two = (members.select(F.col("head").alias(f"head_{x}"), F.col("doc_id").alias(f"id_{x}")) for x in "ab")
    rest = [c for c in pairs.columns if c not in ("doc_a", "doc_b", "size_a", "size_b")]
    sized = [c for c in ("size_a", "size_b") if c in pairs.columns]
    met = pairs.withColumnsRenamed({"doc_a": "head_a", "doc_b": "head_b"}).join(one, "head_a").join(two, "head_b")
    swap = F.col("id_a") > F.col("id_b")
    other = {"id_a": "id_b", "id_b": "id_a", "size_a": "size_b", "size_b": "size_a"}
    pick = lambda c, name: F.when(swap, F.col(other[c])).otherwise(F.col(c)).alias(name)
    out = met.select(pick("id_a", "doc_a"), pick("id_b", "doc_b"), *[pick(c, c) for c in sized], *rest)
    if same is not None:
        within = one.join(two, F.col("head_a") == F.col("head_b")).filter("id_a < id_b").join(same, F.col("head_a") == F.col("head"))
        out = out.unionByName(within.select(F.col("id_a").alias("doc_a"), F.col("id_b").alias("doc_b"), *[F.col("size").alias(c) for c in sized], *rest))
    return out


def _within(one: DataFrame, members: DataFrame, *columns: Column) -> DataFrame:
    """(head, size, ...) of classes of several members."""
    several = members.groupBy("head").agg(F.count("*").alias("n")).filter("n > 1").select("head")
    return one.join(several, F.col("doc_id") == F.col("head"), "left_semi").select(F.col("doc_id").alias("head"), F.size("sig").cast("long").alias("size"), *columns)


def similar_pairs(sigs: DataFrame, t: float, *, sig: str = "sig", max_df: int | None = None, strategy: str = "auto", restore: bool = True) -> DataFrame:
    """(doc_a, doc_b, inter, size_a, size_b, sim) with resemblance of at least t; t is above 0.

    ``auto`` (or ``prefix``): classes and prefixes, exact. ``all``: classes that any fingerprint connects, for low t and as a check;
    those that more than HOT classes share are not joined row by row, see :func:`hot_filtered_pairs`, and no pair is lost.
    With ``max_df`` (HOT is the usual one) fingerprints that more documents share are left out, which is fast but loses pairs that
    only they connect. ``restore`` counts the pairs found so on their whole signatures.
    """
    if strategy != "all" and max_df is None:
        one, members = classes(sigs, sig)
        both = with_signatures(candidates(one, t), one).withColumn("inter", shared("sig_a", "sig_b")).withColumn("sim", _sim())
        size = F.size("sig").cast("long")
        return expand(both.filter(F.col("sim") >= t).select(*SCORED), members, _within(one, members, size.alias("inter"), F.lit(1.0).alias("sim"))).select(*SCORED)
    if max_df is None:
        return hot_filtered_pairs(sigs, t, sig=sig)
    one = write_scratch(one_each(sigs, sig), "signatures")
    found = matched(limit_df(postings(one), max_df))
    if restore:
        return recount(found, one, t)
    return found.withColumn("sim", _sim()).filter(F.col("sim") >= t).select(*SCORED)


def recount(pairs: DataFrame, sigs: DataFrame, t: float) -> DataFrame:
    """Pairs scored on their whole signatures; ``sigs`` has one row for each document."""
    both = with_signatures(pairs.select("doc_a", "doc_b"), sigs).withColumn("inter", shared("sig_a", "sig_b"))
    return both.withColumn("sim", _sim()).filter(F.col("sim") >= t).select(*SCORED)


def _joined(one: DataFrame, t: float, max_df: int) -> DataFrame:
    """(doc_a, doc_b) of classes that may share t of the larger: those that fingerprints of at most ``max_df`` classes connect and
    that would reach t if they had all hotter ones in common too, and those that only hotter ones connect.
    """
    share = Window.partitionBy("doc_id")
    ranked = _ranked(postings(one), ["fp"]).withColumn("hot", F.sum((F.col("df") > max_df).cast("long")).over(share))
    rows = ranked.filter((F.col("df") > 1) & (F.col("df") <= max_df)).select("fp", "doc_id", "size", "hot")
    a, b = (rows.select("fp", *[F.col(c).alias(f"{c}_{x}") for c in ("doc_id", "size", "hot")]) for x in "ab")
    near = (F.col("size_a") >= F.col("size_b") * t - 1e-9) & (F.col("size_b") >= F.col("size_a") * t - 1e-9)
    met = a.join(b, "fp").filter((F.col("doc_id_a") < F.col("doc_id_b")) & near)
    most = F.count("*") + F.first(F.least("hot_a", "hot_b"))
    counted = met.groupBy(F.col("doc_id_a").alias("doc_a"), F.col("doc_id_b").alias("doc_b")).agg(most.alias("most"), F.first(F.greatest("size_a", "size_b")).alias("larger"))
    usual = counted.filter(F.col("most") >= F.col("larger") * t - 1e-9).select("doc_a", "doc_b")
    hot = ranked.filter((F.col("df") > max_df) & _front(t)).select("doc_id").distinct()
    return usual.union(candidates(one.join(hot, "doc_id", "left_semi"), t)).distinct()


def hot_filtered_pairs(sigs: DataFrame, t: float, *, sig: str = "sig", max_df: int = HOT) -> DataFrame:
    """All pairs of ``similar_pairs`` in two parts: those that fingerprints of at most ``max_df`` classes connect are joined on
    these alone and counted again in full; the rest, which only hot fingerprints connect, meets by prefixes among the
    classes whose rarest entries are all hot.
    """
    one, members = classes(sigs, sig)
    scored = recount(_joined(one, t, max_df), one, t)
    size = F.size("sig").cast("long")
    return expand(scored, members, _within(one, members, size.alias("inter"), F.lit(1.0).alias("sim"))).select(*SCORED)


def vector_pairs(sigs: DataFrame, t: float, *, n: int, sig: str = "sig", bands: int | None = None) -> DataFrame:
    """Pairs of vectors that agree at a share of at least t of their n places: inter counts places.

    ``bands``: only classes that agree in a whole band meet (may miss some); None meets by prefixes and is exact.
    """
    own = sigs.filter(F.size(sig) == n)
    if bands is None:
        one, members = classes(own, sig)
        met = candidates(one, t, vector=True)
    else:
        if not 1 <= bands <= n:
            raise ValueError("bands go from 1 to n")
        one, members = classes(own, sig)
        r = n // bands
        keys = F.array(*[F.xxhash64(F.lit(i), F.slice(F.col("sig"), i * r + 1, r)) for i in range(bands)])
        rows = one.select("doc_id", F.lit(n).cast("long").alias("size"), F.explode(keys).alias("fp"))
        met = matched(limit_df(rows, None)).select("doc_a", "doc_b")
    both = with_signatures(met, one).withColumn("sim", F.round(vector_agreement("sig_a", "sig_b"), 6)).filter(F.col("sim") >= t)
    scored = both.withColumn("inter", F.round(F.col("sim") * n).cast("long")).select(*SCORED)
    return expand(scored, members, _within(one, members, F.lit(n).cast("long").alias("inter"), F.lit(1.0).alias("sim"))).select(*SCORED)


def bottomk_union_pairs(sigs: DataFrame, t: float, *, n: int, sig: str = "sig") -> DataFrame:
    """(doc_a, doc_b, sim) by the unbiased estimate for bottom-k sets.

    The estimate's numerator is of shared entries and its denominator at least the larger set, so prefixes lose no pair.
    """
    one, members = classes(sigs, sig)
    both = with_signatures(candidates(one, t), one).select("doc_a", "doc_b", F.round(bottomk_union_estimate("sig_a", "sig_b", n), 6).alias("sim"))
    return expand(both.filter(F.col("sim") >= t), members, _within(one, members, F.lit(1.0).alias("sim"))).select("doc_a", "doc_b", "sim")


def contained_pairs(sigs: DataFrame, t: float, *, method: str, sig: str = "sig") -> DataFrame:
    """(doc_in, doc_of, inter, size_in, size_of, cont): directed, containment of at least t.

    The prefix of the contained set meets all entries of the other; what meets is counted in full.
    """
    if method not in CONTAINMENT:
        raise ValueError(f"{method} signatures cannot tell containment")
    one, members = classes(sigs, sig)
    ranked = _ranked(postings(one), ["fp"]).filter("df > 1")
    inside = ranked.filter(_front(t)).select("fp", F.col("doc_id").alias("doc_a"), F.col("size").alias("n"))
    of = ranked.select("fp", F.col("doc_id").alias("doc_b"), F.col("size").alias("m"))
    met = inside.join(of, "fp").filter((F.col("doc_a") != F.col("doc_b")) & (F.col("m") >= F.col("n") * t - 1e-9)).select("doc_a", "doc_b").distinct()
    both = with_signatures(met, one).withColumn("inter", shared("sig_a", "sig_b")).withColumn("cont", F.round(F.col("inter") / F.col("size_a"), 6)).filter(F.col("cont") >= t)
    two = members.select(F.col("head").alias("head_b"), F.col("doc_id").alias("doc_of"))
    far = both.select(F.col("doc_a").alias("head_a"), F.col("doc_b").alias("head_b"), "inter", F.col("size_a").alias("size_in"), F.col("size_b").alias("size_of"), "cont")
    own = _within(one, members).select(F.col("head").alias("head_a"), F.col("head").alias("head_b"), F.col("size").alias("inter"), F.col("size").alias("size_in"), F.col("size").alias("size_of"), F.lit(1.0).alias("cont"))
    met = far.unionByName(own).join(members.select(F.col("head").alias("head_a"), F.col("doc_id").alias("doc_in")), "head_a").join(two, "head_b")
    return met.filter("doc_in <> doc_of").select("doc_in", "doc_of", "inter", "size_in", "size_of", "cont")


def merged_versions(sigs: DataFrame, t: float, *, method: str, sig: str = "sig") -> DataFrame:
    """Documents that hold most of another without resembling it: containment of at least t, resemblance below."""
    sim = F.round(F.col("inter") / (F.col("size_in") + F.col("size_of") - F.col("inter")), 6)
    return contained_pairs(sigs, t, method=method, sig=sig).withColumn("sim", sim).filter(F.col("sim") < t).select("doc_in", "doc_of", "inter", "size_in", "size_of", "cont", "sim")


def brute_force_pairs(sigs: DataFrame, t: float, *, sig: str = "sig") -> DataFrame:
    """The baseline that compares every pair: for small tables and as a check."""
    one = one_each(sigs, sig)
    a, b = (one.select(F.col("doc_id").alias(f"doc_{x}"), F.col("sig").alias(f"sig_{x}")) for x in "ab")
    both = a.join(b, F.col("doc_a") < F.col("doc_b"))
    scored = both.select("doc_a", "doc_b", shared("sig_a", "sig_b").alias("inter"), F.size("sig_a").cast("long").alias("size_a"), F.size("sig_b").cast("long").alias("size_b"), F.round(resemblance("sig_a", "sig_b"), 6).alias("sim"))
    return scored.filter(F.col("sim") >= t)


def candidate_work(sigs: DataFrame, *, sig: str = "sig", max_df: int | None = None) -> DataFrame:
    """One row: postings, fingerprints left out as hot with the postings that they had, joined rows and distinct pairs that finding pairs would take."""
    rows = postings(write_scratch(one_each(sigs, sig), "signatures"))
    df = rows.groupBy("fp").agg(F.count("*").alias("df"))
    hot = F.col("df") > F.lit(2**62 if max_df is None else max_df)
    count = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    totals = df.agg(count(F.col("df")).alias("postings"), count(F.when(hot, 1)).alias("dropped_fps"), count(F.when(hot, F.col("df"))).alias("dropped_postings"), count(F.when(~hot, F.expr("df * (df - 1) div 2"))).alias("join_rows"))
    return totals.crossJoin(matched(limit_df(rows, max_df)).agg(F.count("*").alias("pairs")))


def template_noise(sigs: DataFrame, *, sig: str = "sig", bands: tuple[int, ...] = (600, 1500, 4000)) -> DataFrame:
    """(band, fps, max_df, hot_fps): how widely the fingerprints of documents of each size are shared."""
    band = F.lit(len(bands))
    for i in reversed(range(len(bands))):
        band = F.when(F.col("n_windows") < bands[i], i).otherwise(band)
    rows = sigs.select(band.cast("int").alias("band"), F.explode(sig).alias("fp"))
    df = rows.groupBy("band", "fp").agg(F.count("*").alias("df"))
    return df.groupBy("band").agg(F.count("*").alias("fps"), F.max("df").alias("max_df"), F.sum(F.when(F.col("df") > 5, 1).otherwise(0)).cast("long").alias("hot_fps"))


def most_similar(pairs: DataFrame, k: int) -> DataFrame:
    """(doc_id, other, sim, place): the k most similar documents of each."""
    both = pairs.select(F.col("doc_a").alias("doc_id"), F.col("doc_b").alias("other"), "sim").union(pairs.select("doc_b", "doc_a", "sim"))
    place = F.row_number().over(Window.partitionBy("doc_id").orderBy(F.desc("sim"), "other"))
    return both.withColumn("place", place).filter(F.col("place") <= k)
