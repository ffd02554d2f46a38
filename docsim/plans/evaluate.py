"""Measures over edited twins, pairs and collections."""

from __future__ import annotations

import time
from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.functions.arrow import text_buffer, text_slices
from docsim.functions.kernels import Spec, Windows, signature
from docsim.operators.edits import WORDS, edit_text
from docsim.operators.pairs import entries, limit_df, matched, one_each

TWINS = "rank int, doc_id long, bytes long, kind string, spread string, edits int, method string, w int, n int, inter long, size_a long, size_b long, sim double"


def _compare(spec: Spec, a: np.ndarray, b: np.ndarray) -> tuple[int, int, int, float | None]:
    if spec.method == "minhash":
        inter = int((a == b).sum()) if len(a) and len(b) else 0
        return inter, len(a), len(b), inter / spec.n if len(a) and len(b) else None
    inter = len(np.intersect1d(a, b, assume_unique=True))
    united = len(a) + len(b) - inter
    return inter, len(a), len(b), inter / united if united else None


def twin_similarities(corpus: DataFrame, specs: Sequence[Spec], edits: Sequence[int], *, kind: str = "insert", spread: str = "random", seed: int = 0, token: str = "a ") -> DataFrame:
    """Each document of ``corpus`` (rank, doc_id, bytes, text) against its twins, by each method.

    Twins are made, fingerprinted and compared within one Arrow pass: no join, no text leaves the task. Work for a document
    grows with the grid, not with its bytes, so documents are dealt over tasks first, however few files they come from.
    """
    specs, edits = list(specs), list(edits)
    tasks = 4 * corpus.sparkSession.sparkContext.defaultParallelism

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text", 1):
                for rank, doc_id, size, text in zip(*(part.column(c).to_pylist() for c in ("rank", "doc_id", "bytes", "text")), strict=True):
                    twins = [text or "", *(edit_text(text or "", kind, i, spread=spread, seed=seed, key=doc_id, token=token, words=WORDS) for i in edits)]
                    raw, offsets = text_buffer(pa.array(twins, pa.string()))
                    rows = []
                    for w, fingerprint in sorted({(s.w, s.fingerprint) for s in specs}):
                        win = Windows(raw, offsets, w, fingerprint)
                        for s in (s for s in specs if (s.w, s.fingerprint) == (w, fingerprint)):
                            values, counts = signature(win, s)
                            ends = np.cumsum(counts)
                            sets = [values[e - c : e] for e, c in zip(ends.tolist(), counts.tolist(), strict=True)]
                            for i, other in zip(edits, sets[1:], strict=True):
                                rows.append((rank, doc_id, size, kind, spread, i, s.method, s.w, s.n, *_compare(s, sets[0], other)))
                    columns = list(zip(*rows, strict=True))
                    kinds = [pa.int32(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32(), pa.string(), pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.float64()]
                    yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], names=[x.split()[0] for x in TWINS.split(", ")])

    return corpus.select("rank", "doc_id", "bytes", "text").repartition(tasks, "doc_id").mapInArrow(run, TWINS)


def aver_sim(twins: DataFrame) -> DataFrame:
    """(method, w, n, kind, spread, edits, docs, aver_sim, spread_sim, share_same): the curve over the number of edits."""
    keys = ["method", "w", "n", "kind", "spread", "edits"]
    return twins.groupBy(*keys).agg(
        F.count("sim").alias("docs"), F.round(F.avg("sim"), 6).alias("aver_sim"), F.round(F.stddev_pop("sim"), 5).alias("stddev_sim"),
        F.round(F.avg(F.when(F.col("sim") == 1, 1.0).otherwise(0.0)), 6).alias("share_same"),
    )


def errors(twins: DataFrame) -> DataFrame:
    """Bias, mean absolute and root mean square error of each method against exact windows of the same width."""
    exact = twins.filter("method = 'exact'").select("doc_id", "edits", "w", F.col("sim").alias("true_sim"))
    gap = F.col("sim") - F.col("true_sim")
    both = twins.filter("method <> 'exact'").join(exact, ["doc_id", "edits", "w"])
    return both.groupBy("method", "w", "n", "edits").agg(F.round(F.avg(gap), 6).alias("bias"), F.round(F.avg(F.abs(gap)), 6).alias("mae"), F.round(F.sqrt(F.avg(gap * gap)), 6).alias("rmse"))


def positive_pairs(sigs: DataFrame, sig: str, label: str, vector_n: int | None = None) -> DataFrame:
    """(method, doc_a, doc_b, sim) of all pairs with any overlap; rows that repeat a doc_id count once."""
    rows = entries(one_each(sigs, sig), vector_n is not None)
    key = ("fp",) if vector_n is None else ("pos", "fp")
    met = matched(limit_df(rows, None, key), key)
    sim = F.col("inter") / (F.col("size_a") + F.col("size_b") - F.col("inter")) if vector_n is None else F.col("inter") / vector_n
    return met.select(F.lit(label).alias("method"), "doc_a", "doc_b", F.round(sim, 6).alias("sim"))


def pair_cdf(pairs: DataFrame) -> DataFrame:
    """(method, sim, cum): the share of positive pairs at or below each similarity."""
    share = F.cume_dist().over(Window.partitionBy("method").orderBy("sim"))
    return pairs.select("method", "sim", F.round(share, 6).alias("cum")).distinct()


def shares_at(pairs: DataFrame, cuts: Sequence[float], n_docs: int) -> DataFrame:
    """(method, pairs, share_overlap, top_sim, and for each cut the pairs below it and the shares of positive pairs below and from it on).

    ``share_overlap`` is the share of all pairs of ``n_docs`` documents that have anything in common.
    """
    columns = [F.count("*").alias("pairs"), F.round(F.count("*") / F.lit(max(n_docs * (n_docs - 1) / 2, 1.0)), 6).alias("share_overlap"), F.max("sim").alias("top_sim")]
    for c in cuts:
        below = F.sum((F.col("sim") < c).cast("long"))
        columns += [below.alias(f"below_{round(c * 100)}"), F.round(below / F.count("*"), 6).alias(f"share_below_{round(c * 100)}"), F.round(1 - below / F.count("*"), 6).alias(f"share_from_{round(c * 100)}")]
    return pairs.groupBy("method").agg(*columns)


def pairs_by_threshold(pairs: DataFrame, thresholds: Sequence[float]) -> DataFrame:
    """(method, threshold, pairs) for a table (method, doc_a, doc_b, sim)."""
    steps = F.explode(F.array(*[F.lit(t) for t in thresholds]))
    methods = pairs.select("method").distinct().withColumn("threshold", steps)
    reached = pairs.withColumn("threshold", steps).filter(F.col("sim") >= F.col("threshold")).groupBy("method", "threshold").agg(F.count("*").alias("pairs"))
    return methods.join(reached, ["method", "threshold"], "left").withColumn("pairs", F.coalesce("pairs", F.lit(0)))


def report(pairs: DataFrame, truth: DataFrame, t: float) -> DataFrame:
    """(method, reported, correct, false_pos, precision, recall_pooled, pooled, pooled_correct, in_all) for pairs of at least t.

    ``truth`` holds the correct pairs. Pooled counts are of pairs that any method reports, in_all of those that all do;
    recall_pooled is a method's share of the pooled correct ones. A pair said twice by a method counts once.
    """
    said = pairs.filter(F.col("sim") >= t).select("method", "doc_a", "doc_b").distinct()
    marked = said.join(truth.select("doc_a", "doc_b", F.lit(1).alias("ok")).distinct(), ["doc_a", "doc_b"], "left")
    per = marked.groupBy("method").agg(F.count("*").alias("reported"), F.count("ok").alias("correct"))
    n_methods = pairs.select("method").distinct().agg(F.count("*").alias("n_methods"))
    pooled = marked.groupBy("doc_a", "doc_b").agg(F.count("*").alias("by"), F.max("ok").alias("ok")).join(n_methods)
    pooled = pooled.agg(F.count("*").alias("pooled"), F.count("ok").alias("pooled_correct"), F.coalesce(F.sum((F.col("by") == F.col("n_methods")).cast("long")), F.lit(0)).alias("in_all"))
    out = per.crossJoin(pooled).withColumn("false_pos", F.col("reported") - F.col("correct"))
    share = lambda a, b: F.round(F.try_divide(F.col(a), F.col(b)), 6)
    out = out.withColumn("precision", share("correct", "reported")).withColumn("recall_pooled", share("correct", "pooled_correct"))
    return out.select("method", "reported", "correct", "false_pos", "precision", "recall_pooled", "pooled", "pooled_correct", "in_all")


def signature_stats(sigs: DataFrame, columns: Sequence[str], base: int = 100) -> DataFrame:
    """(method, docs, entries, fixed, ratio): mean entries of each signature column, and how many times fewer than ``base``."""
    rows = F.explode(F.array(*[F.struct(F.lit(c).alias("method"), F.size(c).cast("long").alias("k")) for c in columns]))
    per = sigs.select(rows.alias("r")).groupBy("r.method").agg(F.count("*").alias("docs"), F.sum("r.k").alias("entries"))
    return per.withColumn("mean_entries", F.round(F.col("entries") / F.col("docs"), 6)).withColumn("ratio", F.round(base * F.col("docs") / F.col("entries"), 6))


def time_methods(spark: SparkSession, text: str, specs: Sequence[Spec], repeat: int = 3) -> dict[str, float]:
    """Best seconds of each method's kernel on one text, fingerprints included: what the runtime figure compares."""
    raw, offsets = text_buffer(pa.array([text], pa.string()))
    out = {}
    for s in specs:
        best = float("inf")
        for _ in range(repeat):
            began = time.perf_counter()
            signature(Windows(raw, offsets, s.w, s.fingerprint), s)
            best = min(best, time.perf_counter() - began)
        out[f"{s.name}_{s.family if s.method == 'minhash' else s.fingerprint}"] = best
    return out


#: The runtime figure: every method over widths at n = 100, and over its parameter at w = 20.
TIMED = tuple(Spec(m, w, 100) for m in ("modsample", "bottomk", "chunkmin", "minhash") for w in (5, 20, 100)) + tuple(
    Spec(m, 20, n) for m, ns in (("modsample", (25, 500)), ("bottomk", (10, 500)), ("chunkmin", (400, 1000)), ("minhash", (10, 84))) for n in ns
) + tuple(Spec("minhash", w, n, "independent") for w, n in ((5, 10), (20, 10), (100, 10), (20, 100)))


def sweep(corpus: DataFrame, methods: Sequence[str], ws: Sequence[int], ns: Sequence[int], edits: Sequence[int], **options) -> DataFrame:
    """Curves of every method, width and parameter: one Arrow pass, which fingerprints each width once."""
    return aver_sim(twin_similarities(corpus, [Spec(m, w, n) for w in ws for m in methods for n in (ns if m != "exact" else ns[:1])], edits, **options))
