"""Quality rules with risk-controlled cutoffs, in DataFrame functions alone.

Each rule rejects a document whose measure lies above a cutoff. Cutoffs are learned for each stratum (language), and for all
together, from labelled documents, which a hash of the id deals into two parts. On the first part every rule gets a series of
cutoffs that reject more and more of the good documents, TOLERATED of them at most; step s takes the s-th cutoff of every rule.
On the other part the steps are tested in turn, from the mildest on: the hypothesis "the rules of this step together reject more
than ``alpha`` of the good documents" has to be rejected by the exact binomial tail at level ``delta / (strata + 1)``, and
the walk stops at the first step where it is not. The order is fixed before these documents are looked at, so the steps of a walk
cost no correction; strata are corrected for by Bonferroni. Of the steps proven so, each stratum takes the one that tells
its labelled bad documents from good ones best, the mildest of equals.

With probability ``1 - delta`` at least, no stratum that has a proven step loses more than ``alpha`` of its good documents to the learned
rules, and neither do all documents together to the common step. A stratum whose labels prove no step takes the common
one, whose bound holds for all languages together; where that is not proven either, nothing is rejected.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.session import write_scratch

from .common import SPACE_CLASS, table, text_or_empty

ALPHA = 0.03
DELTA = 0.05
STEPS = 25
#: Good documents of the first part that a rule's cutoff rejects at most, in millionths, step by step.
TOLERATED = (0, 500, 1_000, 2_000, 3_000, 5_000, 7_500, 10_000, 15_000, 20_000)
#: Documents whose id's MD5 begins with one of these (five of sixteen) find the cutoffs, the others prove them.
FIRST_PART = "01234"
#: Rule: (measure over the base counts, mildest cutoff). The grid falls from it to 0 in STEPS quadratic steps.
RULES = {
    "symbols": ("n_symbols / greatest(word_chars, 1)", 0.5),
    "dup_lines": ("n_dup_lines / greatest(n_lines, 1)", 1.0),
    "repeats": ("n_repeat_words / greatest(n_words, 1)", 1.0),
    "capitals": ("n_capitals / greatest(word_chars, 1)", 1.0),
    "shouts": ("n_shouts / greatest(n_words, 1)", 1.0),
    "word_length": ("word_chars / greatest(n_words, 1) / 50", 1.0),
}
_SPACES = " \t\n\v\f\r"


def _let(value: Column, f: Callable[[Column], Column]) -> Column:
    """``f(value)`` with ``value`` computed once, however often ``f`` and its lambdas name it."""
    return F.element_at(F.transform(F.array(value), f), 1)


def _repeat_words(words: Column) -> Column:
    """Words within three-word windows that occur at least twice: windows are sorted by hash, not paired."""
    windows = F.transform(
        F.slice(words, 1, F.greatest(F.size(words) - 2, F.lit(0))),
        lambda w, i: F.struct(F.xxhash64(w, F.get(words, i + 1), F.get(words, i + 2)).alias("h"), i.alias("i")),
    )
    return F.aggregate(
        _let(F.sort_array(windows), lambda o: F.sort_array(_repeated(o))),
        F.struct(F.lit(0).cast("long").alias("n"), F.lit(-3).alias("last")),
        lambda s, i: F.struct((s["n"] + F.least(F.lit(3), i - s["last"])).alias("n"), i.alias("last")),
        lambda s: s["n"],
    )


def _repeated(ordered: Column) -> Column:
    """Places of the windows that equal a neighbour in the sorted array."""
    same = lambda e, i: F.coalesce(e["h"] == F.get(ordered, i)["h"], F.lit(False))
    return F.transform(F.filter(ordered, lambda e, i: same(e, i - 1) | same(e, i + 1)), lambda e: e["i"])


def base_counts(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` without ``text``, with the counts that the rules use. A null text counts as empty, and all are 0.

    Own columns take the names of equal ones. Windows are compared by a 64-bit hash of their
    words. Each row is worked on alone: no shuffle, and ``n log n`` in its words.
    """
    t = text_or_empty(text)
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_capitals", "n_shouts"]
    rows = docs.drop(*[n for n in names if n != text]).withColumn("__t", t)
    rows = rows.withColumn("__w", F.filter(F.split("__t", SPACE_CLASS + "+"), lambda w: w != "")).withColumn("__solid", F.translate("__t", _SPACES, ""))
    rows = rows.withColumn("__lines", F.filter(F.split("__t", "\n"), lambda x: F.translate(x, _SPACES, "") != ""))
    long = lambda c: c.cast("long")
    rows = (
        rows.withColumn("n_words", long(F.size("__w")))
        .withColumn("word_chars", long(F.char_length("__solid")))
        .withColumn("n_symbols", long(F.char_length("__solid") - F.char_length(F.translate("__solid", "#*$%&|<>", ""))))
        .withColumn("n_dup_lines", long(F.size("__lines") - F.size(F.array_distinct("__lines"))))
        .withColumn("n_repeat_words", long(_let(F.col("__w"), _repeat_words)))
        .withColumn("n_lines", long(F.size("__lines")))
        .withColumn("n_capitals", long(F.char_length("__solid") - F.char_length(F.translate("__solid", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", ""))))
        .withColumn("n_shouts", long(F.char_length("__solid") - F.char_length(F.translate("__solid", "!", ""))))
    )
    return rows.drop("__t", "__w", "__solid", "__lines", text)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def binomial_tail(n: Column, k: Column, p: float) -> Column:
    """P(X <= k) for X of n trials with chance p, summed in logarithms so that large n do not underflow."""
    step = F.aggregate(
        F.sequence(F.lit(1), F.greatest(k, F.lit(1)).cast("int")),
        F.struct((n * F.log(F.lit(1 - p))).alias("term"), (n * F.log(F.lit(1 - p))).alias("total")),
        lambda s, i: _add_term(s, s["term"] + F.log((n - i + 1).cast("double") / i * (p / (1 - p)))),
        lambda s: s["total"],
    )
    return F.when(k >= n, F.lit(1.0)).when(k <= 0, F.exp(n * F.log(F.lit(1 - p)))).otherwise(F.exp(step))


def _add_term(s: Column, term: Column) -> Column:
    high, low = F.greatest(s["total"], term), F.least(s["total"], term)
    return F.struct(term.alias("term"), (high + F.log1p(F.exp(low - high))).alias("total"))


def grid(rule: str) -> list[float]:
    top = RULES[rule][1]
    return [top * (1 - i / STEPS) ** 2 for i in range(STEPS)]


def _places() -> list[Column]:
    """For each rule, how many cutoffs of its grid, mildest first, do not reject the row."""
    return [sum((F.expr(measure) <= c).cast("int") for c in grid(rule)).alias(f"p_{rule}") for rule, (measure, _) in RULES.items()]


def tune_steps(tuning: DataFrame) -> DataFrame:
    """(common, stratum, step, and g_rule for each rule: how far down its grid the step's cutoff stands, 0 for none).

    ``tuning`` has common, stratum and the places of good documents. Rows are counted by place first, so what follows
    is a few hundred numbers for each stratum.
    """
    cells = F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), F.col(f"p_{r}").alias("place")) for r in RULES])).alias("c")
    counted = tuning.select("common", "stratum", cells).groupBy("common", "stratum", "c.rule", "c.place").agg(F.count("*").alias("n"))
    keys = ["common", "stratum", "rule"]
    ladder = counted.groupBy(*keys).agg(F.sum("n").alias("n_good")).withColumn("g", F.explode(F.sequence(F.lit(1), F.lit(STEPS))))
    ladder = ladder.join(counted.select(*keys, (F.col("place") + 1).alias("g"), "n"), [*keys, "g"], "left")
    down = Window.partitionBy(*keys).orderBy("g").rowsBetween(Window.unboundedPreceding, 0)
    ladder = ladder.withColumn("rejected", F.coalesce(F.sum("n").over(down), F.lit(0)))  # rows of place < g
    steps = F.explode(F.array(*[F.struct(F.lit(i + 1).alias("step"), F.lit(t).alias("millionths")) for i, t in enumerate(TOLERATED)])).alias("s")
    ladder = ladder.select("*", steps).withColumn("fits", F.col("rejected") * 1_000_000 <= F.col("n_good") * F.col("s.millionths"))
    far = [F.coalesce(F.max(F.when((F.col("rule") == r) & F.col("fits"), F.col("g"))), F.lit(0)).alias(f"g_{r}") for r in RULES]
    return ladder.groupBy("common", "stratum", F.col("s.step").alias("step")).agg(*far)


def learn_cutoffs(labelled: DataFrame, *, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """(common, stratum, step, n_good, n_rejected, tail, n_bad, bad_rejected, c_rule for each rule) of the step that each stratum takes.

    ``labelled`` has doc_id, stratum, good (boolean) and the base counts. Strata without a proven step have no row.
    """
    both = F.explode(F.array(F.lit(False), F.lit(True))).alias("common")
    first = F.substring(F.md5(F.col("doc_id").cast("string")), 1, 1).isin(list(FIRST_PART))
    rows = labelled.select(both, "stratum", "good", first.alias("tunes"), *_places()).withColumn("stratum", F.when(F.col("common"), F.lit("")).otherwise(F.col("stratum")))
    steps = tune_steps(rows.filter("good and tunes"))
    per = steps.groupBy("common", "stratum").agg(F.sort_array(F.collect_list(F.struct("step", *[f"g_{r}" for r in RULES]))).alias("steps"))  # TOLERATED elements
    per = write_scratch(per, "steps")  # a row for each stratum, of known size: Spark broadcasts it while it is small, so no stratum's rows meet in a task
    hit = lambda s: F.array_contains(F.array(*[F.col(f"p_{r}") < s[f"g_{r}"] for r in RULES]), True)
    met = rows.join(per, ["common", "stratum"]).withColumn("first", F.size(F.filter("steps", lambda s: ~hit(s))) + 1)  # the first step that rejects the row
    counted = met.groupBy("common", "stratum", "first").agg(
        F.count(F.when(F.col("good") & ~F.col("tunes"), 1)).alias("test"), F.count(F.when(F.col("good"), 1)).alias("good"), F.count(F.when(~F.col("good"), 1)).alias("bad")
    )
    keys = ["common", "stratum"]
    totals = counted.groupBy(*keys).agg(F.sum("test").alias("n_good"), F.sum("good").alias("all_good"), F.sum("bad").alias("n_bad"))
    walk = steps.join(totals, keys).join(counted.withColumnRenamed("first", "step"), [*keys, "step"], "left")
    down = Window.partitionBy(*keys).orderBy("step").rowsBetween(Window.unboundedPreceding, 0)
    upto = lambda c: F.coalesce(F.sum(c).over(down), F.lit(0))
    walk = walk.withColumns({"n_rejected": upto("test"), "good_rejected": upto("good"), "bad_rejected": upto("bad")})
    level = F.lit(delta) / F.count(F.when(F.col("step") == 1, 1)).over(Window.partitionBy())
    tail = F.when(F.col("n_rejected") > F.col("n_good") * alpha, F.lit(1.0)).otherwise(binomial_tail(F.col("n_good"), F.col("n_rejected"), alpha))
    walk = walk.withColumn("tail", tail).withColumn("level", level)
    proven = walk.withColumn("proven", F.min((F.col("tail") <= F.col("level")).cast("int")).over(down)).filter("proven = 1")
    # bad_rejected / n_bad - good_rejected / all_good in whole numbers
    wide = lambda c: F.col(c).cast("decimal(19,0)")
    gain = wide("bad_rejected") * wide("all_good") - wide("good_rejected") * wide("n_bad")
    best = proven.groupBy(*keys).agg(F.max(F.struct(gain.alias("gain"), (-F.col("step")).alias("mild"), "n_good", "n_rejected", "tail", "n_bad", "bad_rejected", *[f"g_{r}" for r in RULES])).alias("b"))
    cutoff = lambda r: F.get(F.array(*[F.lit(c) for c in grid(r)]), F.col(f"b.g_{r}") - 1).alias(f"c_{r}")
    return best.select(*keys, (-F.col("b.mild")).alias("step"), "b.n_good", "b.n_rejected", "b.tail", "b.n_bad", "b.bad_rejected", *[cutoff(r) for r in RULES])


def apply_cutoffs(counts: DataFrame, cutoffs: DataFrame, stratum: Column) -> DataFrame:
    """Adds ``base_failed``, ``failed_rules`` and ``kept``. ``cutoffs`` has a row for each language and one for all."""
    names = [f"c_{r}" for r in RULES]
    own = cutoffs.filter("not common").select(F.col("stratum").alias("__p"), F.lit(True).alias("__own"), *[F.col(c).alias(f"__{c}") for c in names])
    common = cutoffs.filter("common").agg(*[F.max(c).alias(f"__all_{c}") for c in names])  # one row, of nulls where nothing is proven
    joined = counts.withColumn("__s", stratum).join(own, F.col("__s") == F.col("__p"), "left").crossJoin(F.broadcast(common))
    limit = lambda r: F.when(F.col("__own"), F.col(f"__c_{r}")).otherwise(F.col(f"__all_c_{r}"))
    fails = F.array_compact(F.array(*[F.when(F.expr(m) > limit(r), F.lit(r)) for r, (m, _) in RULES.items()]))
    out = joined.withColumn("base_failed", base_failed()).withColumn("failed_rules", fails)
    return out.withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0)).drop("__s", "__p", "__own", *[f"__{c}" for c in names], *[f"__all_{c}" for c in names])


def stratum_of(lang: str = "lang") -> Column:
    return F.coalesce(F.col(lang), F.lit("?"))


def filter_by_rules(docs: DataFrame, labels: DataFrame, *, alpha: float = ALPHA, delta: float = DELTA) -> DataFrame:
    """Base counts and verdict for each row of ``docs`` (``doc_id``, ``text``, ``lang``).

    ``labels`` has ``doc_id`` and ``quality``: 1 is good, 0 is bad, others and null ids count as no label, and an id that is
    labelled both ways is good. A null language is a stratum of its own. Without labels only the base rules reject. Repeated
    rows get the same verdict. Every label is used: the counts, narrow without their text, are written
    once, met with the labels by id for learning and read again for the verdict.
    """
    chosen = labels.filter("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg((F.max("quality") == 1).alias("good"))
    counts = write_scratch(base_counts(docs), "rule_counts")
    labelled = counts.drop("good").join(chosen, "doc_id").withColumn("stratum", stratum_of())
    cutoffs = write_scratch(learn_cutoffs(labelled, alpha=alpha, delta=delta), "cutoffs")
    return apply_cutoffs(counts, cutoffs, stratum_of())


def op4_risk_controlled_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base counts and verdict of the risk-controlled rules for every document."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "lang", "text")
    out = filter_by_rules(docs, table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")
