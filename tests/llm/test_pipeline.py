import pytest
from pyspark.sql import functions as F

import corpus_pipeline as p
from docsim.session import write_scratch

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
WORDS = " ".join(f"word{i * 7919 % 997}" for i in range(400))
ROWS = [
    (1, None, "en", "a"), (2, "", None, "a"), (3, " \t\n", "en", None), (4, "one", "en", "a"), (4, "one", "en", "a"), (None, WORDS, "en", "a"),
    (5, WORDS, "en", "b"), (6, WORDS, "de", "b"), (7, WORDS + " and more", "de", None), (8, "é" * 4000, "fr", "c"), (9, "x y z " * 3000, "fr", "c"),
]


@pytest.mark.parametrize("rows", [ROWS, []], ids=["odd rows", "no rows"])
def test_stages_take_any_rows(spark, data, rows):
    docs = write_scratch(spark.createDataFrame([(*r, len(r[1] or "")) for r in rows], SCHEMA), "odd")
    kept = {}
    for name, stage in p.STAGES:
        docs = write_scratch(stage(spark, docs, data), name)
        kept[name] = docs.collect()
        if name != "tokens":
            assert docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
            assert docs.filter(F.coalesce(F.char_length("text"), F.lit(0)) != F.col("n_chars")).count() == 0
    if not rows:
        assert not any(kept.values())
        return
    assert len(kept["toxicity"]) == len(rows)
    ids = [r["doc_id"] for r in kept["near_duplicates"]]
    assert sorted(i for i in ids if i) == [1, 2, 3, 4, 4, 5, 8, 9] and ids.count(None) == 1
    assert {r["doc_id"] for r in kept["source_mix"]} <= {4, 5, 8, 9, None}
    assert len(kept["tokens"]) == len(kept["source_mix"]) and all(len(r["ids"]) == r["n_tokens"] > 0 for r in kept["tokens"])


def test_dropping_keeps_a_column_named_score(spark, data):
    from docsim.llm.common import table
    from docsim.llm.toxicity import drop_toxic

    docs = table(spark, data, "documents").select("doc_id", "text", F.col("doc_id").alias("score"))
    got = drop_toxic(docs, table(spark, data, "labels"))
    assert got.columns == ["doc_id", "text", "score"] and got.filter("score <> doc_id").count() == 0 < got.count()


@pytest.mark.parametrize("op", ["toxicity", "quality_classifier"])
def test_scorers_take_any_rows(spark, op):
    import importlib

    m = importlib.import_module(f"docsim.llm.{op}")
    scores, label = (m.toxicity_scores, "toxic") if op == "toxicity" else (m.quality_scores, "quality")
    docs = spark.createDataFrame([(*r, len(r[1] or "")) for r in ROWS], SCHEMA).withColumn("score", F.lit("x"))
    marks = spark.createDataFrame([(4, 1), (4, 0), (5, 0), (6, 7), (None, 1), (99, None)], f"doc_id long, {label} int")
    got = scores(docs, marks).collect()
    assert len(got) == len(ROWS) and all(0 <= r["score"] <= 1 for r in got)
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], set()).add(r["score"])
    assert len(by[4]) == 1 and by[1] == by[2] and by[5] == by[6]
    assert scores(docs.limit(0), marks).count() == 0
    assert {r["score"] for r in scores(docs, marks.limit(0)).collect()} == {0.5}


def test_ftrl_equals_the_textbook_update():
    """Weights after a few rows against the update written out place by place."""
    import math

    import numpy as np

    from docsim.llm import toxicity as t

    rng = np.random.default_rng(3)
    rows = [np.unique(rng.integers(0, 40, 12)).astype(np.int32) for _ in range(60)]
    y = np.array([float(5 in r) for r in rows])
    z, n = [0.0] * 40, [0.0] * 40
    bz = bn = b = 0.0
    weight = lambda i: 0.0 if abs(z[i]) <= t.L1 else (math.copysign(t.L1, z[i]) - z[i]) / ((t.BETA + math.sqrt(n[i])) / t.ALPHA + t.L2)
    for _ in range(t.EPOCHS):
        for r, label in zip(rows, y, strict=True):
            w = {int(i): weight(i) for i in r}
            g = 1 / (1 + math.exp(-(sum(w.values()) + b))) - label
            for i in w:
                z[i] += g - (math.sqrt(n[i] + g * g) - math.sqrt(n[i])) / t.ALPHA * w[i]
                n[i] += g * g
            bz += g - (math.sqrt(bn + g * g) - math.sqrt(bn)) / t.ALPHA * b
            bn += g * g
            b = -bz / ((t.BETA + math.sqrt(bn)) / t.ALPHA)
    places, weights, rest = t.ftrl(rows, y)
    want = {i: weight(i) for i in range(40) if weight(i)}
    assert dict(zip(places.tolist(), weights.tolist(), strict=True)) == pytest.approx(want) and rest[0] == pytest.approx(b)


def test_dual_descent_reaches_the_least_loss():
    """The hinge loss of the dual solution against many small steps down the primal."""
    import numpy as np

    from docsim.llm import quality_classifier as q

    rng = np.random.default_rng(4)
    rows = [np.unique(rng.integers(0, 12, 5)).astype(np.int64) for _ in range(80)]
    y = np.array([float(len(set(r) & {1, 2, 3}) > 0) for r in rows])
    ratio = q.log_count_ratio(rows, y)
    x = np.zeros((80, 12))
    for i, r in enumerate(rows):
        x[i, r] = ratio[r]
    sign, good = np.where(y > 0, 1.0, -1.0), y.mean()
    c = np.where(y > 0, q.C * 0.5 / good, q.C * 0.5 / (1 - good))
    loss = lambda w, b: 0.5 * (w @ w + b * b) + (c * np.maximum(0, 1 - sign * (x @ w + b))).sum()
    w, b, best = np.zeros(12), 0.0, np.inf
    for k in range(20_000):
        out = sign * (x @ w + b) < 1
        step = 0.5 / (k + 10)
        w, b = w - step * (w - x.T @ (c * sign * out)), b - step * (b - (c * sign * out).sum())
        best = min(best, loss(w, b))
    blend, epochs, q.BLEND, q.EPOCHS = q.BLEND, q.EPOCHS, 1.0, 400
    try:
        got, bias = q.dual_descent(rows, y, ratio)
    finally:
        q.BLEND, q.EPOCHS = blend, epochs
    assert loss(got[:12], bias) == pytest.approx(best, rel=1e-3)
