"""Pairs, lookups and reports on rows that repeat, are null or empty, and on groups of copies."""

import random
from functools import partial

import pytest
from pyspark.sql import functions as F

from docsim.functions.kernels import Spec
from docsim.functions.measures import levenshtein
from docsim.operators import pairs as P
from docsim.operators.clusters import cluster, cluster_signatures
from docsim.operators.lookup import find_similar, held_passages
from docsim.operators.signatures import multi_signatures, signatures
from docsim.operators.texts import exact_pairs, least_estimate
from docsim.operators.verify import diff_sizes, distances, highlight, same_by_diff, verify_pairs
from docsim.plans import corpora, evaluate
from docsim.sources.tables import binary_files, conversation_texts, page_texts, text_files
from docsim.streaming import incremental

SCHEMA = "doc_id long, text string"


def rows(df, *columns):
    return sorted(map(tuple, (df.select(*columns) if columns else df).collect()))


def letters(seed, n):
    rng = random.Random(seed)
    return "".join(rng.choice("abcdefghijklmnop ") for _ in range(n))


@pytest.fixture(scope="module")
def odd(spark):
    base = letters(1, 900)
    texts = [(4, base), (4, base), (5, base), (6, base[:600] + letters(2, 300)), (7, base[:450]), (8, ""), (9, None), (10, "short"), (None, base), (11, base[:880]), (12, base), (12, letters(3, 500))]
    return spark.createDataFrame(texts, SCHEMA)


def jaccard(a, b):
    return round(len(a & b) / len(a | b), 6)


def sets_of(sigs):
    out = {}
    for r in P.one_each(sigs).collect():
        out[r["doc_id"]] = frozenset(r["sig"])
    return out


@pytest.mark.parametrize("t", [0.05, 0.3, 0.7, 1.0])
def test_pairs_of_odd_rows_equal_brute_force(odd, t):
    sigs = signatures(odd, "modsample", 20, 5)
    own = sets_of(sigs)
    want = sorted((a, b, len(own[a] & own[b]), len(own[a]), len(own[b]), jaccard(own[a], own[b])) for a in own for b in own if a < b and jaccard(own[a], own[b]) >= t)
    assert want and set(own) == {4, 5, 6, 7, 11, 12}
    for got in (P.similar_pairs(sigs, t), P.similar_pairs(sigs, t, strategy="all"), P.similar_pairs(sigs, t, strategy="all", max_df=1000), P.brute_force_pairs(sigs, t), P.hot_filtered_pairs(sigs, t, max_df=2), P.hot_filtered_pairs(sigs, t)):
        assert rows(got, *P.SCORED) == want
    inside = sorted((a, b, round(len(own[a] & own[b]) / len(own[a]), 6)) for a in own for b in own if a != b and round(len(own[a] & own[b]) / len(own[a]), 6) >= t)
    assert rows(P.contained_pairs(sigs, t, method="modsample"), "doc_in", "doc_of", "cont") == inside
    found = rows(find_similar(sigs, sigs, t), "query_id", "doc_id", "sim")
    assert len(found) == len({x[:2] for x in found}) and all(x[2] <= 1 for x in found)
    assert {(a, b) for a, b, *_ in want} <= {x[:2] for x in found}


def test_vectors_and_bottom_sets_of_odd_rows(odd):
    sigs = signatures(odd, "minhash", 20, 40)
    own = {r["doc_id"]: r["sig"] for r in P.one_each(sigs).collect()}
    for t in (0.2, 0.7):
        want = [(a, b, round(sum(x == y for x, y in zip(own[a], own[b], strict=True)) / 40, 6)) for a in own for b in own if a < b]
        want = sorted(x for x in want if x[2] >= t)
        assert rows(P.vector_pairs(sigs, t, n=40), "doc_a", "doc_b", "sim") == want
    assert rows(P.vector_pairs(sigs, 0.7, n=40, bands=40), "doc_a", "doc_b", "sim") == want
    sigs = signatures(odd, "bottomk", 20, 30)
    own = sets_of(sigs)
    for t in (0.1, 0.7):
        want = []
        for a in own:
            for b in own:
                low = sorted(own[a] | own[b])[:30]
                sim = round(sum(x in own[a] and x in own[b] for x in low) / len(low), 6)
                if a < b and sim >= t:
                    want.append((a, b, sim))
        assert rows(P.bottomk_union_pairs(sigs, t, n=30), "doc_a", "doc_b", "sim") == sorted(want)


def test_empty_tables(spark):
    docs = spark.createDataFrame([], SCHEMA)
    sigs = signatures(docs, "modsample")
    for df in (P.similar_pairs(sigs, 0.5), P.hot_filtered_pairs(sigs, 0.5), P.contained_pairs(sigs, 0.5, method="modsample"), P.vector_pairs(sigs, 0.5, n=4), P.bottomk_union_pairs(sigs, 0.5, n=4), P.merged_versions(sigs, 0.5, method="modsample"), P.brute_force_pairs(sigs, 0.5), cluster_signatures(sigs, 0.5), find_similar(sigs, sigs, 0.5), held_passages(docs, docs, 0.5)):
        assert df.count() == 0
    assert P.candidate_work(sigs).first()["postings"] == 0


def test_copies_and_a_common_line_cost_rows_not_pairs(spark):
    """5,000 copies and a line that 20,000 documents share: what is joined grows with the rows."""
    line = "this line of a licence stands in every document of the table, word for word, as it does"
    docs = spark.range(20_000).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.lit(line), *[F.md5(F.concat(F.col("id").cast("string"), F.lit(f"/{k}"))) for k in range(6)]).alias("text"))
    copies = spark.range(20_000, 25_000).select(F.col("id").alias("doc_id"), F.lit(letters(5, 400)).alias("text"))
    sigs = signatures(docs.union(copies), "modsample", 20, 8)
    one, members = P.classes(sigs)
    assert one.count() <= 20_001 and members.filter("doc_id >= 20000").select("head").distinct().count() == 1
    every = P.postings(one).groupBy("fp").count().agg(F.sum(F.expr("count * (count - 1) div 2"))).first()[0]
    assert every > 10**8  # the line alone would make so many pairs of rows
    ranked = P._ranked(P.postings(one), ["fp"]).filter((F.col("df") > 1) & P._front(0.7))
    assert ranked.groupBy("fp").count().agg(F.coalesce(F.sum(F.expr("count * (count - 1) div 2")), F.lit(0))).first()[0] < 20_000
    clusters = cluster_signatures(sigs, 0.7)
    assert clusters.groupBy("cluster_id").count().filter("cluster_id = 20000").first()["count"] == 5000


def test_clusters_from_classes_equal_clusters_from_pairs(odd):
    sigs = signatures(odd, "modsample", 20, 5)
    assert rows(cluster_signatures(sigs, 0.3)) == rows(cluster(P.similar_pairs(sigs, 0.3)))


def test_one_pass_of_signatures(spark, data):
    """The kernels run once, however many methods and branches read what they made."""
    from docsim.queries import QUERIES

    for name in ("report_mid", "pairs_minhash_70", "threshold_counts_short"):
        plan = QUERIES[name](spark, data)._jdf.queryExecution().toString()
        assert plan.count("MapInArrow") == 0, name  # the signatures were written before


def test_verification_of_odd_rows(spark, odd):
    pairs = P.similar_pairs(signatures(odd, "modsample", 20, 5), 0.3).select("doc_a", "doc_b", "sim")
    n = pairs.count()
    for df in (verify_pairs(pairs, odd, 0.7), diff_sizes(pairs, odd), distances(pairs, odd)):
        assert df.count() == n
    a, b = "one\ntwo\nthree", "one\nzwei\nthree\nfour"
    docs = spark.createDataFrame([(1, a), (2, b), (3, None), (1, a)], SCHEMA)
    both = spark.createDataFrame([(1, 2), (1, 3)], "doc_a long, doc_b long")
    assert rows(diff_sizes(both, docs)) == [(1, 2, 2, 1, 2), (1, 3, 1, 3, 0)]
    assert rows(highlight(both.limit(1), docs), "line_no", "mark", "line") == [(0, "-", "two"), (1, "+", "zwei"), (2, "+", "four")]
    assert rows(distances(both.limit(1), docs)) == [(1, 2, edit_distance(a, b))]
    assert rows(same_by_diff(both, docs, 0.0), "doc_a", "doc_b", "ratio") == [(1, 2, round(4 / 7, 6)), (1, 3, 0.0)]


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_report_by_diff_equals_plain_python(spark, tmp_path):
    from docsim.queries import QUERIES

    base = [" ".join(letters(s, 8).split() or ["x"]) + f" w{s}" for s in range(130)]
    texts = []
    for k in range(12):
        words = list(base)
        for j in range(k * 4):
            words[j * 2] = f"z{k}x{j}"
        texts.append(" ".join(words))
    schema = SCHEMA + ", lang string, source string, n_chars long"
    spark.createDataFrame([(i, t[:1400], "en", "s", len(t[:1400])) for i, t in enumerate(texts)], schema).write.parquet(f"{tmp_path}/documents.parquet")
    got = {r["method"]: r for r in QUERIES["report_short_by_diff"](spark, str(tmp_path)).collect()}
    docs = corpora.short_collection(spark, str(tmp_path))
    ratio = {(a, b): r for a, b, r in rows(same_by_diff(P.similar_pairs(signatures(docs, "modsample"), 0.7), docs, 0.0), "doc_a", "doc_b", "ratio")}
    assert got["modsample"]["reported"] == len(ratio) and got["modsample"]["correct"] == sum(r >= 0.7 for r in ratio.values())
    assert all(0 <= r["precision"] <= 1 and 0 <= r["recall_pooled"] <= 1 for r in got.values())


def test_size_ranks(spark):
    docs = spark.createDataFrame([(70_000 * (i % 3) + i, "x" * (i % 5)) for i in range(200)], SCHEMA)
    want = sorted((len("x" * (i % 5)), 70_000 * (i % 3) + i) for i in range(200))
    assert rows(corpora.size_ranks(docs)) == [(k + 1, d, n) for k, (n, d) in enumerate(want)]


def test_shares_and_errors(spark):
    pairs = spark.createDataFrame([("m", 1, 2, 0.03), ("m", 1, 3, 0.25), ("m", 2, 3, 0.5)], "method string, doc_a long, doc_b long, sim double")
    r = evaluate.shares_at(pairs, (0.04, 0.2), 4).first()
    assert (r["share_overlap"], r["below_4"], r["share_below_4"], r["share_from_20"]) == (0.5, 1, round(1 / 3, 6), round(2 / 3, 6))


def test_sources(spark, tmp_path):
    (tmp_path / "files").mkdir()
    for name, text in (("a.txt", "first line\nsecond line"), ("b.txt", "über"), ("empty.txt", "")):
        (tmp_path / "files" / name).write_text(text, encoding="utf-8")
    got = {r["path"].rsplit("/", 1)[1]: r["text"] for r in text_files(spark, str(tmp_path / "files")).collect()}
    assert got["a.txt"] == "first line\nsecond line" and got["b.txt"] == "über"
    raw = {r["path"].rsplit("/", 1)[1]: r["text"] for r in binary_files(spark, str(tmp_path / "files")).collect()}
    assert raw == {"a.txt": "first line\nsecond line", "b.txt": "über"}  # Spark's readers pass over empty files
    pages = spark.createDataFrame([(1, "<p>a &amp;lt; b&nbsp;&copy;</p><script>x</script>"), (2, None)], "page_id long, html string")
    assert rows(page_texts(pages).filter("doc_id = 1"), "text") == [("a &lt; b ©",)]
    turns = spark.createDataFrame([(1, 2, "b"), (1, 1, "a"), (2, 1, None)], "conv_id long, turn long, text string")
    assert rows(conversation_texts(turns)) == [(1, "a\nb"), (2, "")]


def test_streams_take_late_and_repeated_rows(spark, tmp_path):
    base = letters(7, 800)
    batches = [[(1, base), (2, letters(8, 700))], [(3, base[:790]), (1, base)], [(4, None), (None, base), (5, "")]]
    for k, b in enumerate(batches):
        spark.createDataFrame(b, SCHEMA).coalesce(1).write.parquet(f"{tmp_path}/docs/{k}")
    path = f"{tmp_path}/docs/*"
    got = incremental.stream_pairs(spark, path, Spec("modsample", 20, 5), 0.7)
    everything = spark.createDataFrame([r for b in batches for r in b], SCHEMA)
    assert rows(got) == rows(P.similar_pairs(signatures(everything, "modsample", 20, 5), 0.7), *P.SCORED)
    assert incremental.stream_first_arrivals(spark, path).count() == 4


def test_minhash_families_equal_plain_python(spark):
    """Vectors of the two families that SQL does not make, window by window."""
    import numpy as np

    from docsim.functions.fingerprint import mix64, seeded_table

    text = letters(9, 300)
    docs = spark.createDataFrame([(1, text)], SCHEMA)
    raw = text.encode()
    exact = signatures(docs, "exact").first()["sig"]
    got = multi_signatures(docs, [Spec("minhash", 20, 6, "remix")]).first()["minhash_w20_n6"]
    step, mask = 0x9E3779B97F4A7C15, (1 << 64) - 1
    assert got == [min(int(mix64(np.array([x ^ ((i + 1) * step & mask)], np.uint64))[0]) >> 1 for x in exact) for i in range(6)]
    got = multi_signatures(docs, [Spec("minhash", 20, 4, "independent")]).first()["minhash_w20_n4"]
    for i in range(4):
        table = seeded_table(20, i)
        least = mask
        for p in range(len(raw) - 19):
            v = 0
            for j in range(20):
                v ^= int(table[j][raw[p + j]])
            least = min(least, v)
        assert got[i] == least >> 1


def test_scratch_is_cleared(spark):
    from pathlib import Path

    from docsim.session import clear_scratch, drop_scratch, scratch_root, write_scratch

    root = Path(scratch_root(spark).removeprefix("file://"))
    kept, gone = (write_scratch(spark.range(3), name) for name in ("kept", "gone"))
    drop_scratch(gone)
    assert len(list(root.glob("docsim-kept-*"))) == 1 and not list(root.glob("docsim-gone-*")) and kept.count() == 3
    clear_scratch(spark)
    assert not list(root.glob("docsim-*"))


def written(spark):
    from pathlib import Path

    from docsim.session import scratch_root

    return sum(p.stat().st_size for p in Path(scratch_root(spark).removeprefix("file://")).rglob("*.parquet"))


def test_full_window_sets_are_made_where_texts_meet_and_not_stored(spark, tmp_path, odd):
    from docsim.queries import QUERIES
    from docsim.session import clear_scratch

    texts = [letters(s, 12_000) for s in range(20)]
    texts += [texts[0], texts[1][:9_000] + letters(50, 3_000), "x".join(texts[2][i : i + 400] for i in range(0, 12_000, 400)), texts[3][:8_000]]
    schema = SCHEMA + ", lang string, source string, n_chars long"
    spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate(texts)], schema).write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.createDataFrame(list(enumerate(texts)), SCHEMA)
    want = rows(P.similar_pairs(signatures(docs, "exact"), 0.7), *P.SCORED)
    assert {x[:2] for x in want} == {(0, 20), (2, 22)}
    found = [("modsample", *x[:2], 0.9) for x in want]
    for name in ("pairs_exact_70", "report_mid"):
        clear_scratch(spark)
        got = QUERIES[name](spark, str(tmp_path))
        assert written(spark) < 2 * sum(map(len, texts)), name  # the sets alone take eight times the texts
        if name == "pairs_exact_70":
            assert rows(got, *P.SCORED) == want
    pairs = spark.createDataFrame([(a, b, s) for _, a, b, s in found] + [(1, 21, 0.5), (3, 23, 0.7)], "doc_a long, doc_b long, sim double")
    got = verify_pairs(pairs, docs, 0.7)
    assert "MapInArrow" not in got._jdf.queryExecution().toString()
    assert {(r["doc_a"], r["doc_b"]): (r["exact"], r["correct"]) for r in got.collect()} == {(a, b): (s, s >= 0.7) for a, b, s in rows(P.similar_pairs(signatures(docs, "exact"), 0.1), "doc_a", "doc_b", "sim") if (a, b) in {(0, 20), (2, 22), (1, 21), (3, 23)}}
    for t in (0.3, 0.7):
        assert rows(exact_pairs(odd.filter("doc_id <> 12"), t), *P.SCORED) == rows(P.similar_pairs(signatures(odd.filter("doc_id <> 12"), "exact"), t), *P.SCORED)


def test_least_estimate_is_missed_as_rarely_as_stated():
    from math import comb

    for t in (0.3, 0.7, 0.95):
        m = round(least_estimate(t) * 100)
        tail = lambda k: sum(comb(100, i) * t**i * (1 - t) ** (100 - i) for i in range(k))
        assert tail(m) <= 1e-9 < tail(m + 1)


def test_distances_by_bit_vectors(spark, odd):
    rng = random.Random(3)
    for _ in range(300):
        a, b = ("".join(rng.choice("abé\U0001f600") for _ in range(rng.randrange(90))) for _ in "ab")
        b = a[: rng.randrange(90)] + b[: rng.randrange(90)] + a[rng.randrange(90) :]
        assert levenshtein(a, b) == edit_distance(a, b)
    for n in (700, 1500):  # over several bands and runs
        a, b = letters(90, n), letters(91, n)
        for x, y in ((a, b), (a, a[300:] + b[:200]), (a, b[:100] + a[:-90]), (a, a[:250] + b[:n // 3] + a[250:])):
            assert levenshtein(x, y) == edit_distance(x, y)
    long = "".join(letters(s, 1000) for s in range(60))
    assert levenshtein("x" + long, long + "y") == 2  # 3.6 billion cells
    pairs = P.similar_pairs(signatures(odd, "modsample", 20, 5), 0.3)
    got = distances(pairs, odd)
    assert "levenshtein(" not in got._jdf.queryExecution().toString()
    text = {r["doc_id"]: r["text"] for r in odd.groupBy("doc_id").agg(F.min("text").alias("text")).collect()}
    assert rows(got) == sorted((r["doc_a"], r["doc_b"], edit_distance(text[r["doc_a"]], text[r["doc_b"]])) for r in pairs.collect())
    assert {r["distance"] for r in distances(pairs, odd, 1).collect()} == {-1, 0}


def test_verified_pairs_are_counted_where_texts_meet(spark):
    base = letters(60, 3000)
    docs = spark.createDataFrame([(1, base), (2, base), (3, base[:2700]), (4, letters(61, 500))], SCHEMA)
    pairs = spark.createDataFrame([(1, 2, 1.0), (1, 3, 0.9), (2, 3, 0.9), (3, 4, 0.7)], "doc_a long, doc_b long, sim double")
    own = sets_of(signatures(docs, "exact"))
    got = verify_pairs(pairs, docs, 0.7)
    assert "MapInArrow" not in got._jdf.queryExecution().toString()  # no full set is joined to a pair
    assert rows(got, "doc_a", "doc_b", "exact", "correct") == [(a, b, jaccard(own[a], own[b]), jaccard(own[a], own[b]) >= 0.7) for a, b in ((1, 2), (1, 3), (2, 3), (3, 4))]


def test_joining_every_fingerprint_costs_no_square_of_a_hot_group(spark, monkeypatch):
    """Copies, and a line that only a few rarer windows tell apart, beyond HOT documents: all pairs, but no row for each two holders."""
    monkeypatch.setattr(P, "matched", None)  # the row by row join
    monkeypatch.setattr(P, "hot_filtered_pairs", partial(P.hot_filtered_pairs, max_df=10))
    line = "this line of a licence stands in every document of the table, word for word, as it does"
    texts = [f"{line} {letters(s, 300)}" for s in range(60)] + [letters(70, 400)] * 30 + [line, line + " x", line + " yz"]
    texts += [texts[0][:-9], texts[1][:-20] + letters(71, 10)]
    docs = spark.createDataFrame(list(enumerate(texts)), SCHEMA)
    for n, t in ((1, 0.7), (4, 0.7), (4, 0.05)):
        sigs = signatures(docs, "modsample", 20, n)
        got = rows(P.similar_pairs(sigs, t, strategy="all"))
        assert len(got) > 430 and got == rows(P.brute_force_pairs(sigs, t), *P.SCORED)


def test_streams_store_and_look_up_a_class_of_copies_once(spark, tmp_path):
    from pathlib import Path

    from docsim.session import clear_scratch, scratch_root

    clear_scratch(spark)
    base = letters(80, 900)
    batches = [[(k * 100 + i, base) for i in range(12)] + [(k * 100 + 50, base[: 860 - k]), (k * 100 + 51, letters(81 + k, 400))] for k in range(3)]
    for k, b in enumerate(batches):
        spark.createDataFrame(b, SCHEMA).coalesce(1).write.parquet(f"{tmp_path}/docs/{k}")
    got = rows(incremental.stream_pairs(spark, f"{tmp_path}/docs/*", Spec("modsample", 20, 5), 0.7))
    sigs = signatures(spark.createDataFrame([r for b in batches for r in b], SCHEMA), "modsample", 20, 5)
    assert len(got) > 700 and got == rows(P.similar_pairs(sigs, 0.7), *P.SCORED)
    index = next(Path(scratch_root(spark).removeprefix("file://")).glob("docsim-stream-pairs-*")) / "index"
    assert spark.read.parquet(str(index)).count() == sigs.select("sig").distinct().agg(F.sum(F.size("sig"))).first()[0]
