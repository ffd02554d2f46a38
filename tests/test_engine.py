import pytest
from pyspark.sql import functions as F

from docsim.functions.kernels import PROPERTIES, Spec
from docsim.operators import pairs as P
from docsim.operators.clusters import cluster, connected_components, keep_representative
from docsim.operators.lookup import find_similar
from docsim.operators.signatures import corpus_signature, multi_signatures, signatures
from docsim.plans import corpora, evaluate
from docsim.queries import ORACLES, QUERIES
from docsim.sources.tables import documents, read_index, write_index


def rows(df, *columns):
    return sorted(map(tuple, (df.select(*columns) if columns else df).collect()))


def compare(spark, duck, data, name):
    got = QUERIES[name](spark, data)
    want = duck.sql(ORACLES[name])
    assert sorted(got.columns) == sorted(want.columns)
    order = sorted(got.columns)
    strip = lambda r: tuple(v.replace(tzinfo=None) if hasattr(v, "tzinfo") else v for v in r)
    mine = sorted(map(repr, map(strip, got.select(*order).collect())))
    at = [want.columns.index(c) for c in order]
    assert mine == sorted(repr(strip(tuple(r[i] for i in at))) for r in want.fetchall())


@pytest.mark.parametrize("name", ["sig_modsample_w20_n100", "sig_bottomk_w20_n100", "sig_minhash_w20_n10", "sig_chunkmin_w20_n100", "sig_chunkhash_w20_n100", "chunks_w20_n100", "exact_windows_count", "word_shingles_5", "exact_copies", "pairs_exact_70", "pairs_minhash_70", "pairs_prefix_70", "pairs_bottomk_union_70", "contained_chunkmin", "benchmark_passages", "clusters_70", "keep_one", "report_mid", "stream_index_probe", "stream_dedupe", "stream_tumbling", "stream_session"])
def test_query_equals_sql(spark, duck, data, name):
    compare(spark, duck, data, name)


def test_strategies_agree_with_brute_force(spark, data):
    sigs = signatures(documents(spark, data), "modsample").cache()
    for t in (0.3, 0.7):
        want = rows(P.brute_force_pairs(sigs, t), *P.SCORED)
        assert want == rows(P.similar_pairs(sigs, t)) == rows(P.similar_pairs(sigs, t, strategy="prefix")) == rows(P.similar_pairs(sigs, t, max_df=10_000, restore=True))


def test_hot_fingerprints_lose_no_pairs(spark, tmp_path):
    base = " ".join(f"word{i * 7919 % 1000}" for i in range(300))
    texts = [base] * 25 + [f"{base} tail{i}" for i in range(5)] + [""] * 2
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(31 - i, t, "en", "s", len(t)) for i, t in enumerate(texts)], schema).write.parquet(f"{tmp_path}/documents.parquet")
    got = rows(QUERIES["pairs_hot_filtered"](spark, str(tmp_path)))
    assert len(got) == 30 * 29 // 2
    assert got == rows(P.brute_force_pairs(signatures(documents(spark, str(tmp_path)), "modsample"), 0.7), *P.SCORED)


def test_research_corpus_reads_on_past_near_copies(spark, tmp_path):
    base = " ".join(f"word{i * 7919 % 1000}" for i in range(300))
    texts = [f"{base} tail{i}" for i in range(450)] + [" ".join(f"other{k}x{i * 31 % 997}" for i in range(50)) for k in range(4)]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    assert set(corpora.research_ids(spark, str(tmp_path))) >= {450, 451, 452, 453}


def test_distances_cover_long_texts(spark, tmp_path):
    base = " ".join(f"word{i * 7919 % 1000}" for i in range(300))
    schema = "doc_id long, text string, lang string, source string, n_chars long"
    spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in enumerate((base, base + " end", base[:1400], base[:1400]))], schema).write.parquet(f"{tmp_path}/documents.parquet")
    assert len(base) > 1500 and rows(QUERIES["verify_levenshtein"](spark, str(tmp_path))) == [(0, 1, 4), (2, 3, 0)]


def test_results_do_not_depend_on_partitions(spark, data):
    docs = documents(spark, data).select("doc_id", "text")
    specs = [Spec("modsample"), Spec("bottomk"), Spec("minhash", n=8), Spec("chunkmin"), Spec("chunkhash")]
    one = rows(multi_signatures(docs.coalesce(1), specs))
    assert one == rows(multi_signatures(docs.repartition(7), specs))


def test_fixed_size_methods_refuse_containment(spark, data):
    sigs = signatures(documents(spark, data), "bottomk")
    for m in ("bottomk", "minhash"):
        with pytest.raises(ValueError):
            P.contained_pairs(sigs, 0.5, method=m)


def test_components_of_chains_rings_and_stars(spark):
    edges = [(i, i + 1) for i in range(100, 160)] + [(1, 2), (2, 3), (3, 1)] + [(500, 500 + i) for i in range(1, 40)] + [(7, 7)]
    got = dict(rows(connected_components(spark.createDataFrame(edges, "a long, b long"), "a", "b")))
    assert {got[i] for i in range(100, 161)} == {100} and got[3] == 1 and got[539] == 500 and 7 not in got
    assert rows(connected_components(spark.createDataFrame([], "a long, b long"), "a", "b")) == []


def test_chain_is_one_cluster_and_one_is_kept(spark):
    c = cluster(spark.createDataFrame([(5, 3), (3, 9)], "doc_a long, doc_b long"))
    docs = spark.createDataFrame([(3, 1), (5, 9), (9, 9), (11, 0)], "doc_id long, n long")
    kept = keep_representative(docs, c, [-F.col("n")])
    assert rows(kept, "doc_id", "cluster_id", "kept") == [(3, 3, False), (5, 3, True), (9, 3, False), (11, 11, True)]


def test_lookup_finds_part_and_whole(spark):
    import random

    rng = random.Random(1)
    text = "".join(rng.choice("abcdefghijklmnop ") for _ in range(4000))
    docs = spark.createDataFrame([(1, text), (2, text[:900]), (3, text[::-1])], "doc_id long, text string")
    sigs = signatures(docs, "modsample", 20, 10)
    got = rows(find_similar(sigs, sigs.filter("doc_id = 2"), 0.9), "query_id", "doc_id", "cont")
    assert got == [(2, 1, 1.0)]


def test_merged_corpus_signature(spark, data):
    docs = documents(spark, data).select("doc_id", "text", (F.col("doc_id") % 3).alias("g"))
    own = signatures(docs, "bottomk", 20, 50).join(docs.select("doc_id", "g"), "doc_id")
    got = {r["g"]: r["sig"] for r in corpus_signature(own, "g", 50).collect()}
    full = signatures(docs, "exact", 20).join(docs.select("doc_id", "g"), "doc_id").select("g", F.explode("sig").alias("fp")).distinct().toPandas()
    assert all(got[g] == sorted(full.fp[full.g == g])[:50] for g in got)


def test_index_round_trip(spark, data, tmp_path):
    sigs = signatures(documents(spark, data), "modsample")
    write_index(sigs, str(tmp_path / "index"), method="modsample", w=20, n=100, partitions=3)
    assert rows(read_index(spark, str(tmp_path / "index"), method="modsample", w=20, n=100)) == rows(P.postings(sigs))


def test_curves_behave_as_reported(spark, data):
    """Similarity falls with edits and with width; coarse samples spread more; chunk minima lie lowest."""
    specs = [Spec("exact", 20), Spec("modsample", 5), Spec("modsample", 100), Spec("minhash", 20, 10), Spec("minhash", 20, 100), Spec("chunkmin", 20, 100), Spec("chunkmin", 20, 1000), Spec("bottomk", 20, 100)]
    curve = {(r["method"], r["w"], r["n"], r["edits"]): r for r in evaluate.aver_sim(evaluate.twin_similarities(corpora.research_corpus(spark, data), specs, (1, 10, 50))).collect()}
    sim = lambda *k: curve[k]["aver_sim"]
    assert sim("exact", 20, 100, 1) > sim("exact", 20, 100, 10) > sim("exact", 20, 100, 50)
    assert sim("modsample", 5, 100, 50) > sim("modsample", 100, 100, 50) + 0.2
    assert sim("chunkmin", 20, 100, 50) < min(sim("bottomk", 20, 100, 50), sim("minhash", 20, 100, 50))
    twins = evaluate.twin_similarities(corpora.research_corpus(spark, data), specs, (50,))
    rmse = {(r["method"], r["n"]): r["rmse"] for r in evaluate.errors(twins).collect() if r["w"] == 20}
    assert rmse["minhash", 10] > rmse["minhash", 100] and rmse["chunkmin", 1000] > rmse["chunkmin", 100]


def test_plans_read_two_columns_and_join_on_fingerprints(spark, data):
    sigs = signatures(documents(spark, data, min_bytes=600), "modsample")
    plan = sigs._jdf.queryExecution().toString()
    assert "GreaterThanOrEqual(n_chars,150)]" in plan and "ReadSchema: struct<doc_id:bigint,text:string,n_chars:bigint>" in plan
    plan = P.similar_pairs(sigs, 0.7)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan and "MapInArrow" not in plan


def test_entry_registers_all(spark):
    import __spark_entry__ as e

    names = e.queries()
    assert set(e.oracle_sql()) <= set(names) and len(names) > 70
    assert e.entry(spark).columns == P.SCORED


def test_sql_surface(spark, data):
    from docsim.operators.sqlapi import create_views, register

    register(spark)
    create_views(documents(spark, data), Spec("modsample"), 0.7)
    assert spark.sql("SELECT * FROM docsim_windows('abcdefghij', 4)").count() == 7
    assert spark.sql("SELECT sum(len) AS n FROM docsim_chunks(repeat('abcdefg ', 100), 20, 10)").first()["n"] == 800
    assert [tuple(r) for r in spark.sql("SELECT * FROM docsim_highlight('a\nb', 'a\nc')").collect()] == [(0, "-", "b"), (1, "+", "c")]
    got = rows(spark.sql("SELECT doc_a, doc_b FROM similar_pairs p JOIN signatures a ON a.doc_id = doc_a JOIN signatures b ON b.doc_id = doc_b WHERE docsim_resemblance(a.sig, b.sig) >= 0.7"))
    assert got == rows(spark.table("similar_pairs"), "doc_a", "doc_b")
    row = spark.sql("SELECT docsim_containment(array(1L, 2L), array(2L, 3L)) AS c, docsim_agreement(array(1L, 2L), array(1L, 3L)) AS g, docsim_resemblance(array(), array()) AS r").first()
    assert tuple(row) == (0.5, 0.5, None)


def test_sweep_and_recommended_parameters(spark, data):
    from docsim.operators.signatures import recommend

    grid = evaluate.sweep(corpora.research_corpus(spark, data).limit(3), ["modsample", "bottomk"], [10, 20], [50], [1, 4])
    assert grid.count() == 8
    row = recommend(documents(spark, data)).first()
    assert row["w"] == 20 and row["rate_n"] == round(row["mean_bytes"] / 100)


def test_properties_of_methods_are_read_off_the_documents(spark, duck, data, tmp_path):
    compare(spark, duck, data, "method_properties")
    got = {r["method"]: r for r in QUERIES["method_properties"](spark, data).collect()}
    assert {m: (r["signature_size"], r["similarity"], r["containment"]) for m, r in got.items()} == PROPERTIES
    spark.createDataFrame([], "doc_id long, text string, n_chars long").write.parquet(f"{tmp_path}/documents.parquet")
    assert QUERIES["method_properties"](spark, str(tmp_path)).count() == 0
