"""Named queries over the given tables, each with DuckDB SQL where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from docsim.functions.kernels import Spec
from docsim.operators import pairs as P
from docsim.operators.clusters import cluster_signatures, keep_representative
from docsim.operators.edits import edit
from docsim.operators.lookup import find_similar, held_passages, holders
from docsim.operators.signatures import aligned_chunks, catalyst_signature, chunks, corpus_signature, corpus_vector, exact_copies, method_properties, multi_signatures, recommend, signatures, word_shingles
from docsim.operators.texts import exact_pairs
from docsim.operators.verify import diff_sizes, distances, highlight, same_by_diff, verify_pairs
from docsim.oracle import DOCUMENTS, Sql
from docsim.plans import corpora, evaluate
from docsim.session import write_scratch
from docsim.sources.tables import REFERENCES, conversation_texts, documents, page_texts, read_table
from docsim.streaming import incremental

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
FOUR = (("modsample", 100), ("bottomk", 100), ("minhash", 100), ("chunkmin", 100))


def query(name: str, sql: str | None = None):
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def _sigs(spark: SparkSession, d: str, method: str, n: int = 100, w: int = 20, **options) -> DataFrame:
    return signatures(documents(spark, d), method, w, n, **options)


def _long(sigs: DataFrame) -> DataFrame:
    return sigs.select("doc_id", F.explode("sig").alias("fp"))


# --- signatures -------------------------------------------------------------------------------------------------

def _register_signatures() -> None:
    for method, n in (("modsample", 100), ("modsample", 25), ("modsample", 500), ("bottomk", 100), ("chunkmin", 100), ("chunkmin", 400), ("chunkmin", 1000), ("chunkhash", 100)):
        s = Sql()
        sql = s.text(f"SELECT doc_id, fp FROM {s.signature(DOCUMENTS, method, 20, n)}")
        query(f"sig_{method}_w20_n{n}", sql)(lambda spark, d, m=method, n=n: _long(_sigs(spark, d, m, n)))
    for n in (100, 10):
        s = Sql()
        sql = s.text(f"SELECT doc_id, pos::INT AS pos, val AS fp FROM {s.signature(DOCUMENTS, 'minhash', 20, n)}")
        query(
            f"sig_minhash_w20_n{n}",
            sql,
        )(
            lambda spark, d, n=n: _sigs(spark, d, "minhash", n).select("doc_id", F.posexplode("sig").alias("pos", "fp"))
        )
    for family, n in (("independent", 84), ("remix", 100)):
        query(f"sig_minhash_{family}_n{n}")(lambda spark, d, n=n, f=family: _sigs(spark, d, "minhash", n, family=f).select("doc_id", F.posexplode("sig").alias("pos", "fp")))


_register_signatures()
_s = Sql()


@query("exact_windows_count", _s.text(f"SELECT doc_id, count(*) AS windows, sum(fp % 1000003)::BIGINT AS checksum FROM {_s.signature(DOCUMENTS, 'exact', 20, 1)} GROUP BY doc_id"))
def exact_windows_count(spark, d):
    return _long(_sigs(spark, d, "exact")).groupBy("doc_id").agg(F.count("*").alias("windows"), F.sum(F.col("fp") % 1000003).alias("checksum"))


_s = Sql()
_COUNTS = _s.text(
    f"SELECT doc_id, greatest(octet_length(encode(text)) - 19, 0)::BIGINT AS n_windows, coalesce(n, 0)::INT AS windows FROM documents"
    f" LEFT JOIN (SELECT doc_id, count(*) AS n FROM {_s.signature(DOCUMENTS, 'exact', 20, 1)} GROUP BY 1) USING (doc_id)"
)


@query("exact_windows_roll", _COUNTS)
def exact_windows_roll(spark, d):
    """Distinct windows told apart by the other fingerprint: the numbers do not depend on it."""
    return _sigs(spark, d, "exact", fingerprint="roll").select("doc_id", "n_windows", F.size("sig").alias("windows"))


@query("sig_catalyst_windows", _COUNTS)
def sig_catalyst_windows(spark, d):
    """The same numbers from JVM expressions alone."""
    return catalyst_signature(documents(spark, d), 20).select("doc_id", "n_windows", F.size("sig").alias("windows"))


for _k in (5, 6, 10):
    _sql = f"""WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(text, '[ \\t\\n\\r\\f\\x0b]+'), lambda x: x <> '') AS ws FROM documents),
    g AS (SELECT doc_id, array_to_string(ws[i:i + {_k - 1}], ' ') AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {_k - 2})) AS i FROM w))
    SELECT doc_id, count(DISTINCT g) AS shingles FROM g GROUP BY doc_id"""
    query(
        f"word_shingles_{_k}",
        _sql,
    )(
        lambda spark, d, k=_k: word_shingles(documents(spark, d), k).filter("n_windows > 0").select("doc_id", F.col("n_windows").alias("shingles"))
    )

_copies = "SELECT doc_id, min(doc_id) OVER (PARTITION BY text) AS copy_id, count(*) OVER (PARTITION BY text) AS members FROM documents"
query("exact_copies", _copies)(lambda spark, d: exact_copies(documents(spark, d)))

_s = Sql()
query(
    "chunks_w20_n100",
    _s.text(f"SELECT doc_id, chunk_no, start, len, hash FROM {_s.chunks(DOCUMENTS, 20, 100)}"),
)(
    lambda spark, d: chunks(documents(spark, d))
)
_s = Sql()
_WHOLE = "SELECT doc_id * 10 + 1 AS doc_id, text FROM documents UNION ALL SELECT doc_id * 10, substr(text, 1, (length(text) // 4)::BIGINT) FROM documents"
_n = _s.add("enough", f"SELECT doc_id // 10 AS d FROM {_s.signature(_WHOLE, 'exact', 20, 10, tag='p')} WHERE doc_id % 10 = 0 GROUP BY 1 HAVING count(*) >= 10")
_parts = []
for _m in ("modsample", "bottomk", "minhash", "chunkmin", "chunkhash", "exact"):
    _sig, _key = _s.signature(_WHOLE, _m, 20, 10, tag="p"), "b.pos = a.pos AND b.val = a.val" if _m == "minhash" else "b.fp = a.fp"
    _parts.append(
        f"SELECT '{_m}' AS method, count(*) AS docs, CASE WHEN min(size) = max(size) THEN 'fixed' ELSE 'variable' END AS signature_size, max(size) > 0 AS similarity, avg(held / nullif(part, 0)) >= 0.75 AS containment"
        f" FROM (SELECT d, coalesce(size, 0) AS size, part, held FROM {_n} LEFT JOIN (SELECT doc_id // 10 AS d, count(*) AS size FROM {_sig} WHERE doc_id % 10 = 1 GROUP BY 1) USING (d) LEFT JOIN"
        f" (SELECT a.doc_id // 10 AS d, count(*) AS part, count(b.doc_id) AS held FROM {_sig} a LEFT JOIN {_sig} b ON b.doc_id = a.doc_id + 1 AND {_key} WHERE a.doc_id % 10 = 0 GROUP BY 1) USING (d))"
    )
query("method_properties", _s.text(" UNION ALL ".join(_parts)))(lambda spark, d: method_properties(documents(spark, d)))
query(
    "recommend_params",
    "SELECT round(avg(octet_length(encode(text))), 3) AS mean_bytes, 20 AS w, greatest(1, round(avg(octet_length(encode(text))) / 100))::BIGINT AS rate_n, 100 AS size_n FROM documents",
)(
    lambda spark, d: recommend(documents(spark, d))
)

_s = Sql()
_union = _s.signature(DOCUMENTS, "bottomk", 20, 100)


@query("corpus_signature_by_source", _s.text(f"SELECT source, fp FROM (SELECT DISTINCT source, fp FROM {_union} JOIN documents USING (doc_id)) QUALIFY row_number() OVER (PARTITION BY source ORDER BY fp) <= 100"))
def corpus_signature_by_source(spark, d):
    source = read_table(spark, d, "documents").select("doc_id", "source")
    return corpus_signature(_sigs(spark, d, "bottomk").join(source, "doc_id"), "source", 100).select("source", F.explode("sig").alias("fp"))


_s = Sql()
_vector = _s.signature(DOCUMENTS, "minhash", 20, 10)
query("corpus_vector_by_source", _s.text(f"SELECT source, pos::INT AS pos, min(val) AS val FROM {_vector} JOIN documents USING (doc_id) GROUP BY source, pos"))(
    lambda spark, d: corpus_vector(_sigs(spark, d, "minhash", 10).join(read_table(spark, d, "documents").select("doc_id", "source"), "doc_id"), "source")
)


_s = Sql()
_sig = _s.signature(DOCUMENTS, "modsample", 20, 25)


@query("distinct_windows_approx", _s.text(f"SELECT source, count(*) AS entries, true AS near FROM {_sig} JOIN documents USING (doc_id) GROUP BY source"))
def distinct_windows_approx(spark, d):
    """Entries of each source, and whether the sketched number of distinct ones is within a tenth of the true number."""
    source = read_table(spark, d, "documents").select("doc_id", "source")
    rows = _sigs(spark, d, "modsample", 25).join(source, "doc_id").select("source", F.explode("sig").alias("fp"))
    per = rows.groupBy("source").agg(F.count("*").alias("entries"), F.approx_count_distinct("fp", 0.02).alias("about"), F.countDistinct("fp").alias("true"))
    return per.select("source", "entries", (F.abs(F.col("about") - F.col("true")) <= F.col("true") / 10).alias("near"))


# --- pairs, containment, clusters -------------------------------------------------------------------------------

def _pair_sql(method: str, n: int, t: float, *, max_df: int | None = None, columns: str = "doc_a, doc_b, inter, size_a, size_b, sim") -> str:
    s = Sql()
    p = s.pairs(s.signature(DOCUMENTS, method, 20, n), vector_n=n if method == "minhash" else None, max_df=max_df)
    return s.text(f"SELECT {columns} FROM {p} WHERE sim >= {t}")


def _pairs(spark, d, method: str, n: int = 100, t: float = 0.7) -> DataFrame:
    if method == "exact":
        return exact_pairs(documents(spark, d), t)
    sigs = _sigs(spark, d, method, n)
    return P.vector_pairs(sigs, t, n=n) if method == "minhash" else P.similar_pairs(sigs, t)


for _m, _n in (*FOUR, ("exact", 1), ("chunkhash", 100)):
    query(f"pairs_{_m}_70", _pair_sql(_m, _n, 0.7))(lambda spark, d, m=_m, n=_n: _pairs(spark, d, m, n))
query("pairs_prefix_70", _pair_sql("modsample", 100, 0.7))(lambda spark, d: P.similar_pairs(_sigs(spark, d, "modsample"), 0.7, strategy="prefix"))
query("pairs_joined_70", _pair_sql("modsample", 100, 0.7))(lambda spark, d: P.similar_pairs(_sigs(spark, d, "modsample"), 0.7, strategy="all"))
query("pairs_hot_filtered", _pair_sql("modsample", 100, 0.7))(lambda spark, d: P.hot_filtered_pairs(_sigs(spark, d, "modsample"), 0.7, max_df=P.HOT))
# 50 bands of 2 miss a pair at 0.7 with probability (1 - 0.49) ** 50, about 2e-15
query("pairs_minhash_banded_70", _pair_sql("minhash", 100, 0.7))(lambda spark, d: P.vector_pairs(_sigs(spark, d, "minhash"), 0.7, n=100, bands=50))

_s = Sql()
_sig = _s.signature(DOCUMENTS, "bottomk", 20, 100)
_met = _s.pairs(_sig)
_s.add("both_sets", f"SELECT doc_a, doc_b, fp, count(*) AS c FROM (SELECT doc_a, doc_b, unnest([doc_a, doc_b]) AS doc_id FROM {_met}) JOIN {_sig} USING (doc_id) GROUP BY doc_a, doc_b, fp")
_s.add("low", "SELECT * FROM both_sets QUALIFY row_number() OVER (PARTITION BY doc_a, doc_b ORDER BY fp) <= 100")
query(
    "pairs_bottomk_union_70",
    _s.text(
        "SELECT doc_a, doc_b, round(count(*) FILTER (WHERE c = 2) / count(*), 6) AS sim FROM low GROUP BY doc_a, doc_b"
        " HAVING round(count(*) FILTER (WHERE c = 2) / count(*), 6) >= 0.7"
    ),
)(
    lambda spark, d: P.bottomk_union_pairs(_sigs(spark, d, "bottomk"), 0.7, n=100)
)

for _m in ("modsample", "chunkmin"):
    _s = Sql()
    _in = _s.contained(_s.pairs(_s.signature(DOCUMENTS, _m, 20, 100)))
    query(
        f"contained_{_m}",
        _s.text(f"SELECT doc_in, doc_of, inter, size_in, cont FROM {_in} WHERE cont >= 0.7"),
    )(
        lambda spark, d, m=_m: P.contained_pairs(_sigs(spark, d, m), 0.7, method=m).drop("size_of")
    )
_s = Sql()
_in = _s.contained(_s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)))
query(
    "merged_versions",
    _s.text(f"SELECT doc_in, doc_of, inter, size_in, size_of, cont, sim FROM {_in} WHERE cont >= 0.7 AND sim < 0.7"),
)(
    lambda spark, d: P.merged_versions(_sigs(spark, d, "modsample"), 0.7, method="modsample")
)

_s = Sql()
_a = _s.signature("SELECT -1 - item_id AS doc_id, text FROM benchmark UNION ALL SELECT doc_id, text FROM documents", "exact", 20, 1)


@query("benchmark_passages", _s.text(f"""SELECT -1 - a.doc_id AS item_id, b.doc_id, count(*) AS inter, n AS size_in, round(count(*) / n, 6) AS cont FROM {_a} a JOIN {_a} b USING (fp)
 JOIN (SELECT doc_id AS x, count(*) AS n FROM {_a} GROUP BY 1) ON x = a.doc_id WHERE a.doc_id < 0 AND b.doc_id >= 0 GROUP BY a.doc_id, b.doc_id, n HAVING round(count(*) / n, 6) >= 0.7"""))
def benchmark_passages(spark, d):
    """Passages of ``benchmark`` that documents hold: the passages' windows, while they are few, go to all documents."""
    items = read_table(spark, d, "benchmark").select(F.col("item_id").alias("doc_id"), "text")
    return held_passages(documents(spark, d), items, 0.7)


_s = Sql()
_s.research()
_p = _s.pairs(_s.signature("SELECT doc_id, text FROM research", "modsample", 20, 100, tag="c"))
query(
    "pairs_brute_force",
    _s.text(f"SELECT doc_a, doc_b, inter, size_a, size_b, sim FROM {_p} WHERE sim >= 0.001"),
)(
    lambda spark, d: P.brute_force_pairs(signatures(corpora.research_corpus(spark, d), "modsample"), 0.001)
)

_s = Sql()
_cl = _s.clusters(_s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)), 0.7)
query("clusters_70", _s.text(f"SELECT doc_id, cluster_id FROM {_cl}"))(lambda spark, d: cluster_signatures(_sigs(spark, d, "modsample"), 0.7))
_keep = f"""tagged AS (SELECT d.doc_id, coalesce(c.cluster_id, d.doc_id) AS cluster_id, coalesce(l.quality, -1) AS q, d.n_chars AS n FROM documents d LEFT JOIN {_cl} c USING (doc_id) LEFT JOIN labels l USING (doc_id)),
first AS (SELECT *, row_number() OVER (PARTITION BY cluster_id ORDER BY q DESC, n DESC, doc_id) = 1 AS kept FROM tagged)"""


def _kept(spark, d):
    docs = read_table(spark, d, "documents").select("doc_id", "n_chars").join(read_table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")
    return keep_representative(docs, cluster_signatures(_sigs(spark, d, "modsample"), 0.7), [-F.coalesce("quality", F.lit(-1)), -F.col("n_chars")])


query(
    "keep_one",
    _s.text("").rstrip() + ",\n" + _keep + "\nSELECT doc_id, cluster_id, kept FROM first",
)(
    lambda spark, d: _kept(spark, d).select("doc_id", "cluster_id", "kept")
)
query(
    "removed_docs",
    _s.text("").rstrip() + ",\n" + _keep + "\nSELECT doc_id FROM first WHERE NOT kept",
)(
    lambda spark, d: documents(spark, d).select("doc_id").join(_kept(spark, d).filter("kept").select("doc_id"), "doc_id", "left_anti")
)

query("previous_version", _s.text(f"SELECT doc_id, cluster_id, lag(doc_id) OVER (PARTITION BY cluster_id ORDER BY doc_id) AS previous FROM {_cl}"))(
    lambda spark, d: cluster_signatures(_sigs(spark, d, "modsample"), 0.7).withColumn("previous", F.lag("doc_id").over(Window.partitionBy("cluster_id").orderBy("doc_id")))
)
_owner = "SELECT DISTINCT user_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS doc_id FROM events"


def _ownership(spark, d):
    """A demonstration: ``props.k`` of an event stands for a document that the user holds."""
    return read_table(spark, d, "events").select("user_id", F.get_json_object("props", "$.k").cast("long").alias("doc_id")).distinct()


_s = Sql()
_p = _s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100))
_in = _s.contained(_p)
query(
    "similar_to_doc",
    _s.text(f"SELECT doc_in AS query_id, doc_of AS doc_id, inter, sim, cont FROM {_in} WHERE doc_in % 50 = 0 AND (sim >= 0.3 OR cont >= 0.3)"),
)(
    lambda spark, d: (lambda s: find_similar(s, s.filter(F.col("doc_id") % 50 == 0), 0.3))(_sigs(spark, d, "modsample"))
)
_s = Sql()
_cl = _s.clusters(_s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)), 0.3)
_s.add("own", _owner)
query(
    "holders_of_doc",
    _s.text(
        f"SELECT DISTINCT user_id, doc_id FROM own WHERE doc_id = 7 OR doc_id IN (SELECT doc_id FROM {_cl}"
        f" WHERE cluster_id = (SELECT cluster_id FROM {_cl} WHERE doc_id = 7))"
    ),
)(
    lambda spark, d: holders(cluster_signatures(_sigs(spark, d, "modsample"), 0.3), _ownership(spark, d), 7)
)

query("copy_holders_by_day", """WITH c AS (SELECT doc_id FROM (SELECT doc_id, count(*) OVER (PARTITION BY text) AS n FROM documents) WHERE n > 1)
SELECT date_trunc('day', ts)::TIMESTAMP AS day, count(DISTINCT user_id) AS users, count(*) AS events FROM events WHERE CAST(json_extract_string(props, '$.k') AS BIGINT) IN (SELECT doc_id FROM c) GROUP BY 1""")(
    lambda spark, d: read_table(spark, d, "events").withColumn("doc_id", F.get_json_object("props", "$.k").cast("long")).join(exact_copies(documents(spark, d)).filter("members > 1"), "doc_id", "left_semi")
    .groupBy(F.date_trunc("day", F.col("ts").cast("timestamp")).cast("timestamp_ntz").alias("day")).agg(F.countDistinct("user_id").alias("users"), F.count("*").alias("events"))
)

_s = Sql()
_sig = _s.signature(DOCUMENTS, "modsample", 20, 100)
query("template_noise", _s.text(f"""SELECT band, count(*) AS fps, max(df) AS max_df, (count(*) FILTER (WHERE df > 5))::BIGINT AS hot_fps FROM (SELECT band, fp, count(*) AS df FROM {_sig} JOIN
 (SELECT doc_id, CASE WHEN greatest(octet_length(encode(text)) - 19, 0) < 600 THEN 0 WHEN octet_length(encode(text)) - 19 < 1500 THEN 1 WHEN octet_length(encode(text)) - 19 < 4000 THEN 2 ELSE 3 END AS band FROM documents) USING (doc_id) GROUP BY band, fp) GROUP BY band"""))(lambda spark, d: P.template_noise(_sigs(spark, d, "modsample")))

_s = Sql()
_sig = _s.signature(DOCUMENTS, "modsample", 20, 100)
_p = _s.pairs(_sig)
_work = lambda limit: _s.text(
    f"SELECT sum(df)::BIGINT AS postings, (count(*) FILTER (WHERE df > {limit}))::BIGINT AS dropped_fps, coalesce(sum(df) FILTER (WHERE df > {limit}), 0)::BIGINT AS dropped_postings,"
    f" coalesce(sum(df * (df - 1) // 2) FILTER (WHERE df <= {limit}), 0)::BIGINT AS join_rows, (SELECT count(*) FROM {_p}) AS pairs FROM (SELECT fp, count(*) AS df FROM {_sig} GROUP BY fp)"
)
query("candidate_work", _work(1 << 62))(lambda spark, d: P.candidate_work(_sigs(spark, d, "modsample")))
_s = Sql()
_sig = _s.signature(DOCUMENTS, "modsample", 20, 100)
_p = _s.pairs(_sig, max_df=20)
query("candidate_work_limited", _work(20))(lambda spark, d: P.candidate_work(_sigs(spark, d, "modsample"), max_df=20))

_s = Sql()
_cut = _s.chunks(DOCUMENTS, 20, 100)
_p = _s.pairs(_s.signature(DOCUMENTS, "chunkhash", 20, 100))
query(
    "chunk_alignment",
    _s.text(
        f"SELECT doc_a, doc_b, a.start AS start_a, b.start AS start_b, a.len AS len FROM (SELECT doc_a, doc_b FROM {_p} WHERE sim >= 0.7)"
        f" JOIN {_cut} a ON a.doc_id = doc_a JOIN {_cut} b ON b.doc_id = doc_b AND b.hash = a.hash AND b.len = a.len"
    ),
)(
    lambda spark, d: aligned_chunks(chunks(documents(spark, d)), _pairs(spark, d, "chunkhash"))
)

query("verify_levenshtein")(lambda spark, d: distances(_pairs(spark, d, "modsample"), documents(spark, d)))
query("verify_diff")(lambda spark, d: diff_sizes(_pairs(spark, d, "modsample"), documents(spark, d)))
query("highlight_pair")(lambda spark, d: highlight(_pairs(spark, d, "modsample"), documents(spark, d)))
_s = Sql()
_p, _e = _s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)), _s.pairs(_s.signature(DOCUMENTS, "exact", 20, 1))
query(
    "verify_exact",
    _s.text(
        f"SELECT p.doc_a, p.doc_b, p.sim, e.sim AS exact, coalesce(e.sim >= 0.7, false) AS correct FROM {_p} p LEFT"
        f" JOIN {_e} e USING (doc_a, doc_b) WHERE p.sim >= 0.7"
    ),
)(
    lambda spark, d: verify_pairs(_pairs(spark, d, "modsample"), documents(spark, d), 0.7)
)

_s = Sql()
_p = _s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100))
query(
    "topk_similar",
    _s.text(
        "SELECT doc_id, other, sim, row_number() OVER (PARTITION BY doc_id ORDER BY sim DESC, other)::INT AS place"
        f" FROM (SELECT doc_a AS doc_id, doc_b AS other, sim FROM {_p} WHERE sim >= 0.05 UNION ALL SELECT doc_b, doc_a, sim FROM {_p}"
        " WHERE sim >= 0.05) QUALIFY place <= 3"
    ),
)(
    lambda spark, d: P.most_similar(_pairs(spark, d, "modsample", 100, 0.05), 3)
)
for _op in ("union", "intersect", "except"):
    _s = Sql()
    _x, _y = _s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)), _s.pairs(_s.signature(DOCUMENTS, "bottomk", 20, 100))
    query(f"methods_{_op}", _s.text(f"SELECT doc_a, doc_b FROM {_x} WHERE sim >= 0.7 {_op.upper()} SELECT doc_a, doc_b FROM {_y} WHERE sim >= 0.7"))(
        lambda spark, d, op=_op: getattr(_pairs(spark, d, "modsample").select("doc_a", "doc_b"), {"union": "union", "intersect": "intersect", "except": "subtract"}[op])(_pairs(spark, d, "bottomk").select("doc_a", "doc_b")).distinct()
    )
_s = Sql()
_cl = _s.clusters(_s.pairs(_s.signature(DOCUMENTS, "modsample", 20, 100)), 0.7)
for _g in ("rollup", "cube"):
    query(f"copies_by_lang_source_{_g}", _s.text(f"SELECT lang, source, count(*) AS docs, count(c.doc_id) AS in_clusters FROM documents LEFT JOIN {_cl} c USING (doc_id) GROUP BY {_g.upper()} (lang, source)"))(
        lambda spark, d, g=_g: getattr(read_table(spark, d, "documents").select("doc_id", "lang", "source").join(cluster_signatures(_sigs(spark, d, "modsample"), 0.7).withColumn("c", F.lit(1)), "doc_id", "left"), g)("lang", "source").agg(F.count("*").alias("docs"), F.count("c").alias("in_clusters"))
    )

# --- experiments ------------------------------------------------------------------------------------------------

ALL_W = (5, 10, 20, 40, 60, 80, 100)
EDITS = tuple(range(1, 51))
FEW = (1, 10, 50)  # SQL makes every window of every twin a row, so it follows few steps of the edit axis


def _twins(spark, d, specs, edits, **options):
    return evaluate.twin_similarities(corpora.research_corpus(spark, d), specs, edits, **options)


def _twin_sql(method_ns, ws, edits, final: str, kind: str = "insert", spread: str = "uniform", src: str | None = None) -> str:
    """(method, w, n, edits, doc_id, sim) of twins as ``per``, then ``final``."""
    s = Sql()
    if src:
        s.add("chosen", src)
    s.twins(kind, spread, edits, src="chosen" if src else None)
    parts = []
    for w in ws:
        for method, n in method_ns:
            sig = s.signature("SELECT doc_id * 100 + edits AS doc_id, text FROM twins", method, w, n, tag="u")
            size = s.add(f"n_{sig}", f"SELECT doc_id, count(*) AS n FROM {sig} GROUP BY 1")
            on = "pos, val" if method == "minhash" else "fp"
            met = (
                f"SELECT a.doc_id // 100 AS doc_id, b.doc_id % 100 AS edits, count(*) AS inter FROM {sig} a JOIN {sig} b USING ({on})"
                f" WHERE a.doc_id % 100 = 0 AND b.doc_id // 100 = a.doc_id // 100 AND b.doc_id % 100 > 0 GROUP BY 1, 2"
            )
            sim = f"coalesce(inter, 0) / {n}" if method == "minhash" else "coalesce(inter, 0) / nullif(coalesce(x.n, 0) + coalesce(y.n, 0) - coalesce(inter, 0), 0)"
            parts.append(
                f"SELECT '{method}' AS method, {w}::INT AS w, {n}::INT AS n, t.edits::INT AS edits, t.doc_id, {sim} AS sim FROM (SELECT doc_id, edits FROM twins WHERE edits > 0) t"
                f" LEFT JOIN ({met}) m USING (doc_id, edits) LEFT JOIN {size} x ON x.doc_id = t.doc_id * 100 LEFT JOIN {size} y ON y.doc_id = t.doc_id * 100 + t.edits"
            )
    s.add("per", " UNION ALL ".join(parts))
    return s.text(final)


def _curve_sql(kind: str, spread: str) -> str:
    return (
        f"SELECT method, w, n, '{kind}' AS kind, '{spread}' AS spread, edits, count(sim) AS docs, round(avg(sim), 6) AS aver_sim, round(stddev_pop(sim), 5) AS stddev_sim,"
        " round(avg(CASE WHEN sim = 1 THEN 1.0::DOUBLE ELSE 0.0 END), 6) AS share_same FROM per GROUP BY method, w, n, edits"
    )


def _curves(name: str, choices, ws, edits, kind: str = "insert", spread: str = "uniform", *, checked: bool = True) -> None:
    """A query of the curves of ``choices`` (method, n) over widths and edits, with SQL if ``checked``."""
    specs = [Spec(m, w, n) for w in ws for m, n in choices]
    sql = _twin_sql(choices, ws, edits, _curve_sql(kind, spread), kind, spread) if checked else None
    query(name, sql)(lambda spark, d: evaluate.aver_sim(_twins(spark, d, specs, edits, kind=kind, spread=spread)))


SAMPLED = (("minhash", 10), ("minhash", 100), ("chunkmin", 1000), ("chunkmin", 100))
COMPARED = (("modsample", 500), ("bottomk", 100), ("minhash", 100), ("chunkmin", 500))
_PER_DOC = "SELECT method, n, edits, doc_id, round(sim, 6) AS sim FROM per"
_curves("window_sweep_random", (("modsample", 100), ("chunkmin", 400), ("bottomk", 100), ("minhash", 100)), ALL_W, EDITS, spread="random", checked=False)
_curves("window_sweep_uniform", (("modsample", 100), ("chunkmin", 400)), ALL_W, (10, 50))
_curves("sampling_sweep", SAMPLED, (20,), EDITS, spread="random", checked=False)
_curves("sampling_uniform", SAMPLED, (20,), FEW)
for _kind in ("insert", "remove", "add"):
    _curves(f"compare_{_kind}", (*COMPARED, ("exact", 100)), (20,), EDITS, _kind, "random", checked=False)
    _curves(f"compare_{_kind}_checked", (*COMPARED, ("exact", 100)), (20,), FEW, _kind, "random")
for _kind, _name in (("insert", "compare_uniform"), ("remove", "compare_uniform_remove")):
    _curves(_name, (*COMPARED, ("exact", 100)), (20,), FEW, _kind)
for _name, _choices, _edits, _kind, _spread in (
    ("sampling_per_doc", SAMPLED, (50,), "insert", "random"),
    ("per_doc_uniform", COMPARED, (50,), "insert", "uniform"),
    ("per_doc_remove", COMPARED, (10, 50), "remove", "random"),
):
    query(_name, _twin_sql(_choices, (20,), _edits, _PER_DOC, _kind, _spread))(
        lambda spark, d, c=_choices, e=_edits, k=_kind, s=_spread: _twins(spark, d, [Spec(m, 20, n) for m, n in c], e, kind=k, spread=s).select("method", "n", "edits", "doc_id", F.round("sim", 6).alias("sim"))
    )
_ERRORS = """SELECT p.method, p.w, p.n, p.edits, round(avg(p.sim - e.sim), 6) AS bias, round(avg(abs(p.sim - e.sim)), 6) AS mae, round(sqrt(avg((p.sim - e.sim) * (p.sim - e.sim))), 6) AS rmse
FROM per p JOIN per e USING (doc_id, edits, w) WHERE p.method <> 'exact' AND e.method = 'exact' GROUP BY p.method, p.w, p.n, p.edits"""
query("compare_errors", _twin_sql((*COMPARED, ("exact", 100)), (20,), FEW, _ERRORS, "insert", "random"))(
    lambda spark, d: evaluate.errors(_twins(spark, d, [Spec(m, 20, n) for m, n in (*COMPARED, ("exact", 100))], FEW))
)
_RESILIENT = (("chunkmin", 100), ("chunkhash", 100), ("exact", 100))


@query("chunk_resilience", _twin_sql(_RESILIENT, (20,), (10,), _curve_sql("insert", "random"), "insert", "random", "SELECT doc_id, text FROM documents WHERE octet_length(encode(text)) BETWEEN 1800 AND 2300"))
def chunk_resilience(spark, d):
    """Ten small edits in documents of about 2 KB: chunk minima against chunk hashes and full sets."""
    docs = documents(spark, d, min_bytes=1800, max_bytes=2300).select(F.lit(0).alias("rank"), "doc_id", F.octet_length("text").cast("long").alias("bytes"), "text")
    return evaluate.aver_sim(evaluate.twin_similarities(docs, [Spec(m, 20, n) for m, n in _RESILIENT], (10,)))


def _corpus_pairs(spark, d, choices) -> tuple[DataFrame, int]:
    """All pairs with any overlap by each (method, n, w), and the number of documents."""
    ids = corpora.research_ids(spark, d)
    specs = [Spec(m, w, n) for m, n, w in choices]
    sigs = write_scratch(multi_signatures(corpora.research_corpus(spark, d, ids), specs), "signatures")
    out = None
    for s in specs:
        one = evaluate.positive_pairs(sigs, s.name, f"{s.method}_{s.w}", s.n if s.method == "minhash" else None)
        out = one if out is None else out.union(one)
    return out, len(ids)


def _corpus_pair_sql(choices, final: str) -> str:
    s = Sql()
    s.research()
    src = "SELECT doc_id, text FROM research"
    parts = [f"SELECT '{m}_{w}' AS method, doc_a, doc_b, sim FROM {s.pairs(s.signature(src, m, w, n, tag='c'), vector_n=n if m == 'minhash' else None)}" for m, n, w in choices]
    s.add("found", " UNION ALL ".join(parts))
    return s.text(final)


_CDF = "SELECT DISTINCT method, sim, round(cume_dist() OVER (PARTITION BY method ORDER BY sim), 6) AS cum FROM found"
_BY_W = [("modsample", 100, w) for w in ALL_W] + [("chunkmin", 400, w) for w in ALL_W]
_BY_M = [(m, n, 20) for m, n in FOUR]
CUTS = (0.04, 0.2, 0.3)
_SHARES = "SELECT method, count(*) AS pairs, round(count(*) / (SELECT count(*) * (count(*) - 1) / 2 FROM research), 6) AS share_overlap, max(sim) AS top_sim"
for _c in CUTS:
    _below, _p100 = f"(count(*) FILTER (WHERE sim < {_c}))::BIGINT", round(_c * 100)
    _SHARES += f", {_below} AS below_{_p100}, round({_below} / count(*), 6) AS share_below_{_p100}, round(1 - {_below} / count(*), 6) AS share_from_{_p100}"
_SHARES += " FROM found GROUP BY method"
for _name, _choices in (("window", _BY_W), ("method", _BY_M)):
    query(f"cdf_by_{_name}", _corpus_pair_sql(_choices, _CDF))(lambda spark, d, c=_choices: evaluate.pair_cdf(_corpus_pairs(spark, d, c)[0]))
    query("overlap_shares" + ("" if _name == "window" else "_by_method"), _corpus_pair_sql(_choices, _SHARES))(
        lambda spark, d, c=_choices: (lambda p: evaluate.shares_at(p[0], CUTS, p[1]))(_corpus_pairs(spark, d, c))
    )

_LOW, _HIGH = corpora.LONGER
_SHORT = f"SELECT doc_id, text FROM documents WHERE octet_length(encode(text)) BETWEEN 600 AND 1500 OR octet_length(encode(text)) BETWEEN {_LOW} AND {_HIGH}"
_MID = "SELECT doc_id, text FROM documents WHERE octet_length(encode(text)) BETWEEN 2000 AND 4000 OR octet_length(encode(text)) > 10000"
STEPS = (0.4, 0.5, 0.6, 0.7, 0.8, 0.9)


def _collection_pairs(docs: DataFrame, t: float, exact: bool = False) -> DataFrame:
    """Pairs by each method from one pass of signatures, which are written once; full sets are made only where texts meet."""
    specs = [Spec(m, 20, n) for m, n in FOUR]
    sigs = write_scratch(multi_signatures(docs, specs), "signatures")
    out = None
    for s in specs:
        found = P.vector_pairs(sigs, t, n=s.n, sig=s.name) if s.method == "minhash" else P.similar_pairs(sigs, t, sig=s.name)
        one = found.select(F.lit(s.method).alias("method"), "doc_a", "doc_b", "sim")
        out = one if out is None else out.union(one)
    return out.union(exact_pairs(docs, t).select(F.lit("exact").alias("method"), "doc_a", "doc_b", "sim")) if exact else out


def _collection_sql(src: str, t: float, final: str, exact: bool = False) -> str:
    s = Sql()
    parts = []
    for m, n in (*FOUR, *((("exact", 1),) if exact else ())):
        pairs = s.pairs(s.signature(src, m, 20, n, tag="k"), vector_n=n if m == "minhash" else None)
        parts.append(f"SELECT '{m}' AS method, doc_a, doc_b, sim FROM {pairs} WHERE sim >= {t}")
    s.add("found", " UNION ALL ".join(parts))
    return s.text(final)


def _report(spark, d, collection) -> DataFrame:
    found = write_scratch(_collection_pairs(collection(spark, d), 0.7, True), "found")
    return evaluate.report(found.filter("method <> 'exact'"), found.filter("method = 'exact'"), 0.7)


def _report_by_diff(spark, d, collection) -> DataFrame:
    """The report with each reported pair judged by a comparison of the two texts, as a reader would."""
    docs = collection(spark, d)
    found = write_scratch(_collection_pairs(docs, 0.7), "found")
    return evaluate.report(found, same_by_diff(found.select("doc_a", "doc_b").distinct(), docs, 0.7), 0.7)


def _ratios(spark, d, collection) -> DataFrame:
    specs = [Spec(m, 20, n) for m, n in FOUR]
    return evaluate.signature_stats(multi_signatures(collection(spark, d), specs), [s.name for s in specs])


_STEP_SQL = "SELECT method, threshold, count(*) FILTER (WHERE sim >= threshold) AS pairs FROM found CROSS JOIN (VALUES " + ", ".join(f"({t}::DOUBLE)" for t in STEPS) + ") v(threshold) GROUP BY method, threshold"
_REPORT_SQL = """, m AS (SELECT f.method, f.doc_a, f.doc_b, e.doc_a IS NOT NULL AS ok FROM found f LEFT JOIN (SELECT * FROM found WHERE method = 'exact') e USING (doc_a, doc_b) WHERE f.method <> 'exact' AND f.sim >= 0.7),
p AS (SELECT doc_a, doc_b, count(*) AS k, bool_or(ok) AS ok FROM m GROUP BY 1, 2),
q AS (SELECT count(*) AS pooled, count(*) FILTER (WHERE ok) AS pooled_correct, count(*) FILTER (WHERE k = 4) AS in_all FROM p)
SELECT method, count(*) AS reported, count(*) FILTER (WHERE ok) AS correct, count(*) FILTER (WHERE NOT ok) AS false_pos, round(count(*) FILTER (WHERE ok) / count(*), 6) AS precision,
round(count(*) FILTER (WHERE ok) / nullif(any_value(pooled_correct), 0), 6) AS recall_pooled, any_value(pooled) AS pooled, any_value(pooled_correct) AS pooled_correct, any_value(in_all) AS in_all FROM m, q GROUP BY method"""
for _name, _src, _docs in (("short", _SHORT, corpora.short_collection), ("mid", _MID, corpora.mid_collection)):
    query(
        f"threshold_counts_{_name}",
        _collection_sql(_src, 0.4, _STEP_SQL),
    )(
        lambda spark, d, f=_docs: evaluate.pairs_by_threshold(write_scratch(_collection_pairs(f(spark, d), 0.4), "found"), STEPS)
    )
    query(f"report_{_name}", _collection_sql(_src, 0.7, "", True).rstrip() + _REPORT_SQL)(lambda spark, d, f=_docs: _report(spark, d, f))
    query(f"report_{_name}_by_diff")(lambda spark, d, f=_docs: _report_by_diff(spark, d, f))
    _s = Sql()
    _parts = " UNION ALL ".join(f"SELECT '{m}_w20_n{n}' AS method, count(*) AS entries FROM {_s.signature(_src, m, 20, n, tag='k')}" for m, n in FOUR)
    _sql = _s.text(f"SELECT method, docs, entries, round(entries / docs, 6) AS mean_entries, round(100 * docs / entries, 6) AS ratio FROM ({_parts}), (SELECT count(*) AS docs FROM src_k)")
    query(f"signature_ratio_{_name}", _sql)(lambda spark, d, f=_docs: _ratios(spark, d, f))
    _sql = f"SELECT row_number() OVER (ORDER BY octet_length(encode(text)), doc_id)::INT AS rank, doc_id, octet_length(encode(text))::BIGINT AS bytes FROM ({_src})"
    query(f"sizes_{_name}", _sql)(lambda spark, d, f=_docs: corpora.size_ranks(f(spark, d)))
_s = Sql()
_r = _s.research()
query(
    "sizes_research",
    _s.text(f"SELECT rank, doc_id, bytes FROM {_r}"),
)(
    lambda spark, d: corpora.research_corpus(spark, d).select("rank", "doc_id", "bytes")
)

_QUARTER = "SELECT doc_id * 10 + 1 AS doc_id, text FROM documents UNION ALL SELECT doc_id * 10, substr(text, 1, (length(text) // 4)::BIGINT) FROM documents"
_s = Sql()
_parts = []
for _m in ("modsample", "chunkmin"):
    _sig = _s.signature(_QUARTER, _m, 20, 100, tag="q")
    _parts.append(f"SELECT '{_m}' AS method, count(*) AS docs, round(avg(inter / n), 6) AS mean_cont FROM (SELECT a.doc_id // 10 AS d, count(*) AS n, count(b.fp) AS inter FROM {_sig} a LEFT JOIN {_sig} b ON b.doc_id = a.doc_id + 1 AND b.fp = a.fp WHERE a.doc_id % 10 = 0 GROUP BY 1)")


@query("quarter_containment", _s.text(" UNION ALL ".join(_parts)))
def quarter_containment(spark, d):
    """How much of the first quarter's signature the whole document's holds: 1 for modulo sampling."""
    docs = documents(spark, d).select("doc_id", "text")
    first = corpora.quarters(docs).filter("part = 0").select("doc_id", "text")
    specs = [Spec("modsample"), Spec("chunkmin")]
    whole, part = multi_signatures(docs, specs), multi_signatures(first, specs)
    both = part.select("doc_id", *[F.col(s.name).alias(f"p_{s.method}") for s in specs]).join(whole, "doc_id")
    rows = F.explode(F.array(*[F.struct(F.lit(s.method).alias("method"), F.size(F.array_intersect(f"p_{s.method}", s.name)).alias("i"), F.size(f"p_{s.method}").alias("n")) for s in specs]))
    return both.select(rows.alias("r")).filter("r.n > 0").groupBy("r.method").agg(F.count("*").alias("docs"), F.round(F.avg(F.col("r.i") / F.col("r.n")), 6).alias("mean_cont"))


query("edited_twins_uniform", """WITH v AS (SELECT doc_id, text, e FROM documents, (VALUES (1), (3)) t(e)), p AS (SELECT doc_id, e, k, text, (length(text) * k) // (e + 1) AS a, (length(text) * (k + 1)) // (e + 1) AS b FROM v, range(e + 1) x(k))
SELECT doc_id, e::INT AS edits, md5(string_agg(substr(text, (a + 1)::BIGINT, (b - a)::BIGINT), 'a ' ORDER BY k)) AS twin FROM p GROUP BY doc_id, e""")(lambda spark, d: edit(documents(spark, d), "insert", (1, 3), spread="uniform").select("doc_id", "edits", F.md5("text_edit").alias("twin")))

# --- other sources, streams -------------------------------------------------------------------------------------

_page = r"regexp_replace(regexp_replace(html, '(?is)<script\b.*?</script\s*>|<style\b.*?</style\s*>|<!--.*?-->', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g')"
for _ref, _sign in REFERENCES.items():
    _page = "replace({}, '{}', '{}')".format(_page, _ref, _sign.replace("'", "''"))
_page = rf"trim(regexp_replace({_page}, '[ \t\n\r\f\x0b]+', ' ', 'g'))"
_turns = "SELECT conv_id AS doc_id, string_agg(text, chr(10) ORDER BY turn, text) AS text FROM conversations GROUP BY conv_id"
for _name, _src, _t, _strategy, _f in (
    ("pages", f"SELECT page_id AS doc_id, {_page} AS text FROM pages", 0.5, "auto", lambda spark, d: page_texts(read_table(spark, d, "pages"))),
    # whole conversations of the given tables share little, so all that share anything much are told
    ("conversation", _turns, 0.002, "all", lambda spark, d: conversation_texts(read_table(spark, d, "conversations"))),
):
    _s = Sql()
    _p = _s.pairs(_s.signature(_src, "modsample", 20, 25, tag="o"))
    query(f"{_name}_near_copies", _s.text(f"SELECT doc_a, doc_b, inter, size_a, size_b, sim FROM {_p} WHERE sim >= {_t}"))(
        lambda spark, d, f=_f, t=_t, how=_strategy: P.similar_pairs(signatures(f(spark, d), "modsample", 20, 25), t, strategy=how)
    )

_s = Sql()
query(
    "stream_signatures",
    _s.text(f"SELECT doc_id, fp FROM {_s.signature(DOCUMENTS, 'modsample', 20, 100)}"),
)(
    lambda spark, d: _long(incremental.stream_signatures(spark, f"{d}/documents.parquet", Spec("modsample")))
)
query(
    "stream_index_probe",
    _pair_sql("modsample", 100, 0.7),
)(
    lambda spark, d: incremental.stream_pairs(spark, f"{d}/documents.parquet", Spec("modsample"), 0.7)
)
query(
    "stream_dedupe",
    "SELECT DISTINCT sha256(text) AS digest FROM documents",
)(
    lambda spark, d: incremental.stream_first_arrivals(spark, f"{d}/documents.parquet")
)
for _kind, _sql in (
    ("tumbling", "SELECT date_trunc('hour', ts) AS start, count(*) AS events, count(DISTINCT user_id) AS users FROM events GROUP BY 1"),
    ("sliding", "SELECT date_trunc('hour', ts) - INTERVAL 1 HOUR * k AS start, count(*) AS events FROM events, (VALUES (0), (1)) v(k) GROUP BY 1"),
    ("session", """WITH x AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
    y AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new DESC ROWS UNBOUNDED PRECEDING) AS s FROM x) SELECT user_id, min(ts) AS start, count(*) AS events FROM y GROUP BY user_id, s HAVING max(ts) + INTERVAL 30 MINUTE <= (SELECT max(ts) - INTERVAL 1 HOUR FROM events)"""),
):
    query(f"stream_{_kind}", _sql)(lambda spark, d, k=_kind: incremental.stream_activity(spark, f"{d}/events.parquet", k))
