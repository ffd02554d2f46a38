import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

from docsim.llm import flac, html_extract, learning, minhash_dedup, mixing, quality_rules, sharding, suffix_dedup, toxicity
from docsim.llm.bpe import WordBpe, encode_texts, tokenizer_path
from docsim.llm.common import table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
ODD = [(1, None), (2, ""), (3, " \t\n"), (4, "word"), (5, "word"), (6, "Ünï 日本 😀 " * 30), (7, "a" * 5000), (None, "no id at all, but words"), (8, "x y z " * 400), (8, "x y z " * 400)]
SCHEMA = "doc_id long, text string"


def odd(spark, n=None):
    rows = [(i, t, "en" if i else None, "s", 0, 1, 2) for i, t in (ODD if n is None else ODD[:n])]
    return spark.createDataFrame(rows, SCHEMA + ", lang string, source string, size int, slot int, kept int")


def empty(spark):
    return odd(spark, 0)


def corpus(spark, data):
    return [(r["doc_id"], r["text"]) for r in table(spark, data, "documents").select("doc_id", "text").collect()]


# 1


def test_extraction_keeps_the_article(spark):
    page = "<html><head><title>T</title><script>x='</p>'</script></head><body><nav><a href=/>Home, page</a></nav><div class='cookie-notice'>We use cookies, please, accept, them all now.</div><div class=content><h1>Title &amp; more</h1><p>First, long,   paragraph with\ncommas, and text to count as prose.<p>Second one<br>after a break, with enough text in it to score.</div><div id=comments><p>I liked this, very much, thanks for it, really, a lot.</p></div><footer>Foot</footer></body></html>"
    assert html_extract.extract(page) == "Title & more\nFirst, long, paragraph with commas, and text to count as prose.\nSecond one\nafter a break, with enough text in it to score."
    for bad in (None, "", "<", "<p", "<div></p></div>", "<!-- never ends", "<script>only code", "<nav>only a menu</nav>", "&#0;&#x110000;&bogus;"):
        assert isinstance(html_extract.extract(bad), str)
    assert html_extract.extract("<div>" * 3000 + "deep" + "</div>" * 3000) == "deep"
    got = html_extract.extract_pages(spark.createDataFrame([(1, "u", None, "t")], "page_id long, url string, html string, text string")).collect()
    assert got[0]["text"] == "" and got[0]["n_chars"] == 0


def test_pages_give_their_article(spark, data):
    import html

    for r in html_extract.op1_tree_scored_text(spark, data).join(table(spark, data, "pages").select("page_id", "html"), "page_id").collect():
        inner = re.search(r"<article>(.*)</article>", r["html"], re.S)[1]
        parts = (re.sub(r"\s+", " ", html.unescape(re.sub(r"<[^>]+>", "", p))).strip() for p in re.split(r"</?(?:p|h1|br)>", inner))
        assert r["text"] == "\n".join(p for p in parts if p) and r["n_chars"] == len(r["text"])


# 2


def test_walk_equals_keys_one_by_one():
    rng = np.random.default_rng(1)
    owners = sharding.ring_owners(5, 4, 6)
    cells = np.sort(rng.integers(0, 64, 103))
    runs = sharding.walk_ring(np.bincount(cells, minlength=64), owners, sharding.quotas(103, 5))
    got = Counter()
    for r in runs.itertuples():
        got[r.cell, r.shard] += r.n
    want, held, quota = Counter(), Counter(), sharding.quotas(103, 5)
    for c in cells.tolist():
        at = c
        while held[owners[at]] == quota[owners[at]]:
            at = (at + 1) % 64
        held[owners[at]] += 1
        want[c, owners[at]] += 1
    assert got == want


def test_shards_are_even_and_gapless(spark, data):
    rows = sharding.op2_bounded_ring_shards(spark, data).collect()
    counts = Counter(r["shard"] for r in rows)
    assert set(counts) == set(range(16)) and max(counts.values()) - min(counts.values()) <= 1
    slots = defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    texts = dict(corpus(spark, data))
    assert all(r["text_crc32"] == zlib.crc32(texts[r["doc_id"]].encode()) and r["size"] == len(texts[r["doc_id"]].encode()) + 1 for r in rows)


def test_one_more_shard_moves_few_keys(spark):
    keys = spark.range(20_000).select(F.col("id").alias("doc_id"))
    a, b = (sharding.assign_shards(keys, "doc_id", n, epsilon=0.1) for n in (16, 17))
    row = sharding.moved_share(a, b, "doc_id").first()
    assert row["keys"] == 20_000 and row["share"] < 0.25
    assert sharding.assign_shards(empty(spark), "doc_id", 4).count() == 0
    assert sorted(r["slot"] for r in sharding.assign_shards(odd(spark), "doc_id", 1).collect()) == list(range(len(ODD)))


# 3


def shingle_components(rows):
    sets = {}
    for d, t in rows:
        w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        sets[d] = {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    seen, common = defaultdict(list), Counter()
    for d, s in sets.items():
        for g in s:
            common.update((e, d) for e in seen[g])
            seen[g].append(d)
    for (a, b), n in common.items():
        if 100 * n >= 75 * (len(sets[a]) + len(sets[b]) - n):
            a, b = find(a), find(b)
            root[max(a, b)] = min(a, b)
    return {d: (len(s), find(d)) for d, s in sets.items()}


def test_components_equal_brute_force(spark, data):
    rows = corpus(spark, data)
    rng = np.random.default_rng(2)
    base = [f"w{i}" for i in rng.integers(0, 500, 120)]
    for k in range(60):  # a group whose members are near the threshold
        w = list(base)
        for i in rng.choice(120, 4, replace=False):
            w[i] = f"v{k}_{i}"
        rows.append((10_000 + k, " ".join(w)))
    got = minhash_dedup.near_duplicates(spark.createDataFrame(rows, SCHEMA)).collect()
    want = shingle_components(rows)
    assert {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in got} == want
    assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)


def test_near_duplicates_of_odd_rows(spark):
    got = minhash_dedup.near_duplicates(odd(spark)).collect()
    assert len(got) == len(ODD)
    by = {r["doc_id"]: r for r in got}
    assert by[1]["n_shingles"] == by[2]["n_shingles"] == by[3]["n_shingles"] == 0 and by[5]["component_id"] == 4 and by[None]["kept"]
    assert minhash_dedup.near_duplicates(empty(spark)).count() == 0


def test_odd_sketches_estimate_high_similarities():
    rng = np.random.default_rng(3)
    for j in (0.75, 0.9):
        both = rng.integers(0, 2**63, 2000, dtype=np.int64).view(np.uint64)
        k = int(2000 * 2 * j / (1 + j))
        a, b = both, np.concatenate([both[:k], rng.integers(0, 2**63, 2000 - k, dtype=np.int64).view(np.uint64)])
        mins = minhash_dedup.min_hashes(np.concatenate([a, b]), np.array([0, 2000]))
        s = minhash_dedup.odd_sketches(mins)
        ones = int(np.bitwise_count(s[0] ^ s[1]).sum())
        assert abs(float(minhash_dedup.estimated_similarity(ones)) - j) < minhash_dedup.MARGIN


# 4


def test_base_counts_equal_python(spark, data):
    rows = corpus(spark, data) + [(90_001, "a b c a b c x"), (90_002, "a a a a"), (90_003, "x\n\nx\n \nx"), (90_004, None), (90_005, "")]
    for r in quality_rules.base_counts(spark.createDataFrame(rows, SCHEMA)).join(spark.createDataFrame(rows, "doc_id long, t string"), "doc_id").collect():
        t = r["t"] or ""
        w = WORD.findall(t)
        c = Counter(zip(w, w[1:], w[2:], strict=False))
        covered = {j for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for j in (i, i + 1, i + 2)}
        lines = [x for x in t.split("\n") if WORD.search(x)]
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered))


def test_binomial_tail_is_exact(spark):
    from math import comb

    cases = [(n, k) for n in (1, 10, 400, 3000) for k in (0, 1, 5, 30) if k <= n]
    got = spark.createDataFrame(cases, "n long, k long").select("n", "k", quality_rules.binomial_tail(F.col("n"), F.col("k"), 0.01).alias("p")).collect()
    for r in got:
        want = sum(comb(r["n"], i) * 0.01**i * 0.99 ** (r["n"] - i) for i in range(r["k"] + 1))
        assert r["p"] == pytest.approx(want, rel=1e-9)


def _measured(spark, rows):
    """Rows of (doc_id, stratum, good, n_symbols) with plain other counts."""
    schema = "doc_id long, stratum string, good boolean, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_lines long, n_capitals long, n_shouts long"
    return spark.createDataFrame([(i, s, g, 100, 500, n, 0, 0, 10, 0, 0) for i, s, g, n in rows], schema)


def test_cutoffs_bound_false_rejections(spark):
    rows = [(i, "en", True, i % 300 // 299 * 50) for i in range(6000)] + [(i, "xx", True, 0) for i in range(10_000, 10_020)] + [(i, "en", False, 100) for i in range(20_000, 20_500)]
    cut = {r["stratum"]: r for r in quality_rules.learn_cutoffs(_measured(spark, rows)).collect()}
    assert set(cut) == {"en", ""}  # twenty labels prove nothing
    assert all(r["n_rejected"] <= r["n_good"] * quality_rules.ALPHA for r in cut.values())
    assert 50 / 500 <= cut["en"]["c_symbols"] < 100 / 500  # all bad ones go, and no good one has to


def test_cutoffs_equal_a_walk_by_hand(spark):
    from math import comb

    rng = np.random.default_rng(8)
    rows = [(i, "en", bool(g), int(n)) for i, (g, n) in enumerate(zip(rng.random(3000) < 0.8, rng.integers(0, 60, 3000), strict=True))]
    rows = [(i, s, g, n if g else n + 30) for i, s, g, n in rows]
    grid = quality_rules.grid("symbols")
    part = lambda i: hashlib.md5(str(i).encode()).hexdigest()[0] in quality_rules.FIRST_PART
    tune, test = ([n / 500 for i, _, g, n in rows if g and part(i) == first] for first in (True, False))
    good, bad = [n / 500 for _, _, g, n in rows if g], [n / 500 for _, _, g, n in rows if not g]
    best, a = None, quality_rules.ALPHA
    for share in quality_rules.TOLERATED:
        fit = [c for c in grid if sum(x > c for x in tune) * 1_000_000 <= share * len(tune)]
        c = min(fit) if fit else 9e9
        k = sum(x > c for x in test)
        if k > len(test) * a or sum(comb(len(test), j) * a**j * (1 - a) ** (len(test) - j) for j in range(k + 1)) > quality_rules.DELTA / 2:
            break
        gain = sum(x > c for x in bad) * len(good) - sum(x > c for x in good) * len(bad)
        if best is None or gain > best[0]:
            best = gain, c
    got = [r for r in quality_rules.learn_cutoffs(_measured(spark, rows)).collect() if not r["common"]]
    assert len(got) == 1 and got[0]["c_symbols"] == pytest.approx(best[1])


def test_rules_on_odd_rows(spark):
    labels = spark.createDataFrame([(1, 1), (4, None), (None, 1)], "doc_id long, quality int")
    assert quality_rules.filter_by_rules(odd(spark), labels).count() == len(ODD)
    assert quality_rules.filter_by_rules(empty(spark), labels).count() == 0
    assert quality_rules.filter_by_rules(odd(spark), labels.limit(0)).filter("not kept and not base_failed").count() == 0


def test_rules_reject_junk_in_every_language(spark, data):
    data = data.replace("sf0.001", "sf0.1")
    docs = table(spark, data, "documents").select("doc_id", "lang")
    got = quality_rules.op4_risk_controlled_rules(spark, data).join(docs, "doc_id").join(table(spark, data, "labels"), "doc_id")
    for r in got.filter("not base_failed").groupBy("lang").agg(F.sum(((F.col("quality") == 0) & ~F.col("kept")).cast("int")).alias("bad"), F.avg(F.when(F.col("quality") == 1, (~F.col("kept")).cast("int"))).alias("good")).collect():
        assert r["bad"] > 0 and r["good"] <= quality_rules.ALPHA, r


def test_rare_language_keeps_all_its_labels(spark):
    plain = spark.range(24_700).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 700, "xx").otherwise("en").alias("lang"), F.lit("plain words " * 30).alias("text"))
    junk = spark.range(30_000, 30_050).select(F.col("id").alias("doc_id"), F.lit("xx").alias("lang"), F.lit("### $$$ *** " + "word " * 60).alias("text"))
    docs = plain.union(junk)
    labels = plain.select("doc_id", F.lit(1).alias("quality")).union(junk.filter("doc_id % 2 = 0").select("doc_id", F.lit(0)))
    got = quality_rules.filter_by_rules(docs, labels).filter("doc_id = 30001").collect()
    assert got[0]["failed_rules"] and not got[0]["kept"]


# 5


@pytest.fixture(scope="module")
def tokenizer():
    return pytest.importorskip("tokenizers").Tokenizer.from_file(tokenizer_path())


def test_tokens_equal_the_library(spark, data, tokenizer):
    texts = [t for _, t in corpus(spark, data)] + ["", " ", "I'M it's", "a<|endoftext|>B <|startoftext|> <|x", "ΑΣ ΣΑΣ. İI", "e\u0301 日本 １２ 👩‍👩", "aaaaaaaa" * 50, "\x00\x85z", "<|endoftext|>" * 3]
    model = WordBpe.load(tokenizer_path())
    for t, (ids, n, decoded), want in zip(texts, model.encode(texts), tokenizer.encode_batch(texts, add_special_tokens=False), strict=True):
        assert ids == " ".join(map(str, want.ids)) and n == len(want.ids), t
        assert decoded == tokenizer.decode(want.ids, skip_special_tokens=False)


def test_encoding_of_odd_rows(spark):
    got = encode_texts(odd(spark)).collect()
    assert len(got) == len(ODD) and {r["n_tokens"] for r in got if r["doc_id"] in (1, 2, 3)} == {0}
    assert encode_texts(empty(spark)).count() == 0


# 6


def test_targets_equal_resharing(spark):
    sizes = {"a": 10, "b": 1000, "c": 5, None: 3000, "d": 0}
    got = mixing.source_targets(spark.createDataFrame(list(sizes.items()), "source string, size long")).collect()
    names = sorted((s for s in sizes if s is not None)) + [None]
    weight = {s: i % 3 + 1 for i, s in enumerate(names)}
    target, total = {}, sum(sizes.values())
    while True:
        free = [s for s in names if s not in target]
        left = total - sum(target.values())
        share = {s: left * weight[s] / sum(weight[x] for x in free) for s in free}
        over = [s for s in free if share[s] > 3 * sizes[s]]
        if not over:
            target |= share
            break
        target |= {s: 3.0 * sizes[s] for s in over}
    assert {r["source"]: r["target"] for r in got} == pytest.approx(target)


def test_mix_meets_targets(spark, data):
    rows = mixing.op6_low_discrepancy_mix(spark, data).collect()
    source = {r["doc_id"]: r["source"] for r in table(spark, data, "documents").collect()}
    taken, target = Counter(), {}
    for r in rows:
        assert 0 <= r["taken"] <= 3 * r["size"]
        taken[source[r["doc_id"]]] += r["taken"]
        target[source[r["doc_id"]]] = r["target"]
    assert all(abs(taken[s] - t) <= 1 for s, t in target.items())
    assert sum(target.values()) == pytest.approx(sum(r["size"] for r in rows))
    assert sorted(rows) == sorted(mixing.op6_low_discrepancy_mix(spark, data).collect())


@pytest.mark.parametrize(("rows_of", "of_null"), [(10**3, 1), (10**5, 1), (10**7, 100), (10**9, 1), (10**9, 100)])
def test_rare_sources_meet_their_targets(spark, rows_of, of_null):
    """Blocks grow with the texts, which here are longer than any, so that the schedule stays short."""
    sized = [(i, "ab"[i % 2], rows_of) for i in range(8)] + [(8, "rare", 60), (9, "rare", 40), (10, None, of_null)]
    got = mixing.mix(spark.createDataFrame(sized, "doc_id long, source string, size long"), block_tokens=max(mixing.BLOCK_TOKENS, rows_of // 1000)).collect()
    taken = Counter()
    for r in got:
        taken[r["source"]] += r["taken"]
    assert taken["rare"] == 300 and taken[None] == 3 * of_null
    assert all(abs(taken[r["source"]] - r["target"]) <= 1 for r in got)


def test_schedule_keeps_weights_in_every_stretch(spark):
    sized = spark.createDataFrame([("a", 900), ("b", 900), ("c", 900)], "source string, size long")
    slots = mixing.source_slots(mixing.source_targets(sized), min_slot_bits=10)
    rows = mixing.schedule(slots).orderBy("position").collect()
    assert len(rows) == 1024
    for at in range(0, 1024, 128):
        c = Counter(r["source"] for r in rows[at : at + 128])
        assert abs(c["a"] - 128 / 6) < 4 and abs(c["b"] - 128 / 3) < 4
    for s, tokens in (("a", 450), ("b", 900), ("c", 1350)):
        own = [r for r in rows if r["source"] == s]
        assert [r["rank"] for r in own] == list(range(len(own)))
        assert own[0]["lo"] == 0 and own[-1]["hi"] == tokens and all(x["hi"] == y["lo"] for x, y in zip(own, own[1:], strict=False))


def test_documents_come_where_their_slots_stand(spark):
    """The mix against a walk over the schedule, slot by slot."""
    sized = [(i, "abc"[i % 3], i % 7 * 5) for i in range(60)]
    df = spark.createDataFrame(sized, "doc_id long, source string, size long")
    slots = mixing.source_slots(mixing.source_targets(df))
    laid = {(r["source"], r["start"]): (r["doc_id"], r["size"]) for r in mixing.lay_out(df).filter("size > 0").collect()}
    size_of = Counter()
    for _, s, n in sized:
        size_of[s] += n
    taken, first = Counter(), {}
    for r in mixing.schedule(slots).orderBy("position").collect():
        for token in range(r["lo"], r["hi"]):
            at = token % size_of[r["source"]]
            doc = next(d for (s, b), (d, n) in laid.items() if s == r["source"] and b <= at < b + n)
            taken[doc] += 1
            first.setdefault(doc, r["position"])
    got = mixing.mix(df).collect()
    assert {r["doc_id"]: r["taken"] for r in got if r["taken"]} == dict(taken)
    assert {r["doc_id"]: r["first_position"] for r in got if r["taken"]} == first


def test_mix_of_odd_rows(spark):
    got = mixing.mixed_rows(odd(spark))
    assert got.columns == odd(spark).columns and got.filter("doc_id in (1, 2, 3)").count() == 0
    words = sum(len(WORD.findall(t or "")) for _, t in ODD)
    assert got.select(F.sum(mixing.word_count())).first()[0] == words  # one source takes its own size
    assert got.filter("doc_id = 8").count() == 2
    assert mixing.mixed_rows(empty(spark)).count() == 0


# 7


def cut_by_force(rows, w=50):
    first = {}
    data = [(d, (t or "").encode()) for d, t in rows]
    for d, b in data:
        for i in range(len(b) - w + 1):
            s = b[i : i + w]
            first[s] = min(d, first.get(s, d))
    out = []
    for d, b in data:
        gone = bytearray(len(b))
        for i in range(len(b) - w + 1):
            if first[b[i : i + w]] < d:
                gone[i : i + w] = b"\1" * w
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        runs = sum(1 for i in range(len(b)) if gone[i] and (i == 0 or not gone[i - 1]))
        out.append((d, len(b), sum(gone), runs, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_removal_equals_brute_force(spark, data):
    rng = np.random.default_rng(1)
    base = "".join(rng.choice(list("abcdefgh é"), 4000))
    rows = corpus(spark, data)
    for i in range(200):
        a, b = rng.integers(0, 3800, 2)
        rows.append((50_000 + i, base[a : a + rng.integers(0, 150)] + base[b : b + rng.integers(0, 90)]))
    rows += [(60_000 + i, ("ab" if i % 2 else "a") * int(rng.integers(0, 90))) for i in range(40)]
    got = suffix_dedup.remove_repeats(spark.createDataFrame(rows, SCHEMA).repartition(5))
    assert sorted(map(tuple, got.select("doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256").collect())) == cut_by_force(rows)


def test_suffix_order_and_lying_hashes():
    rng = np.random.default_rng(5)
    rows = rng.integers(97, 99, (300, 12)).astype(np.uint8)
    length = rng.integers(1, 9, 300)
    for i in range(300):
        rows[i, 4 + length[i] :] = 0
    group = np.sort(rng.integers(0, 5, 300))
    s = suffix_dedup.HashSuffixSort(rows, 4, length, group)
    s.sort()
    key = lambda i: (group[i], rows[i, 4 : 4 + length[i]].tobytes(), i)
    assert s.order.tolist() == sorted(range(300), key=key)

    class Lying(suffix_dedup.RowHashes):
        def __init__(self, rows):
            super().__init__(rows)
            self.sums[:] = 0  # all hashes are equal

    s = suffix_dedup.HashSuffixSort(rows, 4, length, group, Lying(rows))
    s.sort()
    assert s.order.tolist() == sorted(range(300), key=key)


def test_removal_of_odd_rows(spark):
    got = suffix_dedup.remove_repeats(odd(spark), kept_text=True)
    rows = {(r["doc_id"], r["n_bytes"], r["n_removed"]) for r in got.collect()}
    assert got.count() == len(ODD) and (8, 2400, 0) in rows and (None, 23, 0) in rows
    assert suffix_dedup.remove_repeats(empty(spark)).count() == 0


# 8, 10


def test_toxicity_learns_words(spark):
    rng = np.random.default_rng(1)
    docs, labels = [], []
    for i in range(3000):
        w = [f"word{k}" for k in rng.integers(0, 300, 40)]
        bad = i % 5 == 0
        if bad:
            w[7] = ("nasty", "vile")[i % 2]
        docs.append((i, " ".join(w)))
        labels.append((i, int(bad)))
    d, y = spark.createDataFrame(docs, SCHEMA), spark.createDataFrame(labels, "doc_id long, toxic int")
    got = toxicity.toxicity_scores(d, y).join(y, "doc_id").filter(learning.held_out(5, 0)).collect()
    bad, good = ([r["score"] for r in got if r["toxic"] == t] for t in (1, 0))
    assert np.mean([[b > g for g in good] for b in bad]) > 0.97
    assert toxicity.drop_toxic(odd(spark), y).columns == odd(spark).columns
    assert toxicity.toxicity_scores(empty(spark), y).count() == 0
    assert {r["score"] for r in toxicity.toxicity_scores(odd(spark), y.limit(0)).collect()} == {0.5}


@pytest.mark.parametrize("op", ["op8_ftrl_toxicity", "op10_nb_support_vectors"])
def test_scores_of_held_out_rows(spark, data, op):
    from docsim.llm.registry import queries

    data = data.replace("sf0.001", "sf0.01")
    label = "toxic" if op.startswith("op8") else "quality"
    got = queries()[op](spark, data).join(table(spark, data, "labels"), "doc_id").filter("held_out").toPandas()
    assert got.score.between(0, 1).all()
    rank = got.score.rank()
    one = got[label] == 1
    auc = (rank[one].sum() - one.sum() * (one.sum() + 1) / 2) / (one.sum() * (~one).sum())
    assert auc > 0.9


# 9


def test_flac_round_trip_and_checks():
    rng = np.random.default_rng(1)
    payloads = [flac.pad(b""), flac.pad(b"text " * 300), bytes(range(256)) * 16, bytes(1024 * 130), rng.integers(0, 256, 6400, dtype=np.uint8).tobytes(), bytes([0, 255]) * 3200]
    media = flac.encode(payloads)
    assert flac.decode(media) == payloads and flac.encode(payloads) == media
    for at in (len(media[1]) - 40, len(media[1]) - 1):
        broken = bytearray(media[1])
        broken[at] ^= 8
        with pytest.raises(flac.BadStream):
            flac.decode([bytes(broken)])


def test_flac_columns(spark):
    media = flac.to_media(odd(spark))
    blocks = flac.pcm_blocks(media)
    assert blocks.groupBy("doc_id").agg(F.sum("n_samples").alias("n")).filter("doc_id = 7").first()["n"] == 5056
    hit = flac.seek(blocks.filter("doc_id = 7"), 4999).first()
    assert hit["first_sample"] <= 4999 < hit["first_sample"] + hit["n_samples"] and hit["pcm"][4999 - hit["first_sample"]] == (ord("a") - 128) & 0xFF
    assert flac.to_media(empty(spark)).count() == 0


# pipeline


def test_stages_hold(spark, data):
    import corpus_pipeline as p
    from docsim.session import write_scratch

    docs = table(spark, data, "documents")
    columns = docs.columns
    for name, stage in p.STAGES:
        before, docs = docs, write_scratch(stage(spark, docs, data), name)
        if name != "tokens":
            assert docs.columns == columns
        if name == "near_duplicates":
            rows = [(r["doc_id"], r["text"]) for r in before.collect()]
            assert {r["doc_id"] for r in docs.collect()} == {d for d, (_, c) in shingle_components(rows).items() if c == d}
        if name == "repeated_passages":
            want = {d: n - g for d, n, g, _, _ in cut_by_force([(r["doc_id"], r["text"]) for r in before.collect()])}
            assert all(len(r["text"].encode()) in range(want[r["doc_id"]] - 40, want[r["doc_id"]] + 1) for r in docs.collect())
    assert docs.count() and "pipeline" in __import__("__spark_entry__").queries()
