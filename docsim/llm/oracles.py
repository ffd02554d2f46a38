"""DuckDB SQL for the operators that SQL can express."""

from __future__ import annotations

from .mixing import MAX_EPOCHS
from .quality_rules import ALPHA, DELTA, FIRST_PART, RULES, STEPS, TOLERATED, grid

_WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

MIX = rf"""
WITH d AS (SELECT doc_id, source, len({_WORDS})::BIGINT AS size, ('0x' || substr(md5('0/' || coalesce(doc_id::VARCHAR, 'null')), 1, 15))::BIGINT AS h FROM documents),
p AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source NULLS LAST) AS place FROM d GROUP BY source),
w AS (SELECT *, ((place - 1) % 3 + 1)::DOUBLE AS weight, ({MAX_EPOCHS} * source_size)::DOUBLE AS cap, (sum(source_size) OVER ())::DOUBLE AS total FROM p),
f AS (SELECT *, (total - coalesce(sum(cap) OVER (ORDER BY cap / weight, place ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) / sum(weight) OVER (ORDER BY cap / weight, place ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS lev FROM w),
t AS (SELECT *, least(cap, max(lev) OVER () * weight) AS target FROM f),
e AS (SELECT source, source_size, target, least(floor(target + 0.5), cap)::BIGINT AS tokens FROM t),
l AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY source ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)::BIGINT AS begin_at FROM d),
x AS (SELECT l.*, source_size, target, CASE WHEN source_size > 0 THEN tokens // source_size ELSE 0 END AS epochs, CASE WHEN source_size > 0 THEN tokens % source_size ELSE 0 END AS reach FROM l JOIN e ON l.source IS NOT DISTINCT FROM e.source)
SELECT doc_id, size, source_size, target, (epochs * size + greatest(0, least(begin_at + size, reach) - begin_at))::BIGINT AS taken FROM x
"""


def rules_sql() -> str:
    """The rules, their steps and the walk that proves them; every label is used."""
    measure = {r: m.replace("/", "::DOUBLE /").replace("50", "50.0") for r, (m, _) in RULES.items()}
    place = ", ".join("(" + " + ".join(f"({measure[r]} <= {c!r}::DOUBLE)::INT" for c in grid(r)) + f") AS p_{r}" for r in RULES)
    long = " UNION ALL ".join(f"SELECT stratum, '{r}' AS rule, p_{r} AS place FROM rows_ WHERE good AND tunes" for r in RULES)
    steps = ", ".join(f"({i + 1}, {t})" for i, t in enumerate(TOLERATED))
    far = ", ".join(f"coalesce(max(g) FILTER (WHERE rule = '{r}' AND rejected * 1000000 <= n_good * millionths), 0) AS g_{r}" for r in RULES)
    hit = " OR ".join(f"p_{r} < g_{r}" for r in RULES)
    cut = ", ".join(f"([{', '.join(f'{c!r}::DOUBLE' for c in grid(r))}])[CASE WHEN g_{r} > 0 THEN g_{r} END] AS c_{r}" for r in RULES)
    limit = {r: f"CASE WHEN own.stratum IS NOT NULL THEN own.c_{r} ELSE (SELECT max(c_{r}) FROM best WHERE stratum = '*all*') END" for r in RULES}
    fails = " OR ".join(f"coalesce({measure[r]} > {limit[r]}, false)" for r in RULES)
    first = ", ".join(f"'{x}'" for x in FIRST_PART)
    return rf"""
WITH w AS (SELECT doc_id, coalesce(lang, '?') AS stratum, coalesce(text, '') AS t, {_WORDS} AS ws FROM documents),
g AS (SELECT doc_id, i, [ws[i], ws[i + 1], ws[i + 2]] AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
again AS (SELECT doc_id, i FROM g QUALIFY count(*) OVER (PARTITION BY doc_id, g) > 1),
cover AS (SELECT doc_id, count(DISTINCT i + j) AS n FROM again CROSS JOIN (VALUES (0), (1), (2)) v(j) GROUP BY doc_id),
lines AS (SELECT doc_id, count(*) AS n, count(DISTINCT x) AS u FROM (SELECT doc_id, unnest(string_split(t, chr(10))) AS x FROM w) WHERE regexp_matches(x, '[^\x20\x09-\x0D]') GROUP BY doc_id),
c AS (SELECT w.doc_id, stratum, len(ws)::BIGINT AS n_words, list_sum(list_transform(ws, lambda x: length(x)))::BIGINT AS chars, len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(l.n - l.u, 0)::BIGINT AS n_dup_lines, coalesce(cover.n, 0)::BIGINT AS n_repeat_words,
 coalesce(l.n, 0)::BIGINT AS n_lines, len(regexp_extract_all(t, '[A-Z]'))::BIGINT AS n_capitals, len(regexp_extract_all(t, '!'))::BIGINT AS n_shouts FROM w LEFT JOIN lines l USING (doc_id) LEFT JOIN cover USING (doc_id)),
m AS MATERIALIZED (SELECT * EXCLUDE (chars), coalesce(chars, 0) AS word_chars FROM c),
one AS (SELECT m.*, l.good, substr(md5(doc_id::VARCHAR), 1, 1) IN ({first}) AS tunes FROM m JOIN (SELECT doc_id, max(quality) = 1 AS good FROM labels WHERE quality IN (0, 1) GROUP BY doc_id) l USING (doc_id)),
rows_ AS MATERIALIZED (SELECT CASE WHEN a THEN '*all*' ELSE stratum END AS stratum, good, tunes, {place} FROM one CROSS JOIN (VALUES (false), (true)) v(a)),
place AS (SELECT stratum, rule, place, count(*) AS n FROM ({long}) GROUP BY ALL),
ladder AS (SELECT k.stratum, k.rule, x.g, any_value(k.n_good) AS n_good, coalesce(sum(p.n), 0) AS rejected FROM (SELECT stratum, rule, sum(n) AS n_good FROM place GROUP BY ALL) k CROSS JOIN range(1, {STEPS + 1}) x(g) LEFT JOIN place p ON p.stratum = k.stratum AND p.rule = k.rule AND p.place < x.g GROUP BY k.stratum, k.rule, x.g),
steps AS (SELECT stratum, step, {far} FROM ladder CROSS JOIN (VALUES {steps}) v(step, millionths) GROUP BY stratum, step),
said AS (SELECT stratum, step, any_value(COLUMNS('g_.*')), count(*) FILTER (WHERE good AND NOT tunes) AS n_good, count(*) FILTER (WHERE good) AS all_good, count(*) FILTER (WHERE NOT good) AS n_bad,
 count(*) FILTER (WHERE good AND NOT tunes AND hit) AS k, count(*) FILTER (WHERE good AND hit) AS good_hit, count(*) FILTER (WHERE NOT good AND hit) AS bad_hit FROM (SELECT *, {hit} AS hit FROM rows_ JOIN steps USING (stratum)) GROUP BY stratum, step),
tested AS (SELECT *, CASE WHEN k > n_good * {ALPHA!r} THEN 1.0 WHEN k >= n_good THEN 1.0 ELSE (SELECT sum(exp(lgamma(n_good + 1) - lgamma(i + 1) - lgamma(n_good - i + 1) + i * ln({ALPHA!r}) + (n_good - i) * ln(1 - {ALPHA!r}))) FROM range(k + 1) r(i)) END AS tail FROM said),
walk AS (SELECT *, bool_and(tail <= {DELTA!r} / (SELECT count(DISTINCT stratum) FROM steps)) OVER (PARTITION BY stratum ORDER BY step) AS ok FROM tested),
best AS (SELECT stratum, {cut} FROM walk WHERE ok QUALIFY row_number() OVER (PARTITION BY stratum ORDER BY bad_hit * all_good - good_hit * n_bad DESC, step) = 1),
own AS (SELECT * FROM best WHERE stratum <> '*all*')
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
 NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND NOT ({fails}) AS kept FROM m LEFT JOIN own USING (stratum)
"""
