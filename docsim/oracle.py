"""DuckDB SQL that computes windows, signatures and pairs in its own way, to hold the engine's results against.

Nothing of the kernels is used but the fixed values of the fingerprint: bytes come from hexadecimal text, windows
from a join of bytes with the places that they can take, summed by XOR.
"""

from __future__ import annotations

from collections.abc import Sequence

from docsim.functions.fingerprint import MERSENNE_31, MODULUS_LOW, MULTIPLIER_1, MULTIPLIER_2, REHASH_MULTIPLIER, ROLL_BACK, ROLL_BASE, SHIFTS, affine_family
from docsim.functions.kernels import WIDE
from docsim.operators.edits import WORDS

DOCUMENTS = "SELECT doc_id, text FROM documents"
_TWO_64 = str(1 << 64) + "::UHUGEINT"


def _times(x: str, factor: int, modulus: str = _TWO_64) -> str:
    return f"((({x})::UHUGEINT * {factor}::UHUGEINT) % {modulus})::UBIGINT"


class Sql:
    """A statement that grows by named parts."""

    def __init__(self):
        self.parts: dict[str, str] = {}

    def add(self, name: str, body: str) -> str:
        self.parts.setdefault(name, body)
        return name

    def text(self, final: str) -> str:
        return "WITH RECURSIVE " + ",\n".join(f"{n} AS {'' if '(' in n else 'MATERIALIZED '}({b})" for n, b in self.parts.items()) + "\n" + final

    def powers(self, name: str, base: int, tag: str, key: str) -> str:
        """(i, f): base ** i modulo 2 ** 64 for each place of the bytes, by squares."""
        f = f"SELECT i, 1::UBIGINT AS f FROM range((SELECT max(size) + 1 FROM by_{tag})) x(i)"
        for k in range(24):
            f = f"SELECT i, CASE WHEN (i >> {k}) & 1 = 1 THEN {_times('f', pow(base, 1 << k, 1 << 64))} ELSE f END AS f FROM ({f})"
        return self.add(f"{name}_{tag}", f)

    def finished(self, poly: str, key: str) -> str:
        s1, s2, s3 = SHIFTS
        y = _times(f"xor(p, p >> {s1})", MULTIPLIER_1)
        z = _times(f"xor(y, y >> {s2})", MULTIPLIER_2)
        return f"SELECT {key}, pos, (xor(z, z >> {s3}) >> 1)::BIGINT AS fp FROM (SELECT {key}, pos, {z} AS z FROM (SELECT {key}, pos, {y} AS y FROM {poly}))"

    def rolled(self, src: str, w: int, key: str, tag: str) -> str:
        """The windows of the fingerprint that does not depend on the width: sums over the next w bytes."""
        self.bytes(src, key, tag)
        up, back = self.powers("up", ROLL_BASE, tag, key), self.powers("back", ROLL_BACK, tag, key)
        self.add(f"terms_{tag}", f"SELECT {key}, size, b.i, ((b.b + 1)::UHUGEINT * f::UHUGEINT % {_TWO_64})::HUGEINT AS t FROM by_{tag} b JOIN {up} USING (i)")
        self.add(f"sums_{tag}{w}", f"SELECT {key}, size, i, sum(t) OVER (PARTITION BY {key} ORDER BY i ROWS BETWEEN CURRENT ROW AND {w - 1} FOLLOWING) AS s FROM terms_{tag}")
        poly = self.add(f"roll_{tag}{w}", f"SELECT {key}, i AS pos, ((s::UHUGEINT % {_TWO_64}) * f::UHUGEINT % {_TWO_64})::UBIGINT AS p FROM sums_{tag}{w} JOIN {back} USING (i) WHERE i <= size - {w}")
        return self.add(f"win_{tag}{w}", self.finished(poly, key))

    def bytes(self, src: str, key: str, tag: str) -> None:
        self.add(f"src_{tag}", src)
        self.add(f"hex_{tag}", f"SELECT {key}, regexp_extract_all(hex(encode(text)), '..') AS h FROM src_{tag}")
        self.add(f"by_{tag}", f"SELECT {key}, len(h) AS size, generate_subscripts(h, 1) - 1 AS i, ('0x' || unnest(h))::INT AS b FROM hex_{tag}")

    def windows(self, src: str, w: int, key: str = "doc_id", tag: str = "d") -> str:
        """(key, pos, fp) of every window of the texts that ``src`` selects."""
        if w > WIDE:
            return self.rolled(src, w, key, tag)
        self.add(f"r{w}(k, v)", f"SELECT 0, 1::UBIGINT UNION ALL SELECT k + 1, xor((v & 9223372036854775807::UBIGINT) << 1, CASE WHEN v > 9223372036854775807::UBIGINT THEN {MODULUS_LOW}::UBIGINT ELSE 0::UBIGINT END) FROM r{w} WHERE k < {8 * w - 1}")
        self.add(f"t{w}", f"SELECT j, b, coalesce(bit_xor(v) FILTER (WHERE (b >> (k % 8)::INT) & 1 = 1), 0::UBIGINT) AS v FROM range({w}) x(j) CROSS JOIN range(256) y(b) JOIN r{w} ON k // 8 = {w - 1} - j GROUP BY ALL")
        self.bytes(src, key, tag)
        self.add(f"poly_{tag}{w}", f"SELECT {key}, i - j AS pos, bit_xor(v) AS p FROM by_{tag} JOIN t{w} USING (b) WHERE i >= j AND i - j <= size - {w} GROUP BY {key}, i - j")
        return self.add(f"win_{tag}{w}", self.finished(f"poly_{tag}{w}", key))

    def signature(self, src: str, method: str, w: int = 20, n: int = 100, key: str = "doc_id", tag: str = "d") -> str:
        """(key, fp), each once; for minhash (key, pos, val)."""
        win = self.windows(src, w, key, tag)
        name = f"{method}_{tag}{w}_{n}"
        if method == "exact":
            return self.add(name, f"SELECT DISTINCT {key}, fp FROM {win}")
        if method == "modsample":
            return self.add(name, f"SELECT DISTINCT {key}, fp FROM {win} WHERE fp % {n} = 0")
        if method == "bottomk":
            return self.add(name, f"SELECT {key}, fp FROM (SELECT DISTINCT {key}, fp FROM {win}) QUALIFY row_number() OVER (PARTITION BY {key} ORDER BY fp) <= {n}")
        if method == "minhash":
            a, b = affine_family(n)
            least = ", ".join(f"min(({x} * r + {y}) % {MERSENNE_31})" for x, y in zip(a.tolist(), b.tolist(), strict=True))
            self.add(f"{name}_v", f"SELECT {key}, [{least}] AS vals FROM (SELECT {key}, fp % {MERSENNE_31} AS r FROM {win}) GROUP BY {key}")
            return self.add(name, f"SELECT {key}, generate_subscripts(vals, 1) - 1 AS pos, unnest(vals) AS val FROM {name}_v")
        numbered = self.chunk_numbers(win, n, key)
        if method == "chunkmin":
            x = _times("xor(m, m >> 32)", REHASH_MULTIPLIER, f"{1 << 63}::UHUGEINT")
            least = f"SELECT {key}, min(fp)::UBIGINT AS m FROM {numbered} GROUP BY {key}, chunk_no"
            return self.add(name, f"SELECT DISTINCT {key}, xor(q, q >> 32)::BIGINT AS fp FROM (SELECT {key}, {x} AS q FROM ({least}))")
        if method == "chunkhash":
            return self.add(name, f"SELECT DISTINCT {key}, hash AS fp FROM {self.chunks(src, w, n, key, tag)}")
        raise ValueError(method)

    def chunk_numbers(self, win: str, n: int, key: str) -> str:
        flags = f"SELECT {key}, pos, fp, lag(CASE WHEN fp % {n} = 0 THEN 1 ELSE 0 END, 1, 0) OVER (PARTITION BY {key} ORDER BY pos) AS f FROM {win}"
        return self.add(f"no_{win}_{n}", f"SELECT {key}, pos, fp, (sum(f) OVER (PARTITION BY {key} ORDER BY pos))::INT AS chunk_no FROM ({flags})")

    def chunks(self, src: str, w: int, n: int, key: str = "doc_id", tag: str = "d") -> str:
        """(key, chunk_no, start, len, hash)."""
        numbered = self.chunk_numbers(self.windows(src, w, key, tag), n, key)
        bounds = f"SELECT {key}, chunk_no, CASE WHEN chunk_no = 0 THEN 0 ELSE min(pos) + {w - 1} END AS start, max(pos) + {w} AS stop FROM {numbered} GROUP BY {key}, chunk_no"
        piece = "('0x' || left(md5(unhex(substr(hex(encode(text)), (2 * start + 1)::BIGINT, (2 * (stop - start))::BIGINT))), 15))::BIGINT"
        return self.add(f"chunks_{tag}{w}_{n}", f"SELECT {key}, chunk_no, start::BIGINT AS start, (stop - start)::BIGINT AS len, {piece} AS hash FROM ({bounds}) JOIN src_{tag} USING ({key})")

    def pairs(self, sig: str, *, vector_n: int | None = None, max_df: int | None = None) -> str:
        """(doc_a, doc_b, inter, size_a, size_b, sim) of all pairs with anything in common."""
        on = "fp" if vector_n is None else "pos, val"
        use = sig
        if max_df is not None:
            use = self.add(f"{sig}_df{max_df}", f"SELECT * FROM {sig} WHERE fp IN (SELECT fp FROM {sig} GROUP BY fp HAVING count(*) <= {max_df})")
        met = self.add(f"met_{use}", f"SELECT a.doc_id AS doc_a, b.doc_id AS doc_b, count(*) AS inter FROM {use} a JOIN {use} b USING ({on}) WHERE a.doc_id < b.doc_id GROUP BY 1, 2")
        if vector_n is not None:
            return self.add(f"pairs_{use}", f"SELECT doc_a, doc_b, inter, {vector_n}::BIGINT AS size_a, {vector_n}::BIGINT AS size_b, round(inter / {vector_n}, 6) AS sim FROM {met}")
        size = self.add(f"size_{sig}", f"SELECT doc_id, count(*) AS n FROM {sig} GROUP BY 1")
        return self.add(f"pairs_{use}", f"SELECT doc_a, doc_b, inter, x.n AS size_a, y.n AS size_b, round(inter / (x.n + y.n - inter), 6) AS sim FROM {met} JOIN {size} x ON x.doc_id = doc_a JOIN {size} y ON y.doc_id = doc_b")

    def contained(self, pairs: str) -> str:
        return self.add(f"in_{pairs}", f"SELECT doc_a AS doc_in, doc_b AS doc_of, inter, size_a AS size_in, size_b AS size_of, round(inter / size_a, 6) AS cont, sim FROM {pairs} UNION ALL SELECT doc_b, doc_a, inter, size_b, size_a, round(inter / size_b, 6), sim FROM {pairs}")

    def clusters(self, pairs: str, t: float) -> str:
        """(doc_id, cluster_id) by reachability."""
        self.add("edge", f"SELECT doc_a AS a, doc_b AS b FROM {pairs} WHERE sim >= {t} UNION SELECT doc_b, doc_a FROM {pairs} WHERE sim >= {t}")
        self.add("reach(doc_id, seen)", "SELECT a, a FROM edge UNION SELECT reach.doc_id, edge.b FROM reach JOIN edge ON edge.a = reach.seen")
        return self.add("clusters", "SELECT doc_id, min(seen) AS cluster_id FROM reach GROUP BY doc_id")

    def research(self) -> str:
        """(rank, doc_id, bytes, text): the greedy pick as a recursion over the longest distinct texts."""
        self.add("longest", "SELECT doc_id, text, row_number() OVER (ORDER BY octet_length(encode(text)) DESC, doc_id) AS k FROM (SELECT min(doc_id) AS doc_id, text FROM documents GROUP BY text) ORDER BY k LIMIT 220")
        sig = self.signature("SELECT k AS doc_id, text FROM longest", "exact", 20, 1, tag="l")
        p = self.pairs(sig)
        self.add("clash", f"SELECT doc_b AS k, list(doc_a) AS others FROM {p} WHERE inter > 0.2 * least(size_a, size_b) GROUP BY doc_b")
        self.add("pick(k, kept)", "SELECT 0::BIGINT, []::BIGINT[] UNION ALL SELECT p.k + 1, CASE WHEN len(p.kept) < 100 AND len(list_intersect(coalesce(c.others, []), p.kept)) = 0 THEN list_append(p.kept, p.k + 1) ELSE p.kept END FROM pick p LEFT JOIN clash c ON c.k = p.k + 1 WHERE p.k < (SELECT count(*) FROM longest)")
        return self.add("research", "SELECT row_number() OVER (ORDER BY octet_length(encode(text)), doc_id)::INT AS rank, doc_id, octet_length(encode(text))::BIGINT AS bytes, text FROM longest WHERE k IN (SELECT unnest(kept) FROM (SELECT kept FROM pick ORDER BY k DESC LIMIT 1))")

    def twins(self, kind: str, spread: str, edits: Sequence[int], *, seed: int = 0, token: str = "a ", src: str | None = None) -> str:
        """(doc_id, edits, text): the originals (edits 0) and their twins; random places come from MD5 digests."""
        if src is None:
            src = self.research()
        steps = ", ".join(f"({i})" for i in edits)
        drawn = lambda k: f"('0x' || substr(md5('{seed}/' || doc_id || '/' || {k}), 1, 15))::BIGINT"
        self.add("step", f"SELECT doc_id, text, e FROM {src} CROSS JOIN (VALUES {steps}) v(e)")
        if kind == "remove":
            self.add("word", f"SELECT doc_id, e, unnest(string_split(text, ' ')) AS word, generate_subscripts(string_split(text, ' '), 1) - 1 AS j, len(string_split(text, ' ')) AS n FROM step")
            gone = f"row_number() OVER (PARTITION BY doc_id, e ORDER BY {drawn('j')}, j) <= e" if spread == "random" else "list_contains(list_transform(range(1, e + 1), lambda k: least((n * k) // (e + 1), n - 1)), j)"
            made = f"SELECT doc_id, e AS edits, coalesce(string_agg(word, ' ' ORDER BY j) FILTER (WHERE NOT gone), '') AS text FROM (SELECT *, {gone} AS gone FROM word) GROUP BY doc_id, e"
        else:
            place = f"{drawn('k')} % (length(text) + 1)" if spread == "random" else "(length(text) * k) // (e + 1)"
            self.add("place", f"SELECT doc_id, e, text, {place} AS p, k FROM step, range(1, e + 1) x(k)")
            self.add("bound", "SELECT *, row_number() OVER (PARTITION BY doc_id, e ORDER BY p) - 1 AS r, coalesce(lag(p) OVER (PARTITION BY doc_id, e ORDER BY p), 0) AS a FROM place")
            words = "[" + ", ".join(f"'{x}'" for x in WORDS) + "]"
            put = f"'{token}'" if kind == "insert" else f"{words}[((doc_id + r) % {len(WORDS)} + 1)::INT] || ' '"
            made = f"SELECT doc_id, e AS edits, string_agg(substr(text, (a + 1)::BIGINT, (p - a)::BIGINT) || {put}, '' ORDER BY r) || substr(any_value(text), (max(p) + 1)::BIGINT) AS text FROM bound GROUP BY doc_id, e"
        return self.add("twins", f"{made} UNION ALL SELECT doc_id, 0, text FROM {src}")
