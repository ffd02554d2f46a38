"""Removal of passages that repeat across documents, by a hash-compared suffix sort.

Every byte of a document goes that a string of ``width`` bytes covers which also starts in a
document of a smaller id. A full suffix array of the corpus would hold a record for each
byte; here suffixes are sampled at *anchors* that every repeated string is certain to share:
the positions whose hash of ``seed`` bytes is the smallest within ``width - seed + 1``
adjacent ones. Two equal strings of ``width`` bytes hold the same anchor at the same offset.

1. Anchors, with the hash of the bytes around them, are dealt out by the hash of their seed.
   Where the whole surroundings (``width - seed`` bytes before, ``width`` after) are equal, the smallest
   document covers the others in full. Within a task that is checked against the bytes at once; what meets later is joined to
   runs, and a run is removed only if a 128-bit digest of its bytes is that of the bytes that cover it.
2. Anchors with equal seeds but other surroundings (the ends of repeated passages) fetch their bytes. Their
   suffixes are sorted by a mergesort that compares two of them by binary search over prefix
   polynomial hashes, so in logarithmic time; adjacent common lengths are checked against the bytes
   and a group where a hash lied is sorted by its bytes. Runs of the order with a common
   prefix long enough, split by what precedes, are the equal strings.
3. Documents meet the spans found for them, and the covered bytes go.

Spans and texts are exchanged as packed blobs in buckets of about ``BUCKET_BYTES`` of text.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docsim.session import write_scratch

from . import blobs
from .common import table, text_buffer, text_slices, tidy
from .kernels import BASE, BASE_INVERSE, U64, PrefixHash, mix64, powers, segments, sliding

WIDTH = 50
SEED = 20
BUCKET_BYTES = 8 << 20
FLUSH_ANCHORS = 1 << 18
FLUSH_BYTES = 12 << 20
CHECKED_AT_ONCE = 1 << 15
_LOW48 = U64((1 << 48) - 1)


def row_keys(raw: np.ndarray, offsets: np.ndarray, ids: np.ndarray, ph: PrefixHash | None = None) -> np.ndarray:
    """64 bits for each (id, text): rows that repeat an id with another text stay apart."""
    ph = ph or PrefixHash(raw)
    text = mix64(ph.ranges(offsets[:-1], offsets[1:]) + np.diff(offsets).astype(U64))
    return mix64(text ^ mix64(ids.astype(np.int64).view(U64)))


def merge_spans(key: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Union of spans that follow each other, for keys in runs and starts and ends that rise within a run."""
    if len(key) == 0:
        return key, start, end
    new = np.concatenate([[True], (key[1:] != key[:-1]) | (start[1:] > end[:-1])])
    at = np.flatnonzero(new)
    return key[at], start[at], np.maximum.reduceat(end, at)


def find_anchors(raw: np.ndarray, offsets: np.ndarray, width: int, seed: int) -> dict[str, np.ndarray]:
    """Anchors of texts in one buffer: seed hash, hash of the surroundings, text, position in it, bytes before and after."""
    span = width - seed + 1
    ph = PrefixHash(raw)
    empty = {k: np.zeros(0, t) for k, t in (("h", U64), ("c", np.uint32), ("text", np.int64), ("p", np.int64), ("l", np.int64), ("r", np.int64))} | {"ph": ph}
    if len(raw) < width:
        return empty
    none = ~U64(0)
    h = np.minimum(mix64(ph.windows(seed)), none - U64(1))
    lowest = sliding(np.minimum, h, span) if len(h) >= span else np.zeros(0, U64)  # a value for each start of a string
    ok = np.zeros(len(raw), bool)
    sizes = np.diff(offsets)
    edge = np.zeros(len(raw) + 1, np.int32)
    long = sizes >= width
    np.add.at(edge, offsets[:-1][long], 1)
    np.add.at(edge, offsets[1:][long] - width + 1, -1)
    ok = np.cumsum(edge[: len(lowest)]) > 0
    lowest = np.where(ok, lowest, U64(0))
    reach = sliding(np.maximum, np.concatenate([np.zeros(span - 1, U64), lowest, np.zeros(span - 1, U64)]), span)[: len(h)]
    p = np.flatnonzero((reach == h[: len(reach)]) & (reach > 0))
    text = np.searchsorted(offsets, p, side="right") - 1
    begin, end = offsets[text], offsets[text + 1]
    l, r = np.minimum(width - seed, p - begin), np.minimum(width, end - p)
    c = (mix64(ph.ranges(p - l, p + r) ^ mix64((l * 256 + r).astype(U64))) >> U64(32)).astype(np.uint32)
    # mixed once more: minima crowd at the low end, and buckets go by the high bits
    return {"h": mix64(h[p]), "c": c, "text": text, "p": p - begin, "l": l, "r": r, "ph": ph}


def _bucket_of(h: np.ndarray, n: int) -> np.ndarray:
    return (((h >> U64(32)) * U64(n)) >> U64(32)).astype(np.int64)


def surroundings(raw: np.ndarray, where: np.ndarray, l: np.ndarray, r: np.ndarray, left: int, width: int) -> np.ndarray:
    """The bytes from ``left`` before to ``width`` after each place, 0 beyond the l and r that belong to its text."""
    padded = np.concatenate([np.zeros(left, np.uint8), raw, np.zeros(width, np.uint8)])
    out = np.lib.stride_tricks.sliding_window_view(padded, left + width)[where].copy()
    col = np.arange(left + width)
    out[(col < (left - l)[:, None]) | (col >= (left + r)[:, None])] = 0
    return out


def same_surroundings(raw: np.ndarray, i: np.ndarray, j: np.ndarray, where: np.ndarray, l: np.ndarray, r: np.ndarray, left: int, width: int) -> np.ndarray:
    """Whether anchors i and j have the same bytes around them, in parts of bounded memory."""
    ok = (l[i] == l[j]) & (r[i] == r[j])
    for at in range(0, len(i), CHECKED_AT_ONCE):
        x, y = i[at : at + CHECKED_AT_ONCE], j[at : at + CHECKED_AT_ONCE]
        a, b = (surroundings(raw, where[k], l[k], r[k], left, width) for k in (x, y))
        ok[at : at + CHECKED_AT_ONCE] &= (a == b).all(axis=1)
    return ok


def _anchor_task(n_buckets: int, width: int, seed: int):
    """Documents in; anchors by seed hash, and spans that an earlier document of the same task covers, by document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple[np.ndarray, ...]] = []
        raws: list[np.ndarray] = []
        n = base = 0

        def flush():
            nonlocal held, raws, n, base
            rows = []
            if n:
                h, c, ids, keys, p, l, r, where = (np.concatenate(x) for x in zip(*held, strict=True))
                order = np.lexsort((ids, c, h))
                sh, sc, sid = h[order], c[order], ids[order]
                new = np.concatenate([[True], (sh[1:] != sh[:-1]) | (sc[1:] != sc[:-1])])
                lead = order[new][np.cumsum(new) - 1]
                at = np.flatnonzero(sid > ids[lead])
                at = at[same_surroundings(np.concatenate(raws), order[at], lead[at], where, l, r, width - seed, width)]
                late = np.zeros(len(h), bool)
                late[order[at]] = True
                k, a, b = merge_spans(keys[late], np.maximum(p[late] - (width - seed), 0), p[late] + width)
                keep = ~late
                h, c, ids, keys, p = h[keep], c[keep], ids[keep], keys[keep], p[keep]
                low = h & _LOW48
                rows += blobs.split("a", _bucket_of(h, n_buckets), (low & U64(0xFFFFFFFF)).astype(np.uint32), (low >> U64(32)).astype(np.uint16), c, ids, keys, p.astype(np.uint32))
                rows += blobs.split("m", (k % U64(n_buckets)).astype(np.int64), k, a.astype(np.uint32), b.astype(np.uint32))
            held, raws, n, base = [], [], 0, 0
            return blobs.emit(rows)

        for batch in batches:
            for part in text_slices(batch, "text"):
                known = part.column("doc_id").is_valid()
                if part.column("doc_id").null_count:
                    part = part.filter(known)
                raw, offsets = text_buffer(part.column("text"))
                ids = part.column("doc_id").to_numpy(zero_copy_only=False)
                a = find_anchors(raw, offsets, width, seed)
                keys = row_keys(raw, offsets, ids, a["ph"])
                held.append((a["h"], a["c"], ids[a["text"]], keys[a["text"]], a["p"], a["l"], a["r"], a["p"] + offsets[a["text"]] + base))
                raws.append(raw)
                n += len(a["h"])
                base += len(raw)
                if n >= FLUSH_ANCHORS:
                    yield from flush()
        yield from flush()

    return run


def _match_bucket(n_buckets: int, width: int, seed: int):
    """Anchors of one bucket in; runs that seem covered in full, to be checked, and anchors whose bytes have to be compared."""

    def run(bucket: int, got: dict[str, list[bytes]]) -> Iterator[pa.RecordBatch]:
        rows = [("m", bucket, b) for b in got.get("m", [])]
        if "a" in got:
            lo, hi, c, ids, keys, p = blobs.gather(got.pop("a"), ())
            h = (hi.astype(U64) << U64(32)) | lo
            order = np.lexsort((p, keys, ids, c, h))
            h, c, ids, keys, p = h[order], c[order], ids[order], keys[order], p[order].astype(np.int64)
            new_group = np.concatenate([[True], h[1:] != h[:-1]])
            new_class = new_group | np.concatenate([[True], c[1:] != c[:-1]])
            group, klass = np.cumsum(new_group) - 1, np.cumsum(new_class) - 1
            least, lead = ids[new_class], np.flatnonzero(new_class)
            full = ids > least[klass]
            k, start, by = keys[full], np.maximum(p[full] - (width - seed), 0), lead[klass[full]]
            k0, shift = keys[by], p[full] - p[by]
            back = np.lexsort((start, shift, k0, k))
            k, k0, shift, start, end = k[back], k0[back], shift[back], start[back], p[full][back] + width
            run_of = np.cumsum(np.concatenate([[False], (k[1:] != k[:-1]) | (k0[1:] != k0[:-1]) | (shift[1:] != shift[:-1])])) if len(k) else np.zeros(0, np.int64)
            first = segments(run_of)
            run_of, start, end = merge_spans(run_of, start, end)
            k, k0, shift = k[first][run_of], k0[first][run_of], shift[first][run_of]
            rows += blobs.split("v", (k0 % U64(n_buckets)).astype(np.int64), k0, start - shift, k, start, end)
            at = np.flatnonzero(new_group)
            classes = np.bincount(group[new_class], minlength=len(at))
            low, high = np.minimum.reduceat(ids, at), np.maximum.reduceat(least[klass], at)
            open_ = ~full & ((classes > 1) & (high > low))[group]
            rows += blobs.split("d", (keys[open_] % U64(n_buckets)).astype(np.int64), h[open_], np.full(int(open_.sum()), bucket, np.uint32), ids[open_], keys[open_], p[open_].astype(np.uint32))
        yield from blobs.emit(rows)

    return run


def _text_task(n_buckets: int, columns: list[str] | None):
    """Documents in; their rows, with keys, packed by bucket. ``columns`` None: the text alone."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.RecordBatch] = []
        size = 0

        def flush():
            nonlocal held, size
            rows = []
            if held:
                whole = pa.Table.from_batches(held).combine_chunks()
                bucket = (whole.column("__key").to_numpy().view(U64) % U64(n_buckets)).astype(np.int64)
                order = np.argsort(bucket, kind="stable")
                whole, bucket = whole.take(pa.array(order)), bucket[order]
                cuts = [*segments(bucket).tolist(), len(bucket)]
                for a, b in zip(cuts[:-1], cuts[1:], strict=True):
                    part = whole.slice(a, b - a).combine_chunks().to_batches()[0]
                    rows.append(("t", int(bucket[a]), blobs.pack_rows(part)))
            held, size = [], 0
            return blobs.emit(rows)

        for batch in batches:
            for part in text_slices(batch, "text"):
                raw, offsets = text_buffer(part.column("text"))
                ids = part.column("doc_id").fill_null(-1).to_numpy(zero_copy_only=False)
                keys = row_keys(raw, offsets, ids)
                use = part.select(columns if columns is not None else ["text"])
                held.append(pa.RecordBatch.from_arrays([*use.columns, pa.array(keys.view(np.int64))], names=[*use.schema.names, "__key"]))
                size += len(raw)
                if size >= FLUSH_BYTES:
                    yield from flush()
        yield from flush()

    return run


def _one_chunk(t: pa.Table, name: str) -> pa.Array:
    c = t.column(name).combine_chunks()
    return c if isinstance(c, pa.Array) else pa.concat_arrays(c.chunks)


def digest(x: np.ndarray) -> bytes:
    return hashlib.blake2b(x, digest_size=16).digest()


def _context_bucket(n_buckets: int, width: int, seed: int):
    """Texts, open anchors and runs to check of one bucket in; the bytes around each anchor, by the anchor's own bucket, and digests of what covers a run, by the run's document."""
    left = width - seed

    def run(bucket: int, got: dict[str, list[bytes]]) -> Iterator[pa.RecordBatch]:
        if "t" not in got or not ("d" in got or "v" in got):
            return
        texts = blobs.unpack_rows(got["t"])
        raw, offsets = text_buffer(_one_chunk(texts, "text"))
        own = _one_chunk(texts, "__key").to_numpy().view(U64)
        first, at = np.unique(own, return_index=True)
        if "v" in got:
            k0, a0, k, a, b = blobs.gather(got["v"], ())
            doc = at[np.searchsorted(first, k0)]
            stop = np.minimum(offsets[doc] + a0 + (b - a), offsets[doc + 1])
            begin = offsets[doc] + np.maximum(a0, 0)
            made = b"".join(digest(raw[x:y]) for x, y in zip(begin.tolist(), stop.tolist(), strict=True))
            yield from blobs.emit(blobs.split("w", (k % U64(n_buckets)).astype(np.int64), k, a, stop - begin, np.frombuffer(made, np.uint8).reshape(-1, 16)))
        if "d" in got:
            h, home, ids, keys, p = blobs.gather(got["d"], ())
            doc = at[np.searchsorted(first, keys)]
            begin, end = offsets[doc], offsets[doc + 1]
            where = begin + p
            l, r = np.minimum(left, where - begin), np.minimum(width, end - where)
            ctx = surroundings(raw, where, l, r, left, width)
            yield from blobs.emit(blobs.split("c", home.astype(np.int64), h, ids, keys, p, l.astype(np.uint8), r.astype(np.uint8), ctx))

    return run


class RowHashes:
    """Prefix hashes of each row of a byte matrix; ranges are (row, from column, to column)."""

    def __init__(self, rows: np.ndarray):
        width = rows.shape[1]
        self.sums = np.zeros((len(rows), width + 1), U64)
        np.cumsum((rows.astype(U64) + U64(1)) * powers(BASE, width), axis=1, out=self.sums[:, 1:])
        self.back = powers(BASE_INVERSE, width + 1)

    def ranges(self, row: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return (self.sums[row, end] - self.sums[row, start]) * self.back[start]


class HashSuffixSort:
    """Suffixes of fixed-width rows of bytes in order within groups, compared by prefix hashes.

    ``rows`` has a row of bytes for each suffix, which begins at column ``origin`` and has
    ``length`` bytes; ``group`` is sorted, and suffixes are ordered within each group.
    After :meth:`sort`, ``order`` lists suffixes and ``common[i]`` is the common length
    of the suffixes at i - 1 and i (0 where a group begins).
    """

    def __init__(self, rows: np.ndarray, origin: int, length: np.ndarray, group: np.ndarray, hashes: RowHashes | None = None):
        self.rows, self.origin, self.length, self.group = rows, origin, length.astype(np.int64), group
        self.hashes = hashes or RowHashes(rows)
        self.starts = segments(group)

    def common_length(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """By binary search: the longest prefix whose hashes are equal."""
        a = self.origin
        low, high = np.zeros(len(i), np.int64), np.minimum(self.length[i], self.length[j])
        for _ in range(int(high.max(initial=0)).bit_length()):
            mid = (low + high + 1) >> 1
            same = self.hashes.sums[i, a + mid] - self.hashes.sums[i, a] == self.hashes.sums[j, a + mid] - self.hashes.sums[j, a]
            low, high = np.where(same, mid, low), np.where(same, high, np.maximum(mid - 1, low))
        return low

    def before(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Whether suffix i sorts before j; equal suffixes keep their input order."""
        n = self.common_length(i, j)
        short_i, short_j = n == self.length[i], n == self.length[j]
        col = np.minimum(self.origin + n, self.rows.shape[1] - 1)
        x, y = self.rows[i, col], self.rows[j, col]
        return np.where(short_i & short_j, i < j, np.where(short_i | short_j, short_i, x < y))

    def sort(self) -> None:
        n = len(self.rows)
        sizes = np.diff(np.concatenate([self.starts, [n]]))
        start, size = np.repeat(self.starts, sizes), np.repeat(sizes, sizes)
        order = np.arange(n, dtype=np.int64)
        width = 1
        while width < sizes.max(initial=0):
            # every element finds its rank in the run beside its own, all runs of this width at once
            place = np.arange(n, dtype=np.int64)
            live = np.flatnonzero(size > width)
            off = live - start[live]
            block = off - off % (2 * width)
            in_left = off - block < width
            other = np.where(in_left, block + width, block)
            lo = np.minimum(other, size[live])
            hi = np.minimum(other + width, size[live])
            begin, base = lo.copy(), start[live]
            x = order[live]
            for _ in range(int(width).bit_length()):
                todo = np.flatnonzero(lo < hi)
                if not len(todo):
                    break
                mid = (lo[todo] + hi[todo]) >> 1
                less = self.before(order[base[todo] + mid], x[todo])
                lo[todo] = np.where(less, mid + 1, lo[todo])
                hi[todo] = np.where(less, hi[todo], mid)
            rank = lo - begin
            place[live] = base + np.where(in_left, off, off - width) + rank
            merged = np.empty_like(order)
            merged[place] = order
            order = merged
            width *= 2
        self.order = order
        self.common = self.verified()

    def verified(self) -> np.ndarray:
        """Adjacent common lengths by hash, checked against the bytes; groups with a false one are sorted by bytes."""
        o = self.order
        common = np.zeros(len(o), np.int64)
        i = np.flatnonzero(self.group[1:] == self.group[:-1]) + 1
        claimed, true = self.common_length(o[i - 1], o[i]), self.by_bytes(o[i - 1], o[i])
        wrong = np.unique(self.group[i[claimed != true]])
        common[i] = true
        for g in wrong.tolist():
            a, b = np.searchsorted(self.group, [g, g + 1])
            text = self.rows[:, self.origin :]
            o[a:b] = sorted(range(a, b), key=lambda s: (text[s, : self.length[s]].tobytes(), s))
            common[a + 1 : b] = self.by_bytes(o[a : b - 1], o[a + 1 : b])
        return common

    def by_bytes(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        x, y = self.rows[i, self.origin :], self.rows[j, self.origin :]
        differs = x != y
        first = np.where(differs.any(axis=1), differs.argmax(axis=1), x.shape[1])
        return np.minimum(first, np.minimum(self.length[i], self.length[j]))


def covered_starts(rows: np.ndarray, left: int, width: int, l: np.ndarray, r: np.ndarray, ids: np.ndarray, group: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, bytes before its anchor at which a string begins that a smaller id of its group holds too).

    In suffix order the rows with ``width - j`` bytes in common are runs; rows of a run
    with the same j bytes before the anchor hold the same string of ``width`` bytes.
    """
    s = HashSuffixSort(rows, left, r, group)
    s.sort()
    o, common = s.order, s.common
    begins = np.zeros(len(o), bool)
    begins[s.starts] = True
    found_row, found_j = [], []
    for j in range(left + 1):
        run = np.cumsum(begins | (common < width - j))
        ok = np.flatnonzero((l[o] >= j) & (r[o] >= width - j))
        if len(ok) < 2:
            continue
        row, run = o[ok], run[ok]
        before = s.hashes.ranges(row, np.full(len(row), left - j), np.full(len(row), left))
        sort = np.lexsort((ids[row], before, run))
        row, run, before = row[sort], run[sort], before[sort]
        head = np.concatenate([[True], (run[1:] != run[:-1]) | (before[1:] != before[:-1])])
        lead = row[head][np.cumsum(head) - 1]
        hit = ids[row] > ids[lead]
        if hit.any():
            a, b = row[hit], lead[hit]
            same = (rows[a, left - j : left] == rows[b, left - j : left]).all(axis=1)
            if not same.all():  # two different strings with one hash: compare each with all smaller ids of its run
                for k in np.flatnonzero(~same).tolist():
                    mine = (run == run[np.flatnonzero(row == a[k])[0]]) & (ids[row] < ids[a[k]])
                    same[k] = (rows[row[mine], left - j : left] == rows[a[k], left - j : left]).all(axis=1).any()
            found_row.append(a[same])
            found_j.append(np.full(int(same.sum()), j, np.int64))
    if not found_row:
        z = np.zeros(0, np.int64)
        return z, z
    return np.concatenate(found_row), np.concatenate(found_j)


def _sort_bucket(n_buckets: int, width: int, seed: int):
    """Surroundings of one bucket's open anchors in; spans out, by document."""
    left = width - seed

    def run(bucket: int, got: dict[str, list[bytes]]) -> Iterator[pa.RecordBatch]:
        yield from blobs.emit([("w", bucket, x) for x in got.get("w", [])])  # on its way to the documents
        if "c" not in got:
            return
        h, ids, keys, p, l, r, ctx = blobs.gather(got["c"], ())
        order = np.lexsort((p, keys, ids, h))
        h, ids, keys, p, l, r, ctx = (x[order] for x in (h, ids, keys, p.astype(np.int64), l.astype(np.int64), r.astype(np.int64), ctx))
        group = np.cumsum(np.concatenate([[True], h[1:] != h[:-1]]))
        row, j = covered_starts(ctx, left, width, l, r, ids, group)
        k, a = keys[row], p[row] - j
        back = np.lexsort((a, k))
        k, a, b = merge_spans(k[back], a[back], a[back] + width)
        yield from blobs.emit(blobs.split("m", (k % U64(n_buckets)).astype(np.int64), k, a.astype(np.uint32), b.astype(np.uint32)))

    return run


def _cut_bucket(schema: pa.Schema, kept_text: bool):
    """Documents and spans of one bucket in; documents with what is left of them out."""

    def run(bucket: int, got: dict[str, list[bytes]]) -> Iterator[pa.RecordBatch]:
        if "t" not in got:
            return
        rows = blobs.unpack_rows(got.pop("t")).combine_chunks()
        raw, offsets = text_buffer(_one_chunk(rows, "text"))
        own = _one_chunk(rows, "__key").to_numpy().view(U64)
        k, a, b = blobs.gather(got.get("m", []), ("u8", "u4", "u4"))
        first, inverse = np.unique(own, return_inverse=True)
        if "w" in got:
            wk, wa, wn, said = blobs.gather(got["w"], ())
            one = np.unique(own, return_index=True)[1][np.searchsorted(first, wk)]
            begin = offsets[one] + wa
            true = np.array([digest(raw[x : x + n]) == d.tobytes() for x, n, d in zip(begin.tolist(), wn.tolist(), said, strict=True)], bool)
            true &= begin + wn <= offsets[one + 1]
            k, a, b = (np.concatenate([x, y[true].astype(x.dtype)]) for x, y in ((k, wk), (a, wa), (b, wa + wn)))
        doc_order = np.argsort(inverse, kind="stable")
        copies = np.diff(np.concatenate([segments(inverse[doc_order]), [len(inverse)]]))
        begin_of = np.cumsum(copies) - copies
        which = np.searchsorted(first, k)
        times = copies[which] if len(k) else np.zeros(0, np.int64)  # rows repeated in full get the spans each
        at = np.repeat(np.arange(len(k)), times)
        doc = doc_order[begin_of[which[at]] + np.arange(len(at)) - np.repeat(np.cumsum(times) - times, times)] if len(k) else np.zeros(0, np.int64)
        begin, end = offsets[doc], offsets[doc + 1]
        change = np.zeros(len(raw) + 1, np.int32)
        np.add.at(change, np.minimum(begin + a[at], end), 1)
        np.add.at(change, np.minimum(begin + b[at], end), -1)
        gone = np.cumsum(change[:-1], dtype=np.int32, out=change[:-1]) > 0
        del change
        so_far = np.zeros(len(raw) + 1, np.int32 if len(raw) < 1 << 31 else np.int64)
        np.cumsum(gone, out=so_far[1:])
        so_far = so_far[offsets].astype(np.int64)
        rises = gone.copy()
        rises[1:] &= ~gone[:-1]
        inner = offsets[1:-1][offsets[1:-1] < len(raw)]
        rises[inner] = gone[inner]
        spans = np.searchsorted(np.flatnonzero(rises), offsets)
        n_removed, n_spans = np.diff(so_far), np.diff(spans)
        kept = raw[~gone].tobytes()
        left = (offsets - so_far).tolist()
        out = {c: rows.column(c) for c in schema.names if c in rows.schema.names}
        pieces = [kept[x:y] for x, y in zip(left[:-1], left[1:], strict=True)]
        if kept_text:
            out["text"] = pa.array([x.decode("utf-8", "ignore") for x in pieces], pa.string())
        out["n_bytes"] = pa.array(np.diff(offsets).astype(np.int64))
        out["n_removed"], out["n_spans"] = pa.array(n_removed.astype(np.int64)), pa.array(n_spans.astype(np.int64))
        out["kept_sha256"] = pa.array([hashlib.sha256(x).hexdigest() for x in pieces], pa.string())
        yield from pa.Table.from_arrays([_chunk(out[c], t) for c, t in zip(schema.names, schema.types, strict=True)], schema=schema).to_batches(max_chunksize=2048)

    return run


def _chunk(c, kind: pa.DataType):
    c = c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
    return c.cast(kind) if c.type != kind else c


def remove_repeats(docs: DataFrame, *, width: int = WIDTH, seed: int = SEED, kept_text: bool = False) -> DataFrame:
    """``docs`` with ``n_bytes``, ``n_removed``, ``n_spans`` and ``kept_sha256`` of each row.

    Rows need ``doc_id`` (long) and ``text``; other columns pass through, but for equal names as
    those added. A null text is empty; an empty text or one shorter than ``width`` bytes loses
    nothing; a row with null doc_id neither covers nor is covered; rows with equal doc_id do
    not cover each other; an empty table gives an empty one. Bytes go only where they were found equal to bytes of the covering
    document, by comparison or by a 128-bit digest; if a polynomial hash lied, they stay. With ``kept_text`` the column ``text``
    holds what is left, without the bytes of characters that a cut split.
    """
    if not 1 <= seed < width <= 200:
        raise ValueError("seed < width <= 200")
    spark = docs.sparkSession
    added = ["n_bytes", "n_removed", "n_spans", "kept_sha256"]
    docs = docs.drop(*added, "__key")
    total = docs.agg(F.sum(F.octet_length("text")).alias("n")).first()["n"] or 0
    n_buckets = max(math.ceil(total / BUCKET_BYTES), int(spark.conf.get("spark.sql.shuffle.partitions")))
    base = docs.select("doc_id", "text")
    anchors = base.mapInArrow(tidy(_anchor_task(n_buckets, width, seed)), blobs.SCHEMA)
    matched = write_scratch(blobs.by_bucket(anchors, n_buckets, _match_bucket(n_buckets, width, seed), blobs.SCHEMA), "anchors")
    open_ = base.mapInArrow(tidy(_text_task(n_buckets, None)), blobs.SCHEMA).union(matched.filter("kind in ('d', 'v')"))
    around = blobs.by_bucket(open_, n_buckets, _context_bucket(n_buckets, width, seed), blobs.SCHEMA)
    spans = blobs.by_bucket(around, n_buckets, _sort_bucket(n_buckets, width, seed), blobs.SCHEMA)
    whole = docs if kept_text else base
    texts = whole.mapInArrow(tidy(_text_task(n_buckets, whole.columns)), blobs.SCHEMA)
    fields = [f for f in whole.schema.fields if kept_text or f.name != "text"]
    schema = T.StructType([T.StructField(f.name, f.dataType) for f in fields] + [T.StructField("n_bytes", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("n_spans", T.LongType()), T.StructField("kept_sha256", T.StringType())])
    from pyspark.sql.pandas.types import to_arrow_schema

    return blobs.by_bucket(texts.union(matched.filter("kind = 'm'")).union(spans), n_buckets, _cut_bucket(to_arrow_schema(schema), kept_text), schema)


def op7_hash_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What each document keeps once strings of 50 bytes found in a smaller doc_id are gone."""
    return remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
