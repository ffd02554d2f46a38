"""BPE encoding and decoding with a public vocabulary file, in batched NumPy merge rounds.

The distinct words of a batch lie side by side in one flat array of symbol ids. A round looks every
adjacent pair up in the sorted keys of all merges by binary search, finds each word's lowest rank by a
segmented minimum, and joins all places of that rank in all words at once, left to right
where a symbol could take part twice. Words that have no pair left drop out, so a round costs what is still open.
"""

from __future__ import annotations

import hashlib
import heapq
import json
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession

from .common import table, text_slices, tidy

VOCABULARY = "word_bpe_49k.json"
CACHE_WORDS = 50_000
#: Words of more symbols are merged rank by rank, where only what stands beside a merge is looked at again.
LONG_WORD = 256
SPECIAL_MARK = " "  # no word begins with it, as the split drops white space


def byte_letters() -> list[str]:
    """The printable character that stands for each byte: itself where printable, else the next free ones from 256 on."""
    keep = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, free = [], 256
    for b in range(256):
        if b in keep:
            out.append(chr(b))
        else:
            out.append(chr(free))
            free += 1
    return out


def every_second(fresh: np.ndarray) -> np.ndarray:
    """Of runs of overlapping places (a a a), which begin where ``fresh``, the first, third and so on."""
    at = np.arange(len(fresh))
    return (at - np.maximum.accumulate(np.where(fresh, at, 0))) % 2 == 0


class WordBpe:
    """A tokenizer file of the kind "word ends, lower case": NFC, white space runs to one space, lower case, split, bytes, merges.

    Letters that Unicode gained after the tables of the installed ``regex`` and Python may be split otherwise
    than by the tokenizers library; both were found to agree on all assigned characters.
    """

    def __init__(self, spec: dict):
        self._check(spec)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.tokens = {i: t for t, i in self.vocab.items()} | {i: t for t, i in self.special.items()}
        steps = spec["pre_tokenizer"]["pretokenizers"]
        self.words = regex.compile(steps[0]["pattern"]["Regex"])
        self.specials = regex.compile("|".join(regex.escape(t) for t in sorted(self.special, key=len, reverse=True))) if self.special else None
        self.suffix = model["end_of_word_suffix"]
        letters = byte_letters()
        self.inner = np.array([self.vocab[c] for c in letters], np.int64)
        self.final = np.array([self.vocab[c + self.suffix] for c in letters], np.int64)
        pairs = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        left, right = (np.array([self.vocab[p[i]] for p in pairs], np.int64) for i in (0, 1))
        made = np.array([self.vocab[a + b] for a, b in pairs], np.int64)
        self.width = max(self.tokens) + 1
        key = left * self.width + right
        order = np.argsort(key, kind="stable")
        self.keys, self.ranks, self.made = key[order], order.astype(np.int64), made
        self.none = len(pairs)
        if len(np.unique(made)) < len(made):
            raise ValueError("two merges make the same token, so ranks do not rise along merges")
        self.ids_of: dict[str, str] = {}  # of each word seen lately
        self.count_of: dict[str, int] = {}
        self.text_of: dict[str, str] = {}

    @staticmethod
    def _check(spec: dict) -> None:
        kinds = [n["type"] for n in spec["normalizer"]["normalizers"]]
        steps = [p["type"] for p in spec["pre_tokenizer"]["pretokenizers"]]
        model = spec["model"]
        plain = not (model["dropout"] or model["continuing_subword_prefix"] or model["byte_fallback"] or model["ignore_merges"])
        if kinds != ["NFC", "Replace", "Lowercase"] or steps != ["Split", "ByteLevel"] or spec["decoder"] is not None or not plain:
            raise ValueError("this tokenizer file needs another pipeline of steps")
        if any(t["single_word"] or t["lstrip"] or t["rstrip"] or t["normalized"] for t in spec["added_tokens"]):
            raise ValueError("special tokens with such flags are not handled")

    @classmethod
    def load(cls, path: str) -> WordBpe:
        with open(path, encoding="utf-8") as f:
            return cls(json.load(f))

    def split(self, text: str) -> list[str]:
        """The words of a stretch without special tokens, before bytes."""
        text = unicodedata.normalize("NFC", text) if not text.isascii() else text
        text = text.lower() if "Σ" not in text else "".join(c.lower() for c in text)  # no context for a final sigma
        return self.words.findall(text)

    def pair_ranks(self, symbols: np.ndarray) -> np.ndarray:
        """The rank of each adjacent pair, ``none`` where no merge has it."""
        key = symbols[:-1] * self.width + symbols[1:]
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.ranks[at], self.none)

    def merge(self, words: list[str]) -> list[list[int]]:
        """Token ids of each word."""
        coded = [w.encode() for w in words]
        size = np.array([len(c) for c in coded], np.int64)
        out: list[list[int]] = [[]] * len(words)
        for own, by in ((np.flatnonzero(size <= LONG_WORD), self._by_rounds), (np.flatnonzero(size > LONG_WORD), self._by_rank)):
            if not len(own):
                continue
            part = [coded[i] for i in own.tolist()]
            symbols = self.inner[np.frombuffer(b"".join(part), np.uint8)]
            symbols[np.cumsum(size[own]) - 1] = self.final[np.frombuffer(b"".join(c[-1:] for c in part), np.uint8)]
            ids, counts = by(symbols, size[own])
            ends = np.cumsum(counts).tolist()
            ids = ids.tolist()
            for i, a, b in zip(own.tolist(), [0, *ends[:-1]], ends, strict=True):
                out[i] = ids[a:b]
        return out

    def _by_rounds(self, symbols: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids, number for each word): a round joins each open word's lowest rank."""
        word = np.repeat(np.arange(len(size)), size)
        done_word, done_symbol = [], []
        while len(symbols):
            rank = self.pair_ranks(symbols) if len(symbols) > 1 else np.zeros(0, np.int64)
            rank = np.append(rank, self.none)
            rank[:-1][word[1:] != word[:-1]] = self.none
            begins = np.concatenate([[0], np.flatnonzero(word[1:] != word[:-1]) + 1])
            runs = np.diff(np.append(begins, len(word)))
            lowest = np.repeat(np.minimum.reduceat(rank, begins), runs)
            open_ = lowest < self.none
            if not open_.all():
                done_word.append(word[~open_])
                done_symbol.append(symbols[~open_])
                symbols, word, rank, lowest = symbols[open_], word[open_], rank[open_], lowest[open_]
                if not len(symbols):
                    break
            hit = np.flatnonzero(rank == lowest)
            hit = hit[every_second(np.concatenate([[True], np.diff(hit) != 1]))]
            symbols[hit] = self.made[rank[hit]]
            keep = np.ones(len(symbols), bool)
            keep[hit + 1] = False
            symbols, word = symbols[keep], word[keep]
        word, symbols = np.concatenate(done_word), np.concatenate(done_symbol)
        return symbols[np.argsort(word, kind="stable")], np.bincount(word, minlength=len(size))

    def _by_rank(self, symbols: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The same for long words, in time that grows with the merges made: symbols form a chain, places wait in a
        list for their pair's rank, and a round joins all places of the lowest rank and looks up the pairs beside them.

        A token is made by one merge alone, so no round makes a pair of a lower rank than its own.
        """
        n = len(symbols)
        at, end = np.arange(n + 1), np.cumsum(size)
        symbols, nxt, prv = np.append(symbols, 0), at + 1, at - 1  # place n stands for no symbol
        nxt[end - 1] = nxt[n] = n
        prv[end - size] = prv[n] = n
        rank = np.append(self.pair_ranks(symbols), self.none)
        rank[end - 1] = rank[n] = self.none
        waiting: dict[int, list[np.ndarray]] = {}
        lowest: list[int] = []

        def wait(places: np.ndarray) -> None:
            r = rank[places]
            places, r = places[r < self.none], r[r < self.none]
            order = np.argsort(r, kind="stable")
            places, r = places[order], r[order]
            if not len(r):
                return
            cuts = np.flatnonzero(np.concatenate([[True], r[1:] != r[:-1]])).tolist()
            for a, b, k in zip(cuts, [*cuts[1:], len(r)], r[cuts].tolist(), strict=True):
                if k not in waiting:
                    waiting[k] = []
                    heapq.heappush(lowest, k)
                waiting[k].append(places[a:b])

        wait(at[:n])
        while lowest:
            r = heapq.heappop(lowest)
            hit = np.unique(np.concatenate(waiting.pop(r)))
            hit = hit[rank[hit] == r]
            if not len(hit):
                continue
            hit = hit[every_second(np.concatenate([[True], nxt[hit[:-1]] != hit[1:]]))]
            gone = nxt[hit]
            after = nxt[gone]
            symbols[hit], nxt[hit], prv[after] = self.made[r], after, hit
            rank[gone], nxt[n], prv[n] = self.none, n, n
            beside = np.concatenate([hit, prv[hit]])
            beside = beside[beside < n]
            key = symbols[beside] * self.width + symbols[nxt[beside]]
            found = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
            rank[beside] = np.where((self.keys[found] == key) & (nxt[beside] < n), self.ranks[found], self.none)
            wait(beside)
            symbols[gone] = -1
        left = symbols[:n] >= 0
        return symbols[:n][left], np.add.reduceat(left.astype(np.int64), end - size)

    def pieces(self, text: str) -> Iterator[tuple[bool, str]]:
        """Stretches of a text: (is a special token, stretch)."""
        at = 0
        for m in self.specials.finditer(text) if self.specials and "<|" in text else ():
            if m.start() > at:
                yield False, text[at : m.start()]
            yield True, m[0]
            at = m.end()
        if at < len(text):
            yield False, text[at:]

    def encode(self, texts: list[str]) -> list[tuple[str, int, str]]:
        """For each text: its ids in decimal with a space between, their number, and the text that they decode to."""
        if len(self.ids_of) > CACHE_WORDS:
            for d in (self.ids_of, self.count_of, self.text_of):
                d.clear()
        split: list[list[str]] = []
        for t in texts:
            out: list[str] = []
            for is_special, piece in self.pieces(t):
                if is_special:
                    out.append(SPECIAL_MARK + piece)
                else:
                    out += self.split(piece)
            split.append(out)
        fresh = [w for w in set().union(*split) if w not in self.ids_of]
        marked = [w for w in fresh if w.startswith(SPECIAL_MARK) and w[1:] in self.special]
        plain = [w for w in fresh if not (w.startswith(SPECIAL_MARK) and w[1:] in self.special)]
        for w, ids in zip([*plain, *marked], [*self.merge(plain), *([self.special[w[1:]]] for w in marked)], strict=True):
            self.ids_of[w], self.count_of[w], self.text_of[w] = " ".join(map(str, ids)), len(ids), self.decode(ids)
        ids_of, count_of, text_of = self.ids_of.__getitem__, self.count_of.__getitem__, self.text_of.__getitem__
        return [(" ".join(map(ids_of, out)), sum(map(count_of, out)), " ".join(map(text_of, out))) for out in split]

    def decode(self, ids: list[int]) -> str:
        """Tokens with a space between them, as the file names no decoder; unknown ids vanish."""
        return " ".join(self.tokens[i] for i in ids if i in self.tokens)


def tokenizer_path(name: str = VOCABULARY) -> str:
    from docsim import _tokenizer_assets

    return _tokenizer_assets.path(name)


TOKENS = "n_tokens long, ids array<int>, decoded string"
DIGEST = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"


def _encode_task(path: str | None, digest: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = WordBpe.load(path or tokenizer_path())
        sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
        for batch in batches:
            for part in text_slices(batch, "text"):
                rows = model.encode([t or "" for t in part.column("text").to_pylist()])
                ids, counts, decoded = zip(*rows, strict=True) if rows else ((), (), ())
                count = pa.array(counts, pa.int64())
                if digest:
                    columns = [part.column("doc_id"), count, pa.array(map(sha, ids), pa.string()), pa.array(map(sha, decoded), pa.string())]
                    yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"])
                else:
                    lists = pa.array([np.array(s.split(), np.int32) for s in ids], pa.list_(pa.int32()))
                    own = {"n_tokens": count, "ids": lists, "decoded": pa.array(decoded, pa.string())}
                    columns = {c: part.column(c) for c in part.schema.names} | own
                    yield pa.RecordBatch.from_arrays(list(columns.values()), names=list(columns))

    return run


def encode_texts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """``docs`` with ``n_tokens``, ``ids`` and ``decoded`` of the column ``text``.

    A null or empty text has no tokens. Own columns take the place of equal ones. ``path`` names a
    tokenizer file that every executor can read; None: the installed public one.
    """
    docs = docs.drop("n_tokens", "ids", "decoded")
    fields = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in docs.schema.fields)
    return docs.mapInArrow(tidy(_encode_task(path, False)), f"{fields}, {TOKENS}")


def op5_batched_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Digests of every document's token ids and of the text they decode to."""
    return table(spark, sf_dir, "documents").select("doc_id", "text").mapInArrow(tidy(_encode_task(None, True)), DIGEST)
