"""Media columns: a FLAC writer and reader that work on all frames of a batch in step.

Streams of 8-bit mono frames with a seek table, which the writer makes, are decoded side by side, sample by sample, as columns of
an array: constant, verbatim, fixed and linear-prediction subframes, Rice partitions with 4-bit parameters and their
escape, the CRC-8 of each header, the CRC-16 of each frame and the MD5 of the samples. Every other stream (several
channels with or without decorrelation, 4 to 32 bits, wasted bits, 5-bit parameters, no seek table) is
read frame by frame with the same checks (:mod:`.flac_frames`). The writer picks the cheapest of five fixed predictors
and a fourth-order linear one for each frame. Decoded samples are written as PCM blocks
with the offset of their first sample, so that any sample is found by its block's number.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, text_slices, tidy
from .flac_frames import CRC8, CRC16, BadStream, read_stream

BLOCK = 1024
PARTITION_ORDER = 2
SLICE = 2 << 20
LPC_ORDER = 4
LPC_BITS = 12
LPC_SHIFT = 9
SAMPLE_RATE = 8000
UNIT = 64  # a payload is filled up with zero bytes to a positive multiple
FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))


class Unhandled(BadStream):
    """What the reader in step leaves to the one that goes frame by frame."""


def crc_in_step(raw: np.ndarray, start: np.ndarray, size: np.ndarray, bits: int) -> np.ndarray:
    """The CRC of each range, byte by byte for all ranges at once; longer ranges go on after shorter ones end."""
    order = np.argsort(-size, kind="stable")
    s, n = start[order], size[order]
    crc = np.zeros(len(s), np.int64)
    alive = len(s) - np.searchsorted(n[::-1], np.arange(int(n.max(initial=0))), side="right")
    tab = CRC8 if bits == 8 else CRC16
    for i, m in enumerate(alive.tolist()):
        b = raw[s[:m] + i]
        crc[:m] = tab[crc[:m] ^ b] if bits == 8 else ((crc[:m] << 8) & 0xFFFF) ^ tab[(crc[:m] >> 8) ^ b]
    out = np.empty_like(crc)
    out[order] = crc
    return out


def put(bits: np.ndarray, at: np.ndarray, value: np.ndarray, width: int | np.ndarray) -> None:
    """Write values, high bit first, into an array of single bits."""
    width = np.broadcast_to(width, at.shape)
    for b in range(int(width.max(initial=0))):
        use = width > b
        bits[(at + width - 1 - b)[use]] = (value[use] >> b) & 1


def put_codes(at: np.ndarray, value: np.ndarray, width: np.ndarray, n_bytes: int) -> np.ndarray:
    """Bytes that hold values of up to 32 bits at rising, disjoint bit positions.

    Disjoint bits add up as they are joined, so each 64-bit word is a sum over the run of codes that reach into it.
    """
    words = np.zeros(n_bytes // 8 + 2, np.uint64)
    if len(at):
        word, room = at >> 6, 64 - (at & 63) - width
        for where, part in ((word, np.where(room >= 0, value << np.maximum(room, 0).view(np.uint64), value >> np.maximum(-room, 0).view(np.uint64))), (word + 1, np.where(room < 0, value << (64 + np.minimum(room, -1)).view(np.uint64), np.uint64(0)))):
            begins = np.concatenate([[0], np.flatnonzero(where[1:] != where[:-1]) + 1])
            words[where[begins]] += np.add.reduceat(part, begins)
    return words.byteswap().view(np.uint8)[:n_bytes]


def linear_coefficients(x: np.ndarray, order: int) -> np.ndarray:
    """Quantized predictor of each row by Levinson-Durbin on autocorrelations; zeros where a row has no signal."""
    f = x.astype(np.float64)
    r = np.stack([(f[:, k:] * f[:, : f.shape[1] - k]).sum(axis=1) for k in range(order + 1)], axis=1)
    a, err = np.zeros((len(x), order)), np.where(r[:, 0] > 0, r[:, 0], 1.0)
    for i in range(order):
        k = (r[:, i + 1] - (a[:, :i] * r[:, i:0:-1]).sum(axis=1)) / err
        a[:, :i] = a[:, :i] - k[:, None] * a[:, :i][:, ::-1]
        a[:, i] = k
        err = np.maximum(err * (1 - k * k), 1e-9)
    limit = 1 << (LPC_BITS - 1)
    return np.clip(np.round(a * (1 << LPC_SHIFT)), -limit, limit - 1).astype(np.int64)


def predict(x: np.ndarray, coefficients: np.ndarray, shift: int) -> np.ndarray:
    """Residual of each row beyond the first ``order`` samples, which are left at 0."""
    order = coefficients.shape[1]
    out = np.zeros_like(x)
    guess = sum(coefficients[:, i : i + 1] * x[:, order - 1 - i : x.shape[1] - 1 - i] for i in range(order)) if order else 0
    out[:, order:] = x[:, order:] - (guess >> shift if order else 0)
    return out


def write_frames(samples: np.ndarray, sizes: np.ndarray, number: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all frames end to end, offset of each and the end) for rows of BLOCK samples of which ``sizes`` count."""
    rows, span = np.arange(len(sizes)), 1 << PARTITION_ORDER
    x = samples.astype(np.int32)
    valid = np.arange(BLOCK) < sizes[:, None]
    lpc = linear_coefficients(x, LPC_ORDER).astype(np.int32)
    best, cost, best_order = x * valid, None, np.zeros(len(x), np.int64)
    cost = np.abs(best).sum(axis=1)
    e = x
    for kind in range(1, len(FIXED) + 1):
        if kind < len(FIXED):
            e = np.diff(e, axis=1, prepend=0)
            r = e.copy()
            r[:, :kind] = 0
        else:
            r = predict(x, lpc, LPC_SHIFT)
        r *= valid
        size = np.abs(r).sum(axis=1) + (0 if kind < len(FIXED) else 32)
        win = size < cost
        best[win], cost[win], best_order[win] = r[win], size[win], kind
    best = (best << 1) ^ (best >> 31)
    order = np.where(best_order == len(FIXED), LPC_ORDER, best_order)
    bounds = np.arange(span + 1) * (sizes[:, None] // span)
    run = np.zeros((len(x), BLOCK + 1), np.int64)
    np.cumsum(best, axis=1, out=run[:, 1:])
    counts = np.diff(np.maximum(bounds, order[:, None]), axis=1)
    mean = np.diff(run[rows[:, None], bounds], axis=1) / np.maximum(counts, 1)
    best_k = np.clip(np.floor(np.log2(np.maximum(mean * 0.75, 1))), 0, 14).astype(np.int32)
    part = np.minimum(np.arange(BLOCK) // (sizes // span)[:, None], span - 1).astype(np.int32)
    k_of = best_k[rows[:, None], part]
    high = best >> k_of
    best_bits = high.sum(axis=1, dtype=np.int64) + (counts * (best_k + 1)).sum(axis=1) + 4 * span + 6 + 8 * order + np.where(best_order == len(FIXED), 9 + LPC_ORDER * LPC_BITS, 0)
    is_lpc = best_order == len(FIXED)
    coded = np.where(number < 128, 1, np.where(number < 2048, 2, np.where(number < 65536, 3, 4)))
    whole = sizes == BLOCK
    head = 4 + coded + np.where(whole, 0, 2)  # bytes before the CRC-8
    length = head + 1 + (8 + best_bits + 7) // 8 + 2
    begin = np.concatenate([[0], np.cumsum(length)])
    bits = np.zeros(int(begin[-1]) * 8, np.uint8)
    at = begin[:-1] * 8
    put(bits, at, np.full(len(at), 0xFFF8), 16)
    put(bits, at + 16, np.where(whole, 0xA4, 0x74), 8)
    put(bits, at + 24, np.full(len(at), 0x02), 8)
    lead = np.choose(coded - 1, [number, 0xC0 | number >> 6, 0xE0 | number >> 12, 0xF0 | number >> 18])
    put(bits, at + 32, lead, 8)
    for i in range(1, 4):
        more = coded > i
        put(bits, (at + 32 + 8 * i)[more], (0x80 | (number >> np.maximum(6 * (coded - 1 - i), 0)) & 0x3F)[more], 8)
    put(bits, (at + 32 + 8 * coded)[~whole], (sizes - 1)[~whole], 16)
    now = at + 8 * (head + 1)
    put(bits, now, np.where(is_lpc, (0x20 | (LPC_ORDER - 1)) << 1, (0x08 | best_order) << 1), 8)
    now = now + 8
    for i in range(4):
        use = order > i
        put(bits, (now + 8 * i)[use], (x[:, i] & 0xFF)[use], 8)
    now = now + 8 * order
    if is_lpc.any():
        here = now[is_lpc]
        put(bits, here, np.full(len(here), (LPC_BITS - 1) << 5 | LPC_SHIFT), 9)
        for i in range(LPC_ORDER):
            put(bits, here + 9 + i * LPC_BITS, lpc[is_lpc, i].astype(np.int64) & ((1 << LPC_BITS) - 1), LPC_BITS)
        now = np.where(is_lpc, now + 9 + LPC_ORDER * LPC_BITS, now)
    put(bits, now, np.full(len(now), PARTITION_ORDER), 6)
    now = now + 6
    used = valid & (np.arange(BLOCK) >= order[:, None])
    width = np.where(used, high + (k_of + 1), 0)
    first = (np.diff(part, axis=1, prepend=-1) > 0) & valid  # the first sample of a partition, after its parameter
    before = np.cumsum(width + 4 * first, axis=1)
    place = now[:, None] + before - width
    put(bits, (place - 4)[first], k_of[first], 4)
    kk = k_of[used].astype(np.int64)
    code = (best[used] & ((1 << kk) - 1)) | (1 << kk)
    raw = np.packbits(bits) | put_codes(place[used] + high[used], code.view(np.uint64), kk + 1, int(begin[-1]))
    raw[begin[:-1] + head] = crc_in_step(raw, begin[:-1], head, 8)
    crc = crc_in_step(raw, begin[:-1], length - 2, 16)
    raw[begin[1:] - 2], raw[begin[1:] - 1] = crc >> 8, crc & 0xFF
    return raw, begin


def encode(payloads: list[bytes]) -> list[bytes]:
    """A FLAC stream for each payload of 8-bit samples (byte 128 is silence); each has at least 16 bytes."""
    size = np.array([len(p) for p in payloads], np.int64)
    frames = -(-size // BLOCK)
    doc = np.repeat(np.arange(len(size)), frames)
    number = np.arange(len(doc)) - np.repeat(np.cumsum(frames) - frames, frames)
    sizes = np.minimum(BLOCK, size[doc] - number * BLOCK)
    flat = np.frombuffer(b"".join(payloads), np.uint8)
    x = np.zeros((len(doc), BLOCK), np.int16)
    x[np.arange(BLOCK) < sizes[:, None]] = flat.astype(np.int16) - 128
    raw, begin = write_frames(x, sizes, number)
    out, f = [], 0
    for p, n in zip(payloads, frames.tolist(), strict=True):
        b = begin[f : f + n + 1]
        lengths = np.diff(b)
        info = (min(BLOCK, len(p)) if n == 1 else BLOCK).to_bytes(2, "big") + (min(BLOCK, len(p)) if n == 1 else BLOCK).to_bytes(2, "big")
        info += int(lengths.min()).to_bytes(3, "big") + int(lengths.max()).to_bytes(3, "big")
        info += (SAMPLE_RATE << 44 | 0 << 41 | 7 << 36 | len(p)).to_bytes(8, "big")
        info += hashlib.md5(p.translate(_SIGNED)).digest()
        points = np.zeros(n, [("sample", ">u8"), ("offset", ">u8"), ("n", ">u2")])
        points["sample"], points["offset"], points["n"] = np.arange(n) * BLOCK, b[:-1] - b[0], sizes[f : f + n]
        seek = points.tobytes()
        out.append(b"fLaC" + b"\x00" + len(info).to_bytes(3, "big") + info + b"\x83" + len(seek).to_bytes(3, "big") + seek + raw[b[0] : b[-1]].tobytes())
        f += n
    return out


_SIGNED = bytes((i - 128) & 0xFF for i in range(256))


def is_plain(media: bytes) -> bool:
    """Whether a stream has 8-bit mono samples, a seek table and frames that the reader in step takes."""
    try:
        _, _, _, offsets = parse_metadata(media)
    except (BadStream, IndexError):
        return False
    starts = offsets.tolist()
    return bool(starts) and all(media[o : o + 2] == b"\xff\xf8" and media[o + 3] in (0, 2) for o in starts if o + 4 <= len(media))


def parse_metadata(media: bytes) -> tuple[int, bytes, np.ndarray, np.ndarray]:
    """(samples, MD5, sample number of each frame, byte offset of each frame in the stream)."""
    if media[:4] != b"fLaC":
        raise BadStream("no stream marker")
    at, info, points = 4, None, None
    last = False
    while not last:
        last, kind, n = bool(media[at] & 0x80), media[at] & 0x7F, int.from_bytes(media[at + 1 : at + 4], "big")
        body = media[at + 4 : at + 4 + n]
        if kind == 0:
            info = body
        elif kind == 3:
            points = np.frombuffer(body, [("sample", ">u8"), ("offset", ">u8"), ("n", ">u2")])
        at += 4 + n
    if info is None or points is None:
        raise BadStream("no stream information or no seek table")
    packed = int.from_bytes(info[10:18], "big")
    if packed >> 36 & 0x1F != 7 or packed >> 41 & 7:
        raise BadStream("not 8 bits of one channel")
    points = points[points["sample"] != np.uint64(0xFFFFFFFFFFFFFFFF)]
    return packed & ((1 << 36) - 1), info[18:34], points["sample"].astype(np.int64), points["offset"].astype(np.int64) + at


class BitReader:
    """Bit positions of many frames in one buffer, moved on together."""

    def __init__(self, raw: np.ndarray):
        padded = np.concatenate([raw, np.zeros(16, np.uint8)]).astype(np.uint64)
        n = len(raw) + 8
        self.words = np.zeros(n, np.uint64)
        for i in range(8):
            self.words |= padded[i : i + n] << np.uint64(56 - 8 * i)

    def window(self, at: np.ndarray) -> np.ndarray:
        """The next bits at the top of 64; at least 57 of them count."""
        return self.words[np.minimum(at >> 3, len(self.words) - 1)] << (at & 7).astype(np.uint64)

    def take(self, at: np.ndarray, width: np.ndarray | int) -> np.ndarray:
        """Unsigned values of up to 32 bits."""
        return ((self.window(at) >> np.uint64(1)) >> (63 - np.broadcast_to(width, at.shape)).astype(np.uint64)).astype(np.int64)

    def zeros(self, at: np.ndarray) -> np.ndarray:
        """How many zero bits stand before the next one bit."""
        w = self.window(at) >> np.uint64(11)
        n = 53 - np.frexp(w.astype(np.float64))[1].astype(np.int64)
        far = np.flatnonzero(w == 0)
        if len(far):
            if (at[far] >> 3 >= len(self.words) - 1).any():
                raise BadStream("a code runs past the end")
            n[far] = 53 + self.zeros(at[far] + 53)
        return n


def signed(value: np.ndarray, width: np.ndarray | int) -> np.ndarray:
    half = np.left_shift(1, np.maximum(np.asarray(width) - 1, 0))
    return np.where(np.asarray(width) > 0, (value ^ half) - half, 0)


def read_frames(raw: np.ndarray, start: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(rows of samples, samples in each) of frames at the byte ranges ``start`` to ``end``."""
    b = lambda i: raw[np.minimum(start + i, len(raw) - 1)].astype(np.int64)
    if not ((b(0) == 0xFF) & (b(1) == 0xF8)).all() or not ((b(3) == 0x02) | (b(3) == 0)).all():
        raise BadStream("a frame header is not that of a fixed-size 8-bit mono frame")
    code, rate, lead = b(2) >> 4, b(2) & 15, b(4)
    coded = np.select([lead < 0x80, lead < 0xE0, lead < 0xF0, lead < 0xF8], [1, 2, 3, 4], 5)
    tail = 4 + coded
    extra = raw[start + tail].astype(np.int64)
    size = np.select([code == 1, (code >= 2) & (code <= 5), code == 6, code == 7, code >= 8], [192, 576 << np.clip(code - 2, 0, 3), extra + 1, (extra << 8 | raw[start + tail + 1]) + 1, 256 << np.clip(code - 8, 0, 7)], 0)
    head = tail + np.where(code == 6, 1, np.where(code == 7, 2, 0)) + np.select([rate == 12, rate >= 13], [1, 2], 0)
    if not (crc_in_step(raw, start, head, 8) == raw[start + head]).all():
        raise BadStream("a frame header fails its CRC-8")
    if not (crc_in_step(raw, start, end - start - 2, 16) == (raw[end - 2].astype(np.int64) << 8 | raw[end - 1])).all():
        raise BadStream("a frame fails its CRC-16")
    kind = raw[start + head + 1].astype(np.int64)
    if (kind & 0x81).any():
        raise Unhandled("wasted bits")
    kind >>= 1
    bits = BitReader(raw)
    at = (start + head + 2) * 8
    order = np.select([kind >= 32, (kind >= 8) & (kind <= 12)], [kind - 31, kind - 8], 0)
    out = np.zeros((len(start), int(size.max(initial=0))), np.int64)
    for c in np.flatnonzero(kind == 0).tolist():
        out[c, : size[c]] = signed(bits.take(at[c : c + 1], 8), 8)
    for v in np.flatnonzero(kind == 1).tolist():
        out[v, : size[v]] = raw[at[v] // 8 : at[v] // 8 + size[v]].astype(np.int8)
    if not np.isin(kind, [0, 1, *range(8, 13), *range(32, 64)]).all():
        raise BadStream("a reserved subframe type")
    live = np.flatnonzero(kind >= 8)
    if len(live):
        for group in np.unique(order[live] + 100 * (kind[live] >= 32)).tolist():
            at_once = live[(order[live] + 100 * (kind[live] >= 32)) == group]
            out[at_once] = _predicted(bits, at[at_once], size[at_once], group % 100, group >= 100, out.shape[1])
    return out, size


def _predicted(bits: BitReader, at: np.ndarray, size: np.ndarray, order: int, linear: bool, width: int) -> np.ndarray:
    """Samples of predicted subframes of one order: warm-up, coefficients, Rice partitions, then the recursion."""
    n = len(at)
    out = np.zeros((n, width), np.int64)
    for i in range(order):
        out[:, i] = signed(bits.take(at, 8), 8)
        at = at + 8
    shift = np.zeros(n, np.int64)
    coefficients = np.broadcast_to(np.array(FIXED[order], np.int64), (n, order)) if not linear else np.zeros((n, order), np.int64)
    if linear:
        precision, shift = bits.take(at, 4) + 1, signed(bits.take(at + 4, 5), 5)
        at = at + 9
        for i in range(order):
            coefficients[:, i] = signed(bits.take(at, precision), precision)
            at = at + precision
    method, parts = bits.take(at, 2), bits.take(at + 2, 4)
    if (method != 0).any():
        raise Unhandled("five-bit Rice parameters")
    at = at + 6
    span = size >> parts
    by_size = np.argsort(-size, kind="stable")  # frames still going are the front of every array
    at, size, span = at[by_size], size[by_size], span[by_size]
    turns = np.unique(np.concatenate([np.arange(n_parts) * s for s, n_parts in {(s, z // max(s, 1)) for s, z in zip(span.tolist(), size.tolist(), strict=True)}]))
    turns = set(turns.tolist())
    going = np.searchsorted(-size, -np.arange(width), side="left").tolist()
    codes = np.zeros((width, n), np.int64)
    k, escape, escapes = np.zeros(n, np.int64), np.zeros(n, bool), False
    for t in range(width):
        m = going[t]
        if not m:
            break
        if t in turns:
            new = np.flatnonzero(t % span[:m] == 0)
            p = bits.take(at[new], 4)
            raw_width = np.where(p == 15, bits.take(at[new] + 4, 5), 0)
            at[new] += np.where(p == 15, 9, 4)
            escape[new], k[new] = p == 15, np.where(p == 15, raw_width, p)
            escapes = bool(escape.any())
        if t < order:
            continue
        here, kk = at[:m], k[:m]
        w = bits.words[here >> 3] << (here & 7).view(np.uint64)
        q = LEADING[(w >> np.uint64(48)).view(np.int64)]
        if int(q.max()) == 16:
            far = np.flatnonzero(q == 16)
            q[far] = bits.zeros(here[far])
            w[far] = bits.window(here[far] + q[far] - 15)  # as if 15 zeros stood before the one bit
            low = ((w << np.minimum(q + 1, 16).view(np.uint64)) >> np.uint64(1)) >> (63 - kk).view(np.uint64)
        else:
            low = ((w << (q + 1).view(np.uint64)) >> np.uint64(1)) >> (63 - kk).view(np.uint64)
        u = (q << kk) | low.view(np.int64)
        step = q + 1 + kk
        if escapes:
            esc = escape[:m]
            e = signed(bits.take(here, kk), kk)
            u, step = np.where(esc, (e << 1) ^ (e >> 63), u), np.where(esc, kk, step)
        codes[t, :m] = u
        at[:m] += step
    residual = ((codes >> 1) ^ -(codes & 1)).T[np.argsort(by_size)]
    residual[:, :order] = out[:, :order]
    out = _restored(residual, order, coefficients if linear else None, shift)
    out[np.arange(width) >= size[np.argsort(by_size)][:, None]] = 0
    return out


def _restored(x: np.ndarray, order: int, coefficients: np.ndarray | None, shift: np.ndarray) -> np.ndarray:
    """Samples from warm-up samples followed by residuals. A fixed predictor of order p is undone by p running sums."""
    if coefficients is None:
        warm = x[:, :order]
        for level in range(order, 0, -1):
            lead = np.diff(warm, n=level - 1, axis=1)[:, 0:1] if level > 1 else warm[:, :1]
            x = np.concatenate([np.zeros((len(x), level - 1), x.dtype), np.cumsum(np.concatenate([lead, x[:, level:]], axis=1), axis=1)], axis=1)
        return x
    cols = np.ascontiguousarray(x.T)
    c = [np.ascontiguousarray(coefficients[:, i]) for i in range(order)]
    for t in range(order, len(cols)):
        guess = c[0] * cols[t - 1]
        for i in range(1, order):
            guess += c[i] * cols[t - 1 - i]
        cols[t] += guess >> shift
    return cols.T


#: Zero bits at the top of 16, by value.
LEADING = 16 - np.ceil(np.log2(np.arange(1 << 16) + 1)).astype(np.int64)


def decode(media: list[bytes]) -> list[bytes]:
    """The payload of each stream of 8-bit mono samples, with every checksum verified."""
    if not media:
        return []
    meta = [parse_metadata(m) for m in media]
    base = np.cumsum([0, *(len(m) for m in media)])
    raw = np.frombuffer(b"".join(media), np.uint8)
    start = np.concatenate([b + o for b, (_, _, _, o) in zip(base[:-1].tolist(), meta, strict=True)])
    end = np.concatenate([np.append(o[1:], len(m)) + b for b, m, (_, _, _, o) in zip(base[:-1].tolist(), media, meta, strict=True)])
    rows, size = read_frames(raw, start, end)
    flat = rows[np.arange(rows.shape[1]) < size[:, None]]
    if ((flat < -128) | (flat > 127)).any():
        raise BadStream("a sample is out of range")
    payload = (flat + 128).astype(np.uint8).tobytes()
    out, at = [], 0
    for n, md5, _, _ in meta:
        p = payload[at : at + n]
        if len(p) != n or hashlib.md5(p.translate(_SIGNED)).digest() != md5:
            raise BadStream("the samples fail their MD5")
        out.append(p)
        at += n
    return out


def stream_rate(media: bytes) -> int:
    """Samples a second, where the stream information is the first block, as it has to be."""
    return int.from_bytes(media[18:21], "big") >> 4


def pcm(media: list[bytes]) -> list[tuple[int, int, int, bytes]]:
    """(rate, channels, bits, signed samples, little-endian and interleaved) of each stream of any kind."""
    out: list = [None] * len(media)
    plain = [i for i, m in enumerate(media) if is_plain(m)]
    fast = dict.fromkeys(plain)
    try:
        fast = dict(zip(plain, decode([media[i] for i in plain]), strict=True))
    except Unhandled:
        fast = {}  # a subframe that the reader in step leaves to the other one
    for i, m in enumerate(media):
        if i in fast:
            out[i] = (stream_rate(m), 1, 8, fast[i].translate(_SIGNED))
        else:
            out[i] = read_stream(m)
    return out


def cut_blocks(samples: bytes, frame: int = 1, block: int = BLOCK) -> list[tuple[int, int, int, bytes]]:
    """(block number, first sample, samples, bytes) of samples of ``frame`` bytes."""
    step = block * frame
    return [(at // step, at // frame, len(samples[at : at + step]) // frame, samples[at : at + step]) for at in range(0, len(samples), step)]


def read_at(blocks: list[tuple[int, int, int, bytes]], sample: int, n: int, block: int = BLOCK) -> bytes:
    """``n`` single-byte samples from ``sample`` on, from the blocks that hold them alone."""
    out = b"".join(b[3] for b in blocks[sample // block : (sample + n - 1) // block + 1])
    return out[sample - sample // block * block :][:n]


def pad(data: bytes) -> bytes:
    return data + bytes(max(UNIT, -(-len(data) // UNIT) * UNIT) - len(data))


def feature(payload: bytes) -> str:
    """Level, loudness and roughness of the samples, from whole numbers."""
    x = np.frombuffer(payload, np.uint8).astype(np.int64) - 128
    crossings = int(((x[1:] < 0) != (x[:-1] < 0)).sum())
    return f"n={len(x)};sum={int(x.sum())};energy={int((x * x).sum())};peak={int(np.abs(x).max())};crossings={crossings};slope={int(np.abs(np.diff(x)).sum())}"


DIGEST = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_SCHEMA = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])


def _digest_task(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for part in text_slices(batch, "text", SLICE):
            if not part.num_rows:
                continue
            data = [(t or "").encode() for t in part.column("text").to_pylist()]
            media = encode([pad(d) for d in data])
            blocks = [cut_blocks(samples) for _, _, _, samples in pcm(media)]
            back = [b"".join(b[3] for b in own).translate(_SIGNED) for own in blocks]
            tails = [read_at(own, len(p) - UNIT, UNIT).translate(_SIGNED) for own, p in zip(blocks, back, strict=True)]
            columns = [
                part.column("doc_id").to_pylist(), [len(d) for d in data], [len(p) for p in back], [hashlib.sha256(p).hexdigest() for p in back], [zlib.crc32(t) for t in tails],
                [len(m) for m in media], [hashlib.sha256(m).hexdigest() for m in media], [feature(p) for p in back],
            ]
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, _SCHEMA.types, strict=True)], schema=_SCHEMA)


def to_media(docs: DataFrame) -> DataFrame:
    """(doc_id, media): the stream of each row's text. A null text is as an empty one: 64 zero bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, "text", SLICE):
                if part.num_rows:
                    media = encode([pad((t or "").encode()) for t in part.column("text").to_pylist()])
                    yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(media, pa.binary())], names=["doc_id", "media"])

    return docs.select("doc_id", "text").mapInArrow(tidy(run), "doc_id long, media binary")


BLOCKS = "doc_id long, block_no long, first_sample long, n_samples int, rate int, channels int, bits int, pcm binary"


def pcm_blocks(media: DataFrame, block: int = BLOCK) -> DataFrame:
    """(doc_id, block_no, first_sample, n_samples, rate, channels, bits, pcm): signed little-endian blocks that can be sought by sample.

    Rows in: ``doc_id`` and ``media``, FLAC streams of any kind; a null stream gives no block, a damaged one an error. Rows that repeat give
    their blocks each; an empty table gives none.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            batch = batch.filter(batch.column("media").is_valid())
            for part in text_slices(batch, "media"):
                if not part.num_rows:
                    continue
                rows: list[tuple] = []
                for i, (rate, channels, bits, samples) in zip(part.column("doc_id").to_pylist(), pcm(part.column("media").to_pylist()), strict=True):
                    rows += [(i, no, first, n, rate, channels, bits, x) for no, first, n, x in cut_blocks(samples, channels * -(-bits // 8), block)]
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32(), pa.int32(), pa.binary()]
                columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=[x.split()[0] for x in BLOCKS.split(", ")])

    return media.select("doc_id", "media").mapInArrow(tidy(run), BLOCKS)


def seek(blocks: DataFrame, sample: int, block: int = BLOCK) -> DataFrame:
    """The block of each stream that holds ``sample``, found by its number alone."""
    return blocks.filter((F.col("block_no") == sample // block) & (F.col("first_sample") + F.col("n_samples") > sample))


def op9_flac_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every text as a FLAC stream, read back into PCM blocks and checked, with features of the samples.

    A null text is as an empty one: 64 zero bytes. Repeated rows come out as often, equal texts with equal values; an empty table
    gives an empty one. A long text is one stream of many frames and blocks.
    """
    return table(spark, sf_dir, "documents").select("doc_id", "text").mapInArrow(tidy(_digest_task), DIGEST)
