"""FLAC streams of any kind, read frame by frame: what the reader in step does not take."""

from __future__ import annotations

import hashlib

import numpy as np

FIXED = ((), (1,), (2, -1), (3, -3, 1), (4, -6, 4, -1))
# Fixed values of the format: sample sizes by code, block sizes by code, sample rates by code.
SAMPLE_BITS = {1: 8, 2: 12, 4: 16, 5: 20, 6: 24, 7: 32}
BLOCK_SIZES = {1: 192, 2: 576, 3: 1152, 4: 2304, 5: 4608} | {k: 256 << (k - 8) for k in range(8, 16)}


class BadStream(ValueError):
    """A stream that fails a check or breaks the format."""


def _crc_table(bits: int, polynomial: int) -> np.ndarray:
    top, mask = 1 << (bits - 1), (1 << bits) - 1
    out = []
    for byte in range(256):
        c = byte << (bits - 8)
        for _ in range(8):
            c = ((c << 1) ^ polynomial if c & top else c << 1) & mask
        out.append(c)
    return np.array(out, np.int64)


CRC8, CRC16 = _crc_table(8, 0x07), _crc_table(16, 0x8005)
_CRC8, _CRC16 = CRC8.tolist(), CRC16.tolist()


def crc8(data: bytes) -> int:
    c = 0
    for b in data:
        c = _CRC8[c ^ b]
    return c


def crc16(data: bytes) -> int:
    c = 0
    for b in data:
        c = (c << 8 & 0xFFFF) ^ _CRC16[c >> 8 ^ b]
    return c


class Bits:
    """Bits of a byte string, high bit first."""

    def __init__(self, data: bytes, at: int):
        self.data, self.at, self.end = data, at * 8, len(data) * 8

    def take(self, n: int) -> int:
        if self.at + n > self.end:
            raise BadStream("the stream ends within a frame")
        first, last = self.at >> 3, (self.at + n + 7) >> 3
        value = int.from_bytes(self.data[first:last], "big") >> (last * 8 - self.at - n)
        self.at += n
        return value & ((1 << n) - 1)

    def signed(self, n: int) -> int:
        v = self.take(n)
        return v - (1 << n) if n and v >> (n - 1) else v

    def zeros(self) -> int:
        """Zero bits up to the next one bit, which is passed."""
        n = 0
        while True:
            room = 8 - (self.at & 7)
            bits = self.take(room)
            if bits:
                lead = room - bits.bit_length()
                self.at -= room - lead - 1
                return n + lead
            n += room

    def byte(self) -> int:
        """The next whole byte's place."""
        self.at = -(-self.at // 8) * 8
        return self.at // 8


def read_stream(media: bytes) -> tuple[int, int, int, bytes]:
    """(rate, channels, bits, signed samples, little-endian and interleaved), with all checks of the format.

    A stream whose information has no total number of samples is read to its end; one without an MD5 is not held against it.
    """
    if media[:4] != b"fLaC":
        raise BadStream("no stream marker")
    at, info, last = 4, b"", False
    while not last:
        if at + 4 > len(media):
            raise BadStream("the stream ends within its metadata")
        last, kind, n = bool(media[at] & 0x80), media[at] & 0x7F, int.from_bytes(media[at + 1 : at + 4], "big")
        if kind == 0:
            info = media[at + 4 : at + 4 + n]
        at += 4 + n
    if len(info) < 34:
        raise BadStream("no stream information")
    packed = int.from_bytes(info[10:18], "big")
    rate, channels, bits, total = packed >> 44, (packed >> 41 & 7) + 1, (packed >> 36 & 31) + 1, packed & ((1 << 36) - 1)
    frames, have = [], 0
    while at < len(media) and (not total or have < total):
        samples, at = read_frame(media, at, bits)
        if len(samples) != channels:
            raise BadStream("a frame has other channels than the stream")
        frames.append(samples)
        have += samples.shape[1]
    if total and have != total:
        raise BadStream("the stream has another number of samples than it says")
    whole = np.concatenate(frames, axis=1) if frames else np.zeros((channels, 0), np.int64)
    width = -(-bits // 8)
    flat = np.ascontiguousarray(whole.T).astype("<i8").view(np.uint8).reshape(-1, 8)[:, :width].tobytes()
    if any(info[18:34]) and hashlib.md5(flat).digest() != info[18:34]:
        raise BadStream("the samples fail their MD5")
    return rate, channels, bits, flat


def read_frame(media: bytes, start: int, stream_bits: int) -> tuple[np.ndarray, int]:
    """(samples by channel, where the next frame begins)."""
    b = Bits(media, start)
    if b.take(15) != 0x7FFC:
        raise BadStream("no frame where one has to begin")
    b.take(1)  # fixed or variable blocks: the number that follows counts frames or samples
    block, rate, layout, size = b.take(4), b.take(4), b.take(4), b.take(3)
    if b.take(1) or layout > 10 or size == 3 or block == 0 or rate == 15:
        raise BadStream("a reserved value in a frame header")
    lead = b.take(8)
    while lead & 0x80 and lead & 0x40:  # one more byte for each leading one bit after the first
        b.take(8)
        lead = lead << 1 & 0xFF
    n = b.take(8) + 1 if block == 6 else b.take(16) + 1 if block == 7 else BLOCK_SIZES[block]
    if rate >= 12:
        b.take(8 if rate == 12 else 16)
    head = b.at // 8
    if b.take(8) != crc8(media[start:head]):
        raise BadStream("a frame header fails its CRC-8")
    bits = SAMPLE_BITS.get(size, stream_bits)
    sides = {8: (0, 1), 9: (1, 0), 10: (0, 1)}.get(layout, (0,) * (layout + 1))
    out = np.array([_subframe(b, n, bits + side) for side in sides], np.int64)
    if layout == 8:
        out[1] = out[0] - out[1]
    elif layout == 9:
        out[0] += out[1]
    elif layout == 10:
        mid, side = out[0] << 1 | out[1] & 1, out[1].copy()
        out[0], out[1] = (mid + side) >> 1, (mid - side) >> 1
    end = b.byte()
    if b.take(16) != crc16(media[start:end]):
        raise BadStream("a frame fails its CRC-16")
    return out, end + 2


def _subframe(b: Bits, n: int, bits: int) -> list[int]:
    if b.take(1):
        raise BadStream("a subframe begins with a one bit")
    kind, wasted = b.take(6), b.take(1)
    if wasted:
        wasted = b.zeros() + 1
        bits -= wasted
    if kind == 0:
        out = [b.signed(bits)] * n
    elif kind == 1:
        out = [b.signed(bits) for _ in range(n)]
    elif 8 <= kind <= 12 or kind >= 32:
        order = kind - 8 if kind < 32 else kind - 31
        out = [b.signed(bits) for _ in range(order)]
        c, shift = FIXED[order] if kind < 32 else (), 0
        if kind >= 32:
            precision, shift = b.take(4) + 1, b.signed(5)
            if precision == 16 or shift < 0:
                raise BadStream("a reserved precision or shift")
            c = tuple(b.signed(precision) for _ in range(order))
        for e in _residual(b, n, order):
            out.append(e + (sum(x * y for x, y in zip(c, out[: -order - 1 : -1], strict=True)) >> shift) if order else e)
    else:
        raise BadStream("a reserved subframe type")
    return [x << wasted for x in out] if wasted else out


def _residual(b: Bits, n: int, order: int) -> list[int]:
    method, parts = b.take(2), b.take(4)
    if method > 1:
        raise BadStream("a reserved residual coding")
    width, out = 4 + method, []
    for i in range(1 << parts):
        k = b.take(width)
        count = (n >> parts) - (order if i == 0 else 0)
        if k == (1 << width) - 1:
            raw = b.take(5)
            out += [b.signed(raw) for _ in range(count)]
        else:
            for _ in range(count):
                u = b.zeros() << k | b.take(k)
                out.append(u >> 1 ^ -(u & 1))
    return out
