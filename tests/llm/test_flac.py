import hashlib
import zlib

import numpy as np
import pytest

from docsim.llm import flac
from docsim.llm.common import table
from docsim.llm.flac_frames import BadStream, crc8, crc16, read_stream


class Writer:
    """Bits as a string of 0 and 1: streams written by hand, field by field."""

    def __init__(self):
        self.bits = ""

    def put(self, value, width):
        self.bits += format(value & ((1 << width) - 1), f"0{width}b") if width else ""
        return self

    def bytes(self):
        self.bits += "0" * (-len(self.bits) % 8)
        return bytes(int(self.bits[i : i + 8], 2) for i in range(0, len(self.bits), 8))


def stream(frames, samples, bits, rate=44100, total=None, md5=True):
    """``samples`` by channel, for the number of channels and the MD5."""
    width = -(-bits // 8)
    flat = b"".join(int(x).to_bytes(width, "little", signed=True) for row in zip(*samples, strict=True) for x in row)
    info = bytes([0, 16, 0, 16]) + bytes(6)
    info += (rate << 44 | (len(samples) - 1) << 41 | (bits - 1) << 36 | (len(samples[0]) if total is None else total)).to_bytes(8, "big")
    info += hashlib.md5(flat).digest() if md5 else bytes(16)
    return b"fLaC\x00" + len(info).to_bytes(3, "big") + info + b"\x84\x00\x00\x04tags" + b"".join(frames), flat


def frame(n, layout, size, subframes, number=0):
    w = Writer().put(0x3FFE, 14).put(0, 2).put(7, 4).put(0, 4).put(layout, 4).put(size, 3).put(0, 1)
    w.put(number, 8) if number < 128 else w.put(0xC0 | number >> 6, 8).put(0x80 | number & 63, 8)
    head = w.put(n - 1, 16).bytes()
    w.put(crc8(head), 8)
    for s in subframes:
        s(w)
    body = w.bytes()
    return body + crc16(body).to_bytes(2, "big")


def verbatim(x, bits, wasted=0):
    def put(w):
        w.put(0, 1).put(1, 6).put(1 if wasted else 0, 1)
        if wasted:
            w.put(1, wasted)
        for v in x:
            w.put(v >> wasted, bits - wasted)

    return put


def fixed(x, bits, order, k, width=4, escape=None):
    """A fixed predictor with one Rice partition, or an escaped one of ``escape`` raw bits."""

    def put(w):
        w.put(0, 1).put(8 + order, 6).put(0, 1)
        for v in x[:order]:
            w.put(v, bits)
        e = np.diff(np.array(x, np.int64), n=order)
        w.put(width - 4, 2).put(0, 4).put((1 << width) - 1 if escape is not None else k, width)
        if escape is not None:
            w.put(escape, 5)
        for v in e.tolist():
            if escape is not None:
                w.put(v, escape)
            else:
                u = v << 1 if v >= 0 else (-v << 1) - 1
                w.put(1, (u >> k) + 1).put(u, k)

    return put


def linear(x, bits, coefficients, precision, shift, k):
    def put(w):
        order = len(coefficients)
        w.put(0, 1).put(31 + order, 6).put(0, 1)
        for v in x[:order]:
            w.put(v, bits)
        w.put(precision - 1, 4).put(shift, 5)
        for c in coefficients:
            w.put(c, precision)
        w.put(0, 2).put(0, 4).put(k, 4)
        for t in range(order, len(x)):
            v = x[t] - (sum(c * x[t - 1 - i] for i, c in enumerate(coefficients)) >> shift)
            u = v << 1 if v >= 0 else (-v << 1) - 1
            w.put(1, (u >> k) + 1).put(u, k)

    return put


RNG = np.random.default_rng(4)
LEFT = (np.cumsum(RNG.integers(-300, 300, 24)) + 900).tolist()
RIGHT = [x + int(d) for x, d in zip(LEFT, RNG.integers(-20, 20, 24), strict=True)]


def streams():
    side = [a - b for a, b in zip(LEFT, RIGHT, strict=True)]
    mid = [(a + b) >> 1 for a, b in zip(LEFT, RIGHT, strict=True)]
    both = [LEFT, RIGHT]
    even = [x << 3 for x in LEFT]
    small = [x % 100 - 50 for x in LEFT]
    yield "left and right", stream([frame(24, 1, 4, [fixed(LEFT, 16, 2, 6), fixed(RIGHT, 16, 1, 7)])], both, 16)
    yield "left and side", stream([frame(24, 8, 4, [fixed(LEFT, 16, 2, 6), fixed(side, 17, 0, 4)])], both, 16)
    yield "side and right", stream([frame(24, 9, 4, [fixed(side, 17, 0, 4), fixed(RIGHT, 16, 3, 8)])], both, 16)
    yield "mid and side", stream([frame(24, 10, 0, [fixed(mid, 16, 1, 7), fixed(side, 17, 0, 4)])], both, 16)
    yield "24 bits, wasted bits", stream([frame(24, 0, 6, [verbatim(even, 24, 3)])], [even], 24)
    yield "five-bit parameters", stream([frame(24, 0, 4, [fixed(LEFT, 16, 1, 17, 5)])], [LEFT], 16)
    yield "escape", stream([frame(24, 0, 4, [fixed(LEFT, 16, 1, 0, 4, 11)])], [LEFT], 16)
    yield "linear", stream([frame(24, 0, 4, [linear(LEFT, 16, [20, -7], 6, 4, 8)])], [LEFT], 16)
    yield "8 bits without a seek table", stream([frame(24, 0, 1, [fixed(small, 8, 0, 5)])], [small], 8)
    yield "three channels, two frames, no total, no MD5", stream([frame(12, 2, 4, [verbatim(LEFT[i : i + 12], 16)] * 3, n) for i, n in ((0, 0), (12, 200))], [LEFT] * 3, 16, total=0, md5=False)


@pytest.mark.parametrize(("name", "made"), list(streams()), ids=lambda x: x if isinstance(x, str) else "")
def test_streams_written_by_hand(name, made):
    media, want = made
    _, _, _, got = flac.pcm([media])[0]
    assert got == want
    broken = bytearray(media)
    broken[-5] ^= 4
    with pytest.raises(BadStream):
        read_stream(bytes(broken))


def test_both_readers_agree():
    payloads = [flac.pad(b"some text, and more of it " * n) for n in (1, 60, 400)] + [flac.pad(RNG.integers(0, 256, 3000, dtype=np.uint8).tobytes()), bytes(64)]
    media = flac.encode(payloads)
    assert [read_stream(m) for m in media] == flac.pcm(media)
    assert [m[3].translate(bytes((i + 128) & 0xFF for i in range(256))) for m in flac.pcm(media)] == payloads


def test_query_equals_plain_python(spark, data):
    texts = {r["doc_id"]: r["text"] for r in table(spark, data, "documents").select("doc_id", "text").collect()}
    rows = flac.op9_flac_columns(spark, data).collect()
    assert len(rows) == len(texts)
    seen = {}
    for r in rows:
        raw = (texts[r["doc_id"]] or "").encode()
        payload = raw + bytes(-len(raw) % 64 if raw else 64)
        x = [b - 128 for b in payload]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
        assert r["feature"].startswith(f"n={len(x)};sum={sum(x)};energy={sum(v * v for v in x)};peak={max(map(abs, x))};")
        assert seen.setdefault(raw, (r["media_sha256"], r["feature"])) == (r["media_sha256"], r["feature"])


def test_blocks_of_streams_of_any_kind(spark):
    made = dict(streams())
    rows = [(1, bytearray(made["mid and side"][0])), (2, None), (3, bytearray(flac.encode([flac.pad(b"x" * 3000)])[0]))]
    got = {(r["doc_id"], r["block_no"]): r for r in flac.pcm_blocks(spark.createDataFrame(rows, "doc_id long, media binary"), block=16).collect()}
    assert (got[1, 0]["channels"], got[1, 0]["bits"], got[1, 0]["rate"], got[1, 1]["first_sample"], got[1, 1]["n_samples"]) == (2, 16, 44100, 16, 8)
    assert bytes(got[1, 0]["pcm"]) + bytes(got[1, 1]["pcm"]) == made["mid and side"][1]
    assert not any(k[0] == 2 for k in got) and got[3, 0]["rate"] == flac.SAMPLE_RATE
    assert flac.pcm_blocks(spark.createDataFrame([], "doc_id long, media binary")).count() == 0
