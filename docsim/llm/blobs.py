"""Exchange of packed arrays: kernels emit (kind, bucket, blob) rows, Spark deals them out by bucket.

A row holds what one task has for one bucket, compressed, so that a shuffle of many small
records costs neither a JVM row nor eight bytes of header for each.
"""

from __future__ import annotations

import json
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import release_memory, tidy

SCHEMA = "kind string, bucket int, blob binary"
_ARROW = pa.schema([("kind", pa.string()), ("bucket", pa.int32()), ("blob", pa.binary())])


def pack(*arrays: np.ndarray) -> bytes:
    head = json.dumps([[a.dtype.str, a.shape] for a in arrays]).encode()
    body = b"".join([len(head).to_bytes(4, "little"), head, *(np.ascontiguousarray(a).tobytes() for a in arrays)])
    return zstandard.ZstdCompressor(level=1).compress(body)


def unpack(blob: bytes) -> list[np.ndarray]:
    body = zstandard.ZstdDecompressor().decompress(blob)
    n = int.from_bytes(body[:4], "little")
    at, out = 4 + n, []
    for dtype, shape in json.loads(body[4:at]):
        kind = np.dtype(dtype)
        count = int(np.prod(shape))
        out.append(np.frombuffer(body, kind, count, at).reshape(shape))
        at += count * kind.itemsize
    return out


def gather(blobs: list[bytes], empty: tuple[str, ...]) -> list[np.ndarray]:
    """The arrays of several blobs, end to end; ``empty`` gives the types where there is none."""
    parts = [unpack(b) for b in blobs]
    if not parts:
        return [np.zeros(0, t) for t in empty]
    return [np.concatenate(x) for x in zip(*parts, strict=True)]


def pack_rows(batch: pa.RecordBatch) -> bytes:
    sink = pa.BufferOutputStream()
    with pa.ipc.new_stream(sink, batch.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
        w.write_batch(batch)
    return sink.getvalue().to_pybytes()


def unpack_rows(blobs: Iterable[bytes]) -> pa.Table:
    return pa.concat_tables([pa.ipc.open_stream(b).read_all() for b in blobs])


def split(kind: str, bucket: np.ndarray, *arrays: np.ndarray) -> list[tuple[str, int, bytes]]:
    """Rows of arrays as one packed blob for each bucket."""
    if len(bucket) == 0:
        return []
    order = np.argsort(bucket, kind="stable")
    sorted_bucket = bucket[order]
    cuts = np.concatenate([[0], np.flatnonzero(sorted_bucket[1:] != sorted_bucket[:-1]) + 1, [len(order)]])
    moved = [a[order] for a in arrays]
    return [(kind, int(sorted_bucket[a]), pack(*(m[a:b] for m in moved))) for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True)]


def emit(rows: list[tuple[str, int, bytes]], at_once: int = 16 << 20) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for r in rows:
        held.append(r)
        size += len(r[2])
        if size >= at_once:
            yield _batch(held)
            held, size = [], 0
    if held:
        yield _batch(held)


def _batch(rows: list[tuple[str, int, bytes]]) -> pa.RecordBatch:
    kinds, buckets, blobs = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(kinds, pa.string()), pa.array(buckets, pa.int32()), pa.array(blobs, pa.binary())], schema=_ARROW)


def by_bucket(rows: DataFrame, n_buckets: int, f: Callable[[int, dict[str, list[bytes]]], Iterator[pa.RecordBatch]], schema) -> DataFrame:
    """Bring each bucket's blobs together and call ``f(bucket, blobs by kind)`` on them, bucket by bucket."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, dict[str, list[bytes]]] = {}
        for batch in batches:
            for kind, bucket, blob in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                held.setdefault(bucket, {}).setdefault(kind, []).append(blob)
        for bucket in sorted(held):
            yield from f(bucket, held.pop(bucket))
            release_memory()

    return rows.repartitionById(n_buckets, F.col("bucket")).mapInArrow(tidy(run), schema)
