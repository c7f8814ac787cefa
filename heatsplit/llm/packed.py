"""Arrays that travel between tasks as packed rows.

A task sends one row per bucket and flush: (bucket, blob), the blob holding numpy
columns, compressed.  Many small values then cost their bytes and no row of their
own, and buckets are as many as partitions, so each receiving task holds its share."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame

BLOBS = "bucket int, blob binary"


def pack(*columns: np.ndarray) -> bytes:
    """Columns of equal length; differences of neighbours are stored, which sorted columns keep small."""
    out = [np.array([len(columns), len(columns[0])], "<u8").tobytes()]
    for c in columns:
        c = c.view("<u8")
        out.append(np.ascontiguousarray(np.diff(c, prepend=np.uint64(0)).view(np.uint8).reshape(-1, 8).T).tobytes())
    return zstandard.ZstdCompressor(level=1).compress(b"".join(out))


def unpack(blob: bytes) -> list[np.ndarray]:
    raw = zstandard.ZstdDecompressor().decompress(blob)
    k, n = np.frombuffer(raw, "<u8", 2).tolist()
    body = np.frombuffer(raw, np.uint8, offset=16).reshape(k, 8, n)
    return [np.cumsum(np.ascontiguousarray(body[i].T).view("<u8").ravel(), dtype=np.uint64) for i in range(k)]


def dealt(bucket: np.ndarray, *columns: np.ndarray) -> Iterator[pa.RecordBatch]:
    """A row for each bucket that has any values; inside a bucket the order is kept."""
    order = np.argsort(bucket, kind="stable")
    bucket = bucket[order]
    edges = np.flatnonzero(np.diff(bucket)) + 1
    parts = np.split(order, edges) if len(order) else []
    numbers = bucket[np.concatenate([[0], edges])] if len(order) else bucket
    blobs = [pack(*(c[p] for c in columns)) for p in parts]
    yield pa.RecordBatch.from_arrays([pa.array(numbers.astype(np.int32)), pa.array(blobs, pa.binary())], ["bucket", "blob"])


def gathered(batches) -> Iterator[tuple[int, list[np.ndarray]]]:
    """(bucket, columns of all its rows together); rows arrive sorted by bucket."""
    last, held = None, []
    for batch in batches:
        for b, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            if b != last and held:
                yield last, [np.concatenate(c) for c in zip(*held)]
                held = []
            last = b
            held.append(unpack(blob))
    if held:
        yield last, [np.concatenate(c) for c in zip(*held)]


def by_bucket(frame: DataFrame, parts: int) -> DataFrame:
    return frame.repartition(parts, "bucket").sortWithinPartitions("bucket")


def to_driver(frame: DataFrame) -> list[list[np.ndarray]]:
    """The columns of all rows of (bucket, blob) of a frame whose size has been checked, in order of bucket."""
    return [unpack(r["blob"]) for r in sorted(frame.collect(), key=lambda r: r["bucket"])]
