"""Counts of 64-bit hashes, packed into a few binary rows a task so that shuffles stay small.

What one task counts at a time is bounded and takes 32 bits (``PART``); sums over tasks take 64 (``SUM``).
Defined cases: no hashes give no rows; hashes met once are kept without counts; kinds don't mix."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession

PART, SUM = "<u4", "<u8"
COUNTS = "kind int, bucket int, hashes binary, counts binary"
COUNTS_ARROW = pa.schema([("kind", pa.int32()), ("bucket", pa.int32()), ("hashes", pa.binary()), ("counts", pa.binary())])


def bucket_count(spark: SparkSession) -> int:
    """A power of two, some times the number of shuffle partitions."""
    return 1 << max(5, int(spark.conf.get("spark.sql.shuffle.partitions")) * 4 - 1).bit_length()


def bucket_of(hashes: np.ndarray, buckets: int) -> np.ndarray:
    """By the highest bits."""
    return hashes // np.uint64((1 << 64) // buckets)


def slices(kind: int, keys: np.ndarray, buckets: int) -> Iterator[dict]:
    """Rows of COUNTS; those of hashes met once have no counts."""
    hashes, counts = np.unique(keys, return_counts=True)
    edges = np.searchsorted(hashes, np.arange(1, buckets, dtype=np.uint64) * np.uint64((1 << 64) // buckets))
    for bucket, (h, c) in enumerate(zip(np.split(hashes, edges), np.split(counts, edges))):
        for some, several in ((c == 1, False), (c > 1, True)):
            if some.any():
                yield {"kind": kind, "bucket": bucket, "hashes": h[some].tobytes(), "counts": c[some].astype(PART).tobytes() if several else b""}


def added(table: pa.Table, kind: int) -> tuple[np.ndarray, np.ndarray]:
    """Sorted hashes of that kind with the sums of their counts."""
    hashes, counts = [np.zeros(0, np.uint64)], [np.zeros(0, np.int64)]
    for k, h, c in zip(table.column("kind"), table.column("hashes"), table.column("counts")):
        if k.as_py() == kind:
            hashes.append(np.frombuffer(h.as_py(), "<u8"))
            counts.append(np.frombuffer(c.as_py(), PART).astype(np.int64) if len(c.as_py()) else np.ones(len(hashes[-1]), np.int64))
    keys, _, sums = summed(np.concatenate(hashes), np.concatenate(counts))
    return keys, sums


def summed(keys: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct keys, a place of each in keys, and the sums of their counts."""
    order = np.argsort(keys)
    keys, counts = keys[order], counts[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1])[: len(keys)])
    return keys[first], order[first], np.add.reduceat(counts, first) if len(first) else counts
