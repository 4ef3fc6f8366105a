"""Bloom filters in segments: built on the executors, bounded on the driver whatever the input's size."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from sharecube.llm.common import without_shuffle_files

SEGMENT_BITS = 1 << 16
PROBES = 4
PACKED = "part int, hashes binary"


def segments_for(n: int, bits_each: int = 12, max_bits: int = 1 << 28) -> int:
    """A power of two: enough segments for n hashes, or as many as ``max_bits`` allows."""
    segments = 1
    while segments * SEGMENT_BITS < min(max_bits, bits_each * n):
        segments *= 2
    return segments


def segment_of(h: np.ndarray, segments: int) -> np.ndarray:
    if segments == 1:
        return np.zeros(len(h), np.int32)
    return (h >> np.uint64(65 - segments.bit_length())).astype(np.int32)


def probes(hashes: np.ndarray) -> np.ndarray:
    """Bit positions within the segment, a row for each hash."""
    low = hashes & np.uint64(0xFFFFFFFF)
    step = (low >> np.uint64(16)) | np.uint64(1)
    return ((low[:, None] + step[:, None] * np.arange(PROBES, dtype=np.uint64)) & np.uint64(SEGMENT_BITS - 1)).astype(np.int64)


def contains(bits: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Whether the filter (segments, bytes) may hold each of the hashes (unsigned)."""
    at = segment_of(h, len(bits)).astype(np.int64)[:, None] * SEGMENT_BITS + probes(h)
    return ((bits.ravel()[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1).all(axis=1)


#: Into how many parts, at most, hashes are dealt to build a filter, and how many a task holds before it sends them.
PARTS, HELD = 1024, 500_000


def packed(arrays: Iterator[np.ndarray], segments: int, most: int = 2) -> Iterator[pa.RecordBatch]:
    """Rows (part, hashes): ascending hashes as bytes, each ``most`` times at most, by part of the segments."""
    held: list[np.ndarray] = []
    for h in arrays:
        held.append(h)
        if sum(map(len, held)) >= HELD:
            yield _pack(np.concatenate(held), segments, most)
            held = []
    if held:
        yield _pack(np.concatenate(held), segments, most)


def _pack(h: np.ndarray, segments: int, most: int) -> pa.RecordBatch:
    values, count = np.unique(h, return_counts=True)
    values = np.repeat(values, np.minimum(count, most))
    parts = min(segments, PARTS)
    edges = np.searchsorted(segment_of(values, segments).astype(np.int64) * parts // segments, np.arange(parts + 1))
    some = np.flatnonzero(np.diff(edges))
    pieces = [values[edges[i] : edges[i + 1]].tobytes() for i in some.tolist()]
    return pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(pieces, pa.binary())], ["part", "hashes"])


def build(hashes: DataFrame, segments: int, times: int) -> np.ndarray:
    """Filter (segments, SEGMENT_BITS / 8) of the hashes seen ``times`` times (1 or 2), from rows of :func:`packed`.

    For 2 a segment has two filters, of those seen once and of those seen again.
    """

    def fill(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filters: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for piece in (x.as_buffer() for batch in batches for x in batch.column("hashes")):
            h = np.frombuffer(piece, np.uint64)
            segment = segment_of(h, segments)
            starts = np.flatnonzero(np.diff(segment, prepend=-1))
            for lo, hi in zip(starts.tolist(), [*starts[1:].tolist(), len(h)], strict=True):
                once, twice = filters.setdefault(int(segment[lo]), (np.zeros(SEGMENT_BITS, bool), np.zeros(SEGMENT_BITS, bool)))
                values, count = np.unique(h[lo:hi], return_counts=True)
                at = probes(values)
                twice[at[(count > 1) | once[at].all(axis=1)].ravel()] = True
                once[at.ravel()] = True
        for k, pair in filters.items():
            if (wanted := pair[times - 1]).any():
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([np.packbits(wanted).tobytes()], pa.binary())], ["segment", "bits"])

    found = np.zeros((segments, SEGMENT_BITS // 8), np.uint8)
    parts = min(segments, int(hashes.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    with without_shuffle_files(hashes.sparkSession):
        rows = hashes.repartition(parts, "part").mapInArrow(fill, "segment int, bits binary").collect()  # segments * 8 KB at most
    for k, bits in rows:
        found[k] = np.frombuffer(bits, np.uint8)
    return found


def of_keys(keys: DataFrame, column: str) -> np.ndarray:
    """Filter of the 64-bit values of ``column``."""
    keys = keys.select(column).where(f"{column} is not null")
    segments = segments_for(keys.count())

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from packed((batch.column(0).to_numpy().view(np.uint64) for batch in batches), segments, 1)

    return build(keys.mapInArrow(rows, PACKED), segments, 1)
