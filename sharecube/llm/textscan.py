"""Vectorised scans over UTF-8 texts laid end to end: hashes of spans, words, and slices of about equal size."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

#: Hashes of spans are two polynomials over the field of this prime, each with a base and byte values of its own.
PRIME = np.uint64((1 << 31) - 1)
_BASES = (1_290_487_219, 786_433_151)
_BYTES = np.random.default_rng(20240607).integers(1, int(PRIME), (2, 256), dtype=np.uint64)
_powers = [np.ones(1, np.uint64) for _ in range(4)]


def powers(n: int, field: int) -> tuple[np.ndarray, np.ndarray]:
    """The first n powers of a field's base and of its inverse."""
    if len(_powers[2 * field]) < n:
        for i, base in enumerate((_BASES[field], pow(_BASES[field], -1, int(PRIME)))):
            x = np.ones(1, np.uint64)
            while len(x) < max(n, 1 << 19):
                x = np.concatenate([x, x * np.uint64(pow(base, len(x), int(PRIME))) % PRIME])
            _powers[2 * field + i] = x
    return _powers[2 * field][:n], _powers[2 * field + 1][:n]


def mix(h: np.ndarray) -> np.ndarray:
    """A bijection that spreads every bit of a 64-bit hash."""
    h = h ^ (h >> np.uint64(33))
    h *= np.uint64(0xFF51AFD7ED558CCD)
    h ^= h >> np.uint64(33)
    h *= np.uint64(0xC4CEB9FE1A85EC53)
    h ^= h >> np.uint64(33)
    return h


def prefix_sums(values: np.ndarray) -> np.ndarray:
    """Prefix sums, a row for each field, from which :func:`span_hash` takes the hash of any span of ``values``.

    Values are bytes, or 64-bit hashes whose halves go to one field each.
    """
    out = np.zeros((2, len(values) + 1), np.uint64)
    for field in range(2):
        v = _BYTES[field][values] if values.dtype == np.uint8 else (values >> np.uint64(33 * field)) & PRIME
        np.cumsum(v * powers(len(values), field)[0] % PRIME, out=out[field, 1:])
    return out


def field_hash(sums: np.ndarray, start: np.ndarray | slice, end: np.ndarray | slice, field: int) -> np.ndarray:
    """One field's polynomial of the spans, whatever their place."""
    inverse = powers(sums.shape[1], field)[1]
    return (sums[field, end] - sums[field, start]) % PRIME * inverse[start] % PRIME


def span_hash(sums: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """64-bit hashes of the spans, by content and length alone."""
    h = field_hash(sums, start, end, 0) | (field_hash(sums, start, end, 1) << np.uint64(31))
    return mix(h + (end - start).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))


#: A word of so many bytes at most is told by them, as two 64-bit words.
SHORT = 16
_MASK = np.array([(1 << 8 * i) - 1 for i in range(9)], np.uint64)


def word_keys(raw: np.ndarray, start: np.ndarray, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The first and the next eight bytes of each span, as numbers; zero where a span has no more."""
    padded = np.zeros(len(raw) + 16, np.uint8)
    padded[: len(raw)] = raw
    eight = np.ndarray(len(raw) + 9, np.uint64, padded, strides=(1,))
    return eight[start] & _MASK[np.minimum(length, 8)], eight[np.minimum(start + 8, len(raw))] & _MASK[np.clip(length - 8, 0, 8)]


def word_hash(raw: np.ndarray, start: np.ndarray, end: np.ndarray, keys: tuple[np.ndarray, np.ndarray] | None = None) -> np.ndarray:
    """64-bit hashes of spans that are mostly short, by content alone: mixed where short, else :func:`span_hash`."""
    length = end - start
    one, two = keys or word_keys(raw, start, length)
    h = mix(one + mix(two + length.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93)))
    long = np.flatnonzero(length > SHORT)
    if len(long):
        size = length[long]
        stop = np.cumsum(size)
        h[long] = span_hash(prefix_sums(raw[expand(start[long], size)]), stop - size, stop)
    return h


def same_spans(raw: np.ndarray, start: np.ndarray, length: np.ndarray, other: np.ndarray, other_start: np.ndarray, other_length: np.ndarray) -> np.ndarray:
    """Whether each span of ``raw`` has the bytes of its span of ``other``."""
    same = length == other_length
    some = np.flatnonzero(same)
    differ = raw[expand(start[some], length[some])] != other[expand(other_start[some], length[some])]
    if differ.any():
        same[np.repeat(some, length[some])[differ]] = False
    return same


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes laid end to end, n+1 offsets) of a string column; null is empty."""
    column = column.cast(pa.large_string()) if not pa.types.is_large_string(column.type) else column
    if column.null_count:
        column = column.fill_null("")
    _, offsets, data = column.buffers()
    at = np.frombuffer(offsets, np.int64)[column.offset : column.offset + len(column) + 1]
    raw = np.frombuffer(data, np.uint8)[at[0] : at[-1]] if data is not None and len(column) else np.zeros(0, np.uint8)
    return raw, at - at[0] if len(column) else np.zeros(1, np.int64)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = 500_000) -> Iterator[pa.RecordBatch]:
    """The batches again, cut to about ``most`` bytes of text (or of binary values) each, one row at least."""
    for batch in batches:
        if not batch.num_rows:
            continue
        at = np.concatenate([[0], np.cumsum(pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy().astype(np.int64))])
        lo = 0
        while lo < batch.num_rows:
            hi = max(lo + 1, int(np.searchsorted(at, at[lo] + most, "right")) - 1)
            yield batch.slice(lo, hi - lo)
            lo = hi


def lower_ascii(raw: np.ndarray) -> np.ndarray:
    return np.where((raw >= 65) & (raw <= 90), raw + np.uint8(32), raw)


def words(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, end, n+1 offsets into them by text) of the maximal runs without space and U+0009 to U+000D."""
    if not len(raw):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    solid = ~((raw == 32) | ((raw >= 9) & (raw <= 13)))
    first = solid.copy()
    first[1:] &= ~solid[:-1]
    edges = at[1:-1][at[1:-1] < len(raw)]
    first[edges] = solid[edges]
    last = solid.copy()
    last[:-1] &= ~solid[1:]
    last[edges[edges > 0] - 1] = solid[edges[edges > 0] - 1]
    start = np.flatnonzero(first)
    return start, np.flatnonzero(last) + 1, np.searchsorted(start, at)


def expand(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    """start[i], start[i]+1, ... (count[i] of them) for every i, laid end to end."""
    ends = np.cumsum(count)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - count), count)
