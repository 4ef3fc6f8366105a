"""Where documents may repeat: content-chosen anchors, classes of equal anchors, and their contexts.

A unit is a byte or a word. Of the grams of ``gram`` units in a window of ``length`` units, those of least hash
are anchors: equal windows have equal anchors at equal places. So a window that repeats lies in the contexts of
two anchors with the same gram: ``length - gram`` units before the anchor and ``length`` units from it on. About
``2 / (length - gram + 2)`` of all places are anchors, and only those whose gram repeats (by a Bloom filter of
grams seen twice, so some that do not) leave their task.

Contexts are told apart by a 64-bit hash of the gram and 128 bits of a cryptographic hash of the whole context. Equal
contexts are one row; only contexts whose class holds several different ones are compared unit by unit, by the
operators. Windows of up to 65,535 units can be asked for, in texts of up to 2^31 bytes.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.llm import bloom, textscan
from sharecube.llm.common import materialize

#: Stands for a null id: after all others.
NO_ID = (1 << 63) - 1


@dataclass(frozen=True)
class Shape:
    """What repeats: windows of ``length`` units, found by grams of ``gram``."""

    length: int
    gram: int
    by_word: bool

    def __post_init__(self) -> None:
        if not 1 < self.gram <= self.length < 1 << 16:
            raise ValueError("a window has from 2 to 65,535 units")

    @property
    def reach(self) -> int:
        return self.length - self.gram

    def units(self, raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(units of all texts, n+1 offsets): bytes, or 64-bit hashes of words."""
        if not self.by_word:
            return raw, at
        begin, end, offsets = textscan.words(raw, at)
        return textscan.word_hash(raw, begin, end), offsets


def _sliding(values: np.ndarray, width: int, f: np.ufunc) -> np.ndarray:
    """f over every ``width`` neighbours, from running values within blocks, forwards and backwards."""
    n = len(values)
    if n < width:
        return values[:0]
    padded = np.full(-(-n // width) * width, values[-1], values.dtype)
    padded[:n] = values
    blocks = padded.reshape(-1, width)
    forward = f.accumulate(blocks, axis=1).ravel()
    backward = f.accumulate(blocks[:, ::-1], axis=1)[:, ::-1].ravel()
    return f(backward[: n - width + 1], forward[width - 1 : n])


def digests(units: np.ndarray, begin: np.ndarray, end: np.ndarray, before: np.ndarray) -> pa.Array:
    """128 bits of a cryptographic hash of each context, and of the anchor's place in it."""
    size, view = units.itemsize, memoryview(np.ascontiguousarray(units)).cast("B")
    found = [hashlib.blake2b(view[size * b : size * e], digest_size=16).digest() for b, e in zip(begin.tolist(), end.tolist(), strict=True)]
    raw = np.frombuffer(b"".join(found), np.uint64).reshape(-1, 2).copy()
    raw[:, 0] ^= textscan.mix(before.astype(np.uint64))
    offsets = np.arange(len(found) + 1, dtype=np.int32) * 16
    return pa.Array.from_buffers(pa.binary(), len(found), [None, pa.py_buffer(offsets), pa.py_buffer(raw)])


def find(units: np.ndarray, at: np.ndarray, shape: Shape) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(places of anchors, their grams' hashes, prefix sums of the units). One field is enough to choose them."""
    sums = textscan.prefix_sums(units)
    n, k, reach = len(units), shape.gram, shape.reach
    if n < shape.length:
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), sums
    gram = textscan.field_hash(sums, slice(0, n - k + 1), slice(k, n + 1), 0) + np.uint64(1)
    gram *= np.uint64(0xD6E8FEB86659FD93)
    gram ^= gram >> np.uint64(32)
    least = _sliding(gram, reach + 1, np.minimum)
    fits = np.zeros(len(least), bool)
    room = np.diff(at) - shape.length + 1
    some = np.flatnonzero(room > 0)
    edge = np.zeros(len(least) + 1, np.int64)
    np.add.at(edge, at[:-1][some], 1)
    np.add.at(edge, at[:-1][some] + room[some], -1)
    fits = np.cumsum(edge[:-1]) > 0
    least[~fits] = 0
    around = np.concatenate([np.zeros(reach, np.uint64), least, np.zeros(reach, np.uint64)])
    chosen = np.flatnonzero((_sliding(around, reach + 1, np.maximum) == gram) & (gram != 0))
    return chosen, textscan.span_hash(sums, chosen, chosen + k), sums


def repeated(docs: DataFrame, shape: Shape) -> DataFrame:
    """Occurrences (row, doc, place, gram, context) of anchors whose gram may repeat.

    ``docs`` has row, doc_id and text. place packs where the anchor is in its text, and how many units of context
    stand before it and from it on; see :func:`part`. doc is the id, NO_ID for null.
    """
    size = docs.agg(F.sum(F.length("text"))).first()[0] or 0
    segments = bloom.segments_for(2 * size // (shape.reach * (6 if shape.by_word else 1)) + 1)

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        texts = (shape.units(*textscan.utf8(batch.column("text"))) for batch in textscan.slices(batches))
        yield from bloom.packed((find(units, at, shape)[1] for units, at in texts), segments)

    bits = docs.sparkSession.sparkContext.broadcast(bloom.build(docs.select("text").mapInArrow(hashed, bloom.PACKED), segments, times=2))

    def occurrences(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            units, at = shape.units(*textscan.utf8(batch.column("text")))
            place, gram, sums = find(units, at, shape)
            hit = bloom.contains(bits.value, gram)
            place, gram = place[hit], gram[hit]
            row = np.searchsorted(at, place, "right") - 1
            begin = np.maximum(at[row], place - shape.reach)
            end = np.minimum(at[row + 1], place + shape.length)
            context = digests(units, begin, end, place - begin)
            packed = ((place - at[row]) << 32) | ((place - begin) << 16) | (end - place)
            yield pa.RecordBatch.from_arrays(
                [batch.column("row").take(pa.array(row)), batch.column("doc_id").fill_null(NO_ID).take(pa.array(row)), pa.array(packed), pa.array(gram.view(np.int64)), context],
                ["row", "doc", "place", "gram", "context"],
            )

    return materialize(docs.mapInArrow(occurrences, "row long, doc long, place long, gram long, context binary"), "anchors")


def part(name: str):
    """pos, before or after of the column place."""
    shift, bits = {"pos": (32, 31), "before": (16, 16), "after": (0, 16)}[name]
    return F.shiftright("place", shift).bitwiseAND(F.lit((1 << bits) - 1)).cast("int")


def contexts_of(found: DataFrame) -> DataFrame:
    """(gram, context, n, row, place, least): each different context with one of its occurrences and its least doc."""
    one = (F.count(F.lit(1)).alias("n"), F.first("row").alias("row"), F.first("place").alias("place"), F.min("doc").alias("least"))
    return materialize(found.groupBy("gram", "context").agg(*one), "contexts")


def of_several(contexts: DataFrame) -> DataFrame:
    """The contexts whose class has more than one."""
    classes = contexts.groupBy("gram").agg(F.count(F.lit(1)).alias("different")).where("different > 1").select("gram")
    classes = materialize(classes, "classes")  # a table: a join with an aggregate on its key could not split a hot class
    return materialize(contexts.join(classes, "gram"), "several")


def with_row(docs: DataFrame) -> DataFrame:
    """Rows are told apart by a hash of doc_id and text."""
    return docs.withColumn("row", F.xxhash64("doc_id", "text"))


def maybe(docs: DataFrame, bits, held: bool) -> DataFrame:
    """Rows that the broadcast filter may hold, or those that it surely does not."""

    def pick(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = bloom.contains(bits.value, batch.column("row").to_numpy().view(np.uint64))
            yield batch.filter(pa.array(found == held))

    return docs.mapInArrow(pick, docs.schema)


def fetch(docs: DataFrame, wanted: DataFrame, shape: Shape) -> DataFrame:
    """``wanted`` (gram, context, row, place, least) as (gram, context, before, least, units)."""
    bits = docs.sparkSession.sparkContext.broadcast(bloom.of_keys(wanted, "row"))
    by_row = wanted.groupBy("row").agg(F.collect_list(F.struct("place", "gram", "context", "least")).alias("at"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            units, offset = shape.units(*textscan.utf8(batch.column("text")))
            lists = batch.column("at")
            flat = lists.flatten()
            of = np.repeat(np.arange(batch.num_rows), lists.value_lengths().to_numpy())
            packed = flat.field("place").to_numpy()
            before, after = (packed >> 16) & 0xFFFF, packed & 0xFFFF
            place = offset[of] + (packed >> 32)
            pieces = [units[b:e].tobytes() for b, e in zip((place - before).tolist(), (place + after).tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([flat.field("gram"), flat.field("context"), pa.array(before.astype(np.int32)), flat.field("least"), pa.array(pieces, pa.binary())], ["gram", "context", "before", "least", "units"])

    some = maybe(docs.select("row", "text"), bits, True).join(by_row, "row")
    # copies of a row with one id would send its contexts twice: the operators drop repeats
    return some.select("text", "at").mapInArrow(cut, "gram long, context binary, before int, least long, units binary")


def whole(batches: Iterator[pa.RecordBatch]) -> pa.Table | None:
    """All rows of a partition of :func:`fetch`, each context once; None where there are none."""
    held = [b for b in batches if b.num_rows]
    if not held:
        return None
    table = pa.Table.from_batches(held)
    first = np.unique(np.array(table.column("context").to_pylist(), "S16"), return_index=True)[1]
    return table.take(pa.array(np.sort(first))) if len(first) < table.num_rows else table


def remove(docs: DataFrame, spans: DataFrame, cut: Callable[[pa.RecordBatch], pa.RecordBatch], schema: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """Apply ``cut`` to batches of doc_id, text and spans: a list of [begin, end), null where there is none.

    ``spans`` is (row, begin, end). Only texts that may have spans are shuffled.
    """
    bits = docs.sparkSession.sparkContext.broadcast(bloom.of_keys(spans.select("row").distinct(), "row"))
    by_row = spans.groupBy("row").agg(F.collect_list(F.struct("begin", "end")).alias("spans"))
    joined = maybe(docs, bits, True).join(by_row, "row", "left").select("doc_id", "text", "spans", *keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            yield cut(batch)

    def untouched(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            rest = batch.filter(pa.array(~bloom.contains(bits.value, batch.column("row").to_numpy().view(np.uint64))))
            if rest.num_rows:
                none = pa.nulls(rest.num_rows, pa.list_(pa.struct({"begin": pa.int32(), "end": pa.int32()})))
                yield cut(pa.RecordBatch.from_arrays([rest.column("doc_id"), rest.column("text"), none, *[rest.column(c) for c in keep]], ["doc_id", "text", "spans", *keep]))

    return joined.mapInArrow(run, schema).unionByName(docs.mapInArrow(untouched, schema))


def merged(spans: pa.Array, row: int) -> list[tuple[int, int]]:
    """The row's spans joined where they touch, in order."""
    if not spans[row].is_valid:
        return []
    out: list[list[int]] = []
    for b, e in sorted((x["begin"], x["end"]) for x in spans[row].as_py()):
        if out and b <= out[-1][1]:
            out[-1][1] = max(out[-1][1], e)
        else:
            out.append([b, e])
    return [(b, e) for b, e in out]
