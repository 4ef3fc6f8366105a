"""Repeated substrings by a suffix array in ranges.

The suffixes that matter are those at the anchors of :mod:`sharecube.llm.anchors`. They are range-partitioned by
their leading bytes with sampled splitters; each range sorts its suffixes, and its reversed prefixes, by multikey
quicksort (eight bytes a key, ties refined by the next eight). Neighbours' common lengths tell which suffixes agree
up to any depth, and so which windows occur twice. Ranges overlap in nothing: all suffixes that share the leading
``gram`` bytes are in one range, so no match can cross a boundary.

Equal contexts are compared as one row with a count, so a text copied a million times is no larger than one pair.

Edge cases: a null text is empty; texts under ``length`` bytes stay; matches do not cross documents; repeated rows
repeat each other; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.llm import anchors, textscan
from sharecube.llm.common import materialize, scratch, two_columns

#: Suffixes that a range holds, about.
RANGE_ROWS = 20_000


def multikey_sort(rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, length shared with the row before in that order) of equally wide rows of bytes."""
    n, width = rows.shape
    wide = -(-width // 8) * 8
    padded = np.zeros((n, wide), np.uint8)
    padded[:, :width] = rows
    keys = padded.view(">u8").astype(np.uint64)
    order = np.arange(n)
    group = np.zeros(n, np.int64)
    tied = np.arange(n)
    for j in range(wide // 8):
        if len(tied) < 2:
            break
        by = np.lexsort((keys[order[tied], j], group[tied]))
        order[tied] = order[tied][by]
        key = keys[order[tied], j]
        fresh = np.ones(len(tied), bool)
        fresh[1:] = (group[tied][1:] != group[tied][:-1]) | (key[1:] != key[:-1])
        first = np.maximum.accumulate(np.where(fresh, np.arange(len(tied)), 0))
        group[tied] = tied[first]
        alone = fresh & np.append(fresh[1:], True)
        tied = tied[~alone]
    shared = np.zeros(n, np.int64)
    for lo in range(1, n, 4096):
        hi = min(n, lo + 4096)
        same = rows[order[lo:hi]] == rows[order[lo - 1 : hi - 1]]
        shared[lo:hi] = np.where(same.all(axis=1), width, same.argmin(axis=1))
    return order, shared


def repeated_windows(before: np.ndarray, units: list[bytes], shape: anchors.Shape) -> tuple[np.ndarray, np.ndarray]:
    """For each different context, the first and last offset of a window that another one also has (-1: none)."""
    n, reach, length = len(units), shape.reach, shape.length
    left, right = np.zeros((n, reach), np.uint8), np.zeros((n, length), np.uint8)
    size = np.array([len(u) for u in units])
    flat = np.frombuffer(b"".join(units), np.uint8)
    start = np.cumsum(size) - size
    for side, have, origin, step in ((left, before, start + before - 1, -1), (right, size - before, start + before, 1)):
        row = np.repeat(np.arange(n), have)
        place = textscan.expand(np.zeros(n, np.int64), have)
        side[row, place] = flat[origin[row] + step * place]
    after = size - before
    left_order, left_shared = multikey_sort(left)
    right_order, right_shared = multikey_sort(right)
    first, last = np.full(n, -1), np.full(n, -1)
    left_id, right_id = np.empty(n, np.int64), np.empty(n, np.int64)
    for offset in range(reach + 1):
        need_left, need_right = reach - offset, length - reach + offset
        left_id[left_order] = np.cumsum(left_shared < need_left) if need_left else 0
        right_id[right_order] = np.cumsum(right_shared < need_right)
        rows = np.flatnonzero((before >= need_left) & (after >= need_right))
        key = left_id[rows] * (n + 1) + right_id[rows]
        by = np.argsort(key, kind="stable")
        key, rows = key[by], rows[by]
        same = np.zeros(len(key) + 1, bool)
        same[1:-1] = key[1:] == key[:-1]
        hit = rows[same[1:] | same[:-1]]
        first[hit[first[hit] < 0]] = offset
        last[hit] = offset
    return first, last


def repeated_spans(docs: DataFrame, *, length: int = 200) -> DataFrame:
    """(row, begin, end): bytes of windows of ``length`` that also start elsewhere. docs has a row number."""
    shape = anchors.Shape(length, max(4, length // 2), False)
    found = anchors.repeated(docs, shape)
    contexts = anchors.contexts_of(found)
    several = anchors.of_several(contexts)
    rows = several.count()
    leading = F.substring(F.col("units"), F.col("before") + 1, F.lit(shape.gram))

    def sort_range(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if (table := anchors.whole(batches)) is None:
            return
        first, last = repeated_windows(table.column("before").to_numpy().astype(np.int64), table.column("units").to_pylist(), shape)
        out = pa.table(
            {
                "gram": table.column("gram"),
                "context": table.column("context"),
                "lo": pa.array((first - shape.reach).astype(np.int32)),
                "hi": pa.array((last - shape.reach + length).astype(np.int32)),
            }
        )
        yield from out.filter(pa.array(first >= 0)).to_batches()

    ends = contexts.where("n > 1").select("gram", "context", (-anchors.part("before")).alias("lo"), anchors.part("after").alias("hi"))
    if rows:
        texts = materialize(anchors.fetch(docs, several, shape), "suffixes")
        ranges = texts.repartitionByRange(-(-rows // RANGE_ROWS), leading)
        ends = ends.unionByName(ranges.mapInArrow(sort_range, "gram long, context binary, lo int, hi int"))
    spans = materialize(ends.groupBy("gram", "context").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")), "intervals")
    pos = anchors.part("pos")
    return found.join(spans, ["gram", "context"]).select("row", (pos + F.col("lo")).alias("begin"), (pos + F.col("hi")).alias("end"))


def _cut(batch: pa.RecordBatch, with_text: bool, keep: tuple[str, ...]) -> pa.RecordBatch:
    raw, at = textscan.utf8(batch.column("text"))
    lists = batch.column("spans")
    removed, runs, digests, texts = [], [], [], []
    for i in range(batch.num_rows):
        text = raw[at[i] : at[i + 1]].tobytes()
        spans = anchors.merged(lists, i)
        edges = [0, *(x for s in spans for x in s), len(text)]
        kept = b"".join(text[b:e] for b, e in zip(edges[::2], edges[1::2], strict=True))
        removed.append(len(text) - len(kept))
        runs.append(len(spans))
        digests.append(hashlib.sha256(kept).hexdigest())
        if with_text:
            texts.append(kept.decode("utf-8", "ignore"))
    columns = [batch.column("doc_id"), pa.array(np.diff(at), pa.int64()), pa.array(removed, pa.int64()), pa.array(runs, pa.int64()), pa.array(digests, pa.string())]
    names = ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"]
    columns += [pa.array(texts, pa.string())] * with_text + [batch.column(c) for c in keep]
    return pa.RecordBatch.from_arrays(columns, names + ["kept"] * with_text + list(keep))


def dedup_substrings(docs: DataFrame, *, length: int = 200, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False, keep_columns: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, n_bytes, n_removed, n_spans, kept_sha256[, kept], *keep_columns) of each row.

    ``kept`` is the remaining bytes as text, without what is left of characters that were cut through.
    """
    docs = anchors.with_row(two_columns(docs, id_col, text_col, keep_columns))
    with scratch():
        spans = materialize(repeated_spans(docs, length=length), "spans", stays=True)
    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + ", kept string" * with_text + "".join(f", `{c}` string" for c in keep_columns)
    return anchors.remove(docs, spans, lambda batch: _cut(batch, with_text, keep_columns), schema, keep_columns)
