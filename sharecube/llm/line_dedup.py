"""Line deduplication with two Bloom filters and an exact second look.

A line's key is the line without blanks at its ends, ASCII letters lower-cased. First pass: 64-bit hashes of keys
(each once a document, at most twice a batch) go to the segment of the filters that their high bits name; a segment
holds two small bit arrays, for hashes seen once and seen twice. Only the second kind leaves the executors: at most
``max_bits`` bits, however large the input; beyond that size of corpus more lines are suspected, no result changes.
Second pass: only lines found in that filter are shuffled, as the key itself or, if that is longer, its SHA-256;
their documents are counted exactly (with map-side sums, so that a line in every document is no hot key), and the
first occurrence is chosen. Decisions return to their documents by an equi join.

Edge cases: a null or empty text is one empty line; empty keys never repeat; a document counts once for a key,
however often it holds it; repeated rows count as documents each, and as one place for the first occurrence (both
keep the line); null ids stand after all others in the order; an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.llm import bloom
from sharecube.llm.common import materialize, two_columns

#: Fixed value: what is stripped from both ends of a line.
BLANKS = b" \t\n\x0b\x0c\r"


def line_keys(text: str | None, min_chars: int) -> tuple[list[bytes], list[bytes | None]]:
    """(lines, their keys; None where the key is too short to count)."""
    lines = (text or "").encode().split(b"\n")
    keys = [x.strip(BLANKS).lower() for x in lines]
    return lines, [k if len(k) >= min_chars and (min_chars <= 1 or len(k.decode()) >= min_chars) and k else None for k in keys]


def exact(key: bytes) -> bytes:
    """What stands for a key in the exact look: itself, or 33 bytes that begin with one that no short key has."""
    return key if len(key) <= 32 else b"\n" + hashlib.sha256(key).digest()


def dedup_lines(
    docs: DataFrame,
    *,
    id_col: str = "doc_id",
    text_col: str = "text",
    min_docs: int = 2,
    keep: str = "first",
    min_chars: int = 1,
    bits_per_line: int = 12,
    max_bits: int = 1 << 28,
    keep_columns: tuple[str, ...] = (),
) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept, *keep_columns) of each row.

    Lines whose key occurs in ``min_docs`` documents or more go: in every document (``keep="none"``), or but for
    the first line of the first document that holds it (``keep="first"``).
    """
    if keep not in ("first", "none"):
        raise ValueError("keep is 'first' or 'none'")
    docs = two_columns(docs, id_col, text_col, keep_columns)
    n_lines = docs.agg(F.sum(F.length("text") - F.length(F.replace("text", F.lit("\n"))) + 1)).first()[0] or 1
    segments = bloom.segments_for(n_lines, bits_per_line, max_bits)

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def of_documents(batch: pa.RecordBatch) -> np.ndarray:
            found: list[int] = []
            for text in batch.column(0).to_pylist():
                found += map(xxhash.xxh64_intdigest, {k for k in line_keys(text, min_chars)[1] if k})
            return np.array(found, np.uint64)

        yield from bloom.packed(map(of_documents, batches), segments)

    bits = docs.sparkSession.sparkContext.broadcast(bloom.build(docs.select("text").mapInArrow(hashed, bloom.PACKED), segments, times=2))

    def suspects(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row: list[int] = []
            line: list[int] = []
            found: list[bytes] = []
            for i, text in enumerate(batch.column("text").to_pylist()):
                first: dict[bytes, int] = {}
                for j, k in enumerate(line_keys(text, min_chars)[1]):
                    if k:
                        first.setdefault(k, j)
                row += [i] * len(first)
                line += first.values()
                found += first.keys()
            h = np.fromiter(map(xxhash.xxh64_intdigest, found), np.uint64, len(found))
            hit = np.flatnonzero(bloom.contains(bits.value, h))
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id").take(pa.array(np.array(row, np.int64)[hit])),
                    batch.column("digest").take(pa.array(np.array(row, np.int64)[hit])),
                    pa.array([exact(found[x]) for x in hit.tolist()], pa.binary()),
                    pa.array(np.array(line, np.int32)[hit]),
                ],
                ["doc_id", "digest", "key", "line"],
            )

    placed = docs.withColumn("digest", F.xxhash64("text"))
    held = materialize(placed.select("doc_id", "digest", "text").mapInArrow(suspects, "doc_id long, digest long, key binary, line int"), "lines")
    place = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "digest", "line")
    repeated = held.groupBy("key").agg(F.count(F.lit(1)).alias("n"), F.min(place).alias("first")).where(F.col("n") >= min_docs)
    repeated = materialize(repeated, "repeated")  # a table: a join with an aggregate on its key could not split a hot line
    is_first = (place == F.col("first")) & F.lit(keep == "first")
    decided = (
        held.join(repeated, "key")
        .groupBy("doc_id", "digest")
        .agg(F.collect_set(F.when(~F.coalesce(is_first, F.lit(False)), F.col("key"))).alias("gone"), F.collect_set(F.when(F.coalesce(is_first, F.lit(False)), F.col("key"))).alias("but_first"))
    )
    match = placed["doc_id"].eqNullSafe(decided["doc_id"]) & placed["digest"].eqNullSafe(decided["digest"])
    joined = placed.join(decided, match, "left").select(placed["doc_id"], "text", "gone", "but_first", *keep_columns)

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total, dropped, kept = [], [], []
            columns = (batch.column(c).to_pylist() for c in ("text", "gone", "but_first"))
            for text, gone, but_first in zip(*columns, strict=True):
                lines, keys = line_keys(text, min_chars)
                total.append(len(lines))
                if not gone and not but_first:
                    dropped.append(0)
                    kept.append(text or "")
                    continue
                out, later, stay = set(gone or ()), set(), set(but_first or ())
                left = []
                for x, k in zip(lines, keys, strict=True):
                    e = exact(k) if k else None
                    if e is None or e not in out and e not in later:
                        left.append(x)
                    if e in stay:
                        later.add(e)
                dropped.append(len(lines) - len(left))
                kept.append(b"\n".join(left).decode())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(total, pa.int64()), pa.array(dropped, pa.int64()), pa.array(kept, pa.string()), *[batch.column(c) for c in keep_columns]], ["doc_id", "n_lines", "n_dropped", "kept", *keep_columns])

    return joined.mapInArrow(cut, "doc_id long, n_lines long, n_dropped long, kept string" + "".join(f", `{c}` string" for c in keep_columns))
