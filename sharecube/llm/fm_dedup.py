"""Repeated passages by compressed FM-indexes.

Passages of ``length`` words that also start in a document of smaller id go. Candidates are the contexts of
:mod:`sharecube.llm.anchors`, in words. A shard indexes all contexts of its classes: a wavelet matrix over the
Burrows-Wheeler transform, with packed bits and counts by 64-bit word, and the smallest document of every suffix
for range minima. The same contexts are then streamed against it: backward search extends matches to the left as
long as the range holds a smaller document (matching statistics); the outermost matches of ``length`` words or more
bound the interval that is reported. All windows of a context hold its anchor, so their union has no gap.

A context that occurs more than once is one row with its smallest document: every other document loses all of it.

Edge cases: a null or blank text has no words; texts under ``length`` words stay; null ids stand after all others
and not before each other; rows of one id are one document; an empty table gives an empty result.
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

#: Contexts that a shard indexes, about, and lanes that search at once.
SHARD_ROWS = 4_000
LANES = 1 << 14


def suffix_order(symbols: np.ndarray) -> np.ndarray:
    """Suffix array by prefix tripling (or doubling, if three ranks do not fit a key); the last symbol is unique."""
    n, k = len(symbols), 1
    bits = int(n + 1).bit_length()
    together = 3 if 3 * bits <= 63 else 2
    rank = symbols.astype(np.int64) + 1
    while True:
        key = rank << (bits * (together - 1))
        for j in range(1, together):
            key[: max(n - k * j, 0)] |= rank[k * j :] << (bits * (together - 1 - j))
        order = np.argsort(key)
        key = key[order]
        fresh = np.cumsum(np.concatenate([[1], key[1:] != key[:-1]]))
        rank = np.empty(n, np.int64)
        rank[order] = fresh
        k *= together
        if fresh[-1] == n or k >= n:
            return order


#: The bits below each place of a word.
BELOW = np.array([(1 << i) - 1 for i in range(64)], np.uint64)


class WaveletMatrix:
    """Ranks of symbols in a sequence, by one packed bit vector a level."""

    def __init__(self, sequence: np.ndarray, n_symbols: int):
        self.levels = max(1, int(n_symbols - 1).bit_length())
        self.bits, self.counts, self.zeros = [], [], []
        now = sequence
        for level in range(self.levels - 1, -1, -1):
            bit = ((now >> level) & 1).astype(bool)
            packed = np.packbits(bit, bitorder="little")
            words = np.zeros(len(now) // 64 + 1, np.uint64)
            words.view(np.uint8)[: len(packed)] = packed
            self.bits.append(words)
            self.counts.append(np.concatenate([[0], np.cumsum(np.bitwise_count(words), dtype=np.int64)]).astype(np.int32))
            self.zeros.append(np.int32(len(now) - bit.sum()))
            now = np.concatenate([now[~bit], now[bit]])
        self.first = self._descend(np.arange(n_symbols, dtype=np.int32), np.zeros(n_symbols, np.int32))

    def _descend(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        for j, level in enumerate(range(self.levels - 1, -1, -1)):
            block = at >> 6
            ones = np.bitwise_count(self.bits[j][block] & BELOW[at & 63]).astype(np.int32)
            ones += self.counts[j][block]
            at = np.where(symbol & (1 << level), ones + self.zeros[j], at - ones)
        return at

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before each place."""
        return self._descend(symbol, at) - self.first[symbol]


class FMIndex:
    """Backward search with the smallest document of a range."""

    def __init__(self, symbols: np.ndarray, document: np.ndarray):
        self.n = len(symbols)
        order = suffix_order(symbols)
        n_symbols = int(symbols.max()) + 1
        self.before = np.concatenate([[0], np.cumsum(np.bincount(symbols, minlength=n_symbols))])
        self.wavelet = WaveletMatrix(symbols[order - 1], n_symbols)
        self.least = [document[order].astype(np.int32)]
        while (step := 1 << (len(self.least) - 1)) * 2 <= self.n:
            last = self.least[-1]
            self.least.append(np.minimum(last[:-step], last[step:]))

    def extend(self, symbol: np.ndarray, lo: np.ndarray, hi: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        symbol = symbol.astype(np.int32)
        ranks = self.wavelet.rank(np.concatenate([symbol, symbol]), np.concatenate([lo, hi]).astype(np.int32))
        base = self.before[symbol]
        return base + ranks[: len(symbol)], base + ranks[len(symbol) :]

    def smallest(self, lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
        """Smallest document in [lo, hi), none empty."""
        level = np.frexp((hi - lo).astype(np.float64))[1] - 1
        out = np.empty(len(lo), np.int32)
        for j in np.unique(level).tolist():
            at = np.flatnonzero(level == j)
            out[at] = np.minimum(self.least[j][lo[at]], self.least[j][hi[at] - (1 << j)])
        return out


def outermost(index: FMIndex, symbols: np.ndarray, start: np.ndarray, size: np.ndarray, document: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """First and last offset, in each context, of a window that a smaller document holds (-1: none).

    The first is looked for from the left, and the last, only where there is a first, from the right.
    """
    first, last = np.full(len(start), -1), np.full(len(start), -1)
    for from_right, found in ((False, first), (True, last)):
        rows = np.flatnonzero((size >= length) if not from_right else (first >= 0))
        for lo in range(0, len(rows), LANES):
            some = rows[lo : lo + LANES]
            found[some] = _search(index, symbols, start[some], size[some], document[some], length, from_right)
    return first, last


def _search(index: FMIndex, symbols: np.ndarray, start: np.ndarray, size: np.ndarray, document: np.ndarray, length: int, from_right: bool) -> np.ndarray:
    """One lane a context: match backwards from the end of a window; where that fails, go on to the next window.

    Past the place of failure from the left: every window up to there holds what was not found. One down from the right.
    """
    found = np.full(len(start), -1)
    end = size.copy() if from_right else np.full(len(start), length)
    at, lo, hi = end.copy(), np.zeros(len(start), np.int64), np.full(len(start), index.n)
    live = np.arange(len(start))
    while len(live):
        new_lo, new_hi = index.extend(symbols[start[live] + at[live] - 1], lo[live], hi[live])
        some = new_hi > new_lo
        good = some.copy()
        good[some] = index.smallest(new_lo[some], new_hi[some]) < document[live[some]]
        went, stuck = live[good], live[~good]
        lo[went], hi[went] = new_lo[good], new_hi[good]
        at[went] -= 1
        done = went[end[went] - at[went] == length]
        found[done] = at[done]
        end[stuck] = end[stuck] - 1 if from_right else at[stuck] + length
        at[stuck], lo[stuck], hi[stuck] = end[stuck], 0, index.n
        closed = np.zeros(len(start), bool)
        closed[done] = True
        closed[stuck[(end[stuck] < length) | (end[stuck] > size[stuck])]] = True
        live = live[~closed[live]]
    return found


def search_shard(units: list[bytes], document: np.ndarray, gram: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray]:
    """Index the contexts (64-bit words) and stream those against the index whose class has a smaller document."""
    n = len(units)
    size = np.array([len(u) // 8 for u in units])
    words, dense = np.unique(np.frombuffer(b"".join(units), np.uint64), return_inverse=True)
    start = np.cumsum(size + 1) - size - 1
    symbols = np.empty(int((size + 1).sum()), np.int64)
    symbols[start + size] = np.arange(n)  # every context ends in a symbol of its own
    symbols[textscan.expand(start, size)] = dense + n
    rank = np.unique(document, return_inverse=True)[1]
    classes = np.unique(gram, return_inverse=True)[1]
    least = np.full(n, n)
    np.minimum.at(least, classes, rank)
    asked = np.flatnonzero((rank > least[classes]) & (size >= length))
    first, last = np.full(n, -1), np.full(n, -1)
    index = FMIndex(symbols, np.repeat(rank, size + 1))
    first[asked], last[asked] = outermost(index, symbols, start[asked], size[asked], rank[asked], length)
    return first, last


def repeated_spans(docs: DataFrame, *, length: int = 50) -> DataFrame:
    """(row, begin, end) in words: windows of ``length`` that also start in a smaller document."""
    shape = anchors.Shape(length, max(2, length // 2), True)
    found = anchors.repeated(docs, shape)
    contexts = anchors.contexts_of(found)
    several = anchors.of_several(contexts)
    rows = several.count()

    def shard(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if (table := anchors.whole(batches)) is None:
            return
        first, last = search_shard(table.column("units").to_pylist(), table.column("least").to_numpy(), table.column("gram").to_numpy(), length)
        before = table.column("before").to_numpy().astype(np.int64)
        out = pa.table({"gram": table.column("gram"), "context": table.column("context"), "lo": pa.array((first - before).astype(np.int32)), "hi": pa.array((last + length - before).astype(np.int32))})
        yield from out.filter(pa.array(first >= 0)).to_batches()

    schema = "gram long, context binary, lo int, hi int"
    if rows:
        searched = anchors.fetch(docs, several, shape).repartition(-(-rows // SHARD_ROWS), "gram").mapInArrow(shard, schema)
    else:
        searched = docs.sparkSession.createDataFrame([], schema)
    spans = contexts.join(searched, ["gram", "context"], "left").where("n > 1 or lo is not null")
    spans = materialize(spans.select("gram", "context", "least", "lo", "hi"), "intervals")
    later = F.col("doc") > F.col("least")
    begin = anchors.part("pos") + F.when(later, -anchors.part("before")).otherwise(F.col("lo"))
    end = anchors.part("pos") + F.when(later, anchors.part("after")).otherwise(F.col("hi"))
    return found.join(spans, ["gram", "context"]).select("row", begin.alias("begin"), end.alias("end")).where(F.col("end") - F.col("begin") >= length)


def _cut(batch: pa.RecordBatch, with_text: bool) -> pa.RecordBatch:
    raw, at = textscan.utf8(batch.column("text"))
    begin, end, of = textscan.words(raw, at)
    removed, digests, texts = [], [], []
    for i in range(batch.num_rows):
        text = raw[at[i] : at[i + 1]].tobytes()
        b, e = (begin[of[i] : of[i + 1]] - at[i]).tolist(), (end[of[i] : of[i + 1]] - at[i]).tolist()
        spans = anchors.merged(batch.column("spans"), i)
        edges = [0, *(x for s in spans for x in s), len(b)]
        kept = b" ".join(text[x:y] for lo, hi in zip(edges[::2], edges[1::2], strict=True) for x, y in zip(b[lo:hi], e[lo:hi], strict=True))
        removed.append(sum(y - x for x, y in spans))
        digests.append(hashlib.sha256(kept).hexdigest())
        if with_text:
            texts.append(kept.decode())
    columns = [batch.column("doc_id"), pa.array(np.diff(of), pa.int64()), pa.array(removed, pa.int64()), pa.array(digests, pa.string())]
    return pa.RecordBatch.from_arrays(columns + [pa.array(texts, pa.string())] * with_text, ["doc_id", "n_words", "n_removed", "kept_sha256"] + ["kept"] * with_text)


def dedup_passages(docs: DataFrame, *, length: int = 50, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """(doc_id, n_words, n_removed, kept_sha256[, kept]) of each row."""
    docs = anchors.with_row(two_columns(docs, id_col, text_col))
    with scratch():
        spans = materialize(repeated_spans(docs, length=length), "spans", stays=True)
    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + ", kept string" * with_text
    return anchors.remove(docs, spans, lambda batch: _cut(batch, with_text), schema)
