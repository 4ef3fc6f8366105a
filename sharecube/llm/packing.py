"""Packing documents into sequences by lexical retrieval.

Texts are tokenized once and written; document frequencies and the mean length are taken over all of them. Documents
are then dealt to shards by lexical similarity: of a document's different tokens ``MARKS`` are drawn, each the first
in an order of all tokens that is the same for all documents (minwise hashing), and the drawn tokens, in turn, are the
key of a range partition. Two documents begin with the same token with a chance of their Jaccard similarity, however
large the corpus, so copies and near copies share a shard; the README has measured recall. A task cuts its range into shards of ``shard_bytes`` of ids, so that memory is bounded whatever falls into a range, and
a group of copies larger than a shard fills several.

Only ids go to the shards, which count terms again: term lists beside them would double what is shuffled.

A shard keeps an inverted index with impacts, of idf and mean length of the whole corpus. A window begins with a seed
document; the index ranks the unused documents by BM25 of all the seed's tokens, and the best fill the window. A
document that does not fit is cut, and its rest seeds the next window; when no neighbour is left, the next unused
document fills on and is the seed. What a shard leaves of a window begins the first window of the range's next shard;
at the end of a range it is cut into sequences of powers of two: nothing is padded.

Edge cases: null and empty texts are the final id alone; documents may be longer than a window or a shard; repeated
rows are packed each; rows with a null id are packed like others; ties go to the earlier document of the shard, which
are in order of their keys; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

import functools
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.llm import textscan
from sharecube.llm.bpe import LowerCasedWords, loaded
from sharecube.llm.common import materialize, two_columns

#: Tokens that are drawn of a document for the key of its shard, and shards that a range holds, about.
MARKS, SHARDS_IN_RANGE = 4, 2
#: Neighbours that are sorted at once.
FIRST = 64
#: A token of one in so many documents of a shard, or more, has a row of impacts beside its postings.
DENSE = 16
#: Bytes of ids that are looked at together.
SLICE = 4_000_000


class Bm25:
    """Impact-weighted postings of a shard; without ``idf`` and ``mean`` by its own statistics."""

    def __init__(self, length: np.ndarray, doc: np.ndarray, term: np.ndarray, tf: np.ndarray, idf: np.ndarray | None = None, mean: float | None = None, k1: float = 1.2, b: float = 0.75):
        n = len(length)
        self.n = n
        self.by_doc = np.searchsorted(doc, np.arange(n + 1))
        by = np.argsort(term, kind="stable")
        terms, first = np.unique(term[by], return_index=True)
        self.first = np.append(first, len(term))
        self.df = np.diff(self.first)
        self.place = np.searchsorted(terms, term)
        weight = np.log1p((n - self.df + 0.5) / (self.df + 0.5)) if idf is None else idf[terms]
        norm = k1 * (1 - b + b * length / max(length.mean() if mean is None else mean, 1e-9))
        impact = weight[self.place] * tf * (k1 + 1) / (tf + norm[doc])
        self.posting, self.impact = doc[by], impact[by]
        often = np.flatnonzero(self.df * DENSE > n)  # their impacts as rows, DENSE times the postings at most
        self.row = np.full(len(terms), -1)
        self.row[often] = np.arange(len(often))
        at = textscan.expand(self.first[often], self.df[often])
        self.rows = np.zeros((len(often), n))
        self.rows[np.repeat(np.arange(len(often)), self.df[often]), self.posting[at]] = self.impact[at]

    def scores(self, seed: int, unused: np.ndarray) -> np.ndarray:
        """BM25 of all the seed's terms for each unused document, 0 for others."""
        own = self.place[self.by_doc[seed] : self.by_doc[seed + 1]]
        own = own[self.df[own] > 1]  # of one document: only the seed has them
        row = self.row[own]
        own = own[row < 0]
        at = textscan.expand(self.first[own], self.df[own])
        score = np.bincount(self.posting[at], self.impact[at], self.n) + self.rows[row[row >= 0]].sum(axis=0)
        score[~unused] = 0
        return score

    def ranked(self, seed: int, unused: np.ndarray) -> np.ndarray:
        """Unused documents that share a term with the seed, best first, ties by number."""
        score = self.scores(seed, unused)
        found = np.flatnonzero(score)
        return found[np.argsort(-score[found], kind="stable")]

    def neighbours(self, seed: int, unused: np.ndarray) -> Iterator[int]:
        """The same one by one: few are asked for mostly, so these are sorted first."""
        score = self.scores(seed, unused)
        found = np.flatnonzero(score)
        if len(found) > 2 * FIRST:
            limit = np.partition(score[found], len(found) - FIRST)[len(found) - FIRST]
            for part in (found[score[found] > limit], found[score[found] == limit], found[score[found] < limit]):
                yield from part[np.argsort(-score[part], kind="stable")].tolist()
        else:
            yield from found[np.argsort(-score[found], kind="stable")].tolist()


def term_counts(ids: np.ndarray, offset: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(document, term, how often) by document and term."""
    row = np.repeat(np.arange(len(offset) - 1, dtype=np.int64), np.diff(offset))
    pair, tf = np.unique((row << 32) | ids, return_counts=True)
    return pair >> 32, pair & 0xFFFFFFFF, tf


def order_by_retrieval(index: Bm25, lengths: np.ndarray, window: int, filled: int = 0) -> list[int]:
    """Documents in the order in which they fill windows, the first of which holds ``filled`` tokens already.

    ``lengths`` are what documents take of a window.
    """
    n, length = index.n, lengths
    unused = np.ones(n, bool)
    order: list[int] = []
    next_free, queue = 0, iter(())
    filled %= window
    while len(order) < n:
        doc = next((d for d in queue if unused[d]), None)
        fresh = doc is None
        if fresh:
            while not unused[next_free]:
                next_free += 1
            doc = next_free
        unused[doc] = False
        order.append(doc)
        filled += int(length[doc])
        if filled >= window:
            filled %= window  # what is left of this document seeds the next window
            queue = index.neighbours(doc, unused) if filled else iter(())
        elif fresh:
            queue = index.neighbours(doc, unused)
    return order


def sequence_ends(total: int, window: int) -> np.ndarray:
    """Ends of the sequences over ``total`` tokens: full windows, then powers of two."""
    full = total // window
    ends = [window * (i + 1) for i in range(full)]
    at, rest = full * window, total % window
    bit = 1 << max(0, window.bit_length() - 1)
    while rest:
        if rest >= bit:
            at, rest = at + bit, rest - bit
            ends.append(at)
        else:
            bit >>= 1
    return np.array(ends, np.int64)


@functools.cache
def places(size: int) -> np.ndarray:
    """The place of every token up to ``size``, a power of two, in the order of each mark."""
    token = np.arange(size, dtype=np.uint64)
    return np.stack([(textscan.mix(token + np.uint64((i + 1) << 40)) >> np.uint64(33)).astype(np.int32) for i in range(MARKS)])


def narrow(values: np.ndarray) -> bytes:
    """Numbers as 16-bit ones where all fit, else as 32-bit ones; :func:`wide` tells them apart by their count."""
    return values.astype("<u2" if not len(values) or values.max() < 1 << 16 else "<u4").tobytes()


def wide(raw: pa.Buffer, count: int) -> np.ndarray:
    return np.frombuffer(raw, "<u2" if raw.size == 2 * count else "<u4")


class Packer:
    """A range's documents as one stream that is cut into sequences."""

    SCHEMA = pa.schema([(x, pa.int64()) for x in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])

    def __init__(self, window: int, final_id: int, idf: np.ndarray, mean: float, number: int, with_ids: bool):
        self.window, self.final_id, self.idf, self.mean, self.with_ids = window, final_id, idf, mean, with_ids
        self.sequence = number << 40
        self.held: list[tuple[int | None, int, np.ndarray, int]] = []  # pieces of the window that is not full

    def add(self, doc_ids: list[int | None], parts: list[np.ndarray]) -> pa.RecordBatch:
        """Order a shard's documents by retrieval and emit the windows that they fill."""
        size = np.array([len(x) for x in parts], np.int64)
        filled = sum(len(x[2]) for x in self.held)
        index = Bm25(size, *term_counts(np.concatenate(parts), np.concatenate([[0], np.cumsum(size)])), self.idf, self.mean)
        final = np.array([self.final_id], np.uint32)
        order = order_by_retrieval(index, size + 1, self.window, filled)
        stream = [*self.held, *((doc_ids[i], 0, np.concatenate([parts[i], final]), len(parts[i]) + 1) for i in order)]
        total = filled + int(size.sum()) + len(size)
        return self._cut(stream, np.arange(self.window, total + 1, self.window))

    def finish(self) -> pa.RecordBatch:
        return self._cut(self.held, sequence_ends(sum(len(x[2]) for x in self.held), self.window))

    def _cut(self, stream: list[tuple[int | None, int, np.ndarray, int]], ends: np.ndarray) -> pa.RecordBatch:
        columns: list[list] = [[] for _ in range(7 + self.with_ids)]
        opened, n, at = 0, 0, 0  # where the sequence began, its number here, the place in the stream
        for k, (doc, start, ids, tokens) in enumerate(stream):
            if n == len(ends):
                self.held = stream[k:]
                break
            done = 0
            while done < len(ids) and n < len(ends):
                take = min(len(ids) - done, int(ends[n]) - at)
                raw = ids[done : done + take].astype("<u4").tobytes()
                for column, x in zip(columns, (doc, start + done, take, zlib.crc32(raw), tokens, self.sequence + n, at - opened, raw), strict=False):
                    column.append(x)
                done, at = done + take, at + take
                if at == ends[n]:
                    opened, n = at, n + 1
            if done < len(ids):
                self.held = [(doc, start + done, ids[done:], tokens), *stream[k + 1 :]]
                break
        else:
            self.held = []
        self.sequence += n
        arrays = [pa.array(c, pa.int64()) for c in columns[:7]] + [pa.array(c, pa.binary()) for c in columns[7:]]
        return pa.RecordBatch.from_arrays(arrays, [*self.SCHEMA.names, "ids"][: len(arrays)])


def pack_documents(
    docs: DataFrame,
    path: str,
    *,
    window: int = 4096,
    final_id: int = 2,
    shard_bytes: int = 8_000_000,
    id_col: str = "doc_id",
    text_col: str = "text",
    with_ids: bool = False,
) -> DataFrame:
    """(doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset[, ids]) of each piece of a document."""
    docs = two_columns(docs, id_col, text_col)
    context = docs.sparkSession.sparkContext
    schema = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long" + ", ids binary" * with_ids

    names = [f"m{i}" for i in range(MARKS)]

    def tokenize(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder, number, seen = loaded(LowerCasedWords, path), TaskContext.get().partitionId(), 0
        for batch in textscan.slices(batches):
            ids, offset = coder.encode(*textscan.utf8(batch.column("text")))
            ids, offset = np.asarray(ids, np.uint32), np.asarray(offset, np.int64)
            doc, term, _ = term_counts(ids, offset)
            first = np.searchsorted(doc, np.arange(batch.num_rows + 1))
            size = 1 << int(term.max(initial=0)).bit_length()
            some = np.flatnonzero(np.diff(first))
            marks = np.full((MARKS, batch.num_rows), -1, np.int32)
            for mark, place in zip(marks, places(size), strict=True):
                if len(some):
                    mark[some] = np.minimum.reduceat(place[term], first[some])
            # a number of its own for each row, so that equal rows can be told apart by the range partition
            tie = textscan.mix((np.uint64(number) << np.uint64(40)) + np.arange(seen, seen + batch.num_rows, dtype=np.uint64))
            seen += batch.num_rows
            pieces = [[narrow(x[b:e]) for b, e in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)] for x, at in ((ids, offset), (term, first))]
            columns = [batch.column("doc_id"), pa.array(tie.view(np.int64)), pa.array(np.diff(offset)), pa.array(np.diff(first)), *[pa.array(x, pa.binary()) for x in pieces], *[pa.array(x) for x in marks]]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "tie", "n_ids", "n_terms", "ids", "terms", *names])

    schema_of_tokens = "doc_id long, tie long, n_ids long, n_terms long, ids binary, terms binary, " + ", ".join(f"{x} int" for x in names)
    tokens = materialize(docs.mapInArrow(tokenize, schema_of_tokens), "tokens")

    def statistics(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Document frequencies by token; at -1 the number of documents, at -2 that of tokens."""
        df, n, total = np.zeros(1, np.int64), 0, 0
        for batch in textscan.slices(batches, "terms", SLICE):
            terms = [wide(x.as_buffer(), m) for x, m in zip(batch.column("terms"), batch.column("n_terms").to_pylist(), strict=True)]
            found = np.bincount(np.concatenate(terms), minlength=len(df))
            found[: len(df)] += df
            df, n, total = found, n + batch.num_rows, total + int(batch.column("n_ids").to_numpy().sum())
        some = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([some, [-1, -2]])), pa.array(np.concatenate([df[some], [n, total]]))], ["term", "df"])

    # a row for each token of the vocabulary at most
    counted = {r["term"]: r["df"] for r in tokens.select("n_ids", "n_terms", "terms").mapInArrow(statistics, "term long, df long").groupBy("term").agg(F.sum("df").alias("df")).collect()}
    n, total = counted.pop(-1, 0), counted.pop(-2, 0)
    if not n:
        return docs.sparkSession.createDataFrame([], schema)
    df = np.zeros(max(counted, default=0) + 1, np.int64)
    df[list(counted)] = list(counted.values())
    idf = np.log1p((n - df + 0.5) / (df + 0.5))
    sent = context.broadcast(idf)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = Packer(window, final_id, sent.value, total / n, TaskContext.get().partitionId(), with_ids)
        held: tuple[list, list] = ([], [])
        size = 0
        for batch in batches:
            for doc, m, raw in zip(batch.column("doc_id").to_pylist(), batch.column("n_ids").to_pylist(), batch.column("ids"), strict=True):
                held[0].append(doc)
                held[1].append(wide(raw.as_buffer(), m).astype(np.uint32))  # a copy, that lets go of the batch
                size += 4 * m + 4
                if size >= shard_bytes:
                    yield packer.add(*held)
                    held, size = ([], []), 0
        if held[0]:
            yield packer.add(*held)
        if packer.held:
            yield packer.finish()

    ranges = max(1, -(-4 * (total + n) // (SHARDS_IN_RANGE * shard_bytes)))
    dealt = tokens.repartitionByRange(ranges, *names, "tie").sortWithinPartitions(*names, "tie")
    return dealt.select("doc_id", "n_ids", "ids").mapInArrow(pack, schema)
