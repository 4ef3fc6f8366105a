"""Nearest neighbours by inner product with randomly rotated one-bit codes.

Vectors are centred on the mean, normed and rotated at random; the signs are the code, packed to 64-bit words. A
query is rotated too, and its components rounded to ``QUERY_BITS`` bits, a bit plane each. The inner product of a code
and a query is a weighted sum of the counts of common bits; divided by the code's own inner product with its vector
it estimates the query's, within ``epsilon`` standard errors of a random rotation (which holds with high probability)
plus the greatest error that rounding can make. Only vectors whose upper bound reaches the k-th best exact score so
far are scored again, exactly; so recall falls short of 1 only where the bound fails.

Equal vectors are one entry of the index, with the smallest ids that a list of k can hold. Queries are dealt to
blocks, entries to ``RANGES`` ranges: a task folds all entries of a range into one list for each query of a block, so
lists are merged from ``RANGES`` ones whatever the number of partitions.

Edge cases: vectors that are null, zero, of another length than most, or with null or non-finite components take no
part; with fewer than k candidates all are found; ties go to smaller ids; rows that repeat an id are one candidate,
with the least of their vectors; an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sharecube.llm.common import materialize

#: Bits that a component of a query is rounded to, and ranges of the index that are folded apart.
QUERY_BITS, RANGES = 6, 8
#: Queries that are estimated at once against a batch of codes.
SLAB = 128


def rotation(dim: int, seed: int) -> np.ndarray:
    q, r = np.linalg.qr(np.random.default_rng(seed).standard_normal((dim, dim)))
    return q * np.sign(np.diag(r))


def usable(vectors: DataFrame, id_col: str, vector_col: str) -> tuple[DataFrame, int]:
    """(rows (id, v as doubles) that take part, their length)."""
    v = F.col("v")
    rows = vectors.select(F.col(f"`{id_col}`").cast("long").alias("id"), F.col(f"`{vector_col}`").cast("array<double>").alias("v"))
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    rows = rows.where(F.col("id").isNotNull() & v.isNotNull() & finite & F.exists(v, lambda x: x != 0))
    sizes = rows.groupBy(F.size(v).alias("dim")).count().orderBy(F.desc("count"), "dim").first()
    dim = sizes["dim"] if sizes else 1
    return rows.where(F.size(v) == dim).groupBy("id").agg(F.min("v").alias("v")), dim


def distinct_vectors(rows: DataFrame, most: int) -> DataFrame:
    """(ids, v): each different vector with its ``most`` smallest ids, cut down before they are shuffled."""
    order = Window.partitionBy("v").orderBy("id")
    few = rows.withColumn("n", F.row_number().over(order)).where(F.col("n") <= most)
    return few.groupBy("v").agg(F.sort_array(F.collect_list("id")).alias("ids")).select("ids", "v")


def _matrix(column: pa.Array, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def _words(bits: np.ndarray) -> np.ndarray:
    """Rows of bits as rows of 64-bit words."""
    packed = np.packbits(bits, axis=1, bitorder="little")
    out = np.zeros((len(bits), -(-bits.shape[1] // 64) * 8), np.uint8)
    out[:, : packed.shape[1]] = packed
    return out.view(np.uint64)


class Coder:
    """Codes of vectors, and estimates with bounds for queries."""

    def __init__(self, centre: np.ndarray, seed: int, epsilon: float):
        self.dim, self.centre, self.epsilon = len(centre), centre, epsilon
        self.turn = rotation(self.dim, seed)

    def encode(self, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(words, (norm, own inner product, inner product with the centre)) of each vector."""
        away = v - self.centre
        norm = np.sqrt((away**2).sum(axis=1))
        turned = (away / np.maximum(norm, 1e-300)[:, None]) @ self.turn
        return _words(turned > 0), np.stack([norm, np.abs(turned).sum(axis=1) / np.sqrt(self.dim), v @ self.centre], axis=1)

    def prepare(self, q: np.ndarray) -> dict[str, np.ndarray]:
        """Bit planes of the queries, and what turns counts into estimates."""
        away = q - self.centre
        turned = away @ self.turn
        low = turned.min(axis=1, keepdims=True)
        step = np.maximum((turned.max(axis=1, keepdims=True) - low) / (2**QUERY_BITS - 1), 1e-300)
        level = np.rint((turned - low) / step).astype(np.int64)
        rounded = low + step * level
        return {
            "planes": np.stack([_words(((level >> j) & 1).astype(bool)) for j in range(QUERY_BITS)]),
            "low": low[:, 0], "step": step[:, 0], "sum": rounded.sum(axis=1),
            "norm": np.sqrt((away**2).sum(axis=1)), "lost": np.sqrt(((turned - rounded) ** 2).sum(axis=1)),
            "rest": q @ self.centre - self.centre @ self.centre,
        }

    def bounds(self, p: dict[str, np.ndarray], some: slice, words: np.ndarray, scalars: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(estimates, upper bounds) of the inner products of some queries with the coded vectors."""
        common = np.zeros((len(p["low"][some]), len(words)), np.int32)
        for j in range(QUERY_BITS):
            for w in range(words.shape[1]):
                common += np.bitwise_count(words[None, :, w] & p["planes"][j][some, None, w]).astype(np.int32) << j
        ones = np.bitwise_count(words).sum(axis=1, dtype=np.int64)
        norm, own, with_centre = scalars.T
        own = np.maximum(own, 1e-9)
        dot = 2 * (p["low"][some, None] * ones + p["step"][some, None] * common) - p["sum"][some, None]
        estimate = dot * (norm / own / np.sqrt(self.dim)) + with_centre + p["rest"][some, None]
        noise = np.sqrt(np.maximum(1 - own**2, 0)) * self.epsilon / np.sqrt(max(self.dim - 1, 1))
        upper = estimate + (p["norm"][some, None] * noise + p["lost"][some, None]) * (norm / own)
        return estimate, upper + 1e-9 * (1 + np.abs(upper))


class Fold:
    """The best entries of a stream for each query of a block."""

    def __init__(self, coder: Coder, k: int, ids: np.ndarray, q: np.ndarray):
        self.coder, self.k, self.ids, self.q = coder, k, ids, q
        self.prepared = coder.prepare(q)
        self.limit = np.full(len(ids), -np.inf)
        self.best = [(np.zeros(0), np.zeros(0, np.int64)) for _ in range(len(ids))]
        self.of_limit = [np.zeros(0) for _ in range(len(ids))]

    def _score(self, i: int, rows: np.ndarray, v: np.ndarray, start: np.ndarray, count: np.ndarray, flat: np.ndarray) -> None:
        """Score entries exactly and keep the k best ids; the limit is that of k+1 entries, as one may be the query."""
        score = (v[rows] * self.q[i]).sum(axis=1)
        top = np.concatenate([self.of_limit[i], score])
        if len(top) > self.k:
            top = np.partition(top, len(top) - self.k - 1)[len(top) - self.k - 1 :]
            self.limit[i] = top[0]
        self.of_limit[i] = top
        good = score >= self.limit[i]
        rows, score = rows[good], score[good]
        at = _spread(start[rows], count[rows])
        ids, score = flat[at], np.repeat(score, count[rows])
        other = ids != self.ids[i]
        score, ids = np.concatenate([self.best[i][0], score[other]]), np.concatenate([self.best[i][1], ids[other]])
        order = np.lexsort((ids, -score))[: self.k]
        self.best[i] = score[order], ids[order]

    def add(self, v: np.ndarray, words: np.ndarray, scalars: np.ndarray, count: np.ndarray, flat: np.ndarray) -> None:
        start = np.cumsum(count) - count
        first = min(8 * (self.k + 1), len(v))
        for lo in range(0, len(self.ids), SLAB):
            some = slice(lo, lo + SLAB)
            estimate, upper = self.coder.bounds(self.prepared, some, words, scalars)
            for j, i in enumerate(range(lo, min(lo + SLAB, len(self.ids)))):
                rest = np.ones(len(v), bool)
                if not np.isfinite(self.limit[i]):
                    likely = np.argpartition(-estimate[j], first - 1)[:first]
                    self._score(i, likely, v, start, count, flat)
                    rest[likely] = False
                rows = np.flatnonzero(rest & (upper[j] >= self.limit[i]))
                if len(rows):
                    self._score(i, rows, v, start, count, flat)

    def found(self) -> pa.RecordBatch:
        size = [len(s) for s, _ in self.best]
        columns = [pa.array(np.repeat(self.ids, size)), pa.array(np.concatenate([x for _, x in self.best])), pa.array(np.concatenate([s for s, _ in self.best]))]
        return pa.RecordBatch.from_arrays(columns, ["query_id", "vec_id", "score"])


def _spread(start: np.ndarray, count: np.ndarray) -> np.ndarray:
    return np.arange(count.sum()) - np.repeat(np.cumsum(count) - count - start, count)


def search(
    vectors: DataFrame,
    *,
    k: int = 20,
    every: int = 20,
    id_col: str = "vec_id",
    vector_col: str = "embedding",
    seed: int = 7,
    epsilon: float = 4.0,
    query_block: int = 4096,
) -> DataFrame:
    """(query_id, rank, vec_id, score): for ids divisible by ``every`` the k best of all other vectors."""
    rows, dim = usable(vectors, id_col, vector_col)
    spark = vectors.sparkSession
    rows = materialize(rows, "vectors")

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, n = np.zeros(dim), 0
        for batch in batches:
            total, n = total + _matrix(batch.column("v"), dim).sum(axis=0), n + batch.num_rows
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(dim)), pa.array(total), pa.array(np.full(dim, n))], ["i", "total", "n"])

    parts = rows.mapInArrow(sums, "i long, total double, n long").groupBy("i").agg(F.sum("total").alias("total"), F.sum("n").alias("n")).orderBy("i").collect()
    if not parts or not parts[0]["n"]:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    coder = Coder(np.array([p["total"] / p["n"] for p in parts]), seed, epsilon)

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            words, scalars = coder.encode(_matrix(batch.column("v"), dim))
            columns = [batch.column("ids"), batch.column("v"), _lists(words.view(np.int64)), _lists(scalars)]
            yield pa.RecordBatch.from_arrays(columns, ["ids", "v", "code", "scalars"])

    index = distinct_vectors(rows, k + 1).mapInArrow(encode, "ids array<long>, v array<double>, code array<long>, scalars array<double>")
    index = materialize(index, "codes")
    queries = rows.where(F.pmod("id", F.lit(every)) == 0)
    blocks = max(1, -(-queries.count() // query_block))
    none = F.lit(None)
    asked = queries.select(
        F.pmod(F.xxhash64("id"), F.lit(blocks)).alias("block"), F.explode(F.sequence(F.lit(0), F.lit(RANGES - 1))).alias("range"), F.lit(0).alias("kind"),
        F.array("id").alias("ids"), "v", none.cast("array<long>").alias("code"), none.cast("array<double>").alias("scalars"),
    )
    met = index.select(
        F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))).alias("block"), F.pmod(F.xxhash64(F.col("ids")[0]), F.lit(RANGES)).cast("int").alias("range"), F.lit(1).alias("kind"),
        "ids", "v", "code", "scalars",
    )

    def fold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, state = None, [], None
        for batch in batches:
            keys = np.stack([batch.column(c).to_numpy() for c in ("block", "range", "kind")], axis=1)
            edges = [0, *(np.flatnonzero((keys[1:] != keys[:-1]).any(axis=1)) + 1).tolist(), len(keys)]
            for lo, hi in zip(edges[:-1], edges[1:], strict=True):
                if lo == hi:
                    continue
                piece, (block, part, kind) = batch.slice(lo, hi - lo), keys[lo].tolist()
                if (block, part) != now:
                    if state:
                        yield state.found()
                    now, held, state = (block, part), [], None
                v = _matrix(piece.column("v"), dim)
                if not kind:
                    held.append((piece.column("ids").flatten().to_numpy(), v))
                    continue
                if state is None:
                    if not held:  # no query of this block is here
                        continue
                    state = Fold(coder, k, np.concatenate([x for x, _ in held]), np.concatenate([x for _, x in held]))
                code = _matrix(piece.column("code"), -(-dim // 64)).view(np.uint64)
                state.add(v, code, _matrix(piece.column("scalars"), 3), piece.column("ids").value_lengths().to_numpy().astype(np.int64), piece.column("ids").flatten().to_numpy())
        if state:
            yield state.found()

    dealt = asked.unionByName(met).repartition(blocks * RANGES, "block", "range").sortWithinPartitions("block", "range", "kind")
    found = dealt.mapInArrow(fold, "query_id long, vec_id long, score double")
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _lists(rows: np.ndarray) -> pa.ListArray:
    offsets = np.arange(len(rows) + 1, dtype=np.int32) * rows.shape[1]
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.ascontiguousarray(rows).ravel()))
