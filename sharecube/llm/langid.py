"""Language identification in two steps: the family, then the language within it.

Texts are seen as bytes with ASCII letters lower-cased; the features are relative frequencies of hashed byte
trigrams. Linear support vector machines tell each family from all others; within a family one machine for each pair
of languages votes. Margins become probabilities by a logistic curve that is fitted on the training sample, and a
prediction's score is the family's share times the language's.

The machines are fitted on ``sample_per_language`` different labelled texts of each language at most, a documented
bound; these are the ones whose hashes are least, so that neither copies nor a frequent language crowd others out;
predictions read whole texts, slice by slice. The weights (machines x ``buckets`` doubles) are sent to the tasks.

Edge cases: a null text or one without a letter is ``und`` with score 0, as is all text where nothing was learned;
with one language learned, all other text is that language; of equally likely families or languages the first by
name is taken; null labels are not learned from; texts are of any
length; repeated rows are predicted each; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from sharecube.llm import textscan
from sharecube.llm.common import materialize

#: Chosen texts' hashes are broadcast up to this number of rows.
MOST_BROADCAST = 200_000

#: Families of languages by code; other codes are families of their own.
FAMILIES = {
    "germanic": ("af", "da", "de", "en", "fo", "fy", "is", "lb", "nl", "nn", "no", "sv", "yi"),
    "romance": ("ca", "es", "fr", "gl", "it", "la", "oc", "pt", "ro"),
    "slavic": ("be", "bg", "bs", "cs", "hr", "mk", "pl", "ru", "sk", "sl", "sr", "uk"),
    "uralic": ("et", "fi", "hu"),
}
FAMILY = {code: family for family, codes in FAMILIES.items() for code in codes}


def trigrams(raw: np.ndarray, at: np.ndarray, buckets: int) -> tuple[np.ndarray, np.ndarray]:
    """(bucket of each trigram that lies within one text, n+1 offsets by text)."""
    low = textscan.lower_ascii(raw).astype(np.uint32)
    if len(low) < 3:
        return np.zeros(0, np.int64), np.zeros(len(at), np.int64)
    code = (low[:-2] * np.uint32(65536) + low[1:-1] * np.uint32(256) + low[2:]) * np.uint32(2654435761)
    bucket = (code >> np.uint32(32 - (buckets.bit_length() - 1))).astype(np.int64)
    inside = np.ones(len(bucket), bool)
    edges = at[1:-1]
    for back in (1, 2):
        cut = edges - back
        inside[cut[(cut >= 0) & (cut < len(inside))]] = False
    kept = np.concatenate([[0], np.cumsum(inside)])
    return bucket[inside], kept[np.minimum(at, len(bucket))]


@dataclass
class Model:
    """weights[m] and bias[m] of machine m; scale makes its margin a log-odds."""

    families: list[str]
    languages: dict[str, list[str]]
    pairs: dict[str, list[tuple[int, int]]]
    weights: np.ndarray
    bias: np.ndarray
    scale: np.ndarray
    buckets: int

    def predict(self, raw: np.ndarray, at: np.ndarray) -> tuple[list[str], np.ndarray]:
        bucket, offset = trigrams(raw, at, self.buckets)
        n = len(at) - 1
        length = np.maximum(np.diff(offset), 1)
        odds = np.empty((len(self.weights), n))
        for m, w in enumerate(self.weights):
            sums = np.concatenate([[0.0], np.cumsum(w[bucket])])
            odds[m] = ((sums[offset[1:]] - sums[offset[:-1]]) / length + self.bias[m]) * self.scale[m]
        share = 1 / (1 + np.exp(-np.clip(odds, -50, 50)))
        of_family = share[: len(self.families)] if len(self.families) > 1 else np.ones((1, n))
        of_family = of_family / np.maximum(of_family.sum(axis=0), 1e-300)
        family = of_family.argmax(axis=0)
        name, score = np.empty(n, object), np.zeros(n)
        m = len(self.families) if len(self.families) > 1 else 0
        for f, key in enumerate(self.families):
            languages = self.languages[key]
            votes = np.zeros((len(languages), n))
            for i, j in self.pairs[key]:
                votes[i] += share[m]
                votes[j] += 1 - share[m]
                m += 1
            votes = votes / max(len(languages) * (len(languages) - 1) / 2, 1) if len(languages) > 1 else np.ones((1, n))
            rows = np.flatnonzero(family == f)
            best = votes[:, rows].argmax(axis=0)
            name[rows] = np.array(languages, object)[best]
            top = np.minimum(votes[best, rows] * len(languages) / 2, 1.0) if len(languages) > 1 else 1.0
            score[rows] = of_family[f, rows] * top
        return name.tolist(), score


def fit_machine(x: np.ndarray, y: np.ndarray, *, steps: int = 300, strength: float = 1e-4) -> tuple[np.ndarray, float, float]:
    """(weights, bias, scale) of a linear support vector machine: averaged subgradient steps, then a logistic fit."""
    size = 1 / np.maximum(np.sqrt((x**2).sum(axis=1)).mean(), 1e-12)
    x = x.astype(np.float64) * size
    side = np.where(y, 1.0, -1.0)
    balance = np.where(y, 0.5 / max(y.sum(), 1), 0.5 / max((~y).sum(), 1))
    w, b = np.zeros(x.shape[1]), 0.0
    w_mean, b_mean = w.copy(), 0.0
    for t in range(1, steps + 1):
        late = side * (x @ w + b) < 1
        push = balance * side * late
        rate = 20 / np.sqrt(t)
        w = w * (1 - rate * strength) + rate * (push @ x)
        b += rate * push.sum()
        w_mean += (w - w_mean) / t
        b_mean += (b - b_mean) / t
    margin = x @ w_mean + b_mean
    scale = 1.0
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(scale * margin, -50, 50)))
        slope = (balance * (p - y) * margin).sum() + 1e-3 * (scale - 1)
        curve = (balance * p * (1 - p) * margin**2).sum() + 1e-3
        scale = min(max(scale - slope / curve, 0.1), 20.0)
    return w_mean * size, b_mean, scale


def train(labelled: DataFrame, *, sample_per_language: int = 500, buckets: int = 4096) -> Model | None:
    """Fit on rows (text, lang); None where there is nothing to learn."""
    labelled = labelled.where("text is not null and lang is not null")
    counts = [r["lang"] for r in labelled.select("lang").distinct().collect()]  # as many rows as languages
    if not counts:
        return None
    # of each language the texts of the least hashes, each text once however often it is there
    hashed = labelled.withColumn("h", F.xxhash64("text", F.lit(11)))
    drawn = hashed.select("lang", "h").distinct()
    for group in (("lang", F.pmod("h", F.lit(16))), ("lang",)):  # in parts first, so that a language is not one task's
        place = F.row_number().over(Window.partitionBy(*group).orderBy("h"))
        drawn = drawn.withColumn("place", place).where(F.col("place") <= sample_per_language).select("lang", "h")

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            bucket, offset = trigrams(*textscan.utf8(batch.column("text")), buckets)
            rows = [np.bincount(bucket[offset[i] : offset[i + 1]], minlength=buckets).astype(np.float32) / max(offset[i + 1] - offset[i], 1) for i in range(batch.num_rows)]
            yield pa.RecordBatch.from_arrays([batch.column("lang"), pa.array([r.astype(np.float16).tobytes() for r in rows], pa.binary()), batch.column("h")], ["lang", "x", "h"])

    # sample_per_language rows a language, as is checked here before they are broadcast and their features come back
    drawn = materialize(drawn, "drawn")
    few = drawn.count() <= sample_per_language * len(counts) and len(counts) <= MOST_BROADCAST // sample_per_language
    chosen = hashed.join(F.broadcast(drawn) if few else drawn, ["lang", "h"]).groupBy("lang", "h").agg(F.min("text").alias("text"))
    rows = chosen.mapInArrow(features, "lang string, x binary, h long").collect()  # 2 bytes a bucket each
    by_language: dict[str, list] = {}
    for r in sorted(rows, key=lambda r: (r["h"], r["lang"])):
        mine = by_language.setdefault(r["lang"], [])
        if len(mine) < sample_per_language:
            mine.append(np.frombuffer(r["x"], np.float16).astype(np.float32))
    if not by_language:
        return None
    names = sorted(by_language)
    x = np.concatenate([np.stack(by_language[k]) for k in names])
    label = np.concatenate([np.full(len(by_language[k]), k, object) for k in names])
    family = np.array([FAMILY.get(k, k) for k in label], object)
    families = sorted(set(family))
    machines = []
    if len(families) > 1:
        machines += [fit_machine(x, family == f) for f in families]
    languages = {f: sorted(set(label[family == f])) for f in families}
    pairs = {f: [(i, j) for i in range(len(v)) for j in range(i + 1, len(v))] for f, v in languages.items()}
    for f in families:
        for i, j in pairs[f]:
            rows_ = (label == languages[f][i]) | (label == languages[f][j])
            machines.append(fit_machine(x[rows_], label[rows_] == languages[f][i]))
    weights = np.array([m[0] for m in machines]).reshape(-1, buckets)
    return Model(families, languages, pairs, weights, np.array([m[1] for m in machines]), np.array([m[2] for m in machines]), buckets)


def predict(docs: DataFrame, model: Model | None, *, id_col: str = "doc_id", text_col: str = "text", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, *keep, lang_pred, score) of each row."""
    text = F.col(f"`{text_col}`")
    rows = docs.select(F.col(f"`{id_col}`").alias("doc_id"), *[F.col(f"`{k}`") for k in keep], text.alias("__text"), F.coalesce(text.rlike(r"\p{L}"), F.lit(False)).alias("__letter"))
    if model is None:
        return rows.select("doc_id", *keep, F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches, "__text"):
            name, score = sent.value.predict(*textscan.utf8(batch.column("__text")))
            lettered = batch.column("__letter").to_pylist()
            name = [x if has else "und" for x, has in zip(name, lettered, strict=True)]
            score = np.where(lettered, np.clip(score, 0, 1), 0.0)
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in ("doc_id", *keep)], pa.array(name, pa.string()), pa.array(score)], ["doc_id", *keep, "lang_pred", "score"])

    kept = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema.fields if f.name in ("doc_id", *keep))
    return rows.mapInArrow(run, f"{kept}, lang_pred string, score double")


def fold(id_col: str = "doc_id") -> Column:
    """crc32 of the id as text, modulo 4; null for a null id."""
    return F.pmod(F.crc32(F.col(f"`{id_col}`").cast("string").cast("binary")), F.lit(4))


def identify(docs: DataFrame, *, sample_per_language: int = 500, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, *keep, lang_pred, score), learned from the rows whose fold is not 2."""
    seen = docs.where(F.coalesce(fold(id_col) != 2, F.lit(True))).select(F.col(f"`{text_col}`").alias("text"), F.col(f"`{lang_col}`").alias("lang"))
    return predict(docs, train(seen, sample_per_language=sample_per_language), id_col=id_col, text_col=text_col, keep=keep)
