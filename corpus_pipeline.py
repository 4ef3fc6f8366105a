"""Corpus preparation in five stages, each over all that the one before kept.

1. Language identification: texts without a letter, or of no learned language with any confidence, go.
2. Line deduplication: of a line that stands in ten documents or more, the first occurrence stays.
3. N-gram Jaccard join (five words, similarity 0.8): of each group of near copies one row stays, of the smallest id.
4. Suffix-array deduplication: bytes of 200-byte passages that stand elsewhere too go.
5. Packing into sequences of 4096 tokens.

Every stage but the last returns the columns of ``documents``; n_chars follows the text. A document whose text
has become empty stays as a row. Null ids come after all others; rows without an id and without a word all stay.
"""

from __future__ import annotations

from sharecube import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sharecube.llm import langid, line_dedup, ngram_join, packing, suffix_dedup
from sharecube.llm.common import materialize

#: A prediction below this score is a rejection.
LEAST_SCORE = 0.3


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    kept = ("lang", "source", "n_chars", "text")
    found = langid.identify(docs, keep=kept)
    return found.where((F.col("lang_pred") != "und") & (F.col("score") >= LEAST_SCORE)).select("doc_id", "text", "lang", "source", "n_chars")


def drop_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return line_dedup.dedup_lines(docs, min_docs=10, keep="first", keep_columns=("lang", "source")).select(
        "doc_id", F.col("kept").alias("text"), "lang", "source", F.length("kept").cast("long").alias("n_chars")
    )


def join_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = ngram_join.link_documents(docs, n=5, percent=80, with_root=True)
    rows = materialize(found.groupBy("root", "doc_id", "row").agg(F.count("*").alias("times")), "rows")
    least = F.struct(F.col("doc_id").isNull(), "doc_id", "row")
    linked = rows.where("root is not null").groupBy("root").agg(F.min_by(F.struct("row", "times"), least).alias("r"))
    apart = rows.where("root is null").select("row", F.when(F.col("doc_id").isNull(), 1).otherwise(F.col("times")).alias("times"))
    stays = materialize(linked.select("r.row", "r.times").unionAll(apart), "stays").withColumnRenamed("row", "stays")
    placed = docs.withColumn("row", F.xxhash64("doc_id", F.xxhash64("text"))).join(stays, F.col("row") == F.col("stays"))
    rest = [c for c in docs.columns if c not in ("doc_id", "text")]
    one = placed.where("times > 1").groupBy("doc_id", "text").agg(F.min(F.struct(*rest)).alias("r"))  # of repeated rows only
    return placed.where("times = 1").select(docs.columns).unionAll(one.select("doc_id", "text", "r.*").select(docs.columns))


def drop_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    found = suffix_dedup.dedup_substrings(docs, length=200, with_text=True, keep_columns=("lang", "source"))
    return found.select("doc_id", F.col("kept").alias("text"), "lang", "source", F.length("kept").cast("long").alias("n_chars"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack_documents(docs, _tokenizer_assets.path("word_bpe_49k.json"), window=4096, final_id=2)


STAGES = [
    ("language_id", identify_language),
    ("line_dedup", drop_lines),
    ("ngram_join", join_near_copies),
    ("suffix_dedup", drop_passages),
    ("packing", pack),
]

#: The language and the order of retrieval are beyond SQL; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    for name, stage in STAGES[:-1]:
        docs = materialize(stage(spark, docs, sf_dir), name)
    return STAGES[-1][1](spark, docs, sf_dir)
