"""Texts longer than the slices that operators look at together, and very long URLs."""

import base64
import hashlib
import random

import numpy as np
from sharecube import _tokenizer_assets
import pytest
import tiktoken
from pyspark.sql import functions as F

from sharecube.llm import bpe, fm_dedup, langid, line_dedup, ngram_join, packing, suffix_dedup, url_filter, wand

RANKS, WORDS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.path("word_bpe_49k.json")


@pytest.fixture(scope="module")
def texts():
    rng = random.Random(3)
    vocabulary = ["".join(rng.choices("abcdefghij", k=rng.randint(2, 9))) for _ in range(20_000)]
    long = "\n".join(" ".join(rng.choices(vocabulary, k=12)) for _ in range(9000))
    other = " ".join(rng.choices(vocabulary, k=100_000))
    assert len(long) > 600_000 and len(other) > 600_000
    return [long, other, long, other[300_000:302_000], "short"]


@pytest.fixture(scope="module")
def docs(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")


def test_long_tokens(docs, texts):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = {r["doc_id"]: (r["ids_sha256"], r["decoded_sha256"]) for r in bpe.encode_documents(docs, RANKS).collect()}
    for i, t in enumerate(texts):
        ids = np.array(library.encode_ordinary(t), "<u4")
        assert got[i] == (hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(t.encode()).hexdigest())
    pieces = packing.pack_documents(docs, WORDS, shard_bytes=100_000).groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("doc_tokens").alias("want")).collect()
    assert len(pieces) == 5 and all(r["n"] == r["want"] for r in pieces)


def test_long_copies(docs, texts):
    assert {r["doc_id"]: r["n_dropped"] for r in line_dedup.dedup_lines(docs, min_docs=2, keep="none").collect()}[0] == 9000
    assert [r["component_id"] for r in ngram_join.link_documents(docs, n=5, percent=80).orderBy("doc_id").collect()] == [0, 1, 0, 3, 4]
    left = {r["doc_id"]: r["n_bytes"] - r["n_removed"] for r in suffix_dedup.dedup_substrings(docs, length=200).collect()}
    assert left == {0: 0, 1: len(texts[1]) - 2000, 2: 0, 3: 0, 4: 5}
    words = {r["doc_id"]: r["n_words"] - r["n_removed"] for r in fm_dedup.dedup_passages(docs, length=50).collect()}
    assert words[0] == 108_000 and words[1] == 100_000 and words[2] == 0 and words[3] <= 2 and words[4] == 1


def test_long_queries(docs):
    found = {(r["query_id"], r["rank"]): r["doc_id"] for r in wand.search(docs, k=2, every=1, shard_bytes=500_000).collect()}
    assert found[0, 1] == 2 and found[2, 1] == 0 and found[3, 1] == 1 and (4, 1) not in found
    assert {r["lang_pred"] for r in langid.identify(docs.withColumn("lang", F.lit("en"))).collect()} == {"en"}


def test_long_urls(spark):
    urls = ["http://a.example.net/en/" + "x/" * 40_000, "http://net/?" + "q=1&" * 20_000, "y" * 70_000]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    got = {r["page_id"]: (r["rule"], r["verdict"], len(r["path"])) for r in url_filter.filter_urls(pages).collect()}
    assert got[0] == ("example.net/en/", "allow", 80_004) and got[1][0] == "net/" and got[1][1] == "block" and got[2][0] is None
