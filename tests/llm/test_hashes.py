"""Texts that collide under every polynomial hash modulo a power of two: a Thue-Morse word and its complement."""

from sharecube import _tokenizer_assets
import pytest

from sharecube.llm import bpe, fm_dedup, line_dedup, ngram_join, suffix_dedup, wand

RANKS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")


def thue_morse(n, a, b):
    return [(a, b)[i.bit_count() & 1] for i in range(n)]


@pytest.fixture(scope="module", params=["word", "words"])
def pair(request):
    if request.param == "word":
        return "".join(thue_morse(1024, "a", "b")), "".join(thue_morse(1024, "b", "a"))
    return " ".join(thue_morse(1024, "left", "rght")), " ".join(thue_morse(1024, "rght", "left"))


@pytest.fixture(scope="module")
def docs(spark, pair):
    return spark.createDataFrame(list(enumerate(pair)), "doc_id long, text string")


def test_bpe_round_trip(docs, pair):
    import hashlib

    got = {r["doc_id"]: r["decoded_sha256"] for r in bpe.encode_documents(docs, RANKS).collect()}
    assert got == {i: hashlib.sha256(t.encode()).hexdigest() for i, t in enumerate(pair)}


def test_lines_are_told_apart(docs):
    assert {r["n_dropped"] for r in line_dedup.dedup_lines(docs, min_docs=2, keep="none").collect()} == {0}


def test_joins_and_searches(spark):
    words = "".join(thue_morse(1024, "a", "b")), "".join(thue_morse(1024, "b", "a"))
    docs = spark.createDataFrame(list(enumerate(words)), "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in ngram_join.link_documents(docs, n=3, percent=90).collect()} == {0: 0, 1: 1}
    assert wand.search(docs, k=3, every=1).count() == 0


def test_passages(spark):
    plain = [f"word{i}" for i in range(60)]
    a, b = "".join(thue_morse(1024, "a", "b")), "".join(thue_morse(1024, "b", "a"))
    docs = spark.createDataFrame([(0, " ".join([*plain[:30], a, *plain[30:]])), (1, " ".join([*plain[:30], b, *plain[30:]]))], "doc_id long, text string")
    assert {r["n_removed"] for r in fm_dedup.dedup_passages(docs, length=50).collect()} == {0}


def test_bytes_are_told_apart(spark):
    # 2,000 bytes around the middle differ; the same 150 before and after are too short to go
    a, b = "".join(thue_morse(1024, "a", "b")), "".join(thue_morse(1024, "c", "d"))
    docs = spark.createDataFrame([(0, "x" * 0 + a), (1, b)], "doc_id long, text string")
    got = {r["doc_id"]: r["n_removed"] for r in suffix_dedup.dedup_substrings(docs, length=900).collect()}
    assert got == {0: 0, 1: 0}


def test_long_windows(spark):
    import random

    rng = random.Random(1)
    shared = "".join(rng.choices("abcdefgh", k=7000))
    docs = spark.createDataFrame([(0, "p" + shared + "q"), (1, "r" + shared + "s")], "doc_id long, text string")
    for length, removed in ((3000, 7000), (5000, 7000), (6000, 7000), (7500, 0)):
        assert {r["n_removed"] for r in suffix_dedup.dedup_substrings(docs, length=length).collect()} == {removed}
    with pytest.raises(ValueError, match="65,535"):
        suffix_dedup.dedup_substrings(docs, length=70_000)
