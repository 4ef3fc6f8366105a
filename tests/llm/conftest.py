import random

import pytest

#: Columns whose names the operators use inside, with other types.
EXTRA = {"row": "x", "key": 1, "node": "n", "digest": 2.5, "spans": "s", "shard": "h", "kept": True}


def words(rng, n):
    return " ".join("".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 6))) for _ in range(n))


def texts():
    """Texts with copies, near copies, shared passages and lines, and every odd case."""
    rng = random.Random(5)
    passage, line = words(rng, 70), "  Shared LINE of all \t"
    out = [None, "", " \n\t ", "one", "Two words", "a b c", "\n\n", "ß" * 400, "x" * 700, "12345 ½ !!", "it's we'll <|endoftext|> 日本語 🙂 \x85 \xa0end"]
    for _ in range(12):
        out.append(words(rng, rng.randint(5, 60)) + "\n" + line + "\n" + words(rng, 20))
    for _ in range(6):
        out.append(words(rng, 30) + " " + passage + " " + words(rng, 30))
    base = words(rng, 120).split(" ")
    for _ in range(8):
        copy = list(base)
        copy[rng.randrange(120)] = "changed" + str(rng.randrange(9))
        out.append(" ".join(copy))
    out += [" ".join(base)] * 3 + [words(rng, 3000)] + [words(rng, 40) for _ in range(6)]
    return out


@pytest.fixture(scope="session")
def rows():
    found = list(enumerate(texts()))
    return [*found, found[20], (None, found[21][1]), (None, None)]


def frame(spark, rows):
    from pyspark.sql import functions as F

    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.repartition(3).withColumns({k: F.lit(v) for k, v in EXTRA.items()})


@pytest.fixture(scope="session")
def docs(spark, rows):
    return frame(spark, rows).cache()


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string")
