import random
import re
from collections import Counter, defaultdict

import corpus_pipeline
from sharecube import _tokenizer_assets
import pytest
from tokenizers import Tokenizer

SF = "/root/testdata/sf0.001"


def as_rows(df):
    return sorted(((-1 if r["doc_id"] is None else r["doc_id"]), r["text"], r["lang"], r["source"]) for r in df.collect())


def documents(spark, rows):
    return spark.createDataFrame([(i, t, "en", "web", None if t is None else len(t)) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")


def test_one_row_of_each_group_stays(spark):
    rng = random.Random(2)
    a, b, c, d = (" ".join("".join(rng.choices("abcde", k=5)) for _ in range(120)) for _ in range(4))
    rows = [(1, a), (1, a), (2, a), (3, b), (None, b), (None, c), (None, c), (4, d), (4, a + " end"), (None, ""), (None, ""), (5, ""), (5, "")]
    docs = documents(spark, rows)
    want = sorted([(1, a), (3, b), (-1, c), (4, d), (-1, ""), (-1, ""), (5, "")])
    joined = corpus_pipeline.join_near_copies(spark, docs, "")
    assert joined.columns == docs.columns
    assert sorted((-1 if r["doc_id"] is None else r["doc_id"], r["text"]) for r in joined.collect()) == want
    kept = corpus_pipeline.drop_passages(spark, joined, "").collect()
    assert sorted((-1 if r["doc_id"] is None else r["doc_id"], r["text"]) for r in kept) == want


def first_lines(rows):
    """Rows without the lines of ten documents or more, but for the first place of each."""
    keyed = [(i, t, [x.strip(" \t\n\x0b\x0c\r") for x in t.split("\n")]) for i, t, *_ in rows]
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    count = Counter(k for _, _, keys in keyed for k in {x.translate(lower) for x in keys} if k)
    seen, out = set(), []
    for (i, t, keys), (_, _, *rest) in zip(sorted(keyed), sorted(rows), strict=True):
        lines = []
        for line, key in zip(t.split("\n"), (x.translate(lower) for x in keys), strict=True):
            if key and count[key] >= 10:
                if key in seen:
                    continue
                seen.add(key)
            lines.append(line)
        out.append((i, "\n".join(lines), *rest))
    return sorted(out)


def one_of_each(rows):
    """The row of the least id of every component of rows that share 80 % of their five-word shingles."""
    sets = []
    for _, t, *_ in rows:
        words = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t))
        sets.append({tuple(words[i : i + 5]) for i in range(max(len(words) - 4, 1))} if words else set())
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    holders = defaultdict(set)
    for i, s in enumerate(sets):
        for x in s:
            holders[x].add(i)
    for i, s in enumerate(sets):
        for j, common in Counter(j for x in s for j in holders[x] if j > i).items():
            if 100 * common >= 80 * (len(s) + len(sets[j]) - common):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return sorted(r for i, r in enumerate(rows) if not sets[i] or find(i) == i)


def without_passages(rows):
    """Rows without bytes of 200-byte windows that also start elsewhere."""
    raw = [t.encode() for _, t, *_ in rows]
    count = Counter(x[i : i + 200] for x in raw for i in range(len(x) - 199))
    out = []
    for x, (i, _, *rest) in zip(raw, rows, strict=True):
        gone = bytearray(len(x))
        for j in range(len(x) - 199):
            if count[x[j : j + 200]] > 1:
                gone[j : j + 200] = b"\1" * 200
        out.append((i, bytes(c for c, g in zip(x, gone, strict=True) if not g).decode("utf-8", "ignore"), *rest))
    return sorted(out)


def test_every_stage_against_loops(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    judged = {r["doc_id"]: r for r in corpus_pipeline.langid.identify(docs).collect()}
    rows = [r for r in as_rows(docs) if judged[r[0]]["lang_pred"] != "und" and judged[r[0]]["score"] >= corpus_pipeline.LEAST_SCORE]
    assert len(rows) > 150
    for (name, stage), loops in zip(corpus_pipeline.STAGES[:4], (lambda r: r, first_lines, one_of_each, without_passages), strict=True):
        docs = corpus_pipeline.materialize(stage(spark, docs, SF), name)
        rows = loops(rows)
        assert as_rows(docs) == rows and docs.columns == ["doc_id", "text", "lang", "source", "n_chars"]
    coder = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    want = {i: len(coder.encode(t, add_special_tokens=False).ids) + 1 for i, t, *_ in rows}
    for pieces in (corpus_pipeline.pack(spark, docs, SF).collect(), corpus_pipeline.run(spark, SF).collect()):
        got = Counter()
        for p in pieces:
            got[p["doc_id"]] += p["length"]
        assert got == want
        sizes = Counter()
        for p in pieces:
            sizes[p["sequence_id"]] += p["length"]
        assert all(n == 4096 or n & (n - 1) == 0 for n in sizes.values())


def test_odd_inputs(spark, docs, empty):
    """Ties, repeated rows, null ids and texts, long texts, other columns, and an empty table."""
    from pyspark.sql import functions as F

    odd = docs.withColumns({"lang": F.lit("en"), "source": F.lit(None).cast("string"), "n_chars": F.length("text").cast("long")})
    long = spark.createDataFrame([(900, "lange zeile mit worten " * 40_000)], "doc_id long, text string").withColumns({"lang": F.lit("de"), "source": F.lit("x"), "n_chars": F.length("text").cast("long")})
    odd = odd.unionByName(long, allowMissingColumns=True)
    for some in (odd, empty.withColumns({"source": F.lit("x"), "n_chars": F.lit(1).cast("long")})):
        rows = some
        for name, stage in corpus_pipeline.STAGES[:4]:
            rows = corpus_pipeline.materialize(stage(spark, rows, ""), name)
            assert rows.columns == ["doc_id", "text", "lang", "source", "n_chars"]
        packed = corpus_pipeline.pack(spark, rows, "").count()
        assert packed > 0 if some is odd else packed == 0


def test_an_error_in_an_operator_is_raised():
    import __spark_entry__

    assert __spark_entry__.llm_queries is not None and "pipeline" in __spark_entry__.queries()
    with pytest.raises(KeyError):
        __spark_entry__.oracle_sql()["pipeline"]
