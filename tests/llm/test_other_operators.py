import inspect
import itertools
import math
import re
from collections import Counter
from urllib.parse import urlsplit

import numpy as np
import pytest
from pyspark.sql import functions as F

from sharecube.llm import components, langid, rabitq, url_filter, wand
from sharecube.llm.queries import op1_language_id, op6_one_bit_neighbours, op8_exact_topk

SF = "/root/testdata/sf0.001"


def test_language_is_right_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "lang")
    found = op1_language_id(spark, SF).join(docs, "doc_id").collect()
    held = [r for r in found if r["held_out"]]
    assert held and sum(r["lang_pred"] == r["lang"] for r in held) >= 0.95 * len(held)
    assert all(0 <= r["score"] <= 1 for r in found)


def test_language_of_odd_texts(spark, docs, rows, empty):
    found = langid.identify(docs.withColumn("lang", F.lit("en"))).collect()
    assert len(found) == len(rows)
    texts = dict(rows)
    for r in found:
        lettered = r["doc_id"] is not None and any(c.isalpha() for c in texts[r["doc_id"]] or "")
        if r["doc_id"] is not None:
            assert r["lang_pred"] == ("en" if lettered else "und")
    assert langid.identify(empty).count() == 0
    assert {r["lang_pred"] for r in langid.identify(docs.withColumn("lang", F.lit(None).cast("string"))).collect()} == {"und"}


def test_copies_do_not_crowd_out_a_language(spark):
    rng = np.random.default_rng(2)
    french = "le chat est sur la table et il regarde par la fenetre " * 3
    english = [" ".join(rng.choice("the cat is on a table and it looks out of that window when rain falls".split(), 25)) for _ in range(300)]
    rows = [(i, french, "fr") for i in range(4000)] + [(10_000 + i, t, "en") for i, t in enumerate(english)] * 2
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string").repartition(4)
    found = {(r["doc_id"] < 10_000, r["lang_pred"]) for r in langid.identify(docs, sample_per_language=100).select("doc_id", "lang_pred").distinct().collect()}
    assert found == {(True, "fr"), (False, "en")}


def brute_url(url):
    rest = url.split("://", 1)[1] if url and "://" in url else None
    host = re.match(r"[^/?#]*", rest)[0] if rest is not None else ""
    path = re.match(r"[^?#]*", rest[len(host) :])[0] if rest is not None else ""
    host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
    fits = [(h + p, v) for v, h, p in url_filter.RULES if (host == h or host.endswith("." + h)) and path.startswith(p)]
    return host, path, *(max(fits, key=lambda x: len(x[0])) if fits else (None, None))


def test_url_rules(spark):
    urls = ["http://A.Example.NET/en/x?q#f", "https://example.net", "http://net/", "x.net/en/", None, "", "http://b.org/fr/1", "http://notexample.com/de/2", "ftp://c.example.com/de/?a", "http://x.net?/a", "://", "http://example.net/en/", "http://example.net/en/"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string").withColumns({"s": F.lit(1), "k": F.lit("x"), "h": F.lit(2)})
    found = {r["page_id"]: r for r in url_filter.filter_urls(pages).collect()}
    assert len(found) == len(urls)
    for i, url in enumerate(urls):
        host, path, rule, verdict = brute_url(url)
        assert (found[i]["host"], found[i]["path"], found[i]["rule"]) == (host, path, rule)
        assert found[i]["verdict"] == verdict if verdict else found[i]["verdict"] in ("allow", "block")
    assert urlsplit(urls[0]).hostname == found[0]["host"]
    assert url_filter.filter_urls(pages.where("false")).count() == 0
    assert {r["verdict"] for r in url_filter.filter_urls(pages.where("page_id in (4, 5, 7)")).collect()} == {"allow"}


def test_url_model_equals_loops(spark):
    labelled = [("abc", True), ("abd", True), ("xbc", False), ("xyz", False)]
    order, strength = 2, 4.0

    def prob(s, i, k, accepted):
        if k < 0:
            return 1 / 256
        p = "\x02" * order + s
        ctx, c = p[i + order - k : i + order], p[i + order]
        mine = [("\x02" * order + t) for t, a in labelled if a == accepted]
        seen = sum(q[j + order - k : j + order] == ctx for q in mine for j in range(len(q) - order))
        hit = sum(q[j + order - k : j + order + 1] == ctx + c for q in mine for j in range(len(q) - order))
        return (hit + strength * prob(s, i, k - 1, accepted)) / (seen + strength)

    def known(s, i, k):
        gram = ("\x02" * order + s)[i + order - k : i + order + 1]
        return any(("\x02" * order + t)[j + order - k : j + order + 1] == gram for t, _ in labelled for j in range(len(t)))

    df = spark.createDataFrame(labelled, "s string, accepted boolean")
    model = url_filter.train(df, order=order, strength=strength)
    texts = ["abc", "xbd", "zzz"]
    got = {r["s"]: r["score"] for r in url_filter.score(spark.createDataFrame([(t,) for t in texts], "s string"), model, order=order).collect()}
    for s in texts:
        total = 0
        for i in range(len(s)):
            k = max((k for k in range(order + 1) if known(s, i, k)), default=None)
            if k is not None:
                total += math.log(prob(s, i, k, True) / prob(s, i, k, False))
        assert got[s] / url_filter.MICRO == pytest.approx(total / len(s), abs=1e-4)


def test_url_model_keeps_every_gram(spark):
    rng = np.random.default_rng(1)
    texts = ["".join(chr(0x4E00 + c) for c in rng.integers(0, 20000, 60)) for _ in range(1000)]
    model = url_filter.train(spark.createDataFrame([(s, i % 2 == 0) for i, s in enumerate(texts)], "s string, accepted boolean"))
    grams = {("\x02" * 3 + s)[i + 3 - k : i + 4] for s in texts for i in range(len(s)) for k in range(4)}
    assert len(grams) > 2**17 and {r["gram"] for r in model.select("gram").collect()} == grams
    unseen = spark.createDataFrame([("\u0400" * 50,)], "s string")
    assert url_filter.score(unseen, model).count() == 0


def test_url_model_counts_all_rows(spark):
    def steps(rows):
        return {r["gram"]: r["step"] for r in url_filter.train(spark.createDataFrame(rows, "s string, accepted boolean"), order=0).collect()}

    rows = [("ab", True)] * 5 + [("bc", False)] * 2
    prob = lambda hit, seen: (hit + 4 / 256) / (seen + 4)
    want = {"a": (5, 0), "b": (5, 2), "c": (0, 2)}
    assert steps(rows) == {g: round(math.log(prob(a, 10) / prob(r, 4)) * url_filter.MICRO) for g, (a, r) in want.items()}


def test_error_bound_of_codes():
    assert inspect.signature(rabitq.search).parameters["epsilon"].default >= 4.0


def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>")


def test_neighbours(spark):
    rng = np.random.default_rng(3)
    v = rng.standard_normal((900, 16)).astype(np.float32)
    v[300:420] = v[300]  # a large group of equal vectors
    rows = [(i, x.tolist()) for i, x in enumerate(v)]
    odd = [(1000, None), (1020, [0.0] * 16), (1040, [float("nan")] * 16), (1060, [1.0, None] + [0.0] * 14), (1080, [1.0]), (None, [1.0] * 16)]
    got = {}
    for r in rabitq.search(vectors(spark, rows + odd + rows[:3]).withColumns({"ids": F.lit(1), "v": F.lit("x")}), k=20, query_block=16).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["vec_id"], r["score"]))
    assert set(got) == {i for i in range(900) if i % 20 == 0}
    hit = 0
    wide = v.astype(np.float64)
    for q, found in got.items():
        score = (wide * wide[q]).sum(axis=1)
        want = [i for i in np.lexsort((np.arange(900), -score)).tolist() if i != q][:20]
        ids = [i for _, i, _ in sorted(found)]
        assert [r for r, _, _ in sorted(found)] == list(range(1, 21)) and len(set(ids)) == 20
        assert all(s == score[i] for _, i, s in found)
        hit += len(set(ids) & set(want))
    assert hit >= 0.95 * 20 * len(got)


def test_neighbours_recall_on_the_given_vectors(spark):
    rows = spark.read.parquet("/root/testdata/sf0.01/embeddings.parquet")
    ids, v = zip(*[(r["vec_id"], r["embedding"]) for r in rows.collect()], strict=True)
    ids, v = np.array(ids), np.array(v, np.float64)
    found = {(r["query_id"], r["vec_id"]) for r in op6_one_bit_neighbours(spark, "/root/testdata/sf0.01").collect()}
    want = set()
    for i in np.flatnonzero(ids % 20 == 0):
        score = (v * v[i]).sum(axis=1)
        want |= {(int(ids[i]), int(x)) for x in [x for x in ids[np.lexsort((ids, -score))] if x != ids[i]][:20]}
    assert len(found & want) >= 0.99 * len(want) and len(found) == len(want)


def test_few_neighbours(spark):
    got = rabitq.search(vectors(spark, [(0, [1.0, 0.0]), (1, [0.5, 0.5]), (2, [-1.0, 0.0])])).collect()
    assert [(r["query_id"], r["rank"], r["vec_id"], r["score"]) for r in sorted(got, key=lambda r: r["rank"])] == [(0, 1, 1, 0.5), (0, 2, 2, -1.0)]
    assert rabitq.search(vectors(spark, [])).count() == 0


def brute_topk(known, k, every):
    """{query: [(rounded score, id)]} of the k best, ties by id."""
    terms = {d: re.findall(rb"[^\x20\x09-\x0d]+", (t or "").encode().lower()) for d, t in known}
    df = Counter(w for x in terms.values() for w in set(x))
    n, mean = len(terms), sum(map(len, terms.values())) / len(terms)
    out = {}
    for q in sorted(terms):
        if q % every:
            continue
        scores = []
        for d, w in terms.items():
            tf = Counter(w)
            s = sum(c * math.log1p((n - df[t] + 0.5) / (df[t] + 0.5)) * tf[t] * 2.2 / (tf[t] + 1.2 * (0.25 + 0.75 * len(w) / mean)) for t, c in Counter(terms[q]).items() if tf[t])
            if d != q and s > 0:
                scores.append((round(s, 8), d))
        out[q] = sorted(scores, key=lambda x: (-x[0], x[1]))[:k]
    return {q: x for q, x in out.items() if x}


def ranked(found):
    got = {}
    for r in sorted(found, key=lambda r: (r["query_id"], r["rank"])):
        got.setdefault(r["query_id"], []).append((round(r["score"], 8), r["doc_id"]))
        assert len(got[r["query_id"]]) == r["rank"]
    return got


def test_blocks_that_cannot_win_are_skipped(monkeypatch):
    import pyarrow as pa

    monkeypatch.setattr(wand, "BLOCK", 4)
    rng = np.random.default_rng(8)
    texts = [" ".join(rng.choice([f"{'ab'[i // 40]}{j}" for j in range(60)], rng.integers(1, 30))) for i in range(80)]
    terms = [re.findall(r"\S+", t) for t in texts]
    mean, df = sum(map(len, terms)) / 80, Counter(w for t in terms for w in set(t))
    row = wand.build(0, np.arange(80), [pa.array(texts[:33]), pa.array(texts[33:])], mean)
    shard = wand.Shard({c: row[c] for c in wand.ARRAYS})
    lane, term, tf = wand.term_counts(*wand.textscan.utf8(pa.array(texts)))
    _, name, _ = wand.term_counts(*wand.textscan.utf8(pa.array(list(df))))
    weight = {h: math.log1p((80 - df[w] + 0.5) / (df[w] + 0.5)) for h, w in zip(name.tolist(), df, strict=True)}
    queries = wand.Queries(np.arange(80), np.searchsorted(lane, np.arange(81)), term, tf * np.array([weight[h] for h in term.tolist()]))
    want = brute_topk(enumerate(texts), 3, 1)
    for known in (0.0, 0.999):
        floor = np.array([want[q][2][0] * known for q in range(80)])
        q, d, s = shard.search(queries, np.arange(80), floor, 3)
        got = {}
        for a, b, c in zip(q.tolist(), d.tolist(), s.tolist(), strict=True):
            got.setdefault(a, []).append((round(c, 8), b))
        assert got == want


@pytest.mark.parametrize("shard_bytes, query_bytes", [(3000, 4000), (24_000_000, 64_000_000)])
def test_exact_topk(spark, docs, rows, empty, shard_bytes, query_bytes):
    known = {d: t for d, t in rows if d is not None}
    distinct = docs.where("doc_id is not null").dropDuplicates(["doc_id"])
    got = ranked(wand.search(distinct, k=5, every=3, shard_bytes=shard_bytes, query_bytes=query_bytes).collect())
    assert got == brute_topk(known.items(), 5, 3)
    assert wand.search(empty).count() == 0
    assert wand.search(docs.where("text is null")).count() == 0


def test_topk_of_many_documents(spark):
    rows = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{SF}/documents.parquet").select("doc_id", "text").collect()]
    got = ranked(op8_exact_topk(spark, SF).collect())
    assert got == brute_topk(rows, 10, 20)


def test_topk_where_every_word_is_frequent(spark):
    rows = [(i, "a b " * (1 + i % 3) + "a" * (i % 2)) for i in range(24)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    assert ranked(wand.search(docs, k=5, every=3).collect()) == brute_topk(rows, 5, 3)


def test_topk_of_repeated_ids(spark):
    docs = spark.createDataFrame([(0, "a b c"), (0, "x y"), (1, "a b"), (1, "a b"), (2, "x"), (3, "a b"), (None, "a b c")], "doc_id long, text string")
    got = {}
    for r in wand.search(docs, k=3, every=4).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["doc_id"]))
    assert {q: sorted(x) for q, x in got.items()} == {0: [(1, 1), (2, 1), (3, 3)]}


def test_few_links_take_one_pass(spark, monkeypatch):
    links = spark.createDataFrame([(2 * i % 1009, 3 * i % 1009) for i in range(1, 300)], "u long, v long")
    few = sorted(map(tuple, components.roots(links).collect()))
    monkeypatch.setattr(components, "_large_star", None)
    assert sorted(map(tuple, components.roots(links).collect())) == few
    monkeypatch.undo()
    monkeypatch.setattr(components, "DRIVER_LINKS", 0)
    assert sorted(map(tuple, components.roots(links).collect())) == few
    test_components(spark)


def test_components(spark):
    links = [(i, i + 1) for i in range(1, 30)] + [(50, 51), (51, 52), (60, 60), (100, 50)] + [(200, 200 + i) for i in range(1, 40)]
    found = {r["node"]: r["root"] for r in components.roots(spark.createDataFrame(links, "u long, v long")).collect()}
    assert all(found[i] == 1 for i in range(1, 31)) and {found[i] for i in (50, 51, 52, 100)} == {50}
    assert all(found[200 + i] == 200 for i in range(40)) and 60 not in found


def test_later_shards_return_only_what_reaches_the_best_so_far():
    import pyarrow as pa

    texts = ["a b c d"] * 6 + ["a x y z"] * 6
    lane, term, tf = wand.term_counts(*wand.textscan.utf8(pa.array(texts[:1])))
    queries = wand.Queries(np.array([99]), np.array([0, len(term)]), term, tf.astype(float))
    shards = [wand.Shard({c: wand.build(i, np.arange(6) + 6 * i, [pa.array(texts[6 * i : 6 * i + 6])], 4.0)[c] for c in wand.ARRAYS}) for i in range(2)]
    tops, none = np.zeros((1, 3)), np.zeros(1)
    assert shards[1].search(queries, np.arange(1), none, 3)[1].tolist() == [6, 7, 8]
    best = shards[0].search(queries, np.arange(1), none, 3, tops)
    assert best[1].tolist() == [0, 1, 2] and tops[0].tolist() == best[2].tolist()
    assert len(shards[1].search(queries, np.arange(1), none, 3, tops)[1]) == 0
    assert shards[0].search(queries, np.arange(1), none, 3, tops)[1].tolist() == [0, 1, 2]  # ties are kept


def test_groups_of_shards_have_tasks_of_their_own(spark, tmp_path):
    spark.range(12).repartition(6).write.parquet(str(tmp_path / "x"))
    grouped = wand._grouped(spark.read.parquet(str(tmp_path / "x")), 3)
    parts = grouped.rdd.glom().map(lambda rows: {r["part"] for r in rows}).collect()
    assert len(parts) >= 3 and all(len(x) <= 1 for x in parts) and set().union(*parts) == {0, 1, 2}
    assert sorted(r["id"] for r in grouped.collect()) == list(range(12))


def test_frequent_terms_that_cannot_decide_are_not_summed(monkeypatch):
    import pyarrow as pa

    texts = [f"{' '.join(f'c{(i + j) % 160}' for j in range(8))} r{i} s{i // 2}" for i in range(400)]
    shard = wand.Shard({c: x for c, x in wand.build(0, np.arange(400), [pa.array(texts)], 10.0).items() if c in wand.ARRAYS})
    lane, term, tf = wand.term_counts(*wand.textscan.utf8(pa.array([texts[7], texts[8]])))
    low = wand.term_counts(*wand.textscan.utf8(pa.array([" ".join(f"c{j}" for j in range(160))])))[1]
    queries = wand.Queries(np.array([1000, 1001]), np.searchsorted(lane, np.arange(3)), term, np.where(np.isin(term, low), 0.1, 9.0))
    args = queries, np.arange(2)
    best = shard.search(*args, np.zeros(2), 2)
    added, sums = [], wand._sums
    monkeypatch.setattr(wand, "_sums", lambda cell, weight, size: added.append(len(cell)) or sums(cell, weight, size))
    again = shard.search(*args, best[2][[1, 3]], 2)
    assert [x.tolist() for x in again] == [x.tolist() for x in best] and best[1].tolist() == [7, 6, 8, 9]
    assert sum(added) < 200  # two queries have 326 postings here


def test_blocks_of_queries_are_joined():
    rng = np.random.default_rng(4)
    parts, rows = [], []
    for i in range(5):
        size = rng.integers(0, 9, 6)
        term = np.concatenate([rng.choice(30, n, replace=False) for n in size]).astype(np.uint64)
        weight = rng.integers(1, 5, len(term)) * 0.7
        first = np.concatenate([[0], np.cumsum(size)])
        parts.append(wand.Queries(np.arange(6) + 6 * i, first, term, weight))
        rows += [sorted(zip(term[a:b].tolist(), weight[a:b].tolist(), strict=True)) for a, b in itertools.pairwise(first)]
    most = sum(x.nbytes for x in parts[:2])
    blocks = list(wand._blocks(iter(parts), most))
    assert 2 <= len(blocks) < 5
    assert np.concatenate([x.ids for x in blocks]).tolist() == list(range(30))
    got = [list(zip(x.vocabulary[x.number[a:b]].tolist(), x.weights[x.weight[a:b]].tolist(), strict=True)) for x in blocks for a, b in itertools.pairwise(x.first)]
    assert got == rows
