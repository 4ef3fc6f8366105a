import base64
import hashlib
import re
import zlib
from collections import Counter

import numpy as np
from sharecube import _tokenizer_assets
import pytest
import tiktoken
from tokenizers import Tokenizer

from sharecube.llm import bpe, fm_dedup, line_dedup, ngram_join, packing, suffix_dedup
from sharecube.llm.common import BATCH_ROWS

RANKS, WORDS = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.path("word_bpe_49k.json")


def sha(b):
    return hashlib.sha256(b).hexdigest()


def same(got, want):
    assert Counter(map(tuple, got)) == Counter(want)


def test_byte_bpe_equals_the_library(docs, rows, empty):
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(RANKS, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = []
    for d, t in rows:
        ids = np.array(library.encode_ordinary(t or ""), "<u4")
        want.append((d, len(ids), sha(ids.tobytes()), sha((t or "").encode())))
    same(bpe.encode_documents(docs, RANKS).collect(), want)
    assert bpe.encode_documents(empty, RANKS).count() == 0


@pytest.mark.parametrize("word", [b"ab" * 60, b"\xff" * 80, b"aaaa", b"z"])
def test_both_segment_trees_merge_alike(word):
    coder = bpe.loaded(bpe.RankedBytes, RANKS)
    symbols = coder.words.start[list(word)]
    slow = bpe.merge_long(symbols.tolist(), coder.words.table)
    width = 1 << max(1, (len(word) - 1).bit_length())
    padded = np.full((1, width), -1, np.int64)
    padded[0, : len(word)] = symbols
    fast = bpe.merge_in_step(padded, np.array([len(word)]), coder.words.table)[0]
    assert fast[fast >= 0].tolist() == slow and coder.decode(np.array(slow)).tobytes() == word


def brute_lines(rows, min_docs, keep):
    strip = " \t\n\x0b\x0c\r"
    key = lambda x: re.sub("[A-Z]", lambda m: m[0].lower(), x.strip(strip))
    held = Counter(k for _, t in rows for k in {key(x) for x in (t or "").split("\n")} if k)
    order = sorted({(d is None, d or 0, t or "") for d, t in rows})
    first = {}
    for none, d, t in order:
        for i, x in enumerate(t.split("\n")):
            first.setdefault(key(x), (none, d, t, i))
    for d, t in rows:
        lines = (t or "").split("\n")
        left = [x for i, x in enumerate(lines) if held[key(x)] < min_docs or not key(x) or keep == "first" and first[key(x)] == (d is None, d or 0, t or "", i)]
        yield d, len(lines), len(lines) - len(left), "\n".join(left)


@pytest.mark.parametrize("min_docs, keep", [(10, "none"), (2, "none")])
def test_line_dedup(docs, rows, empty, min_docs, keep):
    same(line_dedup.dedup_lines(docs, min_docs=min_docs, keep=keep).collect(), list(brute_lines(rows, min_docs, keep)))
    assert line_dedup.dedup_lines(empty, min_docs=2).count() == 0


def test_line_dedup_keeps_the_first(docs, rows):
    known = [(d, t) for d, t in rows if d is not None]
    got = {(r[0], r[1], r[3]) for r in line_dedup.dedup_lines(docs.where("doc_id is not null"), min_docs=2).collect()}
    assert got == {(r[0], r[1], r[3]) for r in brute_lines(known, 2, "first")}


def test_line_filters_of_any_size_give_the_same(docs, rows):
    small = line_dedup.dedup_lines(docs, min_docs=3, keep="none", max_bits=1).collect()
    same(small, list(brute_lines(rows, 3, "none")))


def brute_join(rows, n, percent):
    sets = []
    for _, t in rows:
        w = re.findall(rb"[^\x20\x09-\x0d]+", (t or "").encode().lower())
        sets.append({tuple(w[i : i + n]) for i in range(max(len(w) - n + 1, 1))} if w else set())
    parent = list(range(len(rows)))

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                parent[root(i)] = root(j)
    for i, (d, _) in enumerate(rows):
        ids = [rows[j][0] for j in range(len(rows)) if root(j) == root(i) and rows[j][0] is not None]
        yield d, len(sets[i]), (min(ids, default=None) if sets[i] else d)


@pytest.mark.parametrize("n, percent", [(3, 90), (5, 80)])
def test_ngram_join(docs, rows, n, percent):
    got = ngram_join.link_documents(docs, n=n, percent=percent).drop("row").collect()
    same(got, list(brute_join(rows, n, percent)))


def test_ngram_join_of_nothing(empty):
    assert ngram_join.link_documents(empty).count() == 0


@pytest.mark.parametrize("percent", [50, 80, 90])
def test_signatures_of_similar_sets_meet(percent):
    rng = np.random.default_rng(percent)
    for _ in range(150):
        size = int(rng.integers(1, 90))
        a = rng.integers(1, 2**63, size, dtype=np.uint64)
        b = np.unique(np.concatenate([a[rng.random(size) > (100 - percent) / 250], rng.integers(1, 2**63, int(rng.integers(0, 1 + size // 9)), dtype=np.uint64)]))
        a = np.unique(a)
        common = len(np.intersect1d(a, b))
        if len(b) == 0 or 100 * common < percent * (len(a) + len(b) - common):
            continue
        signatures = ngram_join.keys(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]), percent, 10**9)
        found = [{}, {}]  # by set: key -> roles, and by key its shift and what is sure
        for k, w, r, shift, sure in zip(*(x.tolist() for x in signatures), strict=True):
            role = found[w].get(k, (0,))[0] | r
            found[w][k] = role, shift, sure
        looked = [{k for k, x in f.items() if x[0] & ngram_join.LOOKED_UP} for f in found]
        indexed = [{k for k, x in f.items() if x[0] & ngram_join.INDEXED} for f in found]
        assert looked[0] & indexed[1] or looked[1] & indexed[0]
        # in the pair's own group there are as many keys in common as are said to be sure
        least, _ = ngram_join.bands(percent, max(len(a), len(b)))
        own = [int(np.searchsorted(least, len(x), "right")) for x in (a, b)]
        shifts = [1, 1] if own[0] == own[1] else [1, 0] if own[0] < own[1] else [0, 1]
        keys = (looked[0] & indexed[1]) | (looked[1] & indexed[0])
        shared = [k for k in keys if [f[k][1] for f in found] == shifts]
        sure = [max(x[2] for x in f.values() if x[1] == shift) for f, shift in zip(found, shifts, strict=True)]
        assert abs(own[0] - own[1]) <= 1 and len(shared) >= max(1, max(sure) - (len(a) + len(b) - 2 * common))


def brute_bytes(rows, length):
    texts = [(t or "").encode() for _, t in rows]
    seen = Counter(b[i : i + length] for b in texts for i in range(len(b) - length + 1))
    for (d, _), b in zip(rows, texts, strict=True):
        gone = bytearray(len(b))
        for i in range(len(b) - length + 1):
            if seen[b[i : i + length]] > 1:
                gone[i : i + length] = b"\1" * length
        runs = len(re.findall(b"\1+", bytes(gone)))
        yield d, len(b), sum(gone), runs, sha(bytes(x for x, g in zip(b, gone, strict=True) if not g))


@pytest.mark.parametrize("length", [200, 40])
def test_suffix_dedup(docs, rows, length):
    same(suffix_dedup.dedup_substrings(docs, length=length).collect(), list(brute_bytes(rows, length)))


def test_suffix_order_is_lexicographic():
    rows = np.random.default_rng(1).integers(0, 3, (2000, 21)).astype(np.uint8)
    order, shared = suffix_dedup.multikey_sort(rows)
    assert [rows[i].tobytes() for i in order] == sorted(r.tobytes() for r in rows)
    for k in range(1, 2000):
        a, b = rows[order[k - 1]].tobytes(), rows[order[k]].tobytes()
        assert shared[k] == next((i for i in range(21) if a[i] != b[i]), 21)


def brute_passages(rows, length):
    texts = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for _, t in rows]
    far = 1 << 62
    least = {}
    for (d, _), w in zip(rows, texts, strict=True):
        for i in range(len(w) - length + 1):
            p = tuple(w[i : i + length])
            least[p] = min(least.get(p, far), far if d is None else d)
    for (d, _), w in zip(rows, texts, strict=True):
        gone = set()
        for i in range(len(w) - length + 1):
            if least[tuple(w[i : i + length])] < (far if d is None else d):
                gone.update(range(i, i + length))
        yield d, len(w), len(gone), sha(" ".join(x for i, x in enumerate(w) if i not in gone).encode())


@pytest.mark.parametrize("length", [50, 8])
def test_fm_dedup(docs, rows, length):
    same(fm_dedup.dedup_passages(docs, length=length).collect(), list(brute_passages(rows, length)))


def test_dedup_of_nothing(empty):
    assert suffix_dedup.dedup_substrings(empty).count() == 0
    assert fm_dedup.dedup_passages(empty).count() == 0


def test_fm_index_counts():
    symbols = np.append(np.random.default_rng(2).integers(1, 5, 400), 0)
    index = fm_dedup.FMIndex(symbols, np.zeros(401, np.int64))
    text = symbols.tolist()
    for pattern in ([1], [2, 3], [4, 4, 1], [1, 2, 3, 4, 1]):
        lo, hi = np.array([0]), np.array([401])
        for s in reversed(pattern):
            lo, hi = index.extend(np.array([s]), lo, hi)
        assert hi[0] - lo[0] == sum(text[i : i + len(pattern)] == pattern for i in range(401))


def test_packing(docs, rows, empty):
    library = Tokenizer.from_file(WORDS)
    pieces = [r.asDict() for r in packing.pack_documents(docs.where("doc_id is not null and doc_id <> 20"), WORDS, window=64, shard_bytes=4000).collect()]
    by = {}
    for p in pieces:
        by.setdefault(p["doc_id"], []).append(p)
    want = {d: t for d, t in rows if d is not None and d != 20}
    assert set(by) == set(want)
    for d, t in want.items():
        ids, at = np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4"), 0
        for p in sorted(by[d], key=lambda p: p["start"]):
            assert p["start"] == at and p["doc_tokens"] == len(ids)
            assert p["ids_crc32"] == zlib.crc32(ids[at : at + p["length"]].tobytes())
            at += p["length"]
        assert at == len(ids)
    sequences = {}
    for p in pieces:
        sequences.setdefault(p["sequence_id"], []).append(p)
    for some in sequences.values():
        at = 0
        for p in sorted(some, key=lambda p: p["offset"]):
            assert p["offset"] == at
            at += p["length"]
        assert at <= 64 and at & (at - 1) == 0
    assert packing.pack_documents(docs, WORDS, window=64).agg({"length": "sum"}).first()[0] == sum(len(library.encode(t or "", add_special_tokens=False).ids) + 1 for _, t in rows)
    assert packing.pack_documents(empty, WORDS).count() == 0


def test_neighbours_come_first():
    ids = np.array([5, 6, 7, 9, 1, 2, 3, 9, 5, 6, 8, 9, 1, 2, 4, 9], np.uint32)
    length, offset = np.full(4, 4), np.array([0, 4, 8, 12, 16])
    order = packing.order_by_retrieval(packing.Bm25(length, *packing.term_counts(ids, offset)), length, 8)
    assert order == [0, 2, 1, 3]


def test_all_terms_of_the_seed_count():
    rare, common = np.arange(100, 130), np.arange(200, 300)
    texts = [np.concatenate([rare, common]), *[np.full(130, 900 + i) for i in range(3)], *[np.append(rare[5 * i : 5 * i + 5], 800 + i) for i in range(6)], common, common, common]
    offset = np.concatenate([[0], np.cumsum([len(x) for x in texts])])
    index = packing.Bm25(np.diff(offset), *packing.term_counts(np.concatenate(texts), offset))
    found = index.ranked(0, np.arange(13) > 0)
    assert list(index.neighbours(0, np.arange(13) > 0)) == found.tolist()
    assert found[:3].tolist() == [10, 11, 12] and set(found.tolist()) == set(range(4, 13))


def test_the_join_sends_small_batches(spark, docs, monkeypatch):
    rows, inner = [], ngram_join._linked
    monkeypatch.setattr(ngram_join, "_linked", lambda *args: (rows.append(spark.conf.get(BATCH_ROWS)), inner(*args))[1])
    before = spark.conf.get(BATCH_ROWS)
    assert ngram_join.link_documents(docs.limit(3), n=3).count() == 3
    assert rows == ["1000"] and spark.conf.get(BATCH_ROWS) == before


def test_only_ids_are_shuffled_to_be_packed(docs):
    plan = packing.pack_documents(docs, WORDS, window=64)._jdf.queryExecution().executedPlan().toString()
    assert "ids#" in plan and "terms#" not in plan and "tf#" not in plan


def test_neighbours_come_from_every_shard(spark):
    rng = np.random.default_rng(4)
    texts = [" ".join("".join(map(chr, rng.integers(97, 123, 6))) for _ in range(30)) for _ in range(24)]
    twins = spark.createDataFrame([(i, texts[i % 24]) for i in range(48)], "doc_id long, text string")
    of = {}
    for r in packing.pack_documents(twins, WORDS, window=100, shard_bytes=1300).collect():
        of.setdefault(r["doc_id"], set()).add(r["sequence_id"])
    assert sum(any(a == b or abs(a - b) == 1 for a in of[i] for b in of[i + 24]) for i in range(24)) >= 22


@pytest.mark.parametrize("n, percent", [(3, 90), (1, 50)])
def test_links_near_the_threshold(spark, n, percent, monkeypatch):
    """Groups of texts whose similarities lie on both sides of the threshold, with a passage that many share."""
    import random

    monkeypatch.setattr(ngram_join, "SHORT", 3)  # so that long lists are met too
    rng = random.Random(n)
    word = lambda: "".join(rng.choices("abcdefghij", k=4))
    passage, found = [word() for _ in range(25)], []
    for group in range(45):
        base = [word() for _ in range(rng.choice([3, 6, 12, 25, 60, 150, 400]))]
        if group % 3 == 0:
            base += passage
        found.append(base)
        for _ in range(rng.randint(1, 4)):
            copy = list(base)
            edits = round(len(copy) * (100 - percent) / (100 + percent) / n * rng.choice([0.3, 0.8, 1.0, 1.2, 1.6]))
            for _ in range(max(edits, rng.randint(0, 1))):
                copy[rng.randrange(len(copy))] = word()
            if rng.random() < 0.3:
                copy = copy[: max(1, len(copy) - rng.randint(0, max(1, len(copy) // 8)))]
            found.append(copy)
    sets = [{tuple(t[i : i + n]) for i in range(max(len(t) - n + 1, 1))} for t in found]
    root = list(range(len(found)))
    for i in range(len(sets)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if 100 * both >= percent * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((root[i], root[j]))
                root = [a if r == b else r for r in root]
    docs = spark.createDataFrame([(i, " ".join(t)) for i, t in enumerate(found)], "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["component_id"] for r in ngram_join.link_documents(docs, n=n, percent=percent).collect()}
    assert got == dict(enumerate(root)) and len(set(root)) < len(found)
