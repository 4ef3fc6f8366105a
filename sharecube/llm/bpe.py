"""Byte-level BPE encoding and decoding with a segment tree over byte positions.

A tree's leaf at position j holds the rank of the pair that starts at the live symbol j, joined with j, so the
root is the leftmost pair of minimum rank. A merge changes three leaves (the merged pair's, its left live
neighbour's, and that of the symbol that dies) and renews their ancestors: logarithmic work.

Short words are merged in step, one tree a row of an array; long ones by a tree in plain lists. A word's ids
depend on nothing but its bytes, so both are kept in a table of bounded size.

Edge cases of :func:`encode_documents`: null or empty text has no ids (hash of nothing); texts may be of any
length; repeated rows each get their row; an empty table gives an empty result.
"""

from __future__ import annotations

import base64
import hashlib
import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame

from sharecube.llm import textscan
from sharecube.llm.common import two_columns

#: Words up to this many symbols are merged in step; longer ones one by one.
IN_STEP = 64
#: Words that a worker remembers at most; it then forgets them all.
REMEMBERED = 600_000

#: White space as Unicode defines it, and endings that stand alone.
SPACE = "\\t-\\r \\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
CONTRACTIONS = "'s|'t|'re|'ve|'m|'ll|'d"


class PairTable:
    """(left, right) -> (rank, merged symbol), by open addressing in arrays."""

    def __init__(self, left: np.ndarray, right: np.ndarray, rank: np.ndarray, merged: np.ndarray, n_symbols: int):
        self.none = 1 << max(1, int(rank.max(initial=0) + 1).bit_length())
        self.shift = 64 - max(10, int(len(rank) * 4).bit_length())
        size = 1 << (64 - self.shift)
        self.keys = np.full(size, -1, np.int64)
        self.ranks = np.full(size, self.none, np.int32)
        self.merged = np.zeros(int(rank.max(initial=0)) + 1, np.int32)
        self.merged[rank] = merged
        self.mask = size - 1
        keys = (left.astype(np.int64) << 20) | right
        at = self._slot(keys)
        waiting = np.arange(len(keys))
        while len(waiting):  # one key a slot and round; the others move on
            slots = at[waiting]
            free = self.keys[slots] < 0
            self.keys[slots[free]] = keys[waiting[free]]
            placed = self.keys[slots] == keys[waiting]
            self.ranks[slots[placed]] = rank[waiting[placed]]
            waiting = waiting[~placed]
            at[waiting] = (at[waiting] + 1) & self.mask
        self.pairs = dict(zip(keys.tolist(), rank.tolist(), strict=True))

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(self.shift)).astype(np.int64)

    def __call__(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        keys = (left.astype(np.int64) << 20) | right
        at = self._slot(keys)
        held = self.keys[at]
        out = np.where(held == keys, self.ranks[at], self.none).astype(np.int32)
        open_ = np.flatnonzero((held != keys) & (held >= 0))
        while len(open_):
            at[open_] = (at[open_] + 1) & self.mask
            held = self.keys[at[open_]]
            hit = held == keys[open_]
            out[open_[hit]] = self.ranks[at[open_[hit]]]
            open_ = open_[~hit & (held >= 0)]
        return out


def merge_in_step(symbols: np.ndarray, lengths: np.ndarray, table: PairTable) -> np.ndarray:
    """Merge each row of ``symbols`` (n, width a power of two, -1 beyond the length) to the end; dead places are -1."""
    n, width = symbols.shape
    bits = width.bit_length() - 1
    sym = symbols.astype(np.int64).ravel()
    place = np.arange(width)
    nxt = np.where(place + 1 < lengths[:, None], place + 1, -1).ravel()
    prv = np.broadcast_to(place - 1, (n, width)).ravel().copy()
    top = np.int64(table.none) << bits
    tree = np.full((n, 2 * width), top, np.int64)
    pair = np.flatnonzero(nxt >= 0)
    ranks = table(sym[pair], sym[pair + 1]).astype(np.int64)
    tree[pair >> bits, width + (pair & (width - 1))] = np.where(ranks < table.none, (ranks << bits) | (pair & (width - 1)), top)
    for level in range(bits - 1, -1, -1):
        lo = 1 << level
        np.minimum(tree[:, 2 * lo : 4 * lo : 2], tree[:, 2 * lo + 1 : 4 * lo : 2], out=tree[:, lo : 2 * lo])
    tree = tree.ravel()

    def put(row: np.ndarray, at: np.ndarray, value: np.ndarray | np.int64) -> None:
        node = row * (2 * width)
        leaf = width + at
        tree[node + leaf] = value
        for _ in range(bits):
            leaf >>= 1
            tree[node + leaf] = np.minimum(tree[node + 2 * leaf], tree[node + 2 * leaf + 1])

    def renew(row: np.ndarray, left: np.ndarray, right: np.ndarray) -> None:
        base = row * width
        ranks = table(sym[base + left], sym[base + right]).astype(np.int64)
        put(row, left.copy(), np.where(ranks < table.none, (ranks << bits) | left, top))

    row = np.arange(n)
    while True:
        root = tree[row * (2 * width) + 1]
        live = root < top
        row, root = row[live], root[live]
        if not len(row):
            break
        at, base = root & (width - 1), row * width
        dies = nxt[base + at]
        after = nxt[base + dies]
        sym[base + at] = table.merged[root >> bits]
        sym[base + dies] = -1
        nxt[base + at] = after
        put(row, dies.copy(), top)
        right = after >= 0
        prv[(base + after)[right]] = at[right]
        renew(row[right], at[right], after[right])
        if not right.all():
            put(row[~right], at[~right].copy(), top)
        before = prv[base + at]
        left = before >= 0
        renew(row[left], before[left], at[left])
    return sym.reshape(n, width)


def merge_long(symbols: list[int], table: PairTable) -> list[int]:
    """The same for one long word, with the tree in a list."""
    n = len(symbols)
    width = 1 << max(1, (n - 1).bit_length())
    bits = width.bit_length() - 1
    top = table.none << bits
    sym, nxt, prv = list(symbols), list(range(1, n + 1)), list(range(-1, n - 1))
    pairs = table.pairs
    tree = [top] * (2 * width)
    for j in range(n - 1):
        if (r := pairs.get((sym[j] << 20) | sym[j + 1])) is not None:
            tree[width + j] = (r << bits) | j
    for i in range(width - 1, 0, -1):
        tree[i] = min(tree[2 * i], tree[2 * i + 1])

    def put(j: int, value: int) -> None:
        i = width + j
        tree[i] = value
        while i := i >> 1:
            least = min(tree[2 * i], tree[2 * i + 1])
            if tree[i] == least:
                break
            tree[i] = least

    def pair(j: int, k: int) -> int:
        r = pairs.get((sym[j] << 20) | sym[k])
        return top if r is None else (r << bits) | j

    while (root := tree[1]) < top:
        at = root & (width - 1)
        dies = nxt[at]
        after = nxt[dies]
        sym[at], sym[dies], nxt[at] = int(table.merged[root >> bits]), -1, after
        put(dies, top)
        if after < n:
            prv[after] = at
        put(at, pair(at, after) if after < n else top)
        if (before := prv[at]) >= 0:
            put(before, pair(before, at))
    return [s for s in sym if s >= 0]


class WordEncoder:
    """Ids of words that lie as spans in UTF-8 bytes, remembered by hash within bounds.

    ``pool`` holds the ids of all known words end to end; ``slot`` finds a word's place in it by open addressing.
    ``bytes`` holds the words themselves: what a hash finds counts only where the bytes agree.
    """

    def __init__(self, table: PairTable, whole: dict[bytes, int], start: np.ndarray, last: np.ndarray):
        self.table, self.start, self.last = table, start, last
        tokens = [t for t in whole if len(t) > 1]
        raw = np.frombuffer(b"".join(tokens), np.uint8)
        end = np.cumsum([len(t) for t in tokens], dtype=np.int64) if tokens else np.zeros(0, np.int64)
        begin = end - np.array([len(t) for t in tokens], np.int64)
        hashes = textscan.word_hash(raw, begin, end)
        order = np.argsort(hashes)
        self.whole_hash, self.whole_id = hashes[order], np.array([whole[t] for t in tokens], np.int64)[order]
        self.whole_bytes, self.whole_begin, self.whole_length = raw, begin[order], (end - begin)[order]
        self.forget()

    def forget(self) -> None:
        self.slot = np.full(4 * REMEMBERED, -1, np.int32)
        self.slots_hash = np.zeros(4 * REMEMBERED, np.uint64)
        self.pool, self.begin, self.count, self.used, self.n = np.zeros(1 << 20, np.uint32), np.zeros(REMEMBERED, np.int64), np.zeros(REMEMBERED, np.int32), 0, 0
        self.bytes, self.at, self.length, self.bytes_used = np.zeros(1 << 22, np.uint8), np.zeros(REMEMBERED, np.int64), np.zeros(REMEMBERED, np.int64), 0
        self.keys = np.zeros((2, REMEMBERED), np.uint64)

    def find(self, hashes: np.ndarray) -> np.ndarray:
        """Numbers of known words, -1 where unknown."""
        at = (hashes % np.uint64(len(self.slot))).astype(np.int64)
        out = np.full(len(hashes), -1, np.int64)
        todo = np.arange(len(hashes))
        while len(todo):
            here = at[todo]
            held = self.slot[here]
            hit = (held >= 0) & (self.slots_hash[here] == hashes[todo])
            out[todo[hit]] = held[hit]
            todo = todo[~hit & (held >= 0)]
            at[todo] = (at[todo] + 1) % len(self.slot)
        return out

    def agrees(self, raw: np.ndarray, begin: np.ndarray, length: np.ndarray, keys: tuple[np.ndarray, np.ndarray], number: np.ndarray) -> np.ndarray:
        """Whether the words are the known ones of these numbers, byte by byte."""
        same = (length == self.length[number]) & (keys[0] == self.keys[0, number]) & (keys[1] == self.keys[1, number])
        long = np.flatnonzero(same & (length > textscan.SHORT))
        if len(long):
            known = number[long]
            same[long] = textscan.same_spans(raw, begin[long], length[long], self.bytes, self.at[known], self.length[known])
        return same

    def add(self, hashes: np.ndarray, word: np.ndarray, length: np.ndarray, ids: np.ndarray, count: np.ndarray) -> None:
        if self.used + len(ids) > len(self.pool):
            self.pool = np.concatenate([self.pool, np.zeros(max(len(self.pool), len(ids)), np.uint32)])
        self.pool[self.used : self.used + len(ids)] = ids
        if self.bytes_used + len(word) > len(self.bytes):
            self.bytes = np.concatenate([self.bytes, np.zeros(max(len(self.bytes), len(word)), np.uint8)])
        self.bytes[self.bytes_used : self.bytes_used + len(word)] = word
        number = np.arange(self.n, self.n + len(hashes))
        begin = np.cumsum(length) - length
        self.at[number], self.length[number] = self.bytes_used + begin, length
        self.keys[0, number], self.keys[1, number] = textscan.word_keys(word, begin, length)
        self.bytes_used += len(word)
        self.begin[number], self.count[number] = self.used + np.cumsum(count) - count, count
        self.used, self.n = self.used + len(ids), self.n + len(hashes)
        at = (hashes % np.uint64(len(self.slot))).astype(np.int64)
        todo = np.arange(len(hashes))
        while len(todo):
            here = at[todo]
            free = self.slot[here] < 0
            self.slot[here[free]] = number[todo[free]]
            placed = self.slot[here] == number[todo]
            self.slots_hash[here[placed]] = hashes[todo[placed]]
            todo = todo[~placed]
            at[todo] = (at[todo] + 1) % len(self.slot)

    def merged(self, raw: np.ndarray, begin: np.ndarray, end: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids laid end to end, count of each) of the words, not remembered ones."""
        length, n = end - begin, len(begin)
        parts: list[np.ndarray] = []
        order: list[np.ndarray] = []
        count = np.zeros(n, np.int64)
        whole = np.zeros(n, bool)
        if len(self.whole_hash):
            near = np.minimum(np.searchsorted(self.whole_hash, hashes), len(self.whole_hash) - 1)
            whole = self.whole_hash[near] == hashes
            hit = np.flatnonzero(whole)
            whole[hit] = textscan.same_spans(raw, begin[hit], length[hit], self.whole_bytes, self.whole_begin[near[hit]], self.whole_length[near[hit]])
            count[whole] = 1
            parts.append(self.whole_id[near[whole]])
            order.append(np.flatnonzero(whole))
        for i in np.flatnonzero((length > IN_STEP) & ~whole).tolist():
            symbols = self.start[raw[begin[i] : end[i]]].tolist()
            symbols[-1] = int(self.last[raw[end[i] - 1]])
            ids = merge_long(symbols, self.table)
            count[i] = len(ids)
            parts.append(np.array(ids, np.int64))
            order.append(np.array([i]))
        width, below = 2, 0
        while width <= IN_STEP:
            some = np.flatnonzero((length <= width) & (length > below) & ~whole)
            for lo in range(0, len(some), 1 << 14):
                rows = some[lo : lo + (1 << 14)]
                place = np.arange(width)
                inside = place < length[rows, None]
                symbols = np.where(inside, self.start[raw[np.minimum(begin[rows, None] + place, len(raw) - 1)]], -1)
                symbols[np.arange(len(rows)), length[rows] - 1] = self.last[raw[end[rows] - 1]]
                done = merge_in_step(symbols, length[rows], self.table)
                alive = done >= 0
                count[rows] = alive.sum(axis=1)
                parts.append(done[alive])
                order.append(rows)
            width, below = 2 * width, width
        if not parts:
            return np.zeros(0, np.uint32), count
        flat, rows = np.concatenate(parts), np.concatenate(order)
        base = np.zeros(n, np.int64)
        base[rows] = np.cumsum(count[rows]) - count[rows]
        return flat[textscan.expand(base, count)].astype(np.uint32), count

    def encode(self, raw: np.ndarray, begin: np.ndarray, end: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids laid end to end, count of each word) of the words raw[begin:end]."""
        keys = textscan.word_keys(raw, begin, end - begin)
        hashes = textscan.word_hash(raw, begin, end, keys)
        number = self.find(hashes)
        fresh = np.flatnonzero(number < 0)
        if len(fresh):
            distinct, first, inverse = np.unique(hashes[fresh], return_index=True, return_inverse=True)
            if self.n + len(distinct) > REMEMBERED:
                self.forget()
            if len(distinct) > REMEMBERED:  # too many for the table: by halves
                half = len(begin) // 2
                a, b = self.encode(raw, begin[:half], end[:half]), self.encode(raw, begin[half:], end[half:])
                return np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
            if self.n:
                number[fresh] = self.n + inverse
                some = fresh[first]
            else:  # forgotten just now, or the first words of all
                distinct, some, number = np.unique(hashes, return_index=True, return_inverse=True)
                if len(distinct) > REMEMBERED:
                    half = len(begin) // 2
                    a, b = self.encode(raw, begin[:half], end[:half]), self.encode(raw, begin[half:], end[half:])
                    return np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]])
            length = (end - begin)[some]
            self.add(distinct, raw[textscan.expand(begin[some], length)], length, *self.merged(raw, begin[some], end[some], distinct))
        count = self.count[number].astype(np.int64)
        ids = self.pool[textscan.expand(self.begin[number], count)]
        false = np.flatnonzero(~self.agrees(raw, begin, end - begin, keys, number))
        if not len(false):
            return ids, count
        apart, more = self.merged(raw, begin[false], end[false], hashes[false])  # words whose hash another word took
        pieces = np.split(ids, np.cumsum(count)[:-1])
        for i, piece in zip(false.tolist(), np.split(apart, np.cumsum(more)[:-1]), strict=True):
            pieces[i], count[i] = piece, len(piece)
        return np.concatenate(pieces), count


#: What a byte is in text below U+0100 (second bytes after C2; after C3 all but two are letters).
LETTER, NUMBER, BLANK, OTHER = 1, 2, 3, 0
_KIND = np.zeros(256, np.uint8)
_KIND[[*range(65, 91), *range(97, 123)]] = LETTER
_KIND[[*range(48, 58)]] = NUMBER
_KIND[[32, *range(9, 14)]] = BLANK
_AFTER_C2 = np.zeros(256, np.uint8)
_AFTER_C2[[0xAA, 0xB5, 0xBA]] = LETTER
_AFTER_C2[[0xB2, 0xB3, 0xB9, 0xBC, 0xBD, 0xBE]] = NUMBER
_AFTER_C2[[0x85, 0xA0]] = BLANK
_AFTER_C3 = np.full(256, LETTER, np.uint8)
_AFTER_C3[[0x97, 0xB7]] = OTHER


class _ByWords:
    """Encoding of texts: plain ones (below U+0100, no apostrophes, no wide blanks) by arrays, others by ``hard``."""

    words: WordEncoder

    def encode(self, raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids laid end to end, n+1 offsets by text)."""
        n = len(at) - 1
        kind = _KIND[raw]
        first = np.ones(len(raw), bool)
        lead = np.flatnonzero((raw == 0xC2) | (raw == 0xC3))
        after = raw[lead + 1]
        kind[lead] = kind[lead + 1] = np.where(raw[lead] == 0xC2, _AFTER_C2[after], _AFTER_C3[after])
        first[lead + 1] = False
        odd = (raw > 0xC3) | (raw == 39)
        odd[lead[(kind[lead] == BLANK)]] = True
        self.mark(raw, odd)
        hard = np.unique(np.searchsorted(at, np.flatnonzero(odd), "right") - 1)
        begin, end = self.spans(raw, at, kind, first)
        if len(hard):
            keep = ~np.isin(np.searchsorted(at, begin, "right") - 1, hard)
            begin, end = begin[keep], end[keep]
        seen = self.shown(raw, lead)
        ids, count = self.words.encode(seen, begin, end)
        offsets = np.concatenate([[0], np.cumsum(count)])[np.searchsorted(begin, at)]
        if not len(hard):
            return ids, offsets
        pieces = [ids[offsets[i] : offsets[i + 1]] for i in range(n)]
        for i in hard.tolist():
            pieces[i] = self.hard(raw[at[i] : at[i + 1]].tobytes().decode())
        return np.concatenate(pieces), np.concatenate([[0], np.cumsum([len(x) for x in pieces])])

    def hard_words(self, found: list[str]) -> np.ndarray:
        coded = [w.encode() for w in found]
        end = np.cumsum([len(w) for w in coded], dtype=np.int64)
        begin = end - np.array([len(w) for w in coded], np.int64)
        return self.words.encode(np.frombuffer(b"".join(coded), np.uint8), begin, end)[0] if coded else np.zeros(0, np.uint32)

    def mark(self, raw: np.ndarray, odd: np.ndarray) -> None:
        """Also mark as odd what the subclass cannot take from arrays."""

    def shown(self, raw: np.ndarray, lead: np.ndarray) -> np.ndarray:
        return raw


class RankedBytes(_ByWords):
    """Encoder and decoder by a file of base64 tokens and ranks, without special tokens."""

    any_text = regex.compile(f"{CONTRACTIONS}| ?\\p{{L}}+| ?\\p{{N}}+| ?[^{SPACE}\\p{{L}}\\p{{N}}]+|[{SPACE}]+(?![^{SPACE}])|[{SPACE}]+")

    def __init__(self, path: str):
        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in (line.split() for line in f if line.strip())}
        found = [(ranks[t[:i]], ranks[t[i:]], r) for t, r in ranks.items() for i in range(1, len(t)) if t[:i] in ranks and t[i:] in ranks]
        left, right, rank = np.array(found, np.int64).T
        single = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        self.words = WordEncoder(PairTable(left, right, rank, rank, len(ranks)), ranks, single, single)
        by_rank = sorted((r, t) for t, r in ranks.items())
        self.token_length = np.zeros(by_rank[-1][0] + 1, np.int64)
        self.token_length[[r for r, _ in by_rank]] = [len(t) for _, t in by_rank]
        self.token_begin = np.cumsum(self.token_length) - self.token_length
        self.token_bytes = np.frombuffer(b"".join(t for _, t in by_rank), np.uint8)

    def spans(self, raw: np.ndarray, at: np.ndarray, kind: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A run of one kind with the single space before it; a run of blanks but for the last; or that last one."""
        if not len(raw):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        edge = np.zeros(len(raw) + 1, bool)
        edge[at] = True
        blank = kind == BLANK
        before, behind = np.empty_like(kind), np.empty_like(blank)
        before[1:], before[0], behind[:-1], behind[-1] = kind[:-1], 255, blank[1:], True
        spaced = np.zeros(len(raw), bool)
        spaced[1:] = raw[:-1] == 32
        start = np.where(blank, (before != BLANK) | (~behind & ~edge[1:]), (before != kind) & ~spaced)
        start = (start | edge[:-1]) & first
        begin = np.flatnonzero(start)
        return begin, np.append(begin[1:], len(raw))

    def hard(self, text: str) -> np.ndarray:
        return self.hard_words(self.any_text.findall(text))

    def decode(self, ids: np.ndarray) -> np.ndarray:
        return self.token_bytes[textscan.expand(self.token_begin[ids], self.token_length[ids])]


class LowerCasedWords(_ByWords):
    """Encoder by a ``tokenizers`` file whose words are lower-cased, end in a mark and have no white space.

    Plain texts go through the segment trees; others through the library itself, as its normal forms and added
    tokens need.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        with open(path, encoding="utf-8") as f:
            file = json.load(f)
        self.library = Tokenizer.from_file(path)
        vocab, end = file["model"]["vocab"], file["model"]["end_of_word_suffix"]
        merges = [tuple(m.split(" ")) if isinstance(m, str) else tuple(m) for m in file["model"]["merges"]]
        left, right, merged = np.array([(vocab[a], vocab[b], vocab[a + b]) for a, b in merges], np.int64).T
        shown = _byte_characters()
        start = np.array([vocab[shown[b]] for b in range(256)], np.int64)
        last = np.array([vocab[shown[b] + end] for b in range(256)], np.int64)
        self.words = WordEncoder(PairTable(left, right, np.arange(len(merges)), merged, len(vocab)), {}, start, last)

    def mark(self, raw: np.ndarray, odd: np.ndarray) -> None:
        odd[:-1] |= (raw[:-1] == 60) & (raw[1:] == 124)  # added tokens start so

    def shown(self, raw: np.ndarray, lead: np.ndarray) -> np.ndarray:
        low = textscan.lower_ascii(raw)
        accented = lead[raw[lead] == 0xC3] + 1
        upper = accented[(raw[accented] >= 0x80) & (raw[accented] <= 0x9E) & (raw[accented] != 0x97)]
        low[upper] += 0x20
        return low

    def spans(self, raw: np.ndarray, at: np.ndarray, kind: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """A run of letters, one number, or a run of others; blanks are left out."""
        if not len(raw):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        change = np.ones(len(raw) + 1, bool)
        change[1:-1] = (kind[1:] != kind[:-1]) | ((kind[1:] == NUMBER) & first[1:])
        change[at] = True
        edges = np.flatnonzero(change)
        begin, end = edges[:-1], edges[1:]
        keep = kind[begin] != BLANK
        return begin[keep], end[keep]

    def hard(self, text: str) -> np.ndarray:
        return np.array(self.library.encode(text, add_special_tokens=False).ids, np.uint32)


def _byte_characters() -> list[str]:
    """The printable character that byte-level vocabularies show for each byte: itself, or the next from U+0100."""
    own = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b if b in own else next(spare)) for b in range(256)]


_loaded: dict[tuple[type, str], object] = {}


def loaded(kind: type, path: str):
    """One encoder for each worker process and file."""
    if (kind, path) not in _loaded:
        _loaded[kind, path] = kind(path)
    return _loaded[kind, path]


def encode_documents(docs: DataFrame, path: str, *, id_col: str = "doc_id", text_col: str = "text", with_ids: bool = False) -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256[, ids]) of each whole text; ids are little-endian bytes."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        coder = loaded(RankedBytes, path)
        for batch in textscan.slices(batches):
            raw, at = textscan.utf8(batch.column("text"))
            ids, offsets = coder.encode(raw, at)
            parts = [ids[offsets[i] : offsets[i + 1]] for i in range(batch.num_rows)]
            columns = [
                batch.column("doc_id"),
                pa.array(np.diff(offsets), pa.int64()),
                pa.array([hashlib.sha256(x.astype("<u4").tobytes()).hexdigest() for x in parts]),
                pa.array([hashlib.sha256(coder.decode(x).tobytes()).hexdigest() for x in parts]),
            ]
            names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
            if with_ids:
                columns.append(pa.array([x.astype("<u4").tobytes() for x in parts], pa.binary()))
                names.append("ids")
            yield pa.RecordBatch.from_arrays(columns, names)

    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string" + ", ids binary" * with_ids
    return two_columns(docs, id_col, text_col).mapInArrow(run, schema)
