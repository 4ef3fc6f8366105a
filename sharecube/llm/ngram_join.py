"""Exact Jaccard self-join on word n-grams, by partitions of the universe and the pigeonhole.

Documents with the same set of shingles are one node: its number is half of a 128-bit cryptographic hash of the set,
and the other half tells whether two sets share a number. Nodes meet in groups by size: bands grow by the factor
1/similarity, so the sizes of linked nodes lie in one band or in two neighbours, and a node enters the group of its
own band and the next. In a group linked sets differ in at most H shingles. Hashes deal shingles to H+1 segments, so
linked sets agree in at least one segment, whose content (an order-free 64-bit sum) is a key. Costs allocate what is
looked up: where the list of a segment that is empty in many sets is expected to exceed the price of a one-deletion
neighbourhood (the size of a segment), the node skips it, and looks instead into one of its reserve segments, which
are indexed with their one-deletion neighbourhoods, for contents that differ by one shingle; that gives the
pigeonhole back what it lost. Everything else is looked up exactly.

Links are verified exactly on whole sets. Each member of a list is first compared with one that leads it, for
``rounds`` rounds; only members that are then still in different components are compared with each other, as
within one component no more links are needed. And only if they have enough keys in common: sets that differ less than
their group allows agree in more than one segment, by as much. So long lists, as a passage makes that many documents
share, need not be expanded for members that would also have to meet elsewhere. Before whole sets are
fetched, sketches are compared: of the parities of a set's counts in buckets no more differ than there are shingles
in one set alone, so a pair whose sketches differ too much is no link, for certain. Coarse sketches of 512 buckets are
looked at inside the join, fine ones of four buckets a shingle after it.

Edge cases: a text of fewer words than n is one shingle; null, empty and blank texts have none and are linked with
nothing; repeated rows are members of one node; null ids never name a component unless all of its ids are null;
an empty table gives an empty result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sharecube.llm import bloom, components, textscan
from sharecube.llm.common import materialize, release, small_batches, two_columns

INDEXED, LOOKED_UP = 1, 2
#: One in so many segments has one-deletion neighbourhoods, and one at least.
RESERVED = 16
#: Members of a list that is expanded into pairs.
SHORT = 16
SKETCH_WORDS = 8


def shingle_sets(raw: np.ndarray, at: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(different shingles' hashes by text, ascending; n+1 offsets)."""
    low = textscan.lower_ascii(raw)
    begin, end, of = textscan.words(low, at)
    sums = textscan.prefix_sums(textscan.word_hash(low, begin, end))
    count = np.diff(of)
    each = np.where(count >= n, count - n + 1, np.minimum(count, 1))
    row = np.repeat(np.arange(len(count)), each)
    start = textscan.expand(of[:-1], each)
    h = textscan.span_hash(sums, start, np.minimum(start + n, of[row + 1]))
    by = np.lexsort((h, row))
    h, row = h[by], row[by]
    fresh = np.ones(len(h), bool)
    fresh[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    return h[fresh], np.searchsorted(row[fresh], np.arange(len(count) + 1))


def bands(percent: int, largest: int) -> tuple[np.ndarray, np.ndarray]:
    """(least size of each band, greatest difference in the group of that band)."""
    least, most = [1], []
    while len(least) < 2 or least[-2] <= largest:  # one band beyond the largest
        top = least[-1] * 100 // percent
        most.append(2 * top * (100 - percent) // (100 + percent))
        least.append(top + 1)
    return np.array(least[:-1], np.int64), np.array(most, np.int64)


def _rank(group: np.ndarray) -> np.ndarray:
    """The place of each entry in its group; groups are ascending."""
    return np.arange(len(group)) - np.searchsorted(group, group)


def keys(sets: np.ndarray, offset: np.ndarray, percent: int, n_nodes: int) -> tuple[np.ndarray, ...]:
    """(key, row, role, shift, sure) of every signature of the sets.

    role is INDEXED, LOOKED_UP or both; shift is 1 in the group above the set's own band; a set that differs from this
    one by d shingles has ``sure - d`` or more keys in common with it in the group, and one at least if they link.
    """
    size = np.diff(offset)
    least, most = bands(percent, int(size.max(initial=1)))
    own = np.searchsorted(least, size, "right") - 1
    out: list[tuple[np.ndarray, ...]] = []
    value = textscan.mix(sets ^ np.uint64(0xA24BAED4963EE407))
    for shift in (0, 1):
        rows = np.flatnonzero(size > 0)
        group = own[rows] + shift
        segments = most[group] + 1
        base = np.cumsum(segments) - segments
        count = size[rows]
        element = textscan.expand(offset[rows], count)
        which = np.repeat(np.arange(len(rows)), count)
        salted = textscan.mix(sets[element] + group[which].astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))
        segment = ((salted >> np.uint64(32)) * segments[which].astype(np.uint64) >> np.uint64(32)).astype(np.int64)
        slot = base[which] + segment
        total = int(segments.sum())
        content = np.zeros(total, np.uint64)
        np.add.at(content, slot, value[element])
        held = np.bincount(slot, minlength=total)
        of = np.repeat(np.arange(len(rows)), segments)
        number = np.arange(total) - base[of]
        place = textscan.mix((group[of].astype(np.uint64) << np.uint64(32)) + number.astype(np.uint64) + np.uint64(1))

        def exact(s: np.ndarray, c: np.ndarray, place: np.ndarray = place) -> np.ndarray:
            return textscan.mix(place[s] + c)

        def one_less(s: np.ndarray, c: np.ndarray, place: np.ndarray = place) -> np.ndarray:
            return textscan.mix((place[s] ^ np.uint64(0x5851F42D4C957F2D)) + c)

        # the last segments of a node also have one-deletion neighbourhoods; those that hold several shingles can
        # take over from an empty segment, which is dear to look up
        reserve = np.where(segments > 1, -(-segments // RESERVED), 0)
        everywhere = np.arange(total)
        key = exact(everywhere, content)
        mean = count / segments
        dear = (held == 0) & (n_nodes * np.exp(-mean) > mean + 1)[of]
        able = np.flatnonzero((number >= (segments - reserve)[of]) & (held > 1))
        able = able[np.lexsort((-held[able], of[able]))]
        dear = np.flatnonzero(dear)
        skips = np.minimum(np.bincount(of[dear], minlength=len(rows)), np.bincount(of[able], minlength=len(rows)))
        skipped = dear[_rank(of[dear]) < skips[of[dear]]]
        raised = able[_rank(of[able]) < skips[of[able]]]
        role = np.full(total, INDEXED | LOOKED_UP, np.int8)
        role[skipped] = INDEXED
        # a raised segment takes two differences to be missed, but is one key in common
        sure = (segments - skips).astype(np.int32)

        def add(key: np.ndarray, of: np.ndarray, role: np.ndarray, rows: np.ndarray = rows, shift: int = shift, sure: np.ndarray = sure) -> None:
            out.append((key, rows[of], role, np.full(len(of), shift, np.int8), sure[of]))

        add(key, of, role)
        in_reserve = segment >= (segments - reserve)[which]
        s, e = slot[in_reserve], element[in_reserve]
        add(one_less(s, content[s] - value[e]), of[s], np.full(len(s), INDEXED, np.int8))
        add(one_less(raised, content[raised]), of[raised], np.full(len(raised), LOOKED_UP, np.int8))
        is_raised = np.zeros(total, bool)
        is_raised[raised] = True
        up = is_raised[slot]
        s, e = slot[up], element[up]
        add(exact(s, content[s] - value[e]), of[s], np.full(len(s), LOOKED_UP, np.int8))
    return tuple(np.concatenate(x) for x in zip(*out, strict=True))


def sketches(sets: np.ndarray, offset: np.ndarray) -> np.ndarray:
    """For each set the parities of its counts in 64 * SKETCH_WORDS buckets, as 64-bit words."""
    bits = 64 * SKETCH_WORDS
    row = np.repeat(np.arange(len(offset) - 1), np.diff(offset))
    bucket = (textscan.mix(sets) & np.uint64(bits - 1)).astype(np.int64)
    counts = np.bincount(row * bits + bucket, minlength=(len(offset) - 1) * bits).reshape(-1, bits)
    return np.packbits((counts & 1).astype(bool), axis=1).view(np.int64)


def parities(one: np.ndarray) -> bytes:
    """The same of one set in four times as many buckets as it has shingles, rounded up to a power of two."""
    bits = 1 << max(6, int(4 * len(one) - 1).bit_length())
    return np.packbits((np.bincount((textscan.mix(one) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1).astype(bool)).tobytes()


def least_difference(x: bytes, y: bytes) -> int:
    """Buckets whose parities differ: no more than the shingles in one of the two sets alone."""
    a, b = np.frombuffer(x, np.uint8), np.frombuffer(y, np.uint8)
    if len(a) > len(b):
        a, b = b, a
    while len(b) > len(a):  # buckets are numbered by low bits, so halves add up
        b = b[: len(b) // 2] ^ b[len(b) // 2 :]
    return int(np.bitwise_count(a ^ b).sum())


def _verified(pairs: DataFrame, light: DataFrame, sets_of: Callable[[DataFrame], DataFrame], percent: int) -> DataFrame:
    """Links (u, v) among different pairs (a, b): by size and sketch, then by fine sketches, then by whole sets."""

    def likely(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            total = [(100 - percent) * (n + m) for n, m in zip(batch.column("size").to_pylist(), batch.column("size2").to_pylist(), strict=True)]
            keep = [least_difference(x, y) * (100 + percent) <= t for x, y, t in zip(batch.column("x").to_pylist(), batch.column("y").to_pylist(), total, strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for x, y in zip(batch.column("x"), batch.column("y"), strict=True):
                x, y = np.frombuffer(x.as_buffer(), np.uint64), np.frombuffer(y.as_buffer(), np.uint64)
                common = len(np.intersect1d(x, y, assume_unique=True)) if 100 * min(len(x), len(y)) >= percent * max(len(x), len(y)) else 0
                keep.append(100 * common >= percent * (len(x) + len(y) - common))
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    coarse = light.drop("fine")
    one = coarse.select(*[F.col(c).alias("a" if c == "node" else c) for c in coarse.columns])
    other = coarse.select(*[F.col(c).alias("b" if c == "node" else f"{c}2") for c in coarse.columns])
    near = materialize(pairs.join(one, "a").join(other, "b").where(_can_link(percent)).select("a", "b", "size", "size2"), "near")
    left, right = light.select(F.col("node").alias("a"), F.col("fine").alias("x")), light.select(F.col("node").alias("b"), F.col("fine").alias("y"))
    nearer = materialize(near.join(left, "a").join(right, "b").mapInArrow(likely, "a long, b long"), "nearer")
    release(near)
    sets = sets_of(nearer.select(F.col("a").alias("node")).unionAll(nearer.select(F.col("b").alias("node"))).distinct())
    left, right = sets.select(F.col("node").alias("a"), F.col("hashes").alias("x")), sets.select(F.col("node").alias("b"), F.col("hashes").alias("y"))
    found = materialize(nearer.join(left, "a").join(right, "b").mapInArrow(compare, "a long, b long").toDF("u", "v"), "found")
    release(nearer, sets)
    return found


def _sizes_fit(x: Column, y: Column, percent: int) -> Column:
    return F.least(x, y) * 100 >= F.greatest(x, y) * percent


def _most_difference(x: Column, y: Column, percent: int) -> Column:
    """The greatest difference of linked sets of these sizes."""
    return F.floor((x + y) * (100 - percent) / (100 + percent))


def _with_long(lists: DataFrame) -> DataFrame:
    """The lists with ``long``: in how many lists of more than SHORT members the node is, in that group."""
    long = lists.groupBy("node", "shift").agg(F.count_if(F.col("members") > SHORT).alias("long"))
    long = long.select(F.col("node").alias("of"), F.col("shift").alias("at"), "long")
    return lists.join(long, (F.col("node") == F.col("of")) & (F.col("shift") == F.col("at"))).drop("of", "at")


def _needed(percent: int) -> Column:
    """Whether a member of a long list may have a link that shows in no short list."""
    top = F.when(F.col("shift") == 1, F.floor(F.col("size") * 100 / percent)).otherwise(F.col("size"))
    return (F.col("members") > SHORT) & (F.col("long") >= F.greatest(F.lit(1), F.col("sure") - _most_difference(F.col("size"), top, percent)))


def _pairs_in_lists(lists: DataFrame, light: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) of different parts that have enough keys in common to link.

    Linked sets of one band are looked for in the group above it, those of neighbouring bands in the upper one's
    group; so each pair has one group, and ``sure`` less the greatest difference is how many keys it has in common
    there. Lists of up to SHORT members are expanded, and keys in common are counted by pair. In longer lists a member
    is compared with others only if it has as many long lists as keys in common are sure: else its partners show in
    short lists.
    """
    rows = materialize(_with_long(lists), "counted")
    twin = [F.col(c) if c == "key" else F.col(c).alias(f"{c}2") for c in rows.columns]
    roles = F.expr(f"((role & {LOOKED_UP}) <> 0 and (role2 & {INDEXED}) <> 0) or ((role2 & {LOOKED_UP}) <> 0 and (role & {INDEXED}) <> 0)")
    apart = (F.col("part") != F.col("part2")) & (F.col("node") < F.col("node2")) & roles & (F.col("shift") + F.col("shift2") >= 1) & _sizes_fit(F.col("size"), F.col("size2"), percent)
    certain = F.greatest("sure", "sure2") - _most_difference(F.col("size"), F.col("size2"), percent)
    short = rows.where(F.col("members") <= SHORT)
    both = short.join(short.select(*twin), "key").where(apart)
    counted = both.groupBy(F.col("node").alias("a"), F.col("node2").alias("b")).agg(F.count(F.lit(1)).alias("n"), F.max(certain - F.least("long", "long2")).alias("least"))
    few = counted.where("n >= least").select("a", "b")
    hot = rows.where(_needed(percent)).join(light.drop("fine", "size"), "node")
    hot = materialize(hot, "hot")
    other = hot.select(*[F.col(c) if c == "key" else F.col(c).alias(f"{c}2") for c in hot.columns])
    many = hot.join(other, (hot["key"] == other["key"]) & apart & (F.greatest(F.lit(1), certain) <= F.least("long", "long2")) & _can_link(percent))
    out = materialize(few.unionAll(many.select(F.col("node").alias("a"), F.col("node2").alias("b"))).distinct(), "some")
    release(rows, hot)
    return out


def _can_link(percent: int) -> Column:
    """Whether sizes and sketches (size, s0.. and size2, s02..) leave a link possible."""
    differ = F.lit(0)
    for i in range(SKETCH_WORDS):
        differ = differ + F.bit_count(F.col(f"s{i}").bitwiseXOR(F.col(f"s{i}2")))
    return differ * (100 + percent) <= (F.col("size") + F.col("size2")) * (100 - percent)


def link_documents(docs: DataFrame, *, n: int = 5, percent: int = 80, rounds: int = 2, id_col: str = "doc_id", text_col: str = "text", with_root: bool = False) -> DataFrame:
    """(doc_id, row, n_shingles, component_id[, root]): components of links of Jaccard similarity >= percent / 100.

    row is a hash of the id and the text's hash; root tells components apart where ids are null or repeat, and is
    null for a text without shingles.
    """
    with small_batches(docs.sparkSession):
        return _linked(two_columns(docs, id_col, text_col), n, percent, rounds, with_root)


def _linked(docs: DataFrame, n: int, percent: int, rounds: int, with_root: bool) -> DataFrame:
    docs = docs.withColumn("row", F.xxhash64("doc_id", F.xxhash64("text")))
    context = docs.sparkSession.sparkContext
    salt = 0
    while True:  # a number of 64 bits stands for a set; where two sets share one, other numbers are drawn
        members = materialize(docs.mapInArrow(_members_of(n, salt), "doc_id long, row long, n_shingles long, node long, check long"), "members")
        grouped = members.where("node is not null").groupBy("node")
        nodes = grouped.agg(F.min("doc_id").alias("least"), F.min("row").alias("row"), F.min("check").alias("lo"), F.max("check").alias("hi"))
        nodes = materialize(nodes, "nodes")
        if nodes.where("lo <> hi").isEmpty():
            break
        release(members, nodes)
        salt += 1
    chosen = context.broadcast(bloom.of_keys(nodes, "row"))
    n_nodes = nodes.count()

    def read(batches: Iterator[pa.RecordBatch], rows_of: np.ndarray):
        """(nodes, their sets, n+1 offsets) of rows that a filter may hold; a few may come twice, by chance."""
        seen: set[int] = set()
        for batch in textscan.slices(batches):
            batch = batch.filter(pa.array(bloom.contains(rows_of, batch.column("row").to_numpy().view(np.uint64))))
            sets, offset = shingle_sets(*textscan.utf8(batch.column("text")), n)
            node = _numbers(sets, offset, salt)[:, 0]
            rows = np.flatnonzero(np.diff(offset) > 0)
            rows = rows[np.unique(node[rows], return_index=True)[1]]
            rows = rows[np.array([x not in seen for x in node[rows].tolist()], bool)]
            if len(seen) < 1_000_000:
                seen.update(node[rows].tolist())
            size = np.diff(offset)[rows]
            yield node[rows], sets[textscan.expand(offset[rows], size)], np.concatenate([[0], np.cumsum(size)])

    shingles = members.where("node is not null").agg(F.sum("n_shingles")).first()[0] or 0
    segments = bloom.segments_for(2 * n_nodes + 5 * shingles * (100 - percent) // (100 + percent))

    def keys_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for node, sets, offset in read(batches, chosen.value):
            key, row, role, shift, sure = keys(sets, offset, percent, n_nodes)
            size = np.diff(offset).astype(np.int32)[row]
            yield pa.RecordBatch.from_arrays([pa.array(key.view(np.int64)), pa.array(node[row]), *map(pa.array, (role, shift, sure, size))], ["key", "node", "role", "shift", "sure", "size"])

    def hashed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from bloom.packed((batch.column("key").to_numpy().view(np.uint64) for batch in keys_of(batches)), segments)

    twice = context.broadcast(bloom.build(docs.mapInArrow(hashed, bloom.PACKED), segments, times=2))

    def shared(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in keys_of(batches):
            yield batch.filter(pa.array(bloom.contains(twice.value, batch.column("key").to_numpy().view(np.uint64))))

    # signatures are made a second time here: to write them all would cost more than to find them again
    maybe = docs.mapInArrow(shared, "key long, node long, role tinyint, shift tinyint, sure int, size int")
    maybe = materialize(maybe.groupBy("key", "node").agg(F.expr("bit_or(role)").alias("role"), *[F.max(c).alias(c) for c in ("shift", "sure", "size")]), "maybe")
    several = maybe.groupBy("key").agg(F.count(F.lit(1)).alias("members"), F.expr("bit_or(role)").alias("role"), F.max("shift").alias("shift"))
    several = materialize(several.where(f"members > 1 and role = {INDEXED | LOOKED_UP} and shift = 1").select("key", "members"), "several")
    lists = materialize(maybe.join(several, "key"), "lists")
    release(maybe, several)

    def light_of(batches: Iterator[pa.RecordBatch], wanted) -> Iterator[pa.RecordBatch]:
        for node, sets, offset in read(batches, wanted.value):
            fine = [parities(sets[b:e]) for b, e in zip(offset[:-1].tolist(), offset[1:].tolist(), strict=True)]
            columns = [pa.array(node), pa.array(np.diff(offset).astype(np.int64)), pa.array(fine, pa.binary()), *[pa.array(np.ascontiguousarray(w)) for w in sketches(sets, offset).T]]
            yield pa.RecordBatch.from_arrays(columns, ["node", "size", "fine", *names])

    def whole_of(batches: Iterator[pa.RecordBatch], wanted) -> Iterator[pa.RecordBatch]:
        for node, sets, offset in read(batches, wanted.value):
            pieces = [sets[b:e].tobytes() for b, e in zip(offset[:-1].tolist(), offset[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(node), pa.array(pieces, pa.binary())], ["node", "hashes"])

    def of_nodes(wanted: DataFrame, function, schema: str, name: str) -> DataFrame:
        held = context.broadcast(bloom.of_keys(nodes.join(wanted, "node"), "row"))
        return materialize(docs.mapInArrow(lambda batches: function(batches, held), schema), name)

    names = [f"s{i}" for i in range(SKETCH_WORDS)]
    light = of_nodes(lists.select("node").distinct(), light_of, "node long, size long, fine binary, " + ", ".join(f"{x} long" for x in names), "light")

    links: DataFrame | None = None
    root = None
    for turn in range(rounds + 1):
        if root is None:
            placed = lists.withColumns({"part": F.col("node"), "alone": F.lit(True)})
        else:
            placed = lists.join(root, "node", "left").select(*lists.columns, F.coalesce("root", "node").alias("part"), F.col("root").isNull().alias("alone"))
            placed = materialize(placed, "placed")
        written = None if root is None else placed
        # first one member leads all its lists; then each list is led by one of a component, if it has any
        order = F.xxhash64("node") if not turn else F.struct("alone", F.xxhash64("key", "node", F.lit(turn)))
        by_key = placed.groupBy("key").agg(F.min("part").alias("p"), F.max("part").alias("q"), F.min_by(F.struct("node", "part", "size"), order).alias("lead"))
        by_key = materialize(by_key.where("p < q").select("key", "lead"), "leads")
        here = placed.drop("alone").join(by_key, "key")
        opened = None
        if turn < rounds:  # only to make components early: what is not compared here can wait
            led = _with_long(here).where(_needed(percent)) if turn else here
            led = led.where((F.col("part") != F.col("lead.part")) & _sizes_fit(F.col("size"), F.col("lead.size"), percent))
            pairs = led.groupBy(F.least("node", "lead.node").alias("a"), F.greatest("node", "lead.node").alias("b")).agg(F.count(F.lit(1)).alias("n"), F.min("size").alias("size"))
            if not turn:
                pairs = pairs.where((F.col("n") >= 3) | (F.col("size") < 64))
            pairs = pairs.select("a", "b")
        else:
            opened = materialize(here.drop("lead"), "open")
            pairs = _pairs_in_lists(opened, light, percent)
        pairs = materialize(pairs.distinct(), "pairs")
        over = by_key.isEmpty()
        release(by_key, opened, written)
        if not pairs.isEmpty():
            found = _verified(pairs, light, lambda wanted: of_nodes(wanted, whole_of, "node long, hashes binary", "sets"), percent)
            if not found.isEmpty():
                links = found if links is None else links.unionAll(found)
                release(root)
                root = materialize(components.roots(links), "roots")
        release(pairs)
        if over:
            break
    if root is None:
        root = docs.sparkSession.createDataFrame([], "node long, root long")
    release(lists, light)
    root = root.withColumnRenamed("node", "in_node")
    placed = nodes.join(root, nodes["node"] == root["in_node"], "left").select("node", "least", F.coalesce("root", "node").alias("root"))
    name = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = materialize(materialize(placed, "placed").join(materialize(name, "names"), "root").select("node", "root", "component_id"), "named")
    out = members.join(named, "node", "left")
    return out.select("doc_id", "row", "n_shingles", F.when(F.col("node").isNull(), F.col("doc_id")).otherwise(F.col("component_id")).alias("component_id"), *["root"] * with_root)


def _numbers(sets: np.ndarray, offset: np.ndarray, salt: int) -> np.ndarray:
    """128 bits of a cryptographic hash of each set, as two numbers."""
    mark, view = salt.to_bytes(8, "little"), memoryview(sets).cast("B")
    digests = [hashlib.blake2b(view[8 * b : 8 * e], digest_size=16, salt=mark).digest() for b, e in zip(offset[:-1].tolist(), offset[1:].tolist(), strict=True)]
    return np.frombuffer(b"".join(digests), np.int64).reshape(-1, 2)


def _members_of(n: int, salt: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in textscan.slices(batches):
            sets, offset = shingle_sets(*textscan.utf8(batch.column("text")), n)
            size, number = np.diff(offset), _numbers(sets, offset, salt)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id"), batch.column("row"), pa.array(size), *[pa.array(number[:, i], mask=size == 0) for i in range(2)]],
                ["doc_id", "row", "n_shingles", "node", "check"],
            )

    return run
