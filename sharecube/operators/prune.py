"""Pruning of whole groups by a row threshold.

A group of a larger key lies in a group of a smaller one and has no more rows, so a key whose subset has no
surviving group has none either. "Per set" walks the keys in code order, looks at the one parent (the key without
its last dimension) and keeps the parts it needs on the way. "Per level" counts all keys of one size in one job, from the parts of the finest cuboid that lie
in surviving groups of their parent; with ``parents="all"`` a key is counted only if all its subsets survived.
"""

from __future__ import annotations

from collections.abc import Iterable, Sequence
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.functions import codes
from sharecube.operators import cuboids
from sharecube.operators.cuboids import columns
from sharecube.plans.model import CubeSpec, Threshold
from sharecube.plans.validate import ShareSpecError
from sharecube.sources.store import CuboidStore


#: Survivors that a threshold bounds by this many rows are broadcast, or come to the driver.
BROADCAST_ROWS, DRIVER_ROWS = 200_000, 20_000


@dataclass
class Survivors:
    """alive: surviving groups by key code; wholes: (code, dims, amount, cnt) of them; bound: most rows of wholes."""

    alive: dict[int, int]
    wholes: DataFrame
    base: DataFrame | None
    spec: CubeSpec
    bound: float
    counted: int
    parts: dict[int, DataFrame] | None = None

    def cells(self, chosen: Sequence[int] | None = None) -> DataFrame:
        """All cuboids or the chosen ones: from their stored parts, else from the stored finest one."""
        if self.parts is None:
            return cuboids.expand(self.base, self.spec.dims, chosen or None)
        out = self.wholes.where("false")
        for code in sorted(self.parts if chosen is None else set(chosen)):
            out = out.unionByName(_filled(self.parts[code], code, self.spec, self.wholes))
        return out


def _keep(threshold: Threshold, least: float):
    keep = F.col("cnt") > F.lit(least)
    return keep & (F.col("amount") > threshold.min_amount) if threshold.min_amount is not None else keep


def _check_amounts(finest: DataFrame) -> None:
    least = finest.agg(F.min("amount")).first()[0]
    if least is not None and least < 0:
        raise ShareSpecError("NEGATIVE_AMOUNTS", "an amount threshold can cascade only over amounts that are not negative")


def _filled(table: DataFrame, code: int, spec: CubeSpec, like: DataFrame) -> DataFrame:
    shown = [F.col(f"`{n}`") if code >> i & 1 else F.lit(None).cast(like.schema[n].dataType).alias(n) for i, n in enumerate(spec.dims)]
    return table.select(F.lit(code).alias("code"), *shown, "amount", "cnt")


def _none(df: DataFrame, spec: CubeSpec) -> DataFrame:
    like = cuboids.base(df, spec)
    return _filled(like, (1 << len(spec.dims)) - 1, spec, like).where("false")


def _bound(spec: CubeSpec, n: int, least: float) -> float:
    return 2 ** len(spec.dims) * n / least if least else float("inf")


def run_per_set(df: DataFrame, spec: CubeSpec, threshold: Threshold, *, parents: str = "one", full: bool = False, pairs: Iterable[tuple[int, int]] | None = None) -> Survivors:
    """One whole key after another in code order, within its parent's survivors.

    A whole is rolled up from the stored parts of its key if an earlier key has left them, else counted from the
    facts. A key that survives stores the parts of its cuboids that are not there yet, each from one scan of the
    facts; they serve later wholes and the result. The grand total is counted first, but its pairs, which are in
    every cuboid, come last: else no whole would ever be counted from the facts.
    """
    store = CuboidStore(df.sparkSession)
    d, like = len(spec.dims), _none(df, spec)
    wanted = list(codes.enumerate_pairs(d)) if pairs is None else list(pairs)
    total = store.put("wholes", 0, cuboids.aggregate(df, (), spec.measure, spec.exact))
    n = total.first()["cnt"] or 0
    if threshold.min_amount is not None:
        _check_amounts(cuboids.base(df, spec))
    least = threshold.rows(n)
    keep = _keep(threshold, least)
    alive, wholes, counted = {}, like, 1
    if groups := total.where("cnt > 0").where(keep).count():
        alive[0] = groups
        wholes = wholes.unionByName(_filled(total, 0, spec, like))
    parts: dict[int, DataFrame] = {}

    def store_parts(l: int) -> None:
        for g in sorted(g for g, own in wanted if own == l and g not in parts):
            parts[g] = store.put("parts", g, cuboids.aggregate(df, codes.decode(g, spec.dims), spec.measure, spec.exact))

    for code in range(1, (1 << d) - (0 if full else 1)):
        above = codes.parent(code)
        if above not in alive:
            continue
        if parents == "all" and any(code & (1 << i) and code ^ (1 << i) not in alive for i in range(d)):
            continue
        names = codes.decode(code, spec.dims)
        rows = parts[code] if code in parts else df
        if above:
            rows = _within(rows, store.get("wholes", above), codes.decode(above, spec.dims))
        whole = cuboids.roll_up(rows, names) if code in parts else cuboids.aggregate(rows, names, spec.measure, spec.exact)
        counted += 1
        whole = store.put("wholes", code, whole.where(keep))
        if groups := whole.count():
            alive[code] = groups
            wholes = wholes.unionByName(_filled(whole, code, spec, like))
            store_parts(code)
    if 0 in alive:
        store_parts(0)
    return Survivors(alive, wholes, None, spec, _bound(spec, n, least), counted, parts)


def _within(rows: DataFrame, outer: DataFrame, keys: Sequence[str]) -> DataFrame:
    """Rows whose keys are those of a surviving group."""
    named = outer.select(*[F.col(f"`{k}`").alias(f"__o{i}") for i, k in enumerate(keys)])
    match = None
    for i, k in enumerate(keys):
        same = F.col(f"`{k}`").eqNullSafe(F.col(f"__o{i}"))
        match = same if match is None else match & same
    return rows.join(named, match, "left_semi")


def candidates(alive: dict[int, int], d: int, size: int, parents: str) -> list[int]:
    """Keys of ``size`` dimensions that can have survivors."""
    out = []
    for code in range(1, 1 << d):
        if code.bit_count() != size:
            continue
        above = [code ^ (1 << i) for i in range(d) if code >> i & 1] if parents == "all" else [codes.parent(code)]
        if all(a in alive for a in above):
            out.append(code)
    return out


def run_per_level(df: DataFrame, spec: CubeSpec, threshold: Threshold, *, parents: str = "all", full: bool = False) -> Survivors:
    """All keys of one size in one job, over the stored finest cuboid.

    Survivors of a level are written and read back, but where the threshold proves that they are few, they come to
    the driver, which sends them out again: a job a level, and no files.
    """
    spark, d = df.sparkSession, len(spec.dims)
    store = CuboidStore(spark)
    finest = store.put("parts", (1 << d) - 1, cuboids.base(df, spec))
    total = cuboids.roll_up(finest, ()).first()
    n = total["cnt"] or 0
    if threshold.min_amount is not None:
        _check_amounts(finest)
    least = threshold.rows(n)
    keep = _keep(threshold, least)
    bound = _bound(spec, n, least)
    like = _filled(finest, (1 << d) - 1, spec, finest).where("false")
    alive, wholes, counted = {}, like, 1
    if n > least and (threshold.min_amount is None or (total["amount"] is not None and total["amount"] > threshold.min_amount)):
        alive[0] = 1
        wholes = wholes.unionByName(_filled(cuboids.roll_up(finest, ()), 0, spec, finest))
    above: DataFrame | None = None
    for size in range(1, d + (1 if full else 0)):
        chosen = candidates(alive, d, size, parents) if alive else []
        if not chosen:
            break
        counted += len(chosen)
        wanted = spark.createDataFrame([(c, codes.parent(c)) for c in chosen], "code int, p_code int")
        cells = finest.crossJoin(F.broadcast(wanted))  # as many rows as keys of this size
        bit = [F.col("code").bitwiseAND(F.lit(1 << i)) != 0 for i in range(d)]
        inside = [F.col("p_code").bitwiseAND(F.lit(1 << i)) != 0 for i in range(d)]
        if above is not None:
            outer = above.select(F.col("code").alias("o_code"), *[F.col(f"`{n_}`").alias(f"__o{i}") for i, n_ in enumerate(spec.dims)])
            match = F.col("p_code") == F.col("o_code")
            for i, n_ in enumerate(spec.dims):
                match = match & F.when(inside[i], F.col(f"`{n_}`")).eqNullSafe(F.col(f"__o{i}"))
            cells = cells.join(F.broadcast(outer) if bound <= BROADCAST_ROWS else outer, match, "left_semi")
        shown = [F.when(bit[i], F.col(f"`{n_}`")).alias(n_) for i, n_ in enumerate(spec.dims)]
        level = cells.select("code", *shown, "amount", "cnt").groupBy("code", *columns(spec.dims)).agg(F.sum("amount").alias("amount"), F.sum("cnt").alias("cnt")).where(keep)
        if bound <= DRIVER_ROWS:
            rows = level.collect()
            above = spark.createDataFrame(rows, level.schema)
            found: dict[int, int] = {}
            for r in rows:
                found[r["code"]] = found.get(r["code"], 0) + 1
        else:
            above = store.put("level", size, level)
            found = {r["code"]: r["count"] for r in above.groupBy("code").count().collect()}  # 2**d rows at most
        if not found:
            break
        alive |= found
        wholes = wholes.unionByName(above.select("code", *columns(spec.dims), "amount", "cnt"))
    return Survivors(alive, wholes, finest, spec, bound, counted)
