"""Percentage cubes: a share for every cuboid and every split of it into whole key and breakdown key."""

from __future__ import annotations

from collections.abc import Iterable, Sequence

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from sharecube.functions import codes
from sharecube.functions.quotient import ratio
from sharecube.operators import cuboids, shares
from sharecube.operators.cuboids import columns
from sharecube.plans.model import CubeSpec, ShareSpec, Threshold
from sharecube.plans.validate import check_cube
from sharecube.sources.store import CuboidStore

#: Wholes that a threshold provably bounds by this many rows are broadcast.
BROADCAST_ROWS = 200_000


def pairs_frame(spark: SparkSession, dims: Sequence[str], pairs: Iterable[tuple[int, int]]) -> DataFrame:
    """(g_code, l_code, total_by, break_down_by): as many rows as pairs, which :func:`check_cube` bounds."""
    rows = [(g, l, ",".join(codes.decode(l, dims)), ",".join(codes.decode(g & ~l, dims))) for g, l in pairs]
    return spark.createDataFrame(rows, "g_code int, l_code int, total_by string, break_down_by string")


def _masked(dims: Sequence[str], code: str) -> list:
    return [F.when(F.col(code).bitwiseAND(F.lit(1 << i)) != 0, F.col(f"`{n}`")) for i, n in enumerate(dims)]


def join_pairs(cells: DataFrame, wholes: DataFrame, pairs: DataFrame, dims: Sequence[str], *, small: bool = False) -> DataFrame:
    """Each cell with each of its wholes: cells are repeated by pair, then joined null-safely on masked dimensions."""
    parts = cells.join(F.broadcast(pairs), cells["code"] == pairs["g_code"]).drop("code")
    named = wholes.select(F.col("code").alias("w_code"), *[F.col(f"`{n}`").alias(f"__w{i}") for i, n in enumerate(dims)], F.col("amount").alias("whole_amount"), F.col("cnt").alias("whole_cnt"))
    match = F.col("l_code") == F.col("w_code")
    for i, masked in enumerate(_masked(dims, "l_code")):
        match = match & masked.eqNullSafe(F.col(f"__w{i}"))
    return parts.join(F.broadcast(named) if small else named, match)


def _shown(df: DataFrame, dims: Sequence[str], display: bool) -> DataFrame:
    if display:
        shown = [F.when(F.col("g_code").bitwiseAND(F.lit(1 << i)) != 0, F.col(f"`{n}`").cast("string")).otherwise("ALL").alias(n) for i, n in enumerate(dims)]
    else:
        shown = columns(dims)
    return df.select("g_code", "l_code", "total_by", "break_down_by", *shown, "amount", "whole_amount", "whole_cnt", ratio(F.col("amount"), F.col("whole_amount")).alias("pct"))


def _one_pair(df: DataFrame, spec: CubeSpec, g: int, l: int, parts: DataFrame | None) -> DataFrame:
    """One pair of the cube, from parts that its cuboid shares, or by windows over the finest cuboid ``df``."""
    total, rest = codes.decode(l, spec.dims), codes.decode(g & ~l, spec.dims)
    if parts is None:
        out = shares.share_window(df, ShareSpec("amount", total, rest), "row_number", cnt="cnt")
    else:
        out = shares.attach_whole(parts, cuboids.roll_up(parts, total), total)
    kinds = {f.name: f.dataType for f in df.schema.fields}
    shown = [F.col(f"`{n}`") if g >> i & 1 else F.lit(None).cast(kinds[n]).alias(n) for i, n in enumerate(spec.dims)]
    labels = [F.lit(g).alias("g_code"), F.lit(l).alias("l_code"), F.lit(",".join(total)).alias("total_by"), F.lit(",".join(rest)).alias("break_down_by")]
    return out.select(*labels, *shown, "amount", "whole_amount", "whole_cnt")


def _stored_parts(df: DataFrame, spec: CubeSpec, g: int, stored: CuboidStore, source: str) -> DataFrame:
    """The parts of a cuboid, written once: from the facts, or from the narrowest stored cuboid that has its columns."""
    if stored.exists("parts", g):
        return stored.get("parts", g)
    keys = codes.decode(g, spec.dims)
    if source != "ancestor":
        return stored.put("parts", g, cuboids.aggregate(df, keys, spec.measure, spec.exact))
    wider = min((c for _, c in stored.tables if c & g == g), key=lambda c: (c.bit_count(), c))
    return stored.put("parts", g, cuboids.roll_up(stored.get("parts", wider), keys))


def percentage_cube(
    df: DataFrame,
    dims: Sequence[str],
    measure: str,
    *,
    plan: str = "lattice",
    threshold: Threshold | None = None,
    pruning: str = "direct",
    cascade: str = "per_level",
    parents: str = "all",
    pairs: Iterable[tuple[int, int]] | None = None,
    include_grand_total: bool = True,
    display: bool = False,
    exact: int | None = None,
    source: str = "base",
) -> DataFrame:
    """(g_code, l_code, total_by, break_down_by, dims, amount, whole_amount, whole_cnt, pct).

    ``plan``: "lattice" joins the table of all cuboids with itself (the whole of a key is the part of that key);
    "lattice_window" sums over the repeated cells instead of joining; "per_pair" stores each cuboid's parts once
    and joins once a pair, each cuboid from the facts or, with ``source="ancestor"``, from a stored wider one, so that
    the facts are scanned once; "window" stores the finest cuboid and runs windows over it for each pair. The last two
    grow with the number of pairs and are for few dimensions.

    ``threshold`` prunes whole groups, strictly; parts are never dropped for themselves. ``pruning`` "direct" filters
    every whole; "cascaded" counts only what can survive (see :mod:`sharecube.operators.prune`). Per pair, cascaded
    runs and a threshold that is a fraction write small tables while the cube is being asked for, so that the facts
    are scanned once (per pair: once a cuboid).
    """
    spec = CubeSpec(tuple(dims), measure, exact)
    check_cube(spec, df.schema)
    wanted = list(pairs) if pairs is not None else list(codes.enumerate_pairs(len(dims)))
    if not include_grand_total:
        wanted = [p for p in wanted if p[1]]
    from sharecube.operators import prune

    if threshold is not None and pruning == "cascaded":
        if cascade == "per_set":
            found = prune.run_per_set(df, spec, threshold, parents=parents, pairs=wanted)
        else:
            found = prune.run_per_level(df, spec, threshold, parents=parents)
        alive = [p for p in wanted if p[1] in found.alive]
        cells = found.cells([g for g, _ in alive])
        out = join_pairs(cells, found.wholes, pairs_frame(df.sparkSession, dims, alive), dims, small=found.bound <= BROADCAST_ROWS)
        return _shown(out, dims, display)
    frame = pairs_frame(df.sparkSession, dims, wanted)
    if plan == "lattice":
        cells, n = stored_cells(df, spec, threshold, source)
        wholes, bound = surviving(cells, n, threshold, len(dims))
        return _shown(join_pairs(cells, wholes, frame, dims, small=bound <= BROADCAST_ROWS), dims, display)
    n: int | None = None
    if plan == "lattice_window":
        cells, n = stored_cells(df, spec, threshold, source)
        parts = cells.join(F.broadcast(frame), cells["code"] == frame["g_code"]).drop("code")
        by_whole = Window.partitionBy("g_code", "l_code", *_masked(dims, "l_code"))
        out = parts.withColumns({"whole_amount": F.sum("amount").over(by_whole), "whole_cnt": F.sum("cnt").over(by_whole)})
    else:
        stored = CuboidStore(df.sparkSession)
        finest = stored.put("parts", (1 << len(dims)) - 1, cuboids.base(df, spec)) if plan == "window" or source == "ancestor" else None
        if finest is not None and threshold is not None:
            n = finest.agg(F.sum("cnt")).first()[0] or 0
        tables = []
        for g in sorted({g for g, _ in wanted}, key=lambda g: (-g.bit_count(), g)):
            parts = None
            if plan == "per_pair":
                parts = _stored_parts(df, spec, g, stored, source)
                if n is None and threshold is not None:
                    n = parts.agg(F.sum("cnt")).first()[0] or 0
            tables += [_one_pair(df if finest is None else finest, spec, g, l, parts) for h, l in wanted if h == g]
        out = tables[0]
        for t in tables[1:]:
            out = out.unionByName(t)
    if threshold is not None:
        if n is None:
            n = df.count() if threshold.fraction is not None else 0
        out = out.where(F.col("whole_cnt") > F.lit(threshold.rows(n)))
        if threshold.min_amount is not None:
            out = out.where(F.col("whole_amount") > threshold.min_amount)
    return _shown(out, dims, display)


def stored_cells(df: DataFrame, spec: CubeSpec, threshold: Threshold | None, source: str = "base") -> tuple[DataFrame, int | None]:
    """(all cuboids, number of rows of the facts): the finest cuboid is stored where that number is needed."""
    if threshold is None or threshold.fraction is None:
        return cuboids.build(df, spec, source), None
    if source != "base":
        cells = cuboids.build(df, spec, source)
        return cells, cells.where("code = 0").agg(F.sum("cnt")).first()[0] or 0
    finest = CuboidStore(df.sparkSession).put("parts", (1 << len(spec.dims)) - 1, cuboids.base(df, spec))
    return cuboids.expand(finest, spec.dims), finest.agg(F.sum("cnt")).first()[0] or 0


def surviving(cells: DataFrame, n: int | None, threshold: Threshold | None, d: int) -> tuple[DataFrame, float]:
    """(wholes above the threshold, most rows that these can have); n: rows of the facts, for a fraction of them."""
    if threshold is None:
        return cells, float("inf")
    least = threshold.rows(n or 0)
    wholes = cells.where(F.col("cnt") > F.lit(least))
    if threshold.min_amount is not None:
        wholes = wholes.where(F.col("amount") > threshold.min_amount)
    return wholes, 2**d * n / least if n is not None and least else float("inf")
