"""Group sums and counts, roll-ups, and all cuboids of a cube from one scan of the facts."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sharecube.functions.quotient import measure_column
from sharecube.plans.model import CubeSpec, Threshold


def columns(names: Sequence[str]) -> list[Column]:
    return [F.col(f"`{n}`") for n in names]


def aggregate(df: DataFrame, keys: Sequence[str], measure: str | Column, exact: int | None = None) -> DataFrame:
    """(keys, amount, cnt) of the facts; amount skips nulls, cnt counts rows."""
    value = measure_column(df, measure, exact)
    return df.groupBy(*columns(keys)).agg(F.sum(value).alias("amount"), F.count(F.lit(1)).alias("cnt"))


def roll_up(parts: DataFrame, keys: Sequence[str]) -> DataFrame:
    """The same at coarser keys, from parts."""
    return parts.groupBy(*columns(keys)).agg(F.sum("amount").alias("amount"), F.sum("cnt").alias("cnt"))


def base(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """The finest cuboid: the only scan of the facts that a cube needs."""
    return aggregate(df, spec.dims, spec.measure, spec.exact)


def expand(finest: DataFrame, dims: Sequence[str], codes_: Sequence[int] | None = None) -> DataFrame:
    """(code, dims, amount, cnt) of all cuboids, or of those in ``codes_``, from the finest one."""
    d = len(dims)
    # grouping_id has the first column in its highest bit, so the reversed order gives our codes
    order = list(dims)[::-1]
    if codes_ is None:
        grouped = finest.cube(*columns(order))
    else:
        grouped = finest.groupingSets([[F.col(f"`{n}`") for n in order if c >> list(dims).index(n) & 1] for c in sorted(set(codes_))], *columns(order))
    cells = grouped.agg((F.lit((1 << d) - 1) - F.grouping_id()).cast("int").alias("code"), F.sum("amount").alias("amount"), F.sum("cnt").alias("cnt"))
    return cells.where("cnt > 0").select("code", *columns(dims), "amount", "cnt")


def build(df: DataFrame, spec: CubeSpec, source: str = "base") -> DataFrame:
    """(code, dims, amount, cnt) of every cuboid, the empty one included; dims outside a cuboid are null.

    ``source``: "base" expands the finest cuboid, "fact" the facts themselves, "ancestor" rolls each cuboid up from
    the one with one dimension more (for a finest cuboid that is nearly as large as the facts).
    """
    d = len(spec.dims)
    if source == "ancestor":
        level = base(df, spec)
        tables = {(1 << d) - 1: level}
        for code in sorted(range((1 << d) - 1), key=lambda c: -c.bit_count()):
            wider = min((c for c in tables if c & code == code and c.bit_count() == code.bit_count() + 1), default=(1 << d) - 1)
            tables[code] = roll_up(tables[wider], [n for i, n in enumerate(spec.dims) if code >> i & 1])
        parts = []
        for code, table in tables.items():
            shown = [F.col(f"`{n}`") if code >> i & 1 else F.lit(None).cast(level.schema[n].dataType).alias(n) for i, n in enumerate(spec.dims)]
            some = table.where("cnt is not null") if code == 0 else table
            parts.append(some.select(F.lit(code).alias("code"), *shown, "amount", "cnt"))
        whole = parts[0]
        for p in parts[1:]:
            whole = whole.unionByName(p)
        return whole
    if source == "base":
        return expand(base(df, spec), spec.dims)
    rows = df.cube(*columns(spec.dims[::-1]))
    amount = F.sum(measure_column(df, spec.measure, spec.exact))
    cells = rows.agg((F.lit((1 << d) - 1) - F.grouping_id()).cast("int").alias("code"), amount.alias("amount"), F.count(F.lit(1)).alias("cnt"))
    return cells.where("cnt > 0").select("code", *columns(spec.dims), "amount", "cnt")


def iceberg(df: DataFrame, spec: CubeSpec, threshold: Threshold, order: str = "direct") -> DataFrame:
    """The cells of the ordinary cube with more rows than the threshold, all at once or level by level."""
    if order == "levels":
        from sharecube.operators import prune

        return prune.run_per_level(df, spec, threshold, full=True).wholes
    from sharecube.operators import cube

    return cube.surviving(*cube.stored_cells(df, spec, threshold), threshold, len(spec.dims))[0]


def rollup_shares(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """Each prefix of the dimensions as a share of the prefix with one dimension less."""
    from sharecube.operators.cube import percentage_cube

    d = len(spec.dims)
    return percentage_cube(df, spec.dims, spec.measure, exact=spec.exact, pairs=[((1 << k + 1) - 1, (1 << k) - 1) for k in range(d)])


def grouping_set_shares(df: DataFrame, spec: CubeSpec, sets: Sequence[Sequence[str]]) -> DataFrame:
    """All shares within the chosen cuboids."""
    from sharecube.functions import codes
    from sharecube.operators.cube import percentage_cube

    chosen = {codes.encode(spec.dims, s) for s in sets}
    return percentage_cube(df, spec.dims, spec.measure, exact=spec.exact, pairs=[p for p in codes.enumerate_pairs(len(spec.dims)) if p[0] in chosen])
