"""Looking around in a finished cube, without computing it again."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from sharecube.functions import codes
from sharecube.functions.quotient import ratio
from sharecube.operators.cuboids import columns


def _has(dims: Sequence[str], dim: str):
    return F.col("g_code").bitwiseAND(F.lit(codes.encode(dims, [dim]))) != 0


def slice(cube: DataFrame, dims: Sequence[str], dim: str, value) -> DataFrame:  # noqa: A001
    """Cells of the cuboids that hold ``dim``, at one value of it."""
    return cube.where(_has(dims, dim) & F.col(f"`{dim}`").eqNullSafe(F.lit(value)))


def dice(cube: DataFrame, dims: Sequence[str], values: Mapping[str, Sequence]) -> DataFrame:
    """Cells of the cuboids that hold all these dimensions, at some values of each."""
    for dim, some in values.items():
        cube = cube.where(_has(dims, dim) & F.col(f"`{dim}`").isin(list(some)))
    return cube


def drill_down(cube: DataFrame, dims: Sequence[str], l_code: int, dim: str) -> DataFrame:
    """Shares of the wholes of ``l_code`` broken down by one more dimension."""
    return cube.where((F.col("l_code") == l_code) & (F.col("g_code") == (l_code | codes.encode(dims, [dim]))))


def roll_up(cube: DataFrame, dims: Sequence[str], l_code: int, dim: str) -> DataFrame:
    """Shares within the wholes that ``l_code`` gives without ``dim``: its own groups as parts."""
    return cube.where((F.col("l_code") == (l_code & ~codes.encode(dims, [dim]))) & (F.col("g_code") == l_code))


def pie(cube: DataFrame, dims: Sequence[str], total_by: Sequence[str], breakdown_by: Sequence[str]) -> DataFrame:
    """One row a whole group: its slices as an array of (label, amount, pct), largest first."""
    l_code = codes.encode(dims, total_by)
    rows = cube.where((F.col("l_code") == l_code) & (F.col("g_code") == (l_code | codes.encode(dims, breakdown_by))))
    label = F.concat_ws(",", *[F.coalesce(F.col(f"`{n}`").cast("string"), F.lit("NULL")) for n in breakdown_by])
    slices = F.sort_array(F.collect_list(F.struct((-F.col("pct")).alias("order"), label.alias("label"), "amount", "pct")))
    flat = F.transform(slices, lambda s: F.struct(s["label"].alias("label"), s["amount"].alias("amount"), s["pct"].alias("pct")))
    return rows.groupBy(*columns(total_by)).agg(flat.alias("slices")) if total_by else rows.agg(flat.alias("slices"))


def top_k(cube: DataFrame, dims: Sequence[str], k: int) -> DataFrame:
    """The k largest shares of every whole group, ties by the dimensions."""
    masked = [F.when(F.col("l_code").bitwiseAND(F.lit(1 << i)) != 0, F.col(f"`{n}`")) for i, n in enumerate(dims)]
    order = Window.partitionBy("g_code", "l_code", *masked).orderBy(F.desc_nulls_last("pct"), *columns(dims))
    return cube.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k)


def at_least(cube: DataFrame, min_pct: float) -> DataFrame:
    """Cells whose share is ``min_pct`` or more; those without a share go."""
    return cube.where(F.col("pct") >= F.lit(float(min_pct)))


def manual_ratio(cells: DataFrame, dims: Sequence[str], part: Mapping[str, object], whole: Mapping[str, object]) -> DataFrame:
    """One quotient by hand from the ordinary cube: look up a part, look up its whole, divide."""

    def cell(at: Mapping[str, object], name: str) -> DataFrame:
        found = cells.where(F.col("code") == codes.encode(dims, list(at)))
        for dim, value in at.items():
            found = found.where(F.col(f"`{dim}`").eqNullSafe(F.lit(value)))
        return found.select(F.col("amount").alias(name))

    return cell(part, "part").crossJoin(F.broadcast(cell(whole, "whole"))).select("part", "whole", ratio(F.col("part"), F.col("whole")).alias("pct"))
