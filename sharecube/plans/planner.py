"""Cost estimates that choose where wholes come from."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def estimate(df: DataFrame, keys: Sequence[str]) -> tuple[int, int]:
    """(rows, estimated number of parts) from one pass of sketches over the key columns."""
    found = df.agg(F.count(F.lit(1)).alias("n"), *[F.approx_count_distinct(F.col(f"`{k}`")).alias(f"k{i}") for i, k in enumerate(keys)]).first()
    cells = 1
    for i in range(len(keys)):
        cells *= max(1, found[f"k{i}"])
    return found["n"], min(found["n"], cells)


def choose_source(df: DataFrame, keys: Sequence[str], few: float = 0.5) -> str:
    """Wholes from the parts where these are few against the rows, else from the facts."""
    n, cells = estimate(df, keys)
    return "indv" if cells <= few * n else "fact"
