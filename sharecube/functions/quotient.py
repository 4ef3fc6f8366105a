"""Measures and their quotients."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def ratio(part: Column, whole: Column, scale: float = 1) -> Column:
    """part / whole as double, one division; null for a null operand or a zero whole."""
    share = F.try_divide(part.cast("double"), whole.cast("double"))
    return share if scale == 1 else share * float(scale)


def measure_column(df: DataFrame, measure: str | Column, exact: int | None = None) -> Column:
    """The measure in a type whose sums do not overflow: decimal for whole numbers and decimals, else double.

    ``exact`` casts to decimal with so many places, so that sums do not depend on order.
    """
    value = F.expr(measure) if isinstance(measure, str) else measure
    if exact is not None:
        return value.cast(T.DecimalType(18, exact))
    kind = df.select(value.alias("m")).schema["m"].dataType
    if isinstance(kind, T.IntegralType):
        return value.cast(T.DecimalType(18, 0)) if not isinstance(kind, T.LongType) else value.cast(T.DecimalType(20, 0))
    return value
