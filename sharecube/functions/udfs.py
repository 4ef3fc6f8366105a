"""User functions: subset codes as a table function, the parent code in SQL, and a share computed in Arrow."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def proper_subsets():
    """Table function: one row for each proper subset code of a set code."""

    @F.udtf(returnType="l_code int")
    class ProperSubsets:
        def eval(self, code: int):
            rest = code
            while rest:
                rest = (rest - 1) & code
                yield (rest,)

    return ProperSubsets


def register(spark: SparkSession) -> None:
    """Make proper_subsets(code) and parent_code(code) known to SQL."""
    spark.udtf.register("proper_subsets", proper_subsets())
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION parent_code(code INT) RETURNS INT RETURN CASE WHEN code = 0 THEN 0 ELSE code - shiftleft(1, CAST(floor(log2(code)) AS INT)) END")


def share_pandas(df: DataFrame, measure: str, keys: list[str], whole: list[str]) -> DataFrame:
    """Shares of pre-aggregated parts by a grouped Arrow function: a cross-check, one group a whole."""

    def run(part: pd.DataFrame) -> pd.DataFrame:
        total = part["amount"].sum()
        part["pct"] = part["amount"] / total if total else None
        return part

    parts = df.groupBy(*keys).agg(F.sum(F.expr(measure)).cast("double").alias("amount"))
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in parts.schema.fields) + ", pct double"
    return parts.groupBy(*whole).applyInPandas(run, schema)
