"""The given tables and the star join over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fact_sales(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row a line item, with the dimensions of the workloads; dimension tables are pruned to what is used."""
    line, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    customer, nation, region, part = (table(spark, sf_dir, n) for n in ("customer", "nation", "region", "part"))
    joined = (
        line.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(customer, F.col("o_custkey") == F.col("c_custkey"))
        .join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
        .join(region, F.col("n_regionkey") == F.col("r_regionkey"))
        .join(part, F.col("l_partkey") == F.col("p_partkey"))
    )
    number = F.regexp_extract("p_brand", "([0-9]+)$", 1).cast("int")
    money = (F.col("l_extendedprice").cast("decimal(12,2)") * (1 - F.col("l_discount").cast("decimal(4,2)"))).cast("decimal(16,4)")
    return joined.select(
        F.col("n_name").alias("nation"), F.col("p_brand").alias("brand"),
        F.year("l_shipdate").alias("yr"), F.month("l_shipdate").alias("mon"), F.quarter("l_shipdate").alias("qtr"), F.dayofweek("l_shipdate").alias("dweek"),
        F.col("l_linenumber").alias("shipmode7"), F.floor((number - 1) / 5 + 1).cast("int").cast("string").alias("mfgr"),
        F.col("l_suppkey").alias("clerk1k"), F.col("o_custkey").alias("custkey"),
        F.col("l_quantity").alias("qty"), money.alias("revenue"),
        F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), F.col("o_orderpriority").alias("priority"),
        F.col("c_mktsegment").alias("segment"), F.col("p_type").alias("ptype"), F.col("r_name").alias("region"),
    )
