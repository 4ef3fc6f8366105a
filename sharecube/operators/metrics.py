"""Measures of cubes and plans."""

from __future__ import annotations

import re
import time
import uuid
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sharecube.operators.prune import Survivors


def expansion(cube: DataFrame, cells: DataFrame) -> DataFrame:
    """(cube_rows, cell_rows, expansion): rows of a percentage cube by rows of the ordinary one."""
    both = cube.agg(F.count(F.lit(1)).alias("cube_rows")).crossJoin(cells.agg(F.count(F.lit(1)).alias("cell_rows")))
    return both.withColumn("expansion", F.try_divide(F.col("cube_rows").cast("double"), F.col("cell_rows").cast("double")))


def cardinalities(df: DataFrame, dims: Sequence[str], approx: bool = False) -> DataFrame:
    """(dim, card) of each dimension in one pass."""
    count = F.approx_count_distinct if approx else F.count_distinct
    row = df.agg(*[count(F.col(f"`{n}`")).alias(n) for n in dims])
    return row.select(F.explode(F.array(*[F.struct(F.lit(n).alias("dim"), F.col(f"`{n}`").cast("long").alias("card")) for n in dims])).alias("s")).select("s.*")


def pair_summary(cube: DataFrame) -> DataFrame:
    """One row a pair: rows, whole groups, amounts, and the least and largest share."""
    whole = F.col("whole_amount").cast("double")
    return cube.groupBy("g_code", "l_code").agg(
        F.count(F.lit(1)).alias("n_rows"), F.sum("amount").cast("double").alias("amount_sum"),
        F.min("pct").alias("min_pct"), F.max("pct").alias("max_pct"),
        F.max(whole).alias("max_whole"), F.min("whole_cnt").alias("min_whole_cnt"),
    )


def sum_to_one(cube: DataFrame, dims: Sequence[str], tol: float = 1e-9) -> DataFrame:
    """(groups, violations): whole groups whose shares do not add up to 1."""
    masked = [F.when(F.col("l_code").bitwiseAND(F.lit(1 << i)) != 0, F.col(f"`{n}`")).alias(f"__k{i}") for i, n in enumerate(dims)]
    sums = cube.where("pct is not null").groupBy("g_code", "l_code", *masked).agg(F.sum("pct").alias("total"))
    return sums.agg(F.count(F.lit(1)).alias("n_groups"), F.count_if(F.abs(F.col("total") - 1) > tol).alias("violations"))


def pruning_report(found: Survivors) -> DataFrame:
    """(code, total_by, n_groups) of the keys that have surviving groups."""
    from sharecube.functions import codes

    dims = found.spec.dims
    rows = [(c, ",".join(codes.decode(c, dims)), n) for c, n in sorted(found.alive.items())]  # 2**d rows at most
    return found.wholes.sparkSession.createDataFrame(rows, "code int, total_by string, n_groups long")


def same_rows(a: DataFrame, b: DataFrame) -> DataFrame:
    """(diff_rows): rows that only one of the two has, with their multiplicity."""
    return a.exceptAll(b).unionAll(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("diff_rows"))


def plan_counts(df: DataFrame) -> dict[str, int]:
    """How often scans, exchanges, joins, sorts and windows stand in the physical plan."""
    text = df._jdf.queryExecution().executedPlan().toString()
    return {k: len(re.findall(p, text)) for k, p in {"scan": r"FileScan|InMemoryTableScan", "exchange": r"(?<!Broadcast)(?<!Reused)Exchange ", "broadcast": "BroadcastExchange", "join": "Join ", "sort": "Sort ", "window": "Window "}.items()}


def work(df: DataFrame, name: str = "work") -> dict[str, float]:
    """Compute every row, and say how many jobs and stages that took, and how many MB were read and shuffled."""
    context = df.sparkSession.sparkContext
    group = f"sharecube-{name}-{uuid.uuid4().hex}"
    context.setJobGroup(group, name)
    try:
        consume(df)
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
        context.setLocalProperty("spark.job.description", None)
    tracker, status = context.statusTracker(), context._jsc.sc().statusStore()
    jobs = tracker.getJobIdsForGroup(group)
    stages = sorted({s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds})
    seen = [status.lastStageAttempt(s) for s in stages]
    return {
        "jobs": len(jobs), "stages": sum(s.numCompleteTasks() > 0 for s in seen),
        "read_mb": sum(s.inputBytes() for s in seen) / 1e6, "shuffle_mb": sum(s.shuffleWriteBytes() for s in seen) / 1e6,
    }


def consume(df: DataFrame) -> None:
    """Compute every row, and keep none."""
    df.write.format("noop").mode("overwrite").save()


def timed(fn: Callable[[], DataFrame], runs: int = 7, trim: int = 1, of: int | None = None) -> float:
    """Mean seconds of ``runs`` runs after the ``trim`` best and worst are dropped; ``of`` counts before dropping."""
    times = []
    for _ in range(of or runs + 2 * trim):
        began = time.perf_counter()
        consume(fn())
        times.append(time.perf_counter() - began)
    kept = sorted(times)[trim : len(times) - trim] if len(times) > 2 * trim else times
    return sum(kept) / len(kept)


def ratio(slower: float, faster: float) -> float:
    return slower / faster if faster else float("inf")
