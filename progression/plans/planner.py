"""Choices made from log statistics, and checks of physical plans."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Longest user decoded in one row; beyond, its log is cut into chunks.
MOST_STEPS = 1_000_000
#: Share of distinct logs above which collapsing equal ones does not pay.
DISTINCT_SHARE = 0.8


@dataclass(frozen=True)
class LogStats:
    """What the choices need, from one aggregation."""

    users: int
    steps: int
    longest: int
    distinct: int


def measure_log(seqs: DataFrame) -> LogStats:
    """Users, steps, the longest user, and about how many distinct logs."""
    row = seqs.agg(F.count("*").alias("u"), F.coalesce(F.sum("n"), F.lit(0)).alias("s"), F.coalesce(F.max("n"), F.lit(0)).alias("l"), F.approx_count_distinct(F.xxhash64("acts", "gaps", "hit")).alias("d")).first()
    return LogStats(row["u"], row["s"], row["l"], row["d"])


def choose_strategy(stats: LogStats, python: bool = True) -> str:
    """The decoding strategy: chunks for giant users, SQL functions where Python is barred, else the batch kernel."""
    if stats.longest > MOST_STEPS:
        return "chunked"
    return "arrow" if python else "hof"


def choose_collapse(stats: LogStats) -> bool:
    """Whether equal logs should be trained as one with a weight."""
    return stats.users > 0 and stats.distinct / stats.users < DISTINCT_SHARE


def choose_storage(stats: LogStats, storage_bytes: int) -> str:
    """Cached if four bytes a step fit the storage memory, else scanned from disk each round."""
    return "memory" if 4 * stats.steps + 64 * stats.users <= storage_bytes else "disk"


def storage_bytes(spark: SparkSession) -> int:
    """Free storage memory of all executors."""
    status = spark.sparkContext._jsc.sc().getExecutorMemoryStatus().values().iterator()
    total = 0
    while status.hasNext():
        total += int(status.next()._2())
    return total


def plan_text(df: DataFrame) -> str:
    """The physical plan."""
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges_below_map(df: DataFrame) -> int:
    """Exchanges under the first Python map operator of a plan: a training round must have none over kept users."""
    lines = plan_text(df).splitlines()
    at = next((k for k, x in enumerate(lines) if "MapInPandas" in x or "MapInArrow" in x), None)
    if at is None:
        return 0
    below = []
    for x in lines[at + 1 :]:
        if "InMemoryTableScan" in x or "InMemoryRelation" in x:
            break
        below.append(x)
    return sum("Exchange" in x for x in below)
