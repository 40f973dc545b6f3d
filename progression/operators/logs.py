"""Cutting logs between a start and a target, and binning the waits between actions."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from progression.sources.adapters import check_log

#: Upper limits in seconds: a few seconds, a minute, an hour, a day, a week, a month, longer.
DEFAULT_EDGES = (5, 60, 3600, 86400, 604800, 2592000)
HOUR_EDGES = tuple(3600 * h for h in (1, 3, 6, 12, 24, 48))
DAY_EDGES = tuple(86400 * d for d in (7, 30, 90, 180, 365))


@dataclass(frozen=True)
class Milestone:
    """A condition on a user's running history that, once met, stays met.

    ``reached`` maps an ordered frame (columns of a log) and its running window
    to the frame with a boolean column of the given name.
    """

    name: str
    mark: Callable[[DataFrame, str], DataFrame]

    @staticmethod
    def first() -> Milestone:
        """Met by the first record."""
        return Milestone("first", lambda df, out: df.withColumn(out, F.lit(True)))

    @staticmethod
    def nth(action: str, n: int = 1) -> Milestone:
        """Met by the ``n``-th record of an action."""
        return Milestone(f"{n} x {action}", lambda df, out: df.withColumn(out, F.count_if(F.col("action") == action).over(running()) >= n))

    @staticmethod
    def total(least: float, column: str = "amount") -> Milestone:
        """Met when a column's running sum reaches ``least``."""
        return Milestone(f"{column} >= {least}", lambda df, out: df.withColumn(out, F.coalesce(F.round(F.sum(column).over(running()), 4) >= least, F.lit(False))))

    @staticmethod
    def active_weeks(days: int, weeks: int) -> Milestone:
        """Met in the ``weeks``-th calendar week (from Monday) that has ``days`` distinct active days."""

        def mark(df: DataFrame, out: str) -> DataFrame:
            day = F.to_date("ts")
            df = df.withColumn("_week", F.date_trunc("week", "ts")).withColumn("_new", F.coalesce(day != F.lag(day).over(ordered()), F.lit(True)))
            in_week = Window.partitionBy("user_id", "_week").orderBy("ts", "seq").rowsBetween(Window.unboundedPreceding, 0)
            full = F.col("_new") & (F.count_if("_new").over(in_week) == days)
            df = df.withColumn("_full", full)
            return df.withColumn(out, F.count_if("_full").over(running()) >= weeks).drop("_week", "_new", "_full")

        return Milestone(f"{days} days in {weeks} weeks", mark)

    @staticmethod
    def when(condition: str | Column) -> Milestone:
        """Met by the first record for which a condition holds."""
        met = F.expr(condition) if isinstance(condition, str) else condition
        return Milestone("when", lambda df, out: df.withColumn(out, F.coalesce(F.bool_or(met).over(running()), F.lit(False))))


def ordered():
    """A user's records in order."""
    return Window.partitionBy("user_id").orderBy("ts", "seq")


def running():
    """A user's records up to the current one."""
    return ordered().rowsBetween(Window.unboundedPreceding, 0)


def windowed(log: DataFrame, start: Milestone, target: Milestone) -> DataFrame:
    """Records from the start on, with ``reached`` (target met by then) and ``pos``; one shuffle by user."""
    begun = start.mark(check_log(log), "_begun").where("_begun").drop("_begun")
    return target.mark(begun, "reached").withColumn("pos", F.row_number().over(ordered()))


def cut_users(log: DataFrame, start: Milestone, target: Milestone) -> DataFrame:
    """``user_id, n, hit`` of every user who starts; those already at the target have n = 0 and hit = 1."""
    return windowed(log, start, target).groupBy("user_id").agg(F.count_if(~F.col("reached")).cast("int").alias("n"), F.max(F.col("reached").cast("int")).alias("hit"))


def cut_log(log: DataFrame, start: Milestone, target: Milestone, edges: tuple[int, ...] | None = DEFAULT_EDGES) -> DataFrame:
    """Steps ``user_id, pos, ts, action, gap, hit, n``: from the start record up to, without, the target record.

    ``gap`` is the bin of the wait before the action, null at the first one and
    everywhere if ``edges`` is None. All windows share one partitioning, so the
    log is shuffled once.
    """
    steps = windowed(log, start, target)
    whole = Window.partitionBy("user_id")
    steps = steps.withColumn("hit", F.max(F.col("reached").cast("int")).over(whole)).withColumn("n", F.count_if(~F.col("reached")).over(whole).cast("int"))
    steps = steps.where("NOT reached")
    gap = gap_bin(F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(ordered())), edges) if edges else F.lit(None).cast("int")
    return steps.withColumn("gap", gap).select("user_id", "pos", "ts", "action", "gap", "hit", "n")


def gap_bin(micros: Column, edges: tuple[int, ...]) -> Column:
    """The bin of a wait: 0 up to and with the first edge, one more for each edge exceeded."""
    out = F.when(micros.isNull(), F.lit(None).cast("int"))
    for k, edge in enumerate(edges):
        out = out.when(micros <= edge * 1_000_000, F.lit(k))
    return out.otherwise(F.lit(len(edges)))


def never_started(log: DataFrame, start: Milestone) -> DataFrame:
    """Users without a start record."""
    begun = start.mark(check_log(log), "_begun").where("_begun").select("user_id").distinct()
    return log.select("user_id").distinct().join(begun, "user_id", "left_anti")
