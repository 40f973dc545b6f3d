"""Describing and querying fitted stages."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progression.operators.model import StageModel

#: Stages up to which all subsets are compared.
MOST_STAGES = 12


def top_items(model: StageModel, spark: SparkSession, kind: str, n: int = 3) -> DataFrame:
    """``stage, place, item, p, marks``: the ``n`` most probable items of each stage."""
    place = F.row_number().over(Window.partitionBy("stage").orderBy(F.col("p").desc(), "item"))
    rows = model.frame(spark).where(F.col("kind") == kind).withColumn("place", place).where(F.col("place") <= n)
    return rows.select("stage", "place", "item", F.round("p", 6).alias("p"), band(F.col("p")).alias("marks"))


def band(p: Column) -> Column:
    """1 to 4 marks from 10, 30, 60 and 80 percent on, none below."""
    return F.when(p >= 0.8, 4).when(p >= 0.6, 3).when(p >= 0.3, 2).when(p >= 0.1, 1).otherwise(0)


def visited(assigned: DataFrame) -> DataFrame:
    """``user_id, hit, mask, last``: the stages that each user passes through, as bits.

    Packed rows (with ``stages``) need no shuffle; steps (with ``stage``) are grouped by user.
    """
    if "stages" in assigned.columns:
        mask = F.aggregate("stages", F.lit(0), lambda m, s: m.bitwiseOR(F.call_function("shiftleft", F.lit(1), s.cast("int"))))
        return assigned.where(F.size("stages") > 0).select("user_id", "hit", mask.alias("mask"), F.element_at("stages", -1).cast("int").alias("last"))
    return assigned.groupBy("user_id").agg(F.max("hit").alias("hit"), F.bit_or(F.expr("shiftleft(1, stage)")).alias("mask"), F.max("stage").alias("last"))


def skip_rate(assigned: DataFrame, open_stages: int) -> DataFrame:
    """``stage, passed, skipped, rate``: users whose path goes past a stage, and those of them who never visit it."""
    users = visited(assigned)
    rows = users.select("mask", "last", "hit", F.explode(F.sequence(F.lit(1), F.lit(open_stages))).alias("stage"))
    past = (F.col("last") > F.col("stage")) | (F.col("hit") == 1)
    inside = F.getbit("mask", F.col("stage")) == 1
    out = rows.groupBy("stage").agg(F.count_if(past | inside).alias("passed"), F.count_if(past & ~inside).alias("skipped"))
    return out.withColumn("rate", F.round(F.when(F.col("passed") > 0, F.col("skipped") / F.col("passed")), 6))


def paths(assigned: DataFrame) -> DataFrame:
    """``path, users, hits, share``: distinct stage paths and how often they end at the target."""
    inside = F.filter(F.sequence(F.lit(1), F.col("last")), lambda s: F.getbit("mask", s) == 1)
    users = visited(assigned).groupBy("mask", "last").agg(F.count("*").alias("users"), F.sum("hit").cast("long").alias("hits")).withColumn("path", F.array_join(inside, ">"))
    return users.groupBy("path").agg(F.sum("users").alias("users"), F.sum("hits").alias("hits")).withColumn("share", F.round(F.col("hits") / F.col("users"), 6))


def discriminative(assigned: DataFrame, stages: int, anchor: int | None = None, top: int | None = 3) -> DataFrame:
    """``subset, score, with_all, without``: hit rate of users through the anchor and all of a set, over that of those through the anchor but not all of it.

    Users become bit masks, masks are counted (at most 2**(K-1)), and only those
    few rows meet the subsets of the open stages but the first and the anchor.
    """
    if stages > MOST_STAGES:
        raise ValueError("too many stages to compare all subsets")
    anchor = anchor or stages - 1
    masks = visited(assigned).where(F.getbit("mask", F.lit(anchor)) == 1).groupBy("mask").agg(F.count("*").alias("n"), F.sum("hit").alias("h"))
    others = [s for s in range(2, stages) if s != anchor]
    chosen = sum((F.shiftleft(F.getbit("id", F.lit(k)).cast("int"), s) for k, s in enumerate(others)), F.lit(0))
    subsets = assigned.sparkSession.range(1, 1 << len(others)).select(chosen.alias("subset"))
    rows = masks.join(F.broadcast(subsets), how="cross")
    inside = F.col("mask").bitwiseAND(F.col("subset")) == F.col("subset")
    sums = rows.groupBy("subset").agg(*[F.sum(F.when(c, F.col(v)).otherwise(0)).alias(name) for c, v, name in ((inside, "n", "with_all"), (inside, "h", "h1"), (~inside, "n", "without"), (~inside, "h", "h0"))])
    score = F.when((F.col("with_all") > 0) & (F.col("without") > 0) & (F.col("h0") > 0), (F.col("h1") / F.col("with_all")) / (F.col("h0") / F.col("without")))
    out = sums.select("subset", F.round(score, 6).alias("score"), "with_all", "without")
    return out.orderBy(F.col("score").desc_nulls_last(), "subset").limit(top) if top else out


def dwell(assigned: DataFrame) -> DataFrame:
    """``stage, users, actions, mean_actions, longest``: how long users stay."""
    own = assigned.groupBy("user_id", "stage").agg(F.count("*").alias("k"))
    return own.groupBy("stage").agg(F.count("*").alias("users"), F.sum("k").alias("actions"), F.round(F.avg("k"), 6).alias("mean_actions"), F.max("k").alias("longest"))


def flow(assigned: DataFrame) -> DataFrame:
    """``from_stage, to_stage, moves``: transitions between consecutive actions, the start counting as stage 1."""
    before = F.coalesce(F.lag("stage").over(Window.partitionBy("user_id").orderBy("pos")), F.lit(1))
    return assigned.select(before.alias("from_stage"), F.col("stage").alias("to_stage")).groupBy("from_stage", "to_stage").agg(F.count("*").alias("moves"))


def occupancy(assigned: DataFrame) -> DataFrame:
    """``stage, actions, share, users``: how many of all actions lie in each stage, and users who pass it; packed or exploded rows."""
    rows = assigned.select("user_id", F.explode("stages").alias("stage")).withColumn("stage", F.col("stage").cast("int")) if "stages" in assigned.columns else assigned.select("user_id", "stage")
    own = rows.groupBy("user_id", "stage").agg(F.count("*").alias("k")).groupBy("stage").agg(F.sum("k").alias("actions"), F.count("*").alias("users"))
    return own.join(F.broadcast(own.agg(F.sum("actions").alias("_all")))).select("stage", "actions", F.round(F.col("actions") / F.col("_all"), 6).alias("share"), "users")


def dwell_time(steps: DataFrame) -> DataFrame:
    """``stage, users, seconds, mean_seconds, longest``: time between a user's first and last action in a stage (steps with ``stage, ts``)."""
    span = F.unix_micros(F.max("ts")) - F.unix_micros(F.min("ts"))
    own = steps.groupBy("user_id", "stage").agg((span / 1_000_000).alias("t"))
    return own.groupBy("stage").agg(F.count("*").alias("users"), F.round(F.sum("t"), 3).alias("seconds"), F.round(F.avg("t"), 3).alias("mean_seconds"), F.round(F.max("t"), 3).alias("longest"))
