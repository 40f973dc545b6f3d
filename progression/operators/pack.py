"""One packed row for each user: coded actions and gaps as arrays."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Dictionaries up to this size come to the driver.
MOST_ACTIONS = 100_000


def dictionary(steps: DataFrame) -> tuple[str, ...]:
    """The action types in order; raises beyond ``MOST_ACTIONS``."""
    rows = steps.select("action").where("action IS NOT NULL").distinct().orderBy("action").limit(MOST_ACTIONS + 1).collect()
    if len(rows) > MOST_ACTIONS:
        raise ValueError("too many action types for a dictionary")
    return tuple(r["action"] for r in rows)


def coded(steps: DataFrame, actions: tuple[str, ...]) -> DataFrame:
    """Steps with ``act``, the action's code; an unknown action gets the code behind the last."""
    spark = steps.sparkSession
    codes = spark.createDataFrame([(a, k) for k, a in enumerate(actions)], "action string, act int")
    return steps.join(F.broadcast(codes), "action", "left").withColumn("act", F.coalesce("act", F.lit(len(actions))))


def pack(steps: DataFrame, actions: tuple[str, ...], users: DataFrame | None = None) -> DataFrame:
    """``user_id, n, hit, acts, gaps`` (first gap -1); ``users`` adds those without a step."""
    seqs = (
        coded(steps, actions)
        .groupBy("user_id")
        .agg(F.first("n").alias("n"), F.first("hit").alias("hit"), F.array_sort(F.collect_list(F.struct("pos", F.col("act").cast("smallint").alias("act"), F.coalesce("gap", F.lit(-1)).cast("smallint").alias("gap")))).alias("s"))
        .select("user_id", "n", "hit", F.transform("s", lambda x: x["act"]).alias("acts"), F.transform("s", lambda x: x["gap"]).alias("gaps"))
    )
    if users is None:
        return seqs
    empty = F.array().cast("array<smallint>")
    none = users.where("n = 0").select("user_id", "n", "hit", empty.alias("acts"), empty.alias("gaps"))
    return seqs.unionByName(none)


def unpack(seqs: DataFrame, actions: tuple[str, ...]) -> DataFrame:
    """``user_id, pos, action, gap, hit, n``: the inverse of ``pack``, users without a step left out."""
    names = F.array(*map(F.lit, actions))
    rows = seqs.select("user_id", "n", "hit", F.posexplode(F.arrays_zip("acts", "gaps")).alias("k", "x"))
    return rows.select("user_id", (F.col("k") + 1).alias("pos"), F.get(names, F.col("x.acts").cast("int")).alias("action"), F.nullif(F.col("x.gaps").cast("int"), F.lit(-1)).alias("gap"), "hit", "n")
