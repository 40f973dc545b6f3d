"""Logs drawn from a stage model with known truth."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.operators.model import StageModel

PACKED = "user_id long, n int, hit int, acts array<smallint>, gaps array<smallint>, truth array<tinyint>"


def draw_user(model: StageModel, user: int, seed: int, most: int, fixed: int | None) -> tuple:
    """One user's log; its random stream depends on the seed and the user alone."""
    rng = np.random.default_rng([seed, user % (1 << 64)])
    k, length = model.spec.open, fixed or most
    if fixed:
        # All users do exactly this many actions: the target is only drawn behind the last one.
        rows = model.move[:, :k] / np.maximum(model.move[:, :k].sum(axis=1, keepdims=True), 1e-300)
    else:
        rows = model.move
    edges = np.cumsum(rows, axis=1)
    u, stage, path = rng.random(length + 1), 0, []
    hit = 0
    for j in range(length):
        to = min(int(np.searchsorted(edges[stage], u[j], "right")), rows.shape[1] - 1)
        if to == k:
            hit = 1
            break
        stage = to
        path.append(stage)
    if fixed or len(path) == length and not hit:
        hit = int(u[length] < model.move[stage, k])
    z = np.array(path, np.int64)
    pick = lambda table, v: np.minimum((np.cumsum(table, axis=1)[z] <= v[:, None]).sum(axis=1), table.shape[1] - 1)
    acts, gaps = pick(model.emit, rng.random(len(z))), pick(model.wait, rng.random(len(z)))
    if len(gaps):
        gaps[0] = -1
    return user, len(z), hit, acts.astype(np.int16), gaps.astype(np.int16), (z + 1).astype(np.int8)


def simulate(spark: SparkSession, model: StageModel, users: int, max_len: int = 1000, fixed_len: int | None = None, seed: int = 0, partitions: int | None = None) -> DataFrame:
    """Packed users with their true stages; the same for any number of partitions."""
    ids = spark.range(0, users, 1, partitions) if partitions else spark.range(users)
    return simulate_for(ids, model, max_len, fixed_len, seed)


def simulate_for(ids: DataFrame, model: StageModel, max_len: int = 1000, fixed_len: int | None = None, seed: int = 0) -> DataFrame:
    """``simulate`` for given users: the first column of ``ids``, of any size and sign; a user without an id has no stream and is left out."""

    def draw(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            yield pd.DataFrame([draw_user(model, int(u), seed, max_len, fixed_len) for u in batch.iloc[:, 0]], columns=["user_id", "n", "hit", "acts", "gaps", "truth"])

    ship(ids.sparkSession)
    known = ids.select(ids[ids.columns[0]].cast("long").alias("id")).where("id IS NOT NULL")
    return known.mapInPandas(draw, PACKED)


def true_steps(packed: DataFrame, actions: tuple[str, ...]) -> DataFrame:
    """``user_id, pos, action, gap, hit, n, stage`` with the true stage."""
    names = F.array(*map(F.lit, actions))
    rows = packed.select("user_id", "n", "hit", F.posexplode(F.arrays_zip("acts", "gaps", "truth")).alias("k", "x"))
    return rows.select("user_id", (F.col("k") + 1).alias("pos"), F.get(names, F.col("x.acts").cast("int")).alias("action"), F.nullif(F.col("x.gaps").cast("int"), F.lit(-1)).alias("gap"), "hit", "n", F.col("x.truth").cast("int").alias("stage"))
