"""Closed-form re-estimates from counts, and the objective."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progression.operators.model import StageModel, StageSpec


def collected(counts: DataFrame) -> list[tuple]:
    """Count rows on the driver: at most K * (actions + gaps + K + 2)."""
    return [(r["kind"], r["stage"], r["item"], r["cnt"]) for r in counts.select("kind", "stage", "item", "cnt").collect()]


def refit(counts: list[tuple], spec: StageSpec) -> StageModel:
    """The maximisers of the three separate parts: smoothed actions, gaps, chances of the target and shares of forward moves."""
    k = spec.open
    act, gap, move = np.zeros((k, len(spec.actions))), np.zeros((k, max(1, spec.gaps))), np.zeros((k, k))
    visit, hit = np.zeros(k), np.zeros(k)
    code = {a: j for j, a in enumerate(spec.actions)}
    for kind, s, item, n in counts:
        if kind == "act" and item in code:
            act[s - 1, code[item]] = n
        elif kind == "gap":
            gap[s - 1, int(item)] = n
        elif kind == "move":
            move[s - 1, int(item) - 1] = n
        elif kind == "visit":
            visit[s - 1] = n
        elif kind == "hit":
            hit[s - 1] = n
    share = lambda c, pad: (pad + c) / (c.shape[1] * pad + c.sum(axis=1, keepdims=True))
    out = np.zeros((k, k + 1))
    for s in range(k):
        out[s, k] = (spec.pad_move + hit[s]) / ((k - s + 1) * spec.pad_move + visit[s])
        out[s, s:k] = (1 - out[s, k]) * (spec.pad_move + move[s, s:]) / ((k - s) * spec.pad_move + move[s].sum())
    return StageModel(spec, share(act, spec.pad_emit), share(gap, spec.pad_wait), out)


def refit_frame(counts: DataFrame, spec: StageSpec, dictionary: DataFrame | None = None) -> DataFrame:
    """``kind, stage, item, p``: the same closed forms as a plan; ``dictionary`` (``item``) stands for actions too many for the driver."""
    spark = counts.sparkSession
    stages = spark.range(1, spec.stages).select(F.col("id").cast("int").alias("stage"))
    actions = spark.createDataFrame([(a,) for a in spec.actions], "item string") if dictionary is None else dictionary.select("item")
    bins = spark.range(max(1, spec.gaps)).select(F.col("id").cast("string").alias("item"))

    def share(kind: str, name: str, items: DataFrame, pad: float) -> DataFrame:
        own = counts.where(F.col("kind") == kind).select("stage", "item", "cnt")
        cells = stages.crossJoin(items).join(own, ["stage", "item"], "left").withColumn("cnt", F.coalesce("cnt", F.lit(0)))
        sums = cells.groupBy("stage").agg(F.sum("cnt").alias("total"), F.count("*").alias("size"))
        return cells.join(sums, "stage").select(F.lit(name).alias("kind"), "stage", "item", ((F.col("cnt") + pad) / (F.col("size") * pad + F.col("total"))).alias("p"))

    pad, k = spec.pad_move, spec.stages
    one = lambda kind, name: counts.where(F.col("kind") == kind).select("stage", F.col("cnt").alias(name))
    base = stages.join(one("hit", "hits"), "stage", "left").join(one("visit", "visits"), "stage", "left").fillna(0)
    base = base.withColumn("hit_p", (F.col("hits") + pad) / ((F.lit(k + 1) - F.col("stage")) * pad + F.col("visits")))
    moves = counts.where("kind = 'move'").select("stage", F.col("item").cast("int").alias("to"), "cnt")
    out_of = moves.groupBy("stage").agg(F.sum("cnt").alias("out_of"))
    onward = stages.crossJoin(stages.withColumnRenamed("stage", "to")).where("to >= stage").join(moves, ["stage", "to"], "left").join(out_of, "stage", "left").fillna(0).join(base, "stage")
    onward = onward.select(F.lit("move").alias("kind"), "stage", F.col("to").cast("string").alias("item"), ((1 - F.col("hit_p")) * (F.col("cnt") + pad) / ((F.lit(k) - F.col("stage")) * pad + F.col("out_of"))).alias("p"))
    target = base.select(F.lit("move").alias("kind"), "stage", F.lit(str(k)).alias("item"), F.col("hit_p").alias("p"))
    return share("act", "emit", actions, spec.pad_emit).union(share("gap", "wait", bins, spec.pad_wait)).union(onward).union(target)


def log_prior(model: StageModel) -> float:
    """The pads' part of the objective, up to constants."""
    spec, k = model.spec, model.spec.open
    moves = model.move[np.triu(np.ones((k, k + 1), bool))]
    wait = np.log(model.wait).sum() if spec.gaps else 0.0
    return float(spec.pad_emit * np.log(model.emit).sum() + spec.pad_wait * wait + spec.pad_move * np.log(moves).sum())


def objective(score: float, model: StageModel) -> float:
    """Log posterior up to constants: the users' best scores and the prior."""
    return score + log_prior(model)
