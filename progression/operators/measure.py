"""Accuracy, F1, similarity to a truth, and cost measures."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.operators.decode import decode_flat, flat_users
from progression.operators.model import StageModel


def accuracy(pred: DataFrame, by: tuple[str, ...] = (), times: str | None = None) -> DataFrame:
    """Share of predictions (``truth, guess``) that are right; one without a guess, or without a truth, is not. ``times`` names the column that counts equal ones."""
    right = F.coalesce(F.col("truth") == F.col("guess"), F.lit(False))
    n = F.col(times) if times else F.lit(1).cast("long")
    return pred.groupBy(*by).agg(F.coalesce(F.sum(n), F.lit(0).cast("long")).alias("users"), F.round(F.sum(F.when(right, n).otherwise(0)).cast("double") / F.sum(n), 6).alias("accuracy"))


def weighted_f1(pred: DataFrame, by: tuple[str, ...] = (), times: str | None = None) -> DataFrame:
    """F1 of every label, weighted by the label's share of the truth."""
    cells = pred.groupBy(*by, "truth", "guess").agg((F.sum(times) if times else F.count("*")).alias("n"))
    side = lambda c: cells.groupBy(*by, F.col(c).alias("label")).agg(F.sum("n").alias(f"n_{c}"), F.sum(F.when(F.col("truth") == F.col("guess"), F.col("n")).otherwise(0)).alias(f"tp_{c}"))
    labels = side("truth").join(side("guess"), [*by, "label"], "left").fillna(0)
    f1 = 2 * F.col("tp_truth") / (F.col("n_truth") + F.col("n_guess"))
    return labels.groupBy(*by).agg(F.round(F.sum(f1 * F.col("n_truth")) / F.sum("n_truth"), 6).alias("weighted_f1"))


def cosine_frame(model: DataFrame, truth: DataFrame) -> DataFrame:
    """``kind, stage, cosine`` of two long-form models."""
    both = model.select("kind", "stage", "item", F.col("p").alias("x")).join(truth.select("kind", "stage", "item", F.col("p").alias("y")), ["kind", "stage", "item"])
    return both.groupBy("kind", "stage").agg(F.round(F.sum(F.col("x") * F.col("y")) / F.sqrt(F.sum(F.col("x") ** 2) * F.sum(F.col("y") ** 2)), 6).alias("cosine"))


def cosine(model: StageModel, truth: StageModel, spark: SparkSession) -> float:
    """The mean over kinds and stages."""
    return cosine_frame(model.frame(spark), truth.frame(spark)).agg(F.avg("cosine")).first()[0]


def stage_accuracy(assigned: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of positions (``user_id, pos, stage``) with the true stage."""
    both = assigned.select("user_id", "pos", "stage").join(truth.select("user_id", "pos", F.col("stage").alias("true_stage")), ["user_id", "pos"])
    return both.agg(F.count("*").alias("positions"), F.round(F.avg((F.col("stage") == F.col("true_stage")).cast("double")), 6).alias("stage_accuracy"))


def packed_stage_accuracy(assigned: DataFrame, truth: DataFrame) -> float:
    """The same from packed rows, without exploding."""
    both = assigned.select("user_id", "stages").join(truth.select("user_id", "truth"), "user_id")
    right = F.aggregate(F.zip_with("stages", "truth", lambda a, b: (a == b).cast("long")), F.lit(0).cast("long"), lambda x, y: x + y)
    row = both.agg(F.sum(right).alias("r"), F.sum(F.size("truth")).alias("n")).first()
    return row["r"] / row["n"]


def worker_peaks(seqs: DataFrame, model: StageModel) -> DataFrame:
    """``task, peak_mb, steps``: the largest resident size of the worker of each task that decodes ``seqs``."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import resource

        from pyspark import TaskContext

        steps = 0
        for batch in batches:
            stages, _ = decode_flat(*flat_users(batch), model)
            steps += len(stages)
        peak = resource.getrusage(resource.RUSAGE_SELF).ru_maxrss / 1024
        yield pa.RecordBatch.from_pydict({"task": pa.array([TaskContext.get().partitionId()], pa.int64()), "peak_mb": pa.array([peak]), "steps": pa.array([steps], pa.int64())})

    ship(seqs.sparkSession)
    return seqs.select("hit", "acts", "gaps").mapInArrow(work, "task long, peak_mb double, steps long")


def cached_mb(spark: SparkSession) -> float:
    """Storage memory and disk that cached tables take on all executors."""
    return sum(x.memSize() + x.diskSize() for x in spark.sparkContext._jsc.sc().getRDDStorageInfo()) / 1e6
