"""The deterministic start: long users, equal segments, first distributions."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progression.operators.model import StageModel, StageSpec, first_moves
from progression.operators.refit import collected, refit
from progression.operators.tally import segment_counts


class NoSeedUsers(ValueError):
    """No user is long enough to start from."""


def seed_users(frame: DataFrame, spec: StageSpec) -> DataFrame:
    """Users (or their steps) with at least ``seed_len`` actions."""
    if spec.seed_len < spec.open:
        raise ValueError("seed_len is below the number of open stages")
    return frame.where(F.col("n") >= spec.seed_len)


def seed_assign(steps: DataFrame, spec: StageSpec) -> DataFrame:
    """Steps with ``stage``: near-equal contiguous segments in time order, whole numbers only."""
    return seed_users(steps, spec).withColumn("stage", (F.lit(1) + F.floor((F.col("pos") - 1) * spec.open / F.col("n"))).cast("int"))


def seed_model(seqs: DataFrame, spec: StageSpec) -> StageModel:
    """The first model of packed users: actions and gaps from the seeding ones, moves falling with distance."""
    if spec.seed_len < spec.open:
        raise ValueError("seed_len is below the number of open stages")
    counts = collected(segment_counts(seqs, spec))
    if not counts:
        raise NoSeedUsers(f"no user has {spec.seed_len} actions; lower seed_len")
    model = refit(counts, spec)
    return StageModel(spec, model.emit, model.wait, first_moves(spec.stages, spec.decay))
