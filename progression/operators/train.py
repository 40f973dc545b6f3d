"""The training loop: decode and count, refit, until the objective settles."""

from __future__ import annotations

import json
from collections.abc import Iterator
from contextlib import contextmanager
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.operators.decode import assign
from progression.operators.model import StageModel, StageSpec, random_model
from progression.operators.refit import objective, refit
from progression.operators.seed import seed_model
from progression.operators.tally import round_counts
from progression.plans.planner import MOST_STEPS, choose_storage, measure_log, storage_bytes
from progression.sources.shared import delete, stored


@dataclass
class FitResult:
    """The last model, the objective of every round, what ended it, and each round's counts."""

    model: StageModel
    history: list[float] = field(default_factory=list)
    stop_reason: str = ""
    counts: list[tuple] = field(default_factory=list)
    examined: int = 0

    @property
    def rounds(self) -> int:
        return len(self.history)

    def write(self, spark: SparkSession, path: str) -> None:
        """The model, and beside it how far training has come."""
        self.model.write(spark, path)
        state = json.dumps({"history": self.history, "counts": self.counts, "examined": self.examined})
        spark.createDataFrame([(state,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/state")

    @staticmethod
    def read(spark: SparkSession, path: str) -> FitResult:
        """What ``write`` has written."""
        raw = json.loads(spark.read.text(f"{path}/state").first()[0])
        return FitResult(StageModel.read(spark, path), raw["history"], "", [tuple(c) for c in raw["counts"]], raw["examined"])


@contextmanager
def prepared(seqs: DataFrame, storage: str = "memory") -> Iterator[DataFrame]:
    """The packed users between rounds: cached, or written once to the shared folder and scanned by every round.

    ``auto`` asks the planner. A frame that the caller has cached is used, and
    left, as it is; what was written is deleted at the end.
    """
    if storage == "auto":
        storage = choose_storage(measure_log(seqs), storage_bytes(seqs.sparkSession))
    if storage not in ("memory", "disk"):
        raise ValueError("storage is 'memory', 'disk' or 'auto'")
    if storage == "disk":
        kept, path = stored(seqs, "users")
        try:
            yield kept
        finally:
            delete(seqs.sparkSession, path)
    elif seqs.is_cached:
        yield seqs
    else:
        kept = seqs.cache()
        try:
            yield kept
        finally:
            kept.unpersist()


def one_round(seqs: DataFrame, models: list[StageModel], giants: DataFrame | None = None) -> list[tuple[StageModel, float, list[tuple], int]]:
    """Refitted models, objectives of the models that came in, counts and transitions examined."""
    rows = round_counts(seqs, models, giants=giants).collect()
    out = []
    for k, model in enumerate(models):
        own = [r for r in rows if r["model"] == k]
        counts = [(r["kind"], r["stage"], r["item"], r["cnt"]) for r in own if r["stage"]]
        score = next(r["value"] for r in own if r["kind"] == "score")
        examined = next(r["cnt"] for r in own if r["kind"] == "examined")
        out.append((refit(counts, model.spec), objective(score, model), sorted(counts, key=str), examined))
    return out


def start_model(seqs: DataFrame, spec: StageSpec, init: str = "segments", seed: int = 0) -> StageModel:
    """The segment start, or a random one for comparison."""
    return random_model(spec, seed) if init == "random" else seed_model(seqs, spec)


def fit_many(seqs: DataFrame, specs: list[StageSpec], rounds: int | None = None, storage: str = "memory", init: str = "segments", seeds: list[int] | None = None, first: list[FitResult] | None = None, checkpoint: str | None = None, most_steps: int = MOST_STEPS) -> list[FitResult]:
    """Train several specifications or restarts; one scan per round serves all that still move.

    Only models cross rounds: the plan of a round never grows, and a lost task
    is computed again from the packed users. Users of more than ``most_steps``
    are decoded chunk by chunk. With ``checkpoint`` models, objectives and
    counts are written after each round, from where ``resume`` goes on.
    """
    with prepared(seqs, storage) as kept:
        found = first or [FitResult(start_model(kept, s, init, (seeds or [0] * len(specs))[k])) for k, s in enumerate(specs)]
        giants = kept.where(F.col("n") > most_steps)
        giants = None if giants.isEmpty() else giants
        users = kept if giants is None else kept.where(F.col("n") <= most_steps)
        live = list(range(len(found)))
        while live:
            for k, (model, value, counts, examined) in zip(list(live), one_round(users, [found[k].model for k in live], giants), strict=True):
                r, spec = found[k], specs[k]
                gain = value - r.history[-1] if r.history else float("inf")
                same = counts == r.counts
                r.history.append(value)
                r.counts, r.examined = counts, r.examined + examined
                if same or gain <= spec.tol * abs(value):
                    r.stop_reason = "no count changed" if same else "objective settled"
                elif len(r.history) >= (rounds or spec.max_iter):
                    r.stop_reason = "round limit"
                r.model = model
                if r.stop_reason:
                    live.remove(k)
                if checkpoint:
                    r.write(seqs.sparkSession, f"{checkpoint}/spec-{k}/round-{r.rounds - 1}")
    return found


def fit(seqs: DataFrame, spec: StageSpec, rounds: int | None = None, storage: str = "memory", init: str = "segments", seed: int = 0, resume: str | None = None, checkpoint: str | None = None, most_steps: int = MOST_STEPS) -> FitResult:
    """Train one specification; ``resume`` is a stored round, whose objectives and counts go on growing. ``rounds`` counts all of them."""
    first = [FitResult.read(seqs.sparkSession, resume)] if resume else None
    return fit_many(seqs, [spec], rounds, storage, init, [seed], first, checkpoint, most_steps)[0]


def best_of(found: list[FitResult]) -> FitResult:
    """The result with the highest objective."""
    return max(found, key=lambda r: r.history[-1])


def final_paths(seqs: DataFrame, found: FitResult) -> DataFrame:
    """Assignments under the trained model, once."""
    return assign(seqs, found.model, "auto")
