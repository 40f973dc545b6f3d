"""Experiment workloads as functions and a small command line.

    python -m progression.experiments prediction recovery sensitivity convergence initialisation layout

Each returns plain rows; sizes are arguments, small by default.
"""

from __future__ import annotations

import sys
import time
from dataclasses import replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from progression.operators import measure, predict
from progression.operators.decode import assign
from progression.operators.model import StageSpec, draw_model
from progression.operators.simulate import simulate
from progression.operators.tally import round_counts
from progression.operators.train import fit, fit_many


def spec_of(stages: int, actions: int, gaps: int, **options) -> StageSpec:
    return StageSpec(stages, tuple(f"a{k:02d}" for k in range(actions)), gaps, **options)


def prediction(spark: SparkSession, users: int = 1200, seed: int = 1, stages: int = 5, horizon: int = 100, actions: int = 10, gaps: int = 7, max_len: int = 200, min_self: float = 0.8, approaches: tuple[str, ...] = predict.APPROACHES) -> list[tuple]:
    """(task, approach, accuracy, weighted F1) on simulated logs; one random half of the users trains, the other tests.

    ``min_self`` is the least chance of staying in a stage, that is, how long stages last.
    """
    spec = spec_of(stages, actions, gaps, seed_len=10)
    logs = simulate(spark, draw_model(spec, seed, min_self), users, max_len=max_len, seed=seed).drop("truth").cache()
    model = fit(predict.split_users(logs).where("half = 0").drop("half"), spec).model
    out = []
    for task in predict.TASKS:
        both = predict.split_users(predict.task_frame(logs, task, horizon)).cache()
        train, test = both.where("half = 0"), both.where("half = 1")
        for approach in approaches:
            if task == "reach" and approach in ("model", "model_ahead"):
                continue
            told = predict.predict(train, test, task, approach, model, actions, gaps).cache()
            out.append((task, approach, measure.accuracy(told).first()["accuracy"], measure.weighted_f1(told).first()["weighted_f1"]))
            told.unpersist()
        both.unpersist()
    logs.unpersist()
    return out


def recovered(spark: SparkSession, spec: StageSpec, users: int, seed: int, truth_spec: StageSpec | None = None) -> tuple[float, float, int]:
    """Cosine similarity, stage accuracy and rounds of one trial."""
    truth = draw_model(truth_spec or spec, seed)
    data = simulate(spark, truth, users, max_len=300, seed=seed).cache()
    found = fit(data.drop("truth"), spec)
    result = measure.cosine(found.model, truth, spark), measure.packed_stage_accuracy(assign(data, found.model), data), found.rounds
    data.unpersist()
    return result


#: Stages, action types, gap bins of the recovery study: one varied at a time.
SIZES = ((3, 10, 10), (4, 10, 10), (5, 10, 10), (4, 5, 10), (4, 20, 10), (4, 10, 5), (4, 10, 20))


def recovery(spark: SparkSession, users: int = 1500, trials: int = 3, sizes: tuple[tuple[int, int, int], ...] = SIZES) -> list[tuple]:
    """(stages, actions, gaps, cosine, stage accuracy), means over trials."""
    out = []
    for k, a, g in sizes:
        rows = [recovered(spark, spec_of(k, a, g, seed_len=10), users, s) for s in range(trials)]
        out.append((k, a, g, round(float(np.mean([r[0] for r in rows])), 4), round(float(np.mean([r[1] for r in rows])), 4)))
    return out


def sensitivity(spark: SparkSession, users: int = 1500) -> list[tuple]:
    """(pad, seed length, cosine, stage accuracy) for one truth."""
    base = spec_of(4, 10, 10, seed_len=10)
    out = []
    for pad in (0.01, 0.1, 1.0):
        for length in (5, 10, 20):
            c, a, _ = recovered(spark, replace(base, pad_emit=pad, pad_wait=pad, pad_move=pad, seed_len=length), users, 1, base)
            out.append((pad, length, round(c, 4), round(a, 4)))
    return out


def convergence(spark: SparkSession, logs: DataFrame | None = None, stages: tuple[int, ...] = (5, 10, 15, 20), users: int = 600) -> list[tuple]:
    """(stages, rounds until the end, objective of each round)."""
    if logs is None:
        logs = simulate(spark, draw_model(spec_of(6, 10, 10), 2), users, max_len=300, seed=2).drop("truth")
    logs = logs.cache()
    found = [(k, fit(logs, spec_of(k, 10, 10, seed_len=k))) for k in stages]
    logs.unpersist()
    return [(k, r.rounds, [round(x, 2) for x in r.history]) for k, r in found]


def initialisation(spark: SparkSession, users: int = 1500, truths: tuple[int, ...] = (1, 2, 3, 4), restarts: int = 3) -> list[tuple]:
    """(truth, start, rounds, last objective, cosine, stage accuracy) of the segment start and random ones; all restarts of a truth share their scans."""
    spec = spec_of(5, 10, 10, seed_len=10)
    out = []
    for seed in truths:
        truth = draw_model(spec, seed)
        data = simulate(spark, truth, users, max_len=300, seed=seed).cache()
        found = [("segments", fit(data.drop("truth"), spec))]
        found += [(f"random-{k}", r) for k, r in enumerate(fit_many(data.drop("truth"), [spec] * restarts, init="random", seeds=list(range(restarts))))]
        for name, r in found:
            out.append((seed, name, r.rounds, round(r.history[-1], 2), round(measure.cosine(r.model, truth, spark), 4), round(measure.packed_stage_accuracy(assign(data, r.model), data), 4)))
        data.unpersist()
    return out


def layout(spark: SparkSession, users: int = 400, partitions: tuple[int, ...] = (1, 2, 4, 8, 16)) -> list[tuple]:
    """(partitions, seconds of a round, whether counts equal those of one partition)."""
    spec = spec_of(10, 10, 10)
    model = fit(simulate(spark, draw_model(spec_of(4, 10, 10), 1), 100, max_len=200).drop("truth"), replace(spec, seed_len=9), rounds=1).model
    logs = simulate(spark, model, users, fixed_len=1000, seed=1).drop("truth").cache()
    out, base = [], None
    for n in partitions:
        kept = logs.repartition(n).cache()
        kept.count()
        began = time.perf_counter()
        rows = sorted(((r["kind"], r["stage"], r["item"], r["cnt"]) for r in round_counts(kept, [model]).collect() if r["stage"]), key=str)
        seconds = time.perf_counter() - began
        base = base or rows
        out.append((n, round(seconds, 3), rows == base))
        kept.unpersist()
    logs.unpersist()
    return out


ALL = {f.__name__: f for f in (prediction, recovery, sensitivity, convergence, initialisation, layout)}

if __name__ == "__main__":
    session = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").getOrCreate()
    for name in sys.argv[1:] or list(ALL):
        print(name)
        for row in ALL[name](session):
            print("  ", row)
