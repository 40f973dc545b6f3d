"""Classifiers trained together: the least loss, odd strata, and the whole comparison in a bounded number of jobs."""

from pathlib import Path

import numpy as np
import pytest

from progression import registry
from progression.operators import classify, measure, predict
from progression.operators.train import fit
from progression.plans.planner import plan_text
from progression.sources.shared import shared_dir


def test_slopes_vanish_at_the_coefficients(spark):
    rng = np.random.default_rng(3)
    x = np.append(rng.integers(0, 9, (400, 3)).astype(float), np.full((400, 1), 2.0), axis=1)
    y = ((x[:, 0] > 4).astype(int) + (rng.random(400) < 0.2)).clip(0, 2)
    stratum = [None if k % 50 == 0 else k % 4 for k in range(400)]
    rows = [(v.tolist(), None if k == 7 else "abc"[c], None if s is None else (9 if s == 3 and k > 40 else s)) for k, (v, c, s) in enumerate(zip(x, y, stratum, strict=True))]
    frame = spark.createDataFrame(rows, "features array<double>, label string, part int")
    found = classify.learn(frame, [classify.Task("label", "features", "part")], 20, 0.03)[0]
    assert sorted(found.own) == [0, 1, 2, 9]
    for value, one in {None: found.whole, **found.own}.items():
        mine = [k for k, r in enumerate(rows) if r[1] is not None and (value is None or r[2] == value)]
        z = (x[mine] - x[mine].mean(axis=0)) * one.scale
        std = x[mine].std(axis=0, ddof=1)
        assert np.allclose(one.scale, np.divide(1, std, out=np.zeros(4), where=std > 0))
        w = np.divide(one.weights[:, :-1], one.scale, out=np.zeros_like(one.weights[:, :-1]), where=one.scale > 0)
        s = x[mine] @ one.weights[:, :-1].T + one.weights[:, -1]
        p = np.exp(s - s.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        p[np.arange(len(mine)), [one.labels.index(rows[k][1]) for k in mine]] -= 1
        assert abs(p.T @ z / len(mine) + 0.03 * w).max() < 1e-5 and abs(p.mean(axis=0)).max() < 1e-5


def test_few_users_or_labels_go_by_the_whole(spark):
    rows = [([float(k % 5)], "ab"[k % 5 > 2], 0) for k in range(40)] + [([float(k)], "a", 1) for k in range(30)] + [([4.0], "ab"[k % 2], 2) for k in range(10)]
    frame = spark.createDataFrame(rows, "features array<double>, label string, part int")
    found = classify.learn(frame, [classify.Task("label", "features", "part")], 20, 0.03)[0]
    assert list(found.own) == [0]
    told = classify.guessed(frame, {"guess": found}, ("label", "part")).collect()
    assert len(told) == 80 and all(r.guess in ("a", "b") for r in told)
    empty = classify.learn(frame.limit(0), [classify.Task("label", "features")], 20, 0.03)[0]
    assert empty.whole is None and {r.guess for r in classify.guessed(frame, {"guess": empty}, ("label",)).collect()} == {None}


@pytest.mark.parametrize("name", ["connected", "engaged"])
def test_comparison_equals_single_predictions(name, spark, small):
    logs = registry.seqs_of(spark, small, name).cache()
    model = fit(predict.split_users(logs).where("half = 0").drop("half"), registry.SPEC).model
    cells = {}
    for task, approach, *cell, n in predict.compare(logs, model, 5, 7):
        cells.setdefault((task, approach), {})[tuple(cell)] = n
    for task in predict.TASKS:
        both = predict.split_users(predict.task_frame(logs, task))
        for approach in ("random", "frequent", "lr", "model_lr", *(("model", "model_ahead") if task != "reach" else ())):
            told = predict.predict(both.where("half = 0"), both.where("half = 1"), task, approach, model, 5, 7)
            want = {(r.truth, r.guess): r["count"] for r in told.groupBy("truth", "guess").count().collect()}
            assert cells[task, approach] == want
    assert len(cells) == 19
    logs.unpersist()


@pytest.mark.parametrize("name", ["prediction_connected", "prediction_engaged"])
def test_prediction_tables_take_few_jobs(name, spark, small):
    sc = spark.sparkContext
    sc.setJobGroup(name, name)
    try:
        rows = registry.QUERIES[name](spark, small).collect()
        jobs = len(sc.statusTracker().getJobIdsForGroup(name))
    finally:
        sc.setLocalProperty("spark.jobGroup.id", None)
    assert len(rows) == 19 and 0 < jobs < 300
    assert [(r.task, r.approach) for r in rows][:2] == [("action", "random"), ("action", "frequent")]


def test_counted_predictions_measure_alike(spark):
    rows = [("a", "a"), ("a", "a"), ("a", "b"), ("b", None), ("b", "b"), ("c", "a")]
    told = spark.createDataFrame(rows, "truth string, guess string")
    counted = told.groupBy("truth", "guess").count()
    assert measure.accuracy(told).collect() == measure.accuracy(counted, times="count").collect()
    assert measure.weighted_f1(told).collect() == measure.weighted_f1(counted, times="count").collect()
    assert measure.accuracy(told.limit(0)).first().users == 0


def test_comparison_plans_the_cutting_of_logs_once(spark, small, monkeypatch):
    seen = []
    monkeypatch.setattr(predict, "learn", lambda train, *rest: seen.append(plan_text(train)) or classify.learn(train, *rest))
    left = lambda: {p.name for p in Path(shared_dir(spark).removeprefix("file://")).glob("*") if p.name.startswith(("logs-", "staged-"))}
    before = left()
    assert len(registry.QUERIES["prediction_engaged"](spark, small).collect()) == 19
    assert len(seen) == 1 and "Scan parquet" in seen[0] and "Window" not in seen[0]
    assert left() == before
