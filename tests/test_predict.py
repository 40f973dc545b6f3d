"""Classifiers against a reference of our own, odd ids, missing guesses, subsets for any anchor."""

import itertools

import numpy as np
import pytest

from progression import registry
from progression.operators import explain, measure, predict
from progression.operators.decode import assign


def softmax_fit(x, y, classes, penalty, steps=6000, rate=0.5):
    """Multinomial logistic regression by plain gradient steps, features scaled by their deviation."""
    scale, middle = x.std(axis=0, ddof=1), x.mean(axis=0)
    scaled = lambda q: np.divide(q - middle, scale, out=np.zeros_like(q), where=scale > 0)
    z = scaled(x)
    w, b = np.zeros((x.shape[1], classes)), np.zeros(classes)
    hot = np.eye(classes)[y]
    for _ in range(steps):
        s = z @ w + b
        p = np.exp(s - s.max(axis=1, keepdims=True))
        p /= p.sum(axis=1, keepdims=True)
        w -= rate * (z.T @ (p - hot) / len(z) + penalty * w)
        b -= rate * (p - hot).mean(axis=0)
    return lambda q: (scaled(q) @ w + b).argmax(axis=1)


@pytest.mark.parametrize("task", ["action", "reach"])
def test_regression_equals_a_reference(spark, task):
    folder = "/root/testdata/sf0.01"
    both = predict.split_users(predict.task_frame(registry.seqs_of(spark, folder), task))
    train, test = both.where("half = 0"), both.where("half = 1")
    rows = lambda f: predict.features(f, 5, 7, task != "reach").select("user_id", "features", "label").orderBy("user_id").collect()
    a, b = rows(train), rows(test)
    labels = sorted({r.label for r in a})
    guess = softmax_fit(np.array([r.features for r in a]), np.array([labels.index(r.label) for r in a]), len(labels), predict.REGULARISATION)
    want = {r.user_id: labels[k] for r, k in zip(b, guess(np.array([r.features for r in b])), strict=True)}
    got = {r.user_id: r.guess for r in predict.predict(train, test, task, "lr", None, 5, 7).collect()}
    assert got.keys() == want.keys() and np.mean([got[u] == want[u] for u in want]) >= 0.95


def test_ids_of_any_size_and_sign(spark):
    ids = [0, 1, -1, 2**31, -(2**40), 2**62, 2**63 - 1, -(2**63), 5_000_000_000]
    df = spark.createDataFrame([(i,) for i in ids], "user_id long")
    halves = {r.user_id: r.half for r in predict.split_users(df).collect()}
    plain = lambda i, k=0: ((i % 1000003) * 2654435761 + k * 40503 + 12345) % 1000003
    assert halves == {i: plain(i) // 7 % 2 for i in ids}
    frame = spark.createDataFrame([(i, "x" if i % 2 else "y") for i in ids], "user_id long, label string")
    got = {r.user_id: r.guess for r in predict.predict(frame, frame, "action", "random").collect()}
    assert got == {i: "xy"[plain(i, 1) % 2] for i in ids}


def test_no_guess_is_a_wrong_guess(spark):
    told = spark.createDataFrame([("a", "a"), ("a", None), ("b", None), (None, None)], "truth string, guess string")
    assert measure.accuracy(told).first().accuracy == 0.25


@pytest.mark.parametrize("anchor", [2, 4, 7])
def test_subsets_leave_out_the_first_stage_and_the_anchor(spark, anchor):
    rng = np.random.default_rng(anchor)
    users = [(u, int(rng.integers(0, 2)), sorted({1, *(int(x) for x in rng.integers(1, 8, 4))})) for u in range(200)]
    packed = spark.createDataFrame(users, "user_id long, hit int, stages array<tinyint>")
    got = {r.subset: (r.score, r.with_all, r.without) for r in explain.discriminative(packed, 8, anchor, None).collect()}
    others = [s for s in range(2, 8) if s != anchor]
    want = {}
    for size in range(1, len(others) + 1):
        for subset in itertools.combinations(others, size):
            through = [(h, set(subset) <= set(p)) for _, h, p in users if anchor in p]
            inside, outside = [h for h, w in through if w], [h for h, w in through if not w]
            score = None if not inside or not outside or not sum(outside) else round(np.mean(inside) / np.mean(outside), 6)
            want[sum(1 << s for s in subset)] = (score, len(inside), len(outside))
    assert {k: v[1:] for k, v in got.items()} == {k: v[1:] for k, v in want.items()}
    assert all((got[k][0] is None) == (want[k][0] is None) and (got[k][0] is None or abs(got[k][0] - want[k][0]) < 1e-5) for k in want)


def test_columns_are_carried_through_decoding(spark, small):
    frame = predict.task_frame(registry.seqs_of(spark, small), "action")
    staged = predict.with_stage(frame, registry.MODEL)
    assert set(frame.columns) <= set(staged.columns) and staged.count() == frame.count()
    want = {r.user_id: (r.stages[-1] if r.stages else 1) for r in assign(frame, registry.MODEL, end="ignore").collect()}
    assert {r.user_id: r.stage for r in staged.collect()} == want
