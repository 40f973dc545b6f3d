"""Paths against enumeration, strategies against each other, worked cases."""

import itertools

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from progression.operators.decode import assign, assign_chunked, best_paths, scores_by_stage
from progression.operators.model import StageModel, StageSpec, random_model
from progression.operators.pack import unpack

ACTIONS = ("a", "b", "c")


def brute(acts, gaps, hit, model, end="observed"):
    """Best monotone path by enumeration; ties to the least path."""
    t = model.logs()
    k = model.spec.open
    best = None
    for path in itertools.combinations_with_replacement(range(k), len(acts)):
        score, before = 0.0, 0
        for j, s in enumerate(path):
            score += t["emit"][s, acts[j]] + (t["wait"][s, gaps[j]] if j and gaps[j] >= 0 else 0) + t["move"][before, s]
            before = s
        if end == "observed":
            score += t["hit" if hit else "miss"][before]
        if best is None or score > best[0] + 1e-12:
            best = (score, path)
    return best[0], [s + 1 for s in best[1]]


logs = st.lists(st.tuples(st.integers(0, 2), st.integers(0, 3)), min_size=0, max_size=6)


@settings(max_examples=80, deadline=None)
@given(st.lists(st.tuples(logs, st.integers(0, 1)), min_size=1, max_size=5), st.integers(2, 5), st.integers(0, 1000), st.sampled_from(["observed", "ignore"]))
def test_paths_equal_enumeration(users, stages, seed, end):
    model = random_model(StageSpec(stages, ACTIONS, 4), seed)
    acts = [[a for a, _ in log] for log, _ in users]
    gaps = [[-1 if j == 0 else g for j, (_, g) in enumerate(log)] for log, _ in users]
    hit = np.array([h for _, h in users])
    paths, scores = best_paths(acts, gaps, hit, model, end)
    for a, g, h, p, s in zip(acts, gaps, hit, paths, scores, strict=True):
        want, path = brute(a, g, h, model, end)
        assert s == pytest.approx(want, abs=1e-9)
        assert list(p) == path


def test_empty_and_single_users():
    model = random_model(StageSpec(3, ACTIONS, 4), 5)
    t = model.logs()
    paths, scores = best_paths([[], [], [1]], [[], [], [-1]], np.array([1, 0, 1]), model)
    assert [len(p) for p in paths] == [0, 0, 1]
    assert scores[0] == pytest.approx(t["hit"][0]) and scores[1] == pytest.approx(t["miss"][0])
    assert scores[2] == pytest.approx(max(t["move"][0, s] + t["emit"][s, 1] + t["hit"][s] for s in range(2)))


def test_ties_go_to_the_lowest_stage():
    spec = StageSpec(4, ("a",), 0)
    model = StageModel(spec, np.ones((3, 1)), np.ones((3, 1)), np.array([[0.25, 0.25, 0.25, 0.25], [0, 0.25, 0.25, 0.25], [0, 0, 0.25, 0.25]]))
    paths, _ = best_paths([[0, 0, 0]], [[-1, -1, -1]], np.array([0]), model)
    assert list(paths[0]) == [1, 1, 1]


def test_unknown_actions_have_a_uniform_floor():
    model = random_model(StageSpec(3, ACTIONS, 4), 5)
    _, known = best_paths([[0]], [[-1]], np.array([0]), model)
    _, new = best_paths([[7]], [[-1]], np.array([0]), model)
    assert np.isfinite(new).all() and new[0] != known[0]


def test_strategies_agree(spark):
    rng = np.random.default_rng(3)
    rows = []
    for u in range(40):
        n = int(rng.integers(0, 30))
        g = rng.integers(0, 4, n)
        rows.append((u, n, int(rng.integers(0, 2)), rng.integers(0, 3, n).tolist(), [-1 if j == 0 else int(x) for j, x in enumerate(g)]))
    seqs = spark.createDataFrame(rows, "user_id long, n int, hit int, acts array<smallint>, gaps array<smallint>")
    model = random_model(StageSpec(4, ACTIONS, 4), 11)
    base = {r.user_id: (r.score, list(r.stages)) for r in assign(seqs, model).collect()}
    for other in (assign(seqs, model, "hof"), assign(seqs, model, "bystage"), assign(seqs, model, "auto"), assign_chunked(seqs, model, chunk=4), assign(seqs.repartition(7), model)):
        rows = {r.user_id: (r.score, list(r.stages)) for r in other.collect()}
        assert {u: p for u, (_, p) in rows.items()} == {u: p for u, (_, p) in base.items()}
        assert all(s == pytest.approx(base[u][0], abs=1e-8) for u, (s, _) in rows.items())
    steps = unpack(seqs, ACTIONS)
    by_stage = {r.user_id: r.score for r in scores_by_stage(steps, model).collect()}
    assert set(by_stage) == {u for u, (_, p) in base.items() if p}
    assert all(s == pytest.approx(base[u][0], abs=1e-6) for u, s in by_stage.items())


def test_memory_grows_with_steps_and_stages_only():
    """Decoding one long user takes bytes in proportion to its steps times the open stages."""
    import tracemalloc

    from progression.operators.decode import decode_flat

    def peak(steps, stages):
        model = random_model(StageSpec(stages, ACTIONS, 4), 1)
        acts, gaps = np.zeros(steps, np.int64), np.zeros(steps, np.int64)
        tracemalloc.start()
        decode_flat(acts, gaps, np.array([0, steps]), np.array([1]), model)
        top = tracemalloc.get_traced_memory()[1]
        tracemalloc.stop()
        return top

    base = peak(50_000, 5)
    assert peak(100_000, 5) < 2.2 * base and peak(50_000, 9) < 2.2 * base
    assert base < 50_000 * (4 + 60)
