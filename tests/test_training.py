"""Refit, objective, independence of layout, recovery of a known truth."""

import numpy as np
import pytest

from progression import registry
from progression.operators.measure import cosine, packed_stage_accuracy, worker_peaks
from progression.operators.decode import assign
from progression.operators.model import StageModel, StageSpec, draw_model, expected_actions, random_model, reach
from progression.operators.pack import pack
from progression.operators.refit import log_prior, objective, refit
from progression.operators.seed import NoSeedUsers, seed_assign
from progression.operators.simulate import simulate
from progression.operators.tally import collapse, round_counts, segment_counts, tally
from progression.operators.train import best_of, fit, fit_many, one_round, prepared
from progression.plans import planner


def easy_truth():
    """Stages with actions of their own."""
    spec = StageSpec(4, ("a", "b", "c", "d", "e", "f"), 3, seed_len=6)
    emit = np.array([[0.5, 0.5, 0, 0, 0, 0], [0, 0, 0.5, 0.5, 0, 0], [0, 0, 0, 0, 0.5, 0.5]])
    wait = np.array([[0.8, 0.1, 0.1], [0.1, 0.8, 0.1], [0.1, 0.1, 0.8]])
    move = np.array([[0.85, 0.15, 0, 0], [0, 0.85, 0.15, 0], [0, 0, 0.9, 0.1]])
    return StageModel(spec, emit, wait, move)


def counts_of(model, seqs):
    return sorted(((r["kind"], r["stage"], r["item"], r["cnt"]) for r in round_counts(seqs, [model]).collect() if r["stage"]), key=str)


def test_refit_rows_are_distributions_and_maximise():
    spec = StageSpec(4, ("a", "b"), 2)
    rng = np.random.default_rng(0)
    counts = [("act", s, a, int(rng.integers(0, 9))) for s in (1, 2, 3) for a in "ab"] + [("gap", s, d, int(rng.integers(0, 9))) for s in (1, 2, 3) for d in "01"]
    moves = {(s, t): int(rng.integers(0, 9)) for s in (1, 2, 3) for t in range(s, 4)}
    ends = {s: (int(rng.integers(0, 4)), int(rng.integers(0, 4))) for s in (1, 2, 3)}
    counts += [("move", s, str(t), n) for (s, t), n in moves.items()]
    counts += [("hit", s, None, h) for s, (h, _) in ends.items()]
    counts += [("visit", s, None, sum(n for (a, _), n in moves.items() if a == s) + sum(ends[s])) for s in (1, 2, 3)]
    model = refit(counts, spec)
    for m in (model.emit, model.wait, model.move):
        assert np.allclose(m.sum(axis=1), 1)
    assert np.all(np.tril(model.move[:, :3], -1) == 0)

    def value(move):
        out = 0.0
        for (s, t), n in moves.items():
            out += n * np.log(move[s - 1, t - 1])
        for s, (h, miss) in ends.items():
            out += h * np.log(move[s - 1, 3]) + miss * np.log(1 - move[s - 1, 3])
        return out + spec.pad_move * np.log(move[np.triu(np.ones((3, 4), bool))]).sum()

    best = value(model.move)
    for _ in range(200):
        other = model.move * np.exp(rng.normal(0, 0.02, model.move.shape))
        other /= other.sum(axis=1, keepdims=True)
        assert value(other) <= best + 1e-9


@pytest.mark.parametrize("init", ["segments", "random"])
def test_objective_never_falls(spark, small, init):
    seqs = registry.seqs_of(spark, small)
    found = fit(seqs, StageSpec(4, registry.EVENTS, 7, seed_len=10), rounds=12, init=init, seed=3)
    assert all(b >= a - 1e-9 * abs(a) for a, b in zip(found.history, found.history[1:]))
    assert found.stop_reason


def test_counts_do_not_depend_on_layout(spark, small):
    seqs = registry.seqs_of(spark, small)
    base = counts_of(registry.MODEL, seqs.repartition(1))
    for n in (3, 16):
        assert counts_of(registry.MODEL, seqs.repartition(n)) == base
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    a = fit(seqs.repartition(2), spec, rounds=3)
    b = fit(seqs.repartition(9), spec, rounds=3, storage="disk")
    assert np.array_equal(a.model.emit, b.model.emit) and np.array_equal(a.model.move, b.model.move)


def test_collapsed_logs_count_alike(spark, small):
    steps = registry.steps_of(spark, small, "turns")
    seqs = pack(steps, registry.TURNS)
    assert counts_of(registry.TURN_MODEL, collapse(seqs)) == counts_of(registry.TURN_MODEL, seqs)


def test_several_models_in_one_scan(spark, small):
    seqs = registry.seqs_of(spark, small)
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    models = [random_model(spec, k) for k in range(3)]
    together = one_round(seqs, models)
    for m, (refitted, value, _, _) in zip(models, together, strict=True):
        alone = one_round(seqs, [m])[0]
        assert np.array_equal(alone[0].emit, refitted.emit) and alone[1] == pytest.approx(value)
    assert best_of(fit_many(seqs, [spec, spec], rounds=2, init="random", seeds=[1, 2])).rounds <= 2


def test_transitions_examined_stay_below_the_bound(spark, small):
    seqs = registry.seqs_of(spark, small)
    steps = seqs.groupBy().sum("n").first()[0]
    _, _, _, examined = one_round(seqs, [registry.MODEL])[0]
    assert 0 < examined <= steps * registry.SPEC.stages * (registry.SPEC.stages - 1) // 2


def test_no_seed_users_raises(spark, small):
    with pytest.raises(NoSeedUsers):
        fit(registry.seqs_of(spark, small), StageSpec(4, registry.EVENTS, 7, seed_len=10_000), rounds=1)


def test_disjoint_stages_are_found_exactly(spark):
    truth = easy_truth()
    data = simulate(spark, truth, 300, max_len=60, seed=4).cache()
    found = fit(data.drop("truth"), truth.spec, rounds=30)
    assert packed_stage_accuracy(assign(data, found.model), data) == 1.0
    assert cosine(found.model, truth, spark) > 0.98


def test_recovery_of_random_truth(spark):
    spec = StageSpec(4, tuple(f"a{k:02d}" for k in range(12)), 12, seed_len=10)
    right, close = [], []
    for seed in (1, 2, 3):
        truth = draw_model(spec, seed)
        data = simulate(spark, truth, 1500, max_len=200, seed=seed).cache()
        found = fit(data.drop("truth"), spec, rounds=40)
        right.append(packed_stage_accuracy(assign(data, found.model), data))
        close.append(cosine(found.model, truth, spark))
        data.unpersist()
    assert np.mean(right) > 0.82 and np.mean(close) > 0.93


def test_simulation_does_not_depend_on_partitions(spark):
    rows = lambda n: sorted((r.user_id, r.n, r.hit, tuple(r.acts), tuple(r.truth)) for r in simulate(spark, registry.MODEL, 50, max_len=30, seed=9, partitions=n).collect())
    assert rows(1) == rows(6)
    fixed = simulate(spark, registry.MODEL, 20, fixed_len=25, seed=9).collect()
    assert {r.n for r in fixed} == {25}


def test_reach_and_expected_actions():
    truth = easy_truth()
    assert np.allclose(reach(truth), [1, 1, 1])
    assert expected_actions(truth)[2] == pytest.approx(10)
    assert objective(-5.0, registry.MODEL) == pytest.approx(-5.0 + log_prior(registry.MODEL))


def test_model_roundtrip_and_resume(spark, small, tmp_path):
    seqs = registry.seqs_of(spark, small)
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    path = f"file://{tmp_path}"
    two = fit(seqs, spec, rounds=2, checkpoint=path)
    again = StageModel.read(spark, f"{path}/spec-0/round-1")
    assert np.allclose(again.emit, two.model.emit)
    more = fit(seqs, spec, rounds=3, resume=f"{path}/spec-0/round-1", checkpoint=path)
    assert more.history[:2] == two.history and more.history[2] >= two.history[1] and more.examined > two.examined
    assert np.allclose(StageModel.read(spark, f"{path}/spec-0/round-2").emit, fit(seqs, spec, rounds=3).model.emit)


def test_disk_rounds_scan_what_was_written(spark, small):
    seqs = registry.seqs_of(spark, small)
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    with prepared(seqs, "disk") as kept:
        assert planner.exchanges_below_map(round_counts(kept, [registry.MODEL])) == 0 and "parquet" in planner.plan_text(kept).lower()
        assert not kept.is_cached
    with pytest.raises(Exception):
        kept.count()
    results = [fit(seqs, spec, rounds=3, storage=x) for x in ("memory", "disk", "auto")]
    assert all(np.array_equal(r.model.move, results[0].model.move) and r.history == pytest.approx(results[0].history) for r in results)
    held = seqs.cache()
    fit(held, spec, rounds=1)
    assert held.is_cached
    held.unpersist()


def test_giant_users_train_in_chunks(spark, small):
    seqs = registry.seqs_of(spark, small)
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    plain, chunked = fit(seqs, spec, rounds=2), fit(seqs, spec, rounds=2, most_steps=60)
    assert np.array_equal(plain.model.emit, chunked.model.emit) and plain.history == pytest.approx(chunked.history)


def test_packed_start_equals_the_exploded_one(spark, small):
    spec = StageSpec(4, registry.EVENTS, 7, seed_len=10)
    rows = lambda df: sorted((r["kind"], r["stage"], r["item"], r["cnt"]) for r in df.where("kind IN ('act', 'gap', 'move')").collect())
    steps = registry.steps_of(spark, small)
    assert rows(segment_counts(registry.seqs_of(spark, small), spec)) == rows(tally(seed_assign(steps, spec)))


def test_worker_memory_is_measured(spark, small):
    peaks = worker_peaks(registry.seqs_of(spark, small), registry.MODEL).collect()
    assert sum(r.steps for r in peaks) > 0 and all(0 < r.peak_mb < 4000 for r in peaks)


def test_planner(spark, small):
    seqs = registry.seqs_of(spark, small)
    stats = planner.measure_log(seqs)
    assert stats.users == seqs.count()
    assert planner.choose_strategy(stats) == "arrow" and planner.choose_strategy(planner.LogStats(1, 5, 10**7, 1)) == "chunked"
    assert planner.choose_storage(stats, 1 << 30) == "memory" and planner.choose_storage(stats, 10) == "disk"
    kept = seqs.cache()
    kept.count()
    assert planner.exchanges_below_map(round_counts(kept, [registry.MODEL])) == 0
    kept.unpersist()
