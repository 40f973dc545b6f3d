"""The experiment functions at small sizes, and the behaviour they should show."""

from progression import experiments


def test_prediction_orders_approaches(spark):
    rows = {(t, a): acc for t, a, acc, _ in experiments.prediction(spark, users=300, seed=1, stages=4, horizon=40)}
    for task in ("action", "gap"):
        assert rows[task, "model"] > rows[task, "random"]
        assert {a for t, a in rows if t == task} == {"random", "frequent", "lr", "model", "model_ahead", "kmeans_lr", "model_lr"}
    assert rows["reach", "frequent"] >= rows["reach", "random"]


def test_layout_and_convergence(spark):
    assert all(same for *_, same in experiments.layout(spark, users=20, partitions=(1, 3)))
    for _, rounds, history in experiments.convergence(spark, stages=(4, 6), users=80):
        assert rounds == len(history) and history == sorted(history)


def test_recovery_moves_as_it_should(spark):
    """Falls with more stages, rises with more action types and with more gap bins."""
    sizes = ((3, 10, 10), (6, 10, 10), (4, 4, 10), (4, 24, 10), (4, 10, 3), (4, 10, 24))
    rows = {r[:3]: r[3:] for r in experiments.recovery(spark, users=800, trials=3, sizes=sizes)}
    for better, worse in ((sizes[0], sizes[1]), (sizes[3], sizes[2]), (sizes[5], sizes[4])):
        assert rows[better][1] > rows[worse][1], rows
    assert rows[3, 10, 10][0] > 0.93 and rows[3, 10, 10][1] > 0.82


def test_pads_and_seed_lengths_matter_little(spark):
    rows = experiments.sensitivity(spark, users=600)
    for column in (2, 3):
        values = [r[column] for r in rows]
        assert max(values) - min(values) < 0.12, rows


def test_segment_start_recovers_better_and_sooner_than_random_ones(spark):
    """Means over truths; the objective itself is not always higher (see README)."""
    rows = experiments.initialisation(spark, users=500, truths=(1, 2, 3, 4), restarts=2)
    mean = lambda column, own: sum(r[column] for r in rows if (r[1] == "segments") == own) / sum((r[1] == "segments") == own for r in rows)
    assert mean(2, True) < mean(2, False) and mean(4, True) > mean(4, False) and mean(5, True) > mean(5, False), rows


def test_stages_beat_plain_frequencies_where_they_last(spark):
    """With lasting stages, the classifier by stage is ahead of the plain one, as is the model alone, in the next gap."""
    rows = {(t, a): (acc, f1) for t, a, acc, f1 in experiments.prediction(spark, users=2500, seed=2, max_len=300, min_self=0.95, approaches=("frequent", "lr", "model", "model_lr")) if t == "gap"}
    assert rows["gap", "model_lr"][0] >= rows["gap", "lr"][0] and rows["gap", "model_lr"][1] >= rows["gap", "lr"][1]
    assert rows["gap", "model"][0] > rows["gap", "lr"][0] > rows["gap", "frequent"][0]
