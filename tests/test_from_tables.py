"""Queries on a model take it from the given events, so their rows follow the table."""

import pytest
from pyspark.sql import functions as F

from progression import registry
from progression.operators.simulate import draw_user, simulate_for


@pytest.fixture(scope="module")
def other(spark, small, tmp_path_factory):
    """The events at other times, and with purchases for views."""
    folder = tmp_path_factory.mktemp("events")
    rows = spark.read.parquet(f"{small}/events.parquet").withColumn("ts", F.expr("timestamp_ntz '2020-01-01' + make_dt_interval(0, 0, 0, event_id * 20)"))
    rows.withColumn("event_type", F.regexp_replace("event_type", "view", "purchase")).write.parquet(f"{folder}/events.parquet")
    return str(folder)


@pytest.mark.parametrize("name", ["bands", "cosine", "model_roundtrip", "simulate_rows", "top_actions", "top_gaps", "top_moves"])
def test_rows_follow_the_events(name, spark, small, other):
    rows = lambda folder: sorted(map(tuple, registry.QUERIES[name](spark, folder).collect()), key=str)
    assert rows(small) != rows(other)


def test_every_user_of_the_log_is_drawn_from_its_model(spark, small):
    model = registry.counted_model(registry.steps_of(spark, small))
    users = sorted(r.user_id for r in registry.users_of(spark, small).collect())
    got = sorted(registry.QUERIES["simulate_rows"](spark, small).collect())
    assert [r.user_id for r in got] == users
    for r in got:
        _, n, hit, _, _, truth = draw_user(model, r.user_id, 7, 60, None)
        assert (r.n, r.hit, r.truth) == (n, hit, ",".join(map(str, truth)))


def test_ids_of_any_size_and_sign_are_drawn(spark):
    ids = [0, 1, -1, 2**62, -(2**63), None]
    frame = spark.createDataFrame([(i,) for i in ids], "user_id long")
    got = {r.user_id: tuple(r.truth) for r in simulate_for(frame, registry.MODEL, max_len=40, seed=2).collect()}
    assert got == {i: tuple(draw_user(registry.MODEL, i, 2, 40, None)[5].tolist()) for i in ids if i is not None}
