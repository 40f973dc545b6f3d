"""Online scoring against batch decoding, the SQL surface, the simulated source, readers."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from progression import registry
from progression.functions.register import register_all, weighted_f1_of
from progression.operators.decode import assign
from progression.operators.logs import HOUR_EDGES, Milestone, cut_log
from progression.operators.pack import pack
from progression.operators.simulate import simulate
from progression.sources import simulated
from progression.plans.planner import plan_text
from progression.sources.adapters import LogSchemaError, check_log, events_log, read_days, read_table, write_days
from progression.streaming import online


def drain(df, name, mode="append"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_online_stage_equals_batch_prefix(spark, small, tmp_path):
    log = events_log(spark, small).where("user_id < 4")
    late = dt.datetime(2030, 1, 1, tzinfo=dt.timezone.utc)
    path = str(tmp_path / "log")
    rows = log.select("user_id", "seq", "ts", "action").orderBy("ts")
    rows.coalesce(1).write.parquet(path)
    # A record far in the future lets the watermark pass all others.
    spark.createDataFrame([(u, 10**9 + u, late, "click") for u in range(4)], rows.schema).coalesce(1).write.mode("append").parquet(path)
    spark.createDataFrame([(99, 10**9 + 99, late + dt.timedelta(days=9), "click")], rows.schema).coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path)
    got = {(r.user_id, r.n): (r.stage, r.seq) for r in drain(online.score_stream(stream, registry.MODEL, HOUR_EDGES), "scored").where("seq < 1000000000").collect()}
    whole = cut_log(log, Milestone.first(), Milestone.when("false"), HOUR_EDGES)
    want = {}
    for n in (1, 2, 5, 12, 30):
        prefix = whole.where((F.col("pos") <= n) & (F.col("n") >= n)).withColumn("n", F.lit(n))
        for r in assign(pack(prefix, registry.EVENTS), registry.MODEL, end="ignore").collect():
            want[(r.user_id, n)] = r.stages[-1]
    assert want and {k: got[k][0] for k in want} == want


def test_windows_over_a_stream(spark, small):
    stream = online.event_stream(spark, small)
    assert stream.isStreaming
    days = drain(online.daily_counts(stream, "1 hour"), "days", "append")
    batch = events_log(spark, small).groupBy(F.window("ts", "1 day"), "action").count()
    assert 0 < days.count() <= batch.count()
    got = {(r.window.start, r.action): r.n for r in days.collect()}
    want = {(r.window.start, r.action): r["count"] for r in batch.collect()}
    assert all(want[k] == n for k, n in got.items())
    assert drain(online.sessions(stream), "sess").count() > 0
    assert drain(online.sliding_counts(stream), "slides").count() > 0
    assert drain(online.once(stream), "once").count() == events_log(spark, small).count()
    people = read_table(spark, small, "customer")
    assert drain(online.with_people(stream, people, "c_custkey"), "people").count() == events_log(spark, small).count()


def test_late_rows_are_counted_and_idle_users_forgotten(spark, tmp_path):
    at = lambda day, hour=0: dt.datetime(2024, 1, day, hour, tzinfo=dt.timezone.utc)
    schema = "user_id long, seq long, ts timestamp, action string"
    files = [[(1, 1, at(1), "click"), (1, 2, at(1, 1), "view")], [(2, 3, at(10), "click")], [(2, 9, at(10, 1), "click")], [(1, 4, at(2), "click"), (2, 5, at(11), "view")], [(1, 6, at(12), "view")], [(3, 7, at(20), "click")], [(3, 8, at(25), "click")]]
    for k, rows in enumerate(files):
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{tmp_path}/in/{k}.parquet")
    stream = spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(f"{tmp_path}/in")
    scored = online.score_stream(stream, registry.MODEL, HOUR_EDGES, "1 hour", idle_ms=3 * 86_400_000)
    query = scored.writeStream.outputMode("append").format("memory").queryName("forgetful").trigger(availableNow=True).start()
    query.awaitTermination()
    rows = {r.seq: r.n for r in spark.table("forgetful").collect()}
    # The record of 2 January came after 10 January was seen; user 1 was idle for more than three days before 12 January.
    assert 4 not in rows and online.dropped_late(query) == 1 and rows[2] == 2 and rows[6] == 1


def test_batch_sink_and_rate_source(spark, small, tmp_path):
    stream = online.event_stream(spark, small)
    online.write_batches(stream, f"{tmp_path}/out", f"{tmp_path}/check").trigger(availableNow=True).start().awaitTermination()
    assert spark.read.parquet(f"{tmp_path}/out").count() == events_log(spark, small).count()
    query = online.write_batches(online.rate_stream(spark, registry.EVENTS, 7, 500), f"{tmp_path}/rate", f"{tmp_path}/rate-check").trigger(processingTime="1 second").start()
    query.awaitTermination(6)
    query.stop()
    got = spark.read.parquet(f"{tmp_path}/rate")
    assert got.count() > 0 and {r.action for r in got.select("action").distinct().collect()} <= set(registry.EVENTS)


def test_days_are_pruned(spark, small, tmp_path):
    log = events_log(spark, small)
    write_days(log, f"{tmp_path}/days")
    some = read_days(spark, f"{tmp_path}/days", "2024-01-05", "2024-01-07")
    assert some.count() == log.where("to_date(ts) BETWEEN '2024-01-05' AND '2024-01-07'").count() > 0
    assert "PartitionFilters: [isnotnull(dt" in plan_text(some)


def test_sql_surface(spark, small):
    seqs = registry.seqs_of(spark, small)
    register_all(spark, seqs, registry.MODEL)
    seqs.createOrReplaceTempView("packed")
    stages = {r.user_id: list(r.stages) for r in assign(seqs, registry.MODEL).collect()}
    assert {r.user_id: r.s for r in spark.sql("SELECT user_id, stage_of(acts, gaps, hit) AS s FROM packed").collect()} == stages
    assert spark.sql("SELECT count(*) AS n FROM progress_stages").first().n == spark.sql("SELECT count(*) AS n FROM progress_steps").first().n
    assert spark.sql("SELECT count(*) AS n FROM progress_model").first().n == len(registry.MODEL.rows())
    user = seqs.orderBy("user_id").first()
    rows = spark.sql(f"SELECT e.* FROM packed p, LATERAL explain_path(p.acts, p.gaps, p.hit) e WHERE p.user_id = {user.user_id} ORDER BY pos").collect()
    assert [r.stage for r in rows] == stages[user.user_id]
    score = assign(seqs.where(F.col("user_id") == user.user_id), registry.MODEL).first().score
    assert sum(r.act + r.gap + r.move + r.outcome for r in rows) == pytest.approx(score, abs=1e-3)


def test_weighted_f1_function(spark):
    df = spark.createDataFrame([("a", "a"), ("a", "b"), ("b", "b"), ("c", "b")], "truth string, guess string")
    assert df.agg(weighted_f1_of("truth", "guess").alias("f")).first().f == pytest.approx((2 * 2 / 3 + 0.5) / 4)


def test_simulated_source(spark):
    simulated.register(spark)
    got = spark.read.format("progression_sim").options(users="20", partitions="3", seed="5", max_len="40", **simulated.options_of(registry.MODEL)).load()
    want = simulate(spark, registry.MODEL, 20, max_len=40, seed=5)
    rows = lambda df: sorted((r.user_id, r.n, r.hit, tuple(r.acts), tuple(r.truth)) for r in df.collect())
    assert rows(got) == rows(want)


def test_readers_and_schema(spark, small, tmp_path):
    orders = read_table(spark, small, "orders")
    assert dict(orders.dtypes)["o_orderdate"] == "timestamp"
    for fmt in ("orc", "json", "csv"):
        orders.limit(5).write.format(fmt).option("header", True).save(f"{tmp_path}/orders.{fmt}")
        assert read_table(spark, str(tmp_path), "orders", fmt, **({"header": True} if fmt == "csv" else {})).count() == 5
    with pytest.raises(LogSchemaError):
        check_log(orders)
