"""How tables are read: by the tasks themselves, so that no other threads keep buffers outside the heap."""

import random

from progression.llm import shared
from progression.llm.shared import _VECTORED


def read_bytes(spark, action):
    """Bytes of input that Spark counts for the tasks of ``action``."""
    context = spark.sparkContext
    context.setJobGroup("reads", "reads", False)
    seen = set(context.statusTracker().getJobIdsForGroup("reads"))
    try:
        action()
    finally:
        jobs = set(context.statusTracker().getJobIdsForGroup("reads")) - seen
        context.setLocalProperty("spark.jobGroup.id", None)
    context._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    store = context._jsc.sc().statusStore()
    return sum(store.lastStageAttempt(s).inputBytes() for j in jobs for s in context.statusTracker().getJobInfo(j).stageIds)


def test_tasks_read_tables_themselves(spark, tmp_path):
    rng = random.Random(5)
    rows = [(k, "".join(chr(rng.randrange(33, 0x3000)) for _ in range(2000))) for k in range(300)]
    path = tmp_path / "documents.parquet"
    spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(str(path))
    size = sum(p.stat().st_size for p in path.glob("*.parquet"))
    given = spark.read.parquet(str(path))
    before = spark.conf.get(_VECTORED, None)
    whole = lambda df: read_bytes(spark, lambda: df.write.format("noop").mode("overwrite").save()) >= 0.9 * size
    assert whole(shared.table(spark, str(tmp_path), "documents"))
    held = {}
    # A caller's own reader has no such option.
    assert read_bytes(spark, lambda: held.update(made=shared.materialise(given, "copy"))) >= 0.9 * size
    assert whole(held["made"])
    assert sorted(map(tuple, held["made"].collect())) == rows
    assert spark.conf.get(_VECTORED, None) == before
    spark.conf.set(_VECTORED, "true")
    try:
        with shared.plain_reads(spark):
            assert spark.conf.get(_VECTORED) == "false"
        assert spark.conf.get(_VECTORED) == "true"
    finally:
        spark.conf.unset(_VECTORED)
