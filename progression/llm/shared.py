"""Readers, shared storage and small helpers of the corpus operators."""

from __future__ import annotations

import threading
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.sources.shared import delete, shared_dir

#: Words are runs of anything but these ASCII blanks (fixed value).
BLANK_CLASS = "[ \\x09-\\x0D]+"
WORD_CLASS = "[^ \\x09-\\x0D]+"
#: Rows of a few numbers each (at most 40 bytes, so 20 MB) up to which a table is broadcast; beyond, it is joined by shuffle.
BROADCAST_ROWS = 500_000
#: Rows of an Arrow batch while tables are written: texts pass between the engine and its workers in a few MB at a time.
BATCH_ROWS = 2000
_SWEPT = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"
#: Vectored reads run in threads of their own, each of which keeps a buffer outside the heap of the largest size it has read.
_VECTORED = "parquet.hadoop.vectored.io.enabled"
#: Sizes beyond this are the optimizer's way to say that it knows none.
NO_SIZE = 1 << 60


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables."""
    return spark.read.option(_VECTORED, "false").parquet(f"{sf_dir}/{name}.parquet")


class _Levels(threading.local):
    """The scratch folders that a thread is in, outermost first."""

    def __init__(self):
        self.paths: list[str] = []


_scratch = _Levels()


def fresh_path(spark: SparkSession, tag: str) -> str:
    """A path in the shared folder, or in the innermost scratch folder, that nothing else uses."""
    return f"{_scratch.paths[-1] if _scratch.paths else shared_dir(spark)}/{tag}-{uuid.uuid4().hex}"


@contextmanager
def scratch(spark: SparkSession):
    """Intermediate tables written inside are deleted at the end; what is to stay is written outside (see ``keep``)."""
    path = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
    _scratch.paths.append(path)
    try:
        yield
    finally:
        _scratch.paths.remove(path)
        delete(spark, path)


def keep(df: DataFrame, tag: str) -> DataFrame:
    """``materialise`` one scratch level further out, so that the table outlives the current one."""
    held = _scratch.paths.pop() if _scratch.paths else None
    try:
        return materialise(df, tag)
    finally:
        if held:
            _scratch.paths.append(held)


@contextmanager
def small_batches(spark: SparkSession):
    """Arrow batches of ``BATCH_ROWS`` rows at most for what is run inside; the session's own setting holds again after it."""
    before = spark.conf.get(_BATCH)
    spark.conf.set(_BATCH, str(BATCH_ROWS) if int(before) <= 0 else str(min(BATCH_ROWS, int(before))))
    try:
        yield
    finally:
        spark.conf.set(_BATCH, before)


@contextmanager
def plain_reads(spark: SparkSession):
    """Tasks read Parquet themselves in what is run inside, tables of the caller too; the session's own setting holds again after it."""
    before = spark.conf.get(_VECTORED, None)
    spark.conf.set(_VECTORED, "false")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(_VECTORED)
        else:
            spark.conf.set(_VECTORED, before)


@contextmanager
def swept(spark: SparkSession):
    """Shuffle files of what is run inside are deleted as soon as it is done, not when the driver's memory is next cleared; the session's own setting holds again after it."""
    before = spark.conf.get(_SWEPT, "false")
    spark.conf.set(_SWEPT, "true")
    try:
        yield
    finally:
        spark.conf.set(_SWEPT, before)


def materialise(df: DataFrame, tag: str, **options: object) -> DataFrame:
    """Write ``df`` to the shared folder, with the writer's ``options``, and read it back: cuts lineage, survives lost executors."""
    path = fresh_path(df.sparkSession, tag)
    with small_batches(df.sparkSession), plain_reads(df.sparkSession):
        df.write.options(**options).parquet(path)
    return df.sparkSession.read.schema(df.schema).option(_VECTORED, "false").parquet(path)


def unused(name: str, df: DataFrame) -> str:
    """``name``, lengthened until ``df`` has no column of that name."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def light(table: DataFrame) -> DataFrame:
    """A written table of a few numbers a row, to be broadcast if it is counted to be small: the other side's rows then stay where they are."""
    if any(not t.startswith(("bigint", "int", "boolean")) for _, t in table.dtypes) or len(table.columns) > 5:
        raise ValueError("only a few numbers a row have a known size")
    return F.broadcast(table) if table.count() <= BROADCAST_ROWS else table


def let(value: Column, body) -> Column:
    """Bind ``value`` once and use it in ``body``: keeps an expression from being inlined into a lambda."""
    return F.element_at(F.transform(F.array(value), body), 1)


def lower_ascii(text: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def input_bytes(df: DataFrame) -> int:
    """Bytes of the tables that ``df`` reads, as far as the optimizer knows them."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = [int(str(leaves.apply(k).stats().sizeInBytes())) for k in range(leaves.size())]
    return sum(x for x in sizes if x < NO_SIZE)


def parts_for(spark: SparkSession, factor: int = 1, df: DataFrame | None = None, part_bytes: int = 1) -> int:
    """Shuffle partitions of the session times ``factor``, and more if ``df`` reads more than ``part_bytes`` for each."""
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions", "200"))) * factor
    return parts if df is None else max(parts, -(-input_bytes(df) // part_bytes))


def map_arrow(df: DataFrame, function, schema: str) -> DataFrame:
    """``mapInArrow`` with this package at hand in the workers."""
    ship(df.sparkSession)
    return df.mapInArrow(function, schema)
