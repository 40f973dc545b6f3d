"""Readers of the given tables as behaviour logs.

Every log has the columns ``user_id LONG, seq LONG, ts TIMESTAMP, action STRING,
amount DOUBLE``; ``(ts, seq)`` orders a user's records without ties.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

LOG_COLUMNS = ("user_id", "seq", "ts", "action", "amount")


class LogSchemaError(ValueError):
    """A frame is no behaviour log."""


def read_table(spark: SparkSession, sf_dir: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table in any built-in format, zone-less timestamps cast to instants (session zone)."""
    df = spark.read.format(fmt).options(**options).load(f"{sf_dir}/{name}.{fmt}")
    return df.withColumns({f.name: F.col(f.name).cast("timestamp") for f in df.schema if isinstance(f.dataType, T.TimestampNTZType)})


def check_log(log: DataFrame) -> DataFrame:
    """Raise unless the frame has a log's columns."""
    missing = [c for c in LOG_COLUMNS if c not in log.columns]
    if missing:
        raise LogSchemaError(f"no columns {missing} in {log.columns}")
    return log.select(*LOG_COLUMNS)


def events_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Product events; the action is the event type."""
    return read_table(spark, sf_dir, "events").select("user_id", F.col("event_id").alias("seq"), "ts", F.col("event_type").alias("action"), F.col("value").alias("amount"))


def orders_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Customers' orders; the action is the priority, the amount the price."""
    return read_table(spark, sf_dir, "orders").select(
        F.col("o_custkey").alias("user_id"), F.col("o_orderkey").alias("seq"), F.col("o_orderdate").alias("ts"), F.col("o_orderpriority").alias("action"), F.col("o_totalprice").alias("amount")
    )


def shipments_log(spark: SparkSession, sf_dir: str, action: Column | None = None) -> DataFrame:
    """Shipped lines by customer; the action is the part's brand, the amount the quantity.

    Line numbers repeat within an order, so ``seq`` ranks a customer's whole
    rows; only the columns that order them are read.
    """
    from pyspark.sql import Window

    lines = read_table(spark, sf_dir, "lineitem")
    orders = read_table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    part = read_table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    rows = lines.join(orders, lines.l_orderkey == orders.o_orderkey).join(part, lines.l_partkey == part.p_partkey)
    tie = [c for c in lines.columns if c != "l_shipdate"]
    seq = F.row_number().over(Window.partitionBy("o_custkey").orderBy("l_shipdate", *tie))
    return rows.select(F.col("o_custkey").alias("user_id"), seq.cast("long").alias("seq"), F.col("l_shipdate").alias("ts"), (F.col("p_brand") if action is None else action).alias("action"), F.col("l_quantity").alias("amount"))


def turns_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Conversation turns; no time, the action is the role with a length band."""
    n = F.length("text")
    band = F.when(n <= 160, "s").when(n <= 300, "m").when(n <= 800, "l").otherwise("x")
    return read_table(spark, sf_dir, "conversations").select(F.col("conv_id").alias("user_id"), F.col("turn").alias("seq"), F.lit(None).cast("timestamp").alias("ts"), F.concat_ws("-", "role", band).alias("action"), F.lit(None).cast("double").alias("amount"))


def write_days(log: DataFrame, path: str, files_a_day: int = 1) -> None:
    """A log as Parquet by day (``dt``), users in order within a day's files."""
    days = log.withColumn("dt", F.to_date("ts"))
    days.repartition("dt", F.pmod(F.xxhash64("user_id"), F.lit(files_a_day))).sortWithinPartitions("dt", "user_id", "ts", "seq").write.mode("overwrite").partitionBy("dt").parquet(path)


def read_days(spark: SparkSession, path: str, first: str, last: str) -> DataFrame:
    """The records of some days, both ends included; folders of other days are not opened."""
    return check_log(spark.read.parquet(path).where(F.col("dt").between(F.to_date(F.lit(first)), F.to_date(F.lit(last)))))
