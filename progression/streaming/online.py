"""Current stage and forecast as actions arrive."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming import DataStreamWriter, StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from progression.functions.shipping import ship
from progression.operators.logs import DEFAULT_EDGES
from progression.operators.model import StageModel

OUT = "user_id long, seq long, n long, stage int, score double, next_action string"
STATE = "last_us long, n long, scores array<double>, ts array<long>, seq array<long>, act array<string>"


def advance(scores: np.ndarray | None, act: int, gap: int, tables: dict[str, np.ndarray]) -> np.ndarray:
    """Forward best scores after one more action: a row by matrix product in (max, +)."""
    moved = tables["move"][0] if scores is None else (scores[:, None] + tables["move"]).max(axis=0)
    known = act < tables["emit"].shape[1]
    out = moved + (tables["emit"][:, act] if known else -np.log(tables["emit"].shape[1]))
    return out if gap < 0 else out + tables["wait"][:, gap]


def score_stream(stream: DataFrame, model: StageModel, edges: tuple[int, ...] | None = DEFAULT_EDGES, delay: str = "10 minutes", idle_ms: int | None = None) -> DataFrame:
    """A stream of ``user_id, seq, ts, action`` to one row per action: the current stage and the likeliest next action.

    State per user is K-1 scores and the actions that the watermark has not
    passed yet; those wait there, so that actions out of order within the delay
    are taken in order. Older ones are dropped by the watermark (and counted,
    see ``dropped_late``). The current stage equals that of the decoded prefix
    with its outcome unknown. With ``idle_ms`` a user without an action for so
    long, in event time, is forgotten; their next action starts anew.
    """
    tables = model.logs()
    code = {a: k for k, a in enumerate(model.spec.actions)}
    likeliest = [model.spec.actions[int(k)] for k in model.emit.argmax(axis=1)]
    limits = np.array(edges or (), np.int64) * 1_000_000

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut and idle_ms is not None and not state.get[3] and state.getCurrentWatermarkMs() >= state.get[0] // 1000 + idle_ms:
            state.remove()
            return
        last, n, scores, ts, seq, act = state.get if state.exists else (-1, 0, [], [], [], [])
        rows = list(zip(ts, seq, act, strict=True))
        for pdf in batches:
            rows += list(zip((pdf.ts.astype("int64") // (1 if str(pdf.ts.dtype).startswith("datetime64[us") else 1000)).tolist(), pdf.seq.tolist(), pdf.action.tolist(), strict=True))
        rows.sort()
        mark = state.getCurrentWatermarkMs() * 1000
        now = None if not n else np.array(scores)
        out, wait = [], []
        for us, k, a in rows:
            if us > mark:
                wait.append((us, k, a))
                continue
            gap = -1 if not n or edges is None else int(np.searchsorted(limits, us - last, "left"))
            now = advance(now, code.get(a, len(code)), gap, tables)
            last, n = us, n + 1
            stage = int(now.argmax())
            out.append((key[0], k, n, stage + 1, float(now.max()), likeliest[stage]))
        state.update((last, n, [] if now is None else [float(x) for x in now], [w[0] for w in wait], [w[1] for w in wait], [w[2] for w in wait]))
        if wait:
            state.setTimeoutTimestamp(max(wait[0][0] // 1000 + 1, mark // 1000 + 1))
        elif idle_ms is not None:
            state.setTimeoutTimestamp(max(last // 1000 + idle_ms, mark // 1000 + 1))
        if out:
            yield pd.DataFrame(out, columns=["user_id", "seq", "n", "stage", "score", "next_action"])

    ship(stream.sparkSession)
    keyed = stream.select("user_id", "seq", "ts", "action").withWatermark("ts", delay).groupBy("user_id")
    return keyed.applyInPandasWithState(step, OUT, STATE, "append", GroupStateTimeout.EventTimeTimeout)


def daily_counts(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Actions per day and type, late ones dropped behind the watermark."""
    return stream.withWatermark("ts", delay).groupBy(F.window("ts", "1 day"), "action").agg(F.count("*").alias("n"))


def sliding_counts(stream: DataFrame, size: str = "1 day", slide: str = "12 hours", delay: str = "1 hour") -> DataFrame:
    """Actions per sliding window."""
    return stream.withWatermark("ts", delay).groupBy(F.window("ts", size, slide)).agg(F.count("*").alias("n"))


def sessions(stream: DataFrame, pause: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    """Actions per user session."""
    return stream.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", pause)).agg(F.count("*").alias("n"))


def once(stream: DataFrame, delay: str = "1 hour") -> DataFrame:
    """Each record once, repeats within the watermark dropped."""
    return stream.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["user_id", "seq"])


def with_people(stream: DataFrame, people: DataFrame, key: str) -> DataFrame:
    """A stream joined with a table."""
    return stream.join(people, stream["user_id"] == people[key], "left")


def dropped_late(query: StreamingQuery) -> int:
    """Rows that a query's stateful operators have dropped as later than the watermark, over the progress it still holds."""
    return sum(op["numRowsDroppedByWatermark"] for p in query.recentProgress for op in p["stateOperators"])


def write_batches(stream: DataFrame, path: str, checkpoint: str) -> DataStreamWriter:
    """A sink that writes every micro-batch to a folder of its own, so that one that is run again replaces itself; start it with a trigger."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return stream.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint)


def rate_stream(spark, actions: tuple[str, ...], users: int, per_second: int = 100) -> DataFrame:
    """A made-up stream of log records for load tests: the clock as time, users and actions by turns."""
    names = F.array(*map(F.lit, actions))
    raw = spark.readStream.format("rate").option("rowsPerSecond", per_second).load()
    return raw.select((F.col("value") % users).alias("user_id"), F.col("value").alias("seq"), F.col("timestamp").alias("ts"), F.get(names, (F.col("value") % len(actions)).cast("int")).alias("action"), F.lit(None).cast("double").alias("amount"))


def event_stream(spark, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events table as a file stream of log records."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    raw = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events*.parquet").parquet(sf_dir)
    return raw.select("user_id", F.col("event_id").alias("seq"), F.col("ts").cast("timestamp").alias("ts"), F.col("event_type").alias("action"), F.col("value").alias("amount"))
