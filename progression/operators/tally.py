"""Additive counts that the refit needs, from assigned steps or fused with decoding."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.operators.decode import assign_chunked, decode_flat, flat_users
from progression.operators.model import StageModel, StageSpec

COUNTS = "kind string, stage int, item string, cnt long"


def tally(steps: DataFrame, users: DataFrame | None = None) -> DataFrame:
    """``kind, stage, item, cnt`` of exploded steps with ``stage``.

    Kinds: ``act``, ``gap`` (from position 2), ``move`` (from the stage before,
    1 at the start), ``visit`` (positions 0 to n) and ``hit``. ``users``
    (``user_id, n, hit``) adds those without a step: one visit to stage 1 and
    a hit from it if they are at the target.
    """
    before = F.coalesce(F.lag("stage").over(Window.partitionBy("user_id").orderBy("pos")), F.lit(1))
    rows = steps.withColumn("_before", before)
    last = F.col("pos") == F.col("n")
    none = F.lit(None).cast("string")
    entry = lambda kind, stage, item, ok: F.when(ok, F.struct(F.lit(kind).alias("kind"), stage.cast("int").alias("stage"), item.alias("item")))
    entries = F.array(
        entry("act", F.col("stage"), F.col("action"), F.lit(True)),
        entry("gap", F.col("stage"), F.col("gap").cast("string"), F.col("gap").isNotNull() & (F.col("pos") > 1)),
        entry("move", F.col("_before"), F.col("stage").cast("string"), F.lit(True)),
        entry("visit", F.col("stage"), none, F.lit(True)),
        entry("visit", F.lit(1), none, F.col("pos") == 1),
        entry("hit", F.col("stage"), none, last & (F.col("hit") == 1)),
    )
    every = rows.select(F.explode(F.filter(entries, lambda e: e.isNotNull())).alias("e")).select("e.*")
    if users is not None:
        empty = users.where("n = 0")
        every = every.unionByName(empty.select(F.lit("visit").alias("kind"), F.lit(1).alias("stage"), none.alias("item")))
        every = every.unionByName(empty.where("hit = 1").select(F.lit("hit").alias("kind"), F.lit(1).alias("stage"), none.alias("item")))
    return every.groupBy("kind", "stage", "item").agg(F.count("*").alias("cnt"))


def count_paths(acts: np.ndarray, gaps: np.ndarray, offsets: np.ndarray, hit: np.ndarray, stages: np.ndarray, model: StageModel, total: dict[str, np.ndarray], weight: np.ndarray | None = None) -> None:
    """Add users' contributions to count matrices; steps lie one after another, ``offsets`` bound each user's.

    ``examined`` counts the forward moves that decoding has evaluated: one
    triangle of stage pairs for each step but a user's last.
    """
    k = model.spec.open
    n = np.diff(offsets)
    live = n > 0
    reached = np.asarray(hit) == 1
    w = None if weight is None else np.repeat(weight, n)

    def add(name: str, cells: np.ndarray, weights: np.ndarray | None) -> None:
        own = total[name]
        own += np.bincount(cells, weights, own.size).astype(np.int64).reshape(own.shape)

    of = lambda mask: None if w is None else w[mask]
    whole = np.ones(len(n), np.int64) if weight is None else weight
    total["visit"][0] += int(whole.sum())
    total["hit"][0] += int(whole[~live & reached].sum())
    z = stages.astype(np.int64) - 1
    first, last = offsets[:-1][live], offsets[1:][live] - 1
    before = np.empty_like(z)
    before[1:] = z[:-1]
    before[first] = 0
    inner = gaps >= 0
    inner[first] = False
    known = acts < total["act"].shape[1]
    add("act", z[known] * total["act"].shape[1] + acts[known], of(known))
    add("gap", z[inner] * total["gap"].shape[1] + gaps[inner], of(inner))
    add("move", before * k + z, w)
    add("visit", z, w)
    ends = reached[live]
    add("hit", z[last][ends], None if weight is None else weight[live][ends])
    total["steps"] += len(z)
    total["examined"] += int((n[live] - 1).sum()) * k * (k + 1) // 2


def blank(model: StageModel) -> dict[str, np.ndarray]:
    k = model.spec.open
    return {"act": np.zeros((k, len(model.spec.actions)), np.int64), "gap": np.zeros((k, max(1, model.spec.gaps)), np.int64), "move": np.zeros((k, k), np.int64), "visit": np.zeros(k, np.int64), "hit": np.zeros(k, np.int64), "steps": np.zeros(1, np.int64), "examined": np.zeros(1, np.int64)}


def count_rows(total: dict[str, np.ndarray], model: StageModel) -> list[tuple]:
    """Non-zero counts as rows."""
    items = {"act": model.spec.actions, "gap": [str(d) for d in range(max(1, model.spec.gaps))], "move": [str(t + 1) for t in range(model.spec.open)]}
    out = [(kind, int(s) + 1, items[kind][j], int(total[kind][s, j])) for kind in items for s, j in zip(*np.nonzero(total[kind]), strict=True)]
    return out + [(kind, int(s) + 1, None, int(total[kind][s])) for kind in ("visit", "hit") for s in np.flatnonzero(total[kind])]


ROUND = "model int, kind string, stage int, item string, cnt long, value double"


def _sent(totals: list[dict], values: list[float], models: list[StageModel]) -> pa.RecordBatch:
    """A task's sums as one batch."""
    rows = [(k, *r, 0.0) for k, m in enumerate(models) for r in count_rows(totals[k], m)]
    for k in range(len(models)):
        rows += [(k, "score", 0, None, 0, values[k])] + [(k, name, 0, None, int(totals[k][name][0]), 0.0) for name in ("steps", "examined")]
    kinds = (pa.int32(), pa.string(), pa.int32(), pa.string(), pa.int64(), pa.float64())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names=[c.split()[0] for c in ROUND.split(", ")])


def round_counts(seqs: DataFrame, models: list[StageModel], end: str = "observed", giants: DataFrame | None = None) -> DataFrame:
    """One round: decode and count in the same map over packed users, for several models in one scan.

    ``model, kind, stage, item, cnt, value``: a task sends its sums once; the
    scores' sum and the work done travel as rows of their own kind. A ``weight``
    column, where there is one, stands for that many equal logs. ``giants`` are
    users too long for one row's worth of decoding: they go chunk by chunk, and
    only their steps, five bytes each, are together in a task when counted.
    """
    weighted = "weight" in seqs.columns

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals, values = [blank(m) for m in models], [0.0] * len(models)
        for batch in batches:
            acts, gaps, offsets, hit = flat_users(batch)
            weight = np.asarray(batch.column("weight")) if weighted else None
            for k, model in enumerate(models):
                stages, score = decode_flat(acts, gaps, offsets, hit, model, end)
                count_paths(acts, gaps, offsets, hit, stages, model, totals[k], weight)
                values[k] += float(score.sum() if weight is None else (score * weight).sum())
        yield _sent(totals, values, models)

    def counted(k: int):
        def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            totals, values = [blank(m) for m in models], [0.0] * len(models)
            for batch in batches:
                acts, gaps, offsets, hit = flat_users(batch)
                count_paths(acts, gaps, offsets, hit, np.asarray(batch.column("stages").flatten()), models[k], totals[k])
                values[k] += float(np.asarray(batch.column("score")).sum())
            yield _sent(totals, values, models)

        return count

    ship(seqs.sparkSession)
    sent = seqs.select("n", "hit", "acts", "gaps", *["weight"] * weighted).mapInArrow(work, ROUND)
    if giants is not None:
        for k, model in enumerate(models):
            sent = sent.unionByName(assign_chunked(giants, model, end).select("hit", "acts", "gaps", "stages", "score").mapInArrow(counted(k), ROUND))
    return sent.groupBy("model", "kind", "stage", "item").agg(F.sum("cnt").alias("cnt"), F.sum("value").alias("value"))


def segment_counts(seqs: DataFrame, spec: StageSpec) -> DataFrame:
    """``kind, stage, item, cnt`` of users with ``seed_len`` actions cut into near-equal segments: one map, no shuffle of steps."""
    shape = StageModel(spec, np.zeros((spec.open, len(spec.actions))), np.zeros((spec.open, max(1, spec.gaps))), np.zeros((spec.open, spec.stages)))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = blank(shape)
        for batch in batches:
            acts, gaps, offsets, hit = flat_users(batch)
            n = np.diff(offsets)
            pos = np.arange(len(acts)) - np.repeat(offsets[:-1], n)
            count_paths(acts, gaps, offsets, hit, 1 + pos * spec.open // np.repeat(n, n), shape, total)
        yield _sent([total], [0.0], [shape])

    ship(seqs.sparkSession)
    rows = seqs.where(F.col("n") >= spec.seed_len).select("hit", "acts", "gaps").mapInArrow(work, ROUND)
    return rows.where("stage > 0").groupBy("kind", "stage", "item").agg(F.sum("cnt").alias("cnt"))


def collapse(seqs: DataFrame) -> DataFrame:
    """Equal logs as one row with ``weight``: exact, as equal logs get equal paths."""
    return seqs.groupBy("acts", "gaps", "hit", "n").agg(F.min("user_id").alias("user_id"), F.count("*").alias("weight"))
