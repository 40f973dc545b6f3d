"""Best stage path of every user under a fixed model.

Stages only move forward. Scores are natural logs. Ties go to the lowest stage
at each decision. A user without a step has the score of its outcome in stage
1. With ``end='ignore'`` the outcome counts as unknown, for prefixes of logs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from progression.functions.shipping import ship
from progression.operators.model import StageModel
from progression.operators.pack import unpack

#: Steps that a worker decodes together.
BATCH_STEPS = 1 << 22


def _padded(tables: dict[str, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Score tables with a column for unknown actions (a uniform floor) and one for absent gaps (0)."""
    emit = np.concatenate([tables["emit"], np.full((len(tables["emit"]), 1), -np.log(tables["emit"].shape[1]))], axis=1)
    wait = np.concatenate([tables["wait"], np.zeros((len(tables["wait"]), 1))], axis=1)
    return emit, wait


def ends_of(tables: dict[str, np.ndarray], hit: np.ndarray, end: str) -> np.ndarray:
    """Scores of the outcome by user and stage."""
    if end == "ignore":
        return np.zeros((len(hit), len(tables["hit"])))
    return np.where(np.asarray(hit)[:, None] == 1, tables["hit"], tables["miss"])


def decode_flat(acts: np.ndarray, gaps: np.ndarray, offsets: np.ndarray, hit: np.ndarray, model: StageModel, end: str = "observed") -> tuple[np.ndarray, np.ndarray]:
    """Stages (from 1) of all steps and scores of all users; ``offsets`` bound each user's steps.

    Users of like length advance together, ``BATCH_STEPS`` at a time.
    """
    offsets = np.asarray(offsets, np.int64)
    n = np.diff(offsets)
    order = np.argsort(-n, kind="stable")
    stages, totals = np.empty(len(acts), np.int8), np.empty(len(n))
    at = 0
    while at < len(order):
        to = at + max(1, min(len(order) - at, BATCH_STEPS // max(1, int(n[order[at]]))))
        own = order[at:to]
        row = np.repeat(np.arange(len(own)), n[own])
        pos = np.arange(len(row)) - np.repeat(np.cumsum(n[own]) - n[own], n[own])
        flat = np.repeat(offsets[own], n[own]) + pos
        stages[flat], totals[own] = _decode_run(acts[flat], gaps[flat], row, pos, n[own], np.asarray(hit)[own], model, end)
        at = to
    return stages, totals


def _decode_run(acts: np.ndarray, gaps: np.ndarray, row: np.ndarray, pos: np.ndarray, size: np.ndarray, hit: np.ndarray, model: StageModel, end: str) -> tuple[np.ndarray, np.ndarray]:
    """One run of users, longest first, from their last position to the first; only forward moves are evaluated."""
    tables = model.logs()
    emit, wait = _padded(tables)
    move = tables["move"]
    k, users, longest = len(emit), len(size), int(size.max(initial=0))
    code = np.zeros((longest, users), np.int32)
    gap = np.full((longest, users), wait.shape[1] - 1, np.int32)
    code[pos, row] = np.minimum(acts, emit.shape[1] - 1)
    gap[pos, row] = np.where((gaps < 0) | (pos == 0), wait.shape[1] - 1, gaps)
    final = ends_of(tables, hit, end).T
    score = np.zeros((k, users))
    back = np.zeros((longest, k, users), np.int8)
    for j in range(longest - 1, -1, -1):
        live = int(np.searchsorted(-size, -j, "left"))  # users with more than j steps come first
        going = int(np.searchsorted(-size, -(j + 1), "left"))
        here = emit[:, code[j, :live]]
        if j:
            here += wait[:, gap[j, :live]]
        if going:
            best = score[k - 1, :going] + move[:, k - 1, None]
            pick = back[j, :, :going]
            pick[:] = k - 1
            # From the highest stage down, so that ties stay with the lowest.
            for t in range(k - 2, -1, -1):
                new = score[t, :going] + move[: t + 1, t, None]
                better = new >= best[: t + 1]
                np.copyto(best[: t + 1], new, where=better)
                np.copyto(pick[: t + 1], np.int8(t), where=better)
            here[:, :going] += best
        here[:, going:] += final[:, going:live]
        score[:, :live] = here
    first = move[0][:, None] + score
    now = first.argmax(axis=0)
    total = np.where(size > 0, first.max(axis=0), final[0])
    stages = np.zeros((longest, users), np.int8)
    every = np.arange(users)
    for j in range(longest):
        stages[j] = now
        now = back[j, now, every]
    return stages[pos, row] + np.int8(1), total


def best_paths(acts: list, gaps: list, hit: np.ndarray, model: StageModel, end: str = "observed") -> tuple[list[np.ndarray], np.ndarray]:
    """``decode_flat`` for lists of users' codes."""
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in acts], dtype=np.int64)])
    flat = lambda side: np.concatenate([np.zeros(0, np.int64), *(np.asarray(x, np.int64) for x in side)])
    stages, totals = decode_flat(flat(acts), flat(gaps), offsets, np.asarray(hit), model, end)
    return [stages[a:b] for a, b in zip(offsets[:-1], offsets[1:], strict=True)], totals


def flat_users(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Codes of actions and gaps one after another, bounds of each user's, and outcomes, of a batch of packed users."""
    acts, gaps = batch.column("acts"), batch.column("gaps")
    size = np.asarray(pc.fill_null(pc.list_value_length(acts), 0))
    plain = lambda side: np.asarray(pc.fill_null(side.flatten(), -1)).astype(np.int64)
    return plain(acts), plain(gaps), np.concatenate([[0], np.cumsum(size, dtype=np.int64)]), np.asarray(pc.fill_null(batch.column("hit"), 0))


def assign(seqs: DataFrame, model: StageModel, strategy: str = "arrow", end: str = "observed", keep: tuple[str, ...] = ()) -> DataFrame:
    """Packed users with ``stages`` and ``score``; strategies give the same answer.

    ``auto`` lets the planner choose by the longest user. Columns named in
    ``keep`` are carried through (by the batch kernel without a join).
    """
    if strategy == "auto":
        from progression.plans.planner import choose_strategy, measure_log

        strategy = choose_strategy(measure_log(seqs))
    others = {"hof": assign_hof, "chunked": assign_chunked, "bystage": assign_bystage}
    if strategy in others:
        out = others[strategy](seqs, model, end)
        return out.join(seqs.select("user_id", *keep), "user_id") if keep else out

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            acts, gaps, offsets, hit = flat_users(batch)
            stages, score = decode_flat(acts, gaps, offsets, hit, model, end)
            paths = pa.ListArray.from_arrays(pa.array(offsets, pa.int32()), pa.array(stages, pa.int8()))
            yield pa.RecordBatch.from_arrays([*batch.columns, paths, pa.array(score)], names=[*batch.schema.names, "stages", "score"])

    ship(seqs.sparkSession)
    sent = seqs.select(F.col("user_id").cast("long"), F.col("n").cast("int"), F.col("hit").cast("int"), F.col("acts").cast("array<smallint>"), F.col("gaps").cast("array<smallint>"), *keep)
    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in sent.schema)
    return sent.mapInArrow(decode, f"{schema}, stages array<tinyint>, score double")


def _array(values) -> F.Column:
    return F.array(*[F.lit(float(x)) for x in values])


def assign_hof(seqs: DataFrame, model: StageModel, end: str = "observed") -> DataFrame:
    """The same paths with SQL higher-order functions only."""
    tables = model.logs()
    emit, wait = _padded(tables)
    k = len(emit)
    low = -1e300
    e, w, mv = F.array(*[_array(r) for r in emit]), F.array(*[_array(r) for r in wait]), [[float(x) if np.isfinite(x) else low for x in r] for r in tables["move"]]
    final = F.when(F.lit(end == "ignore"), _array(np.zeros(k))).when(F.col("hit") == 1, _array(np.maximum(tables["hit"], low))).otherwise(_array(np.maximum(tables["miss"], low)))
    steps = F.reverse(F.arrays_zip("acts", "gaps"))

    def onward(score: F.Column, s: int) -> list[F.Column]:
        return [score[t] + F.lit(mv[s][t]) for t in range(s, k)]

    def step(acc: F.Column, x: F.Column) -> F.Column:
        act = F.least(x["acts"].cast("int"), F.lit(emit.shape[1] - 1))
        gap = F.when(x["gaps"] < 0, F.lit(wait.shape[1] - 1)).otherwise(x["gaps"].cast("int"))
        obs = [F.element_at(e, s + 1)[act] + F.element_at(w, s + 1)[gap] for s in range(k)]
        best = [F.greatest(*c) if len(c := onward(acc["f"], s)) > 1 else c[0] for s in range(k)]
        pick = [F.array_position(F.array(*onward(acc["f"], s)), b).cast("int") + s for s, b in enumerate(best)]
        begun = acc["begun"]
        f = F.array(*[F.when(begun, b).otherwise(acc["f"][s]) + o for s, (b, o) in enumerate(zip(best, obs, strict=True))])
        return F.struct(f.alias("f"), F.when(begun, F.concat(F.array(F.array(*pick)), acc["h"])).otherwise(acc["h"]).alias("h"), F.lit(True).alias("begun"))

    start = F.struct(final.alias("f"), F.array().cast("array<array<int>>").alias("h"), F.lit(False).alias("begun"))
    done = seqs.withColumn("_a", F.aggregate(steps, start, step))
    first = onward(F.col("_a.f"), 0)
    top = F.greatest(*first) if k > 1 else first[0]
    z1 = F.array_position(F.array(*first), top).cast("int")
    path = F.aggregate("_a.h", F.array(z1), lambda acc, h: F.concat(acc, F.array(F.get(h, F.element_at(acc, -1) - 1))))
    return done.select(
        "user_id", "n", "hit", "acts", "gaps",
        F.when(F.col("n") > 0, path).otherwise(F.array().cast("array<int>")).cast("array<tinyint>").alias("stages"),
        F.when(F.col("n") > 0, top).otherwise(F.col("_a.f")[0]).alias("score"),
    )


def scores_by_stage(steps: DataFrame, model: StageModel, end: str = "observed") -> DataFrame:
    """``user_id, score, entries`` with one running maximum per stage over exploded steps: nothing but windows, spills as they do.

    A forward path enters stage s once; its best score up to a step is the
    running sum in s plus the running maximum of (best entry - running sum).
    ``entries`` has the best path's stages and the positions at which it enters
    them: each running maximum carries those of the path that it stands for.
    Of tied ones the later entry and the lower stage before it are taken, as
    the other strategies do, but sums run the other way here, so that ties may
    be broken by rounding.
    """
    tables = model.logs()
    emit, wait = _padded(tables)
    k = len(emit)
    code = {a: j for j, a in enumerate(model.spec.actions)}
    by = Window.partitionBy("user_id").orderBy("pos")
    run = by.rowsBetween(Window.unboundedPreceding, 0)
    low = -1e300

    def lookup(column: str, row, names) -> F.Column:
        out = None
        for name, value in zip(names, row, strict=True):
            out = F.when(F.col(column) == name, float(value)) if out is None else out.when(F.col(column) == name, float(value))
        return out

    df = steps
    for s in range(k):
        obs = F.coalesce(lookup("action", emit[s, :-1], code), F.lit(float(emit[s, -1]))) + F.when(F.col("pos") == 1, 0.0).otherwise(F.coalesce(lookup("gap", wait[s, :-1], range(wait.shape[1] - 1)), F.lit(0.0)))
        stay = float(tables["move"][s, s]) if np.isfinite(tables["move"][s, s]) else low
        df = df.withColumn(f"o{s}", obs).withColumn(f"c{s}", F.sum(F.col(f"o{s}") + F.lit(stay)).over(run))
        own = F.array(F.struct(F.lit(s + 1).alias("stage"), F.col("pos").cast("int").alias("pos")))
        start = F.struct(F.lit(float(max(tables["move"][0, s], low))).alias("v"), F.lit(0).alias("r"), own.alias("path"))
        enter = [F.when(F.col("pos") == 1, start)]
        for r in range(s):
            before = F.lag(f"v{r}").over(by)
            enter.append(F.when(F.col("pos") > 1, F.struct((before["v"] + F.lit(float(max(tables["move"][r, s], low)))).alias("v"), F.lit(-r).alias("r"), F.concat(before["path"], own).alias("path"))))
        entry = F.greatest(*enter) if len(enter) > 1 else enter[0]
        best = F.max(F.when(entry.isNotNull(), F.struct((entry["v"] + F.col(f"o{s}") - F.col(f"c{s}")).alias("e"), F.col("pos").alias("at"), entry["path"].alias("path")))).over(run)
        df = df.withColumn(f"e{s}", best)
        df = df.withColumn(f"v{s}", F.struct((F.col(f"e{s}.e") + F.col(f"c{s}")).alias("v"), F.col(f"e{s}.path").alias("path")))
    hit, miss = ([float(max(x, low)) for x in tables[n]] for n in ("hit", "miss"))
    ends = [F.lit(0.0) if end == "ignore" else F.when(F.col("hit") == 1, hit[s]).otherwise(miss[s]) for s in range(k)]
    last = [F.when(F.col(f"v{s}.v").isNotNull(), F.struct((F.col(f"v{s}.v") + ends[s]).alias("score"), F.lit(-s).alias("s"), F.col(f"v{s}.path").alias("path"))) for s in range(k)]
    return df.where("pos = n").select("user_id", (F.greatest(*last) if k > 1 else last[0]).alias("b")).select("user_id", "b.score", F.col("b.path").alias("entries"))


def assign_bystage(seqs: DataFrame, model: StageModel, end: str = "observed") -> DataFrame:
    """The same paths by running maxima over exploded steps, without Python."""
    tables = model.logs()
    found = scores_by_stage(unpack(seqs, model.spec.actions), model, end)
    stage = lambda j: F.array_max(F.transform(F.filter("entries", lambda x: x["pos"] <= j), lambda x: x["stage"]))
    none = F.when(F.lit(end == "ignore"), 0.0).when(F.col("hit") == 1, float(tables["hit"][0])).otherwise(float(tables["miss"][0]))
    empty = F.array().cast("array<tinyint>")
    stages = F.when(F.col("entries").isNotNull(), F.transform(F.sequence(F.lit(1), F.col("n")), stage).cast("array<tinyint>")).otherwise(empty)
    return seqs.join(found, "user_id", "left").select("user_id", "n", "hit", "acts", "gaps", stages.alias("stages"), F.coalesce("score", none).alias("score"))


def compose(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The (max, +) product of two score matrices."""
    return (a[:, :, None] + b[None, :, :]).max(axis=1)


def assign_chunked(seqs: DataFrame, model: StageModel, end: str = "observed", chunk: int = 65536) -> DataFrame:
    """The same paths for users too long for one row's worth of work.

    Every chunk of a user's steps becomes a matrix of best scores between the
    stage before and the stage at its end; matrices compose associatively. A
    user's few matrices are folded from the last to the first, which fixes the
    stage at every chunk's end, and chunks are then traced on their own.
    """
    tables = model.logs()
    emit, wait = _padded(tables)
    k = len(emit)

    def scores(acts: np.ndarray, gaps: np.ndarray) -> np.ndarray:
        return (emit[:, np.minimum(acts, emit.shape[1] - 1)] + wait[:, np.where(gaps < 0, wait.shape[1] - 1, gaps)]).T

    def matrix(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for acts, gaps in zip(pdf.acts, pdf.gaps, strict=True):
                total = np.where(np.eye(k, dtype=bool), 0.0, -np.inf)
                for row in scores(np.asarray(acts, np.int64), np.asarray(gaps, np.int64)):
                    total = compose(total, tables["move"]) + row
                out.append(total.ravel())
            yield pdf[["user_id", "hit", "n", "begin"]].assign(m=out)

    def fold(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("begin")
        tail = ends_of(tables, pdf.hit.to_numpy()[:1], end)[0]
        tails = [tail]
        for m in pdf.m.iloc[::-1]:
            tails.append((np.asarray(m).reshape(k, k) + tails[-1][None]).max(axis=1))
        tails = tails[::-1]
        state, entering, leaving = 0, [], []
        for m, after in zip(pdf.m, tails[1:], strict=True):
            entering.append(state)
            state = int((np.asarray(m).reshape(k, k)[state] + after).argmax())
            leaving.append(state)
        return pdf[["user_id", "begin"]].assign(entering=entering, leaving=leaving, after=[list(t) for t in tails[1:]], score=float(tails[0][0]))

    def trace(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for acts, gaps, state, tail in zip(pdf.acts, pdf.gaps, pdf.entering, pdf.after, strict=True):
                obs = scores(np.asarray(acts, np.int64), np.asarray(gaps, np.int64))
                back, f = np.zeros(obs.shape, np.int8), np.asarray(tail)
                for j in range(len(obs) - 1, -1, -1):
                    onward = tables["move"] + (f + obs[j])[None]
                    back[j], f = onward.argmax(axis=1), onward.max(axis=1)
                path = np.zeros(len(obs), np.int8)
                for j in range(len(obs)):
                    state = path[j] = back[j, state]
                out.append(path + 1)
            yield pdf[["user_id", "begin", "score"]].assign(stages=out)

    ship(seqs.sparkSession)
    parts = F.transform(F.sequence(F.lit(0), F.greatest(F.col("n") - 1, F.lit(0)), F.lit(chunk)), lambda a: F.struct(a.alias("begin"), F.slice("acts", a + 1, F.lit(chunk)).alias("acts"), F.slice("gaps", a + 1, F.lit(chunk)).alias("gaps")))
    pieces = seqs.where("n > 0").select("user_id", "hit", "n", F.explode(parts).alias("p")).select("user_id", "hit", "n", "p.*")
    folded = pieces.mapInPandas(matrix, "user_id long, hit int, n int, begin int, m array<double>").groupBy("user_id").applyInPandas(fold, "user_id long, begin int, entering int, leaving int, after array<double>, score double")
    traced = pieces.select("user_id", "begin", "acts", "gaps").join(folded, ["user_id", "begin"]).mapInPandas(trace, "user_id long, begin int, score double, stages array<tinyint>")
    whole = traced.groupBy("user_id").agg(F.first("score").alias("score"), F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("begin", "stages"))), lambda x: x["stages"])).alias("stages"))
    none = F.when(F.lit(end == "ignore"), 0.0).when(F.col("hit") == 1, float(tables["hit"][0])).otherwise(float(tables["miss"][0]))
    return seqs.join(whole, "user_id", "left").select("user_id", "n", "hit", "acts", "gaps", F.coalesce("stages", F.array().cast("array<tinyint>")).alias("stages"), F.coalesce("score", none).alias("score"))


def explode_assigned(assigned: DataFrame, actions: tuple[str, ...]) -> DataFrame:
    """``user_id, pos, stage, action, gap, hit, n`` of packed assigned users."""
    names = F.array(*map(F.lit, actions))
    rows = assigned.select("user_id", "n", "hit", F.posexplode(F.arrays_zip("acts", "gaps", "stages")).alias("k", "x"))
    return rows.select("user_id", (F.col("k") + 1).alias("pos"), F.col("x.stages").cast("int").alias("stage"), F.get(names, F.col("x.acts").cast("int")).alias("action"), F.nullif(F.col("x.gaps").cast("int"), F.lit(-1)).alias("gap"), "hit", "n")


def path_score(steps: DataFrame, model: StageModel) -> DataFrame:
    """``user_id, act, gap_part, move, outcome, total`` of a given path (``steps`` with ``stage``); the model is three small broadcast tables."""
    spark = steps.sparkSession
    long = model.frame(spark).withColumn("lp", F.log("p"))
    part = lambda kind, name: F.broadcast(long.where(F.col("kind") == kind).select(F.col("stage").alias(f"{name}_s"), F.col("item").alias(f"{name}_i"), F.col("lp").alias(f"{name}_lp")))
    before = F.coalesce(F.lag("stage").over(Window.partitionBy("user_id").orderBy("pos")), F.lit(1))
    df = steps.withColumn("before", before)
    df = df.join(part("emit", "e"), (F.col("stage") == F.col("e_s")) & (F.col("action") == F.col("e_i")))
    df = df.join(part("wait", "w"), (F.col("stage") == F.col("w_s")) & (F.col("gap").cast("string") == F.col("w_i")), "left")
    df = df.join(part("move", "m"), (F.col("before") == F.col("m_s")) & (F.col("stage").cast("string") == F.col("m_i")))
    hits = F.broadcast(model.frame(spark).where(f"kind = 'move' AND item = '{model.spec.stages}'").select(F.col("stage").alias("h_s"), F.col("p").alias("h_p")))
    df = df.join(hits, F.col("stage") == F.col("h_s"))
    end = F.when(F.col("pos") == F.col("n"), F.when(F.col("hit") == 1, F.log("h_p")).otherwise(F.log(1 - F.col("h_p")))).otherwise(0.0)
    out = df.groupBy("user_id").agg(F.sum("e_lp").alias("act"), F.sum(F.when(F.col("pos") > 1, F.coalesce("w_lp", F.lit(0.0))).otherwise(0.0)).alias("gap_part"), F.sum("m_lp").alias("move"), F.sum(end).alias("outcome"))
    return out.withColumn("total", F.col("act") + F.col("gap_part") + F.col("move") + F.col("outcome"))
