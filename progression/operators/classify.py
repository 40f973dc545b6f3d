"""Multinomial logistic regressions with squared penalties, many at a time.

Newton's method: loss, slopes and curvature of all regressions that still move
are sums over users, taken in one job a round; only coefficients cross rounds.
Features are standardised within each regression, intercepts bear no penalty,
and a step that raises the loss is halved. Rows without a label train nothing.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progression.functions.shipping import ship

#: Largest slope at which a regression has settled.
SLOPE = 1e-7
#: Rounds after which the best coefficients so far are taken.
MOST_ROUNDS = 60
#: Share of a feature's mean square up to which its variance is rounding.
ROUNDING = 1e-10


@dataclass(frozen=True)
class Task:
    """What to learn: column ``label`` from the array column ``features``, apart for each value of the column ``stratum``."""

    label: str
    features: str
    stratum: str | None = None


@dataclass
class Regression:
    """One regression: its task (a value of the stratum, or all rows), labels, and coefficients of raw features, intercepts last."""

    task: Task
    value: int | None
    labels: tuple[str, ...]
    counts: tuple[int, ...]
    middle: np.ndarray | None = None
    scale: np.ndarray | None = None
    weights: np.ndarray | None = None

    def guess(self, x: np.ndarray) -> np.ndarray:
        """The likeliest label of each row, the least one of ties."""
        best = (x @ self.weights[:, :-1].T + self.weights[:, -1]).argmax(axis=1)
        return np.array(self.labels, object)[best]


@dataclass
class Classifier:
    """A regression over all rows, and one for each stratum with users and labels enough."""

    task: Task
    whole: Regression | None = None
    own: dict[int, Regression] = field(default_factory=dict)

    def guess(self, x: np.ndarray, stratum: np.ndarray | None) -> np.ndarray:
        out = np.full(len(x), None, object) if self.whole is None else self.whole.guess(x)
        for value, regression in self.own.items():
            mine = stratum == value
            out[mine] = regression.guess(x[mine])
        return out


def matrix(column: pa.Array) -> np.ndarray:
    """Arrays of equal length as rows."""
    return np.asarray(column.flatten()).reshape(len(column), -1)


def _summed(rows: DataFrame, of: Callable[[pa.RecordBatch], Iterator[tuple[int, np.ndarray]]]) -> dict[int, np.ndarray]:
    """Sums over all rows of the arrays that ``of`` gives by number; partitions are added in their order."""

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, x in of(batch):
                total[k] = total[k] + x if k in total else x
        if total:
            here = [TaskContext.get().partitionId()] * len(total)
            yield pa.RecordBatch.from_arrays([pa.array(here, pa.int32()), pa.array(list(total), pa.int32()), pa.array([x.tobytes() for x in total.values()], pa.binary())], names=["part", "number", "sums"])

    def merge(pdf: pd.DataFrame) -> pd.DataFrame:
        total = sum(np.frombuffer(x) for x in pdf.sort_values("part").sums)
        return pd.DataFrame({"number": pdf.number.iloc[:1], "sums": [total.tobytes()]})

    ship(rows.sparkSession)
    found = rows.mapInArrow(part, "part int, number int, sums binary").groupBy("number").applyInPandas(merge, "number int, sums binary")
    return {r["number"]: np.frombuffer(r["sums"]) for r in found.collect()}


def _mine(batch: pa.RecordBatch, one: Regression, codes: dict) -> tuple[np.ndarray, np.ndarray]:
    """Rows of a regression in a batch, and the places of their labels."""
    key = one.task.label, one.labels
    if key not in codes:
        codes[key] = np.asarray(batch.column(one.task.label).to_pandas().map({v: k for k, v in enumerate(one.labels)}).fillna(-1)).astype(np.int64)
    ok = codes[key] >= 0
    if one.value is not None:
        ok &= np.asarray(batch.column(one.task.stratum).fill_null(-1)) == one.value
    at = np.flatnonzero(ok)
    return at, codes[key][at]


def _moments(regressions: list[Regression]) -> Callable:
    def of(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
        codes: dict = {}
        for k, one in enumerate(regressions):
            at, _ = _mine(batch, one, codes)
            x = matrix(batch.column(one.task.features))[at]
            yield k, np.concatenate([[len(at)], x.sum(axis=0), (x * x).sum(axis=0)])

    return of


def _slopes(regressions: list[Regression], trial: dict[int, np.ndarray]) -> Callable:
    """Loss, slopes and curvature at the coefficients (of standardised features) on trial."""

    def of(batch: pa.RecordBatch) -> Iterator[tuple[int, np.ndarray]]:
        codes: dict = {}
        for k, w in trial.items():
            one = regressions[k]
            at, y = _mine(batch, one, codes)
            if not len(at):
                continue
            z = np.append((matrix(batch.column(one.task.features))[at] - one.middle) * one.scale, np.ones((len(at), 1)), axis=1)
            s = z @ w.T
            s -= s.max(axis=1, keepdims=True)
            p = np.exp(s)
            total = p.sum(axis=1, keepdims=True)
            p /= total
            loss = (np.log(total[:, 0]) - s[np.arange(len(y)), y]).sum()
            off = p.copy()
            off[np.arange(len(y)), y] -= 1
            c, d = w.shape
            wide = (p[:, :, None] * z[:, None, :]).reshape(len(z), c * d)
            bend = -(wide.T @ wide)
            for a in range(c):
                bend[a * d : (a + 1) * d, a * d : (a + 1) * d] += wide[:, a * d : (a + 1) * d].T @ z
            yield k, np.concatenate([[loss], (off.T @ z).ravel(), bend.ravel()])

    return of


def label_counts(train: DataFrame, tasks: list[Task]) -> list[tuple[int, int | None, str, int]]:
    """``task, value, label, n`` for all rows (value null) and by stratum, in one job."""
    cells = [F.struct(F.lit(k).alias("task"), (F.col(by).cast("int") if by else F.lit(None).cast("int")).alias("value"), F.lit(by is None).alias("whole"), F.col(t.label).alias("label")) for k, t in enumerate(tasks) for by in {None, t.stratum}]
    rows = train.select(F.explode(F.array(*cells)).alias("c")).select("c.*").where("label IS NOT NULL AND (whole OR value IS NOT NULL)")
    return [tuple(r) for r in rows.groupBy("task", "value", "label").agg(F.count("*").alias("n")).collect()]


def learn(train: DataFrame, tasks: list[Task], least: int, penalty: float) -> list[Classifier]:
    """A classifier for each task; strata of fewer than ``least`` users or of one label go by the regression over all rows."""
    columns = dict.fromkeys(c for t in tasks for c in (t.label, t.features, t.stratum) if c)
    rows = train.select(*columns).cache()
    try:
        counts = label_counts(rows, tasks)
        regressions: list[Regression] = []
        known: dict[tuple, Regression] = {}

        def regression(k: int, value: int | None) -> Regression | None:
            found = sorted((label, n) for t, v, label, n in counts if t == k and v == value)
            if not found or value is not None and (len(found) < 2 or sum(n for _, n in found) < least):
                return None
            key = (tasks[k].label, tasks[k].features, tasks[k].stratum if value is not None else None, value)
            if key not in known:
                known[key] = Regression(tasks[k], value, *map(tuple, zip(*found, strict=True)))
                regressions.append(known[key])
            return known[key]

        out = []
        for k, t in enumerate(tasks):
            values = sorted({v for q, v, _, _ in counts if q == k and v is not None})
            own = {v: r for v in values if (r := regression(k, v)) is not None}
            out.append(Classifier(t, regression(k, None), own))
        _settle(rows, regressions, penalty)
        return out
    finally:
        rows.unpersist()


def _settle(rows: DataFrame, regressions: list[Regression], penalty: float) -> None:
    """Set the coefficients of all regressions to where their penalised mean losses are least."""
    if not regressions:
        return
    for k, sums in _summed(rows, _moments(regressions)).items():
        one, d = regressions[k], (len(sums) - 1) // 2
        n, mean, square = sums[0], sums[1 : d + 1] / sums[0], sums[d + 1 :] / sums[0]
        variance = np.where(square - mean**2 > ROUNDING * square, square - mean**2, 0) * n / max(n - 1, 1)
        one.middle = mean
        one.scale = np.divide(1, np.sqrt(variance), out=np.zeros(d), where=variance > 0)
    best: dict[int, tuple[float, np.ndarray, np.ndarray]] = {}
    trial: dict[int, np.ndarray] = {}
    for k, one in enumerate(regressions):
        share = np.array(one.counts) / sum(one.counts)
        trial[k] = np.append(np.zeros((len(share), len(one.middle))), np.log(share)[:, None], axis=1)
    for _ in range(MOST_ROUNDS):
        found = _summed(rows, _slopes(regressions, trial))
        for k, sums in found.items():
            w, n = trial[k], sum(regressions[k].counts)
            weigh = np.full(w.shape, penalty)
            weigh[:, -1] = 0
            value = sums[0] / n + 0.5 * (weigh * w * w).sum()
            slope = sums[1 : w.size + 1] / n + (weigh * w).ravel()
            if k in best and value > best[k][0] + 1e-12:
                best[k] = (best[k][0], best[k][1], best[k][2] / 2)
                trial[k] = best[k][1] + best[k][2]
                if abs(best[k][2]).max() < SLOPE:
                    del trial[k]
                continue
            # Intercepts are free up to a common shift, which a trace of penalty holds still.
            bend = sums[w.size + 1 :].reshape(w.size, w.size) / n + np.diag(np.where(weigh > 0, weigh, 1e-9).ravel())
            best[k] = (value, w, -np.linalg.solve(bend, slope).reshape(w.shape))
            trial[k] = w + best[k][2]
            if abs(slope).max() < SLOPE:
                del trial[k]
        if not trial:
            break
    for k, one in enumerate(regressions):
        w = best[k][1]
        raw = w[:, :-1] * one.scale
        one.weights = np.append(raw, (w[:, -1] - raw @ one.middle)[:, None], axis=1)


def guessed(test: DataFrame, classifiers: dict[str, Classifier], keep: tuple[str, ...]) -> DataFrame:
    """The columns ``keep``, and one of guesses for each name."""
    columns = dict.fromkeys([*keep, *(c for x in classifiers.values() for c in (x.task.features, x.task.stratum) if c)])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = {n: batch.column(k) for k, n in enumerate(columns)}
            found = []
            for one in classifiers.values():
                stratum = np.asarray(column[one.task.stratum].fill_null(-1)) if one.task.stratum else None
                found.append(pa.array(one.guess(matrix(column[one.task.features]), stratum), pa.string()))
            yield pa.RecordBatch.from_arrays([*(column[c] for c in keep), *found], names=[*keep, *classifiers])

    ship(test.sparkSession)
    kinds = dict(test.dtypes)
    return test.select(*columns).mapInArrow(run, ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), *(f"`{c}` string" for c in classifiers)]))
