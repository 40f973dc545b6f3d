"""Stage models: sizes and pads, the three stochastic matrices, their long form and storage."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class StageSpec:
    """Stages (the target included), dictionary sizes, Dirichlet pads, least length of seeding users, decay of first moves."""

    stages: int
    actions: tuple[str, ...]
    gaps: int
    pad_emit: float = 0.1
    pad_wait: float = 0.1
    pad_move: float = 0.1
    seed_len: int = 30
    decay: float = 0.5
    tol: float = 1e-6
    max_iter: int = 50

    @property
    def open(self) -> int:
        return self.stages - 1


@dataclass(frozen=True)
class StageModel:
    """``emit[s, a]``, ``wait[s, d]``, ``move[s, t]``; the last column of ``move`` is the target, below its diagonal it is 0."""

    spec: StageSpec
    emit: np.ndarray
    wait: np.ndarray
    move: np.ndarray
    names: dict[int, str] = field(default_factory=dict)

    def named(self, names: dict[int, str]) -> StageModel:
        """The same model with the analyst's names of stages (from 1)."""
        return replace(self, names=dict(names))

    def logs(self) -> dict[str, np.ndarray]:
        """Natural logs for decoding; forbidden moves are minus infinity."""
        k = self.spec.open
        with np.errstate(divide="ignore"):
            return {"emit": np.log(self.emit), "wait": np.log(self.wait), "move": np.where(np.tri(k, k, -1) > 0, -np.inf, np.log(self.move[:, :k])), "hit": np.log(self.move[:, k]), "miss": np.log1p(-self.move[:, k])}

    def rows(self) -> list[tuple[str, int, str, float]]:
        """``(kind, stage, item, p)`` with stages from 1."""
        k = self.spec.open
        out = [("emit", s + 1, a, float(self.emit[s, j])) for s in range(k) for j, a in enumerate(self.spec.actions)]
        out += [("wait", s + 1, str(d), float(self.wait[s, d])) for s in range(k) for d in range(self.spec.gaps)]
        return out + [("move", s + 1, str(t + 1), float(self.move[s, t])) for s in range(k) for t in range(s, k + 1)]

    def frame(self, spark: SparkSession) -> DataFrame:
        """The long form; K * (actions + gaps + K) rows."""
        return spark.createDataFrame(self.rows(), "kind string, stage int, item string, p double")

    def write(self, spark: SparkSession, path: str) -> None:
        """Matrices as Parquet, the specification beside them as JSON text."""
        self.frame(spark).coalesce(1).write.mode("overwrite").parquet(f"{path}/matrices")
        spec = json.dumps(asdict(self.spec) | {"names": self.names})
        spark.createDataFrame([(spec,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/spec")

    @staticmethod
    def read(spark: SparkSession, path: str) -> StageModel:
        """What ``write`` has written."""
        raw = json.loads(spark.read.text(f"{path}/spec").first()[0])
        names = {int(k): v for k, v in raw.pop("names").items()}
        spec = StageSpec(**raw | {"actions": tuple(raw["actions"])})
        return StageModel.of_rows(spec, [tuple(r) for r in spark.read.parquet(f"{path}/matrices").collect()]).named(names)

    @staticmethod
    def of_rows(spec: StageSpec, rows: list[tuple[str, int, str, float]]) -> StageModel:
        """The model of a long form."""
        k = spec.open
        emit, wait, move = np.zeros((k, len(spec.actions))), np.zeros((k, max(spec.gaps, 1))), np.zeros((k, k + 1))
        code = {a: j for j, a in enumerate(spec.actions)}
        for kind, s, item, p in rows:
            if kind == "emit":
                emit[s - 1, code[item]] = p
            elif kind == "wait":
                wait[s - 1, int(item)] = p
            else:
                move[s - 1, int(item) - 1] = p
        return StageModel(spec, emit, wait, move)


def first_moves(stages: int, decay: float) -> np.ndarray:
    """Moves that fall exponentially with distance, by stage."""
    k = stages - 1
    out = np.zeros((k, k + 1))
    for s in range(k):
        out[s, s:] = decay ** np.arange(k + 1 - s)
        out[s] /= out[s].sum()
    return out


def random_model(spec: StageSpec, seed: int) -> StageModel:
    """All three matrices from flat Dirichlet draws."""
    rng = np.random.default_rng(seed)
    k = spec.open
    move = np.zeros((k, k + 1))
    for s in range(k):
        move[s, s:] = rng.dirichlet(np.ones(k + 1 - s))
    return StageModel(spec, rng.dirichlet(np.ones(len(spec.actions)), k), rng.dirichlet(np.ones(max(spec.gaps, 1)), k), move)


def reach(model: StageModel) -> np.ndarray:
    """Chance that a user ever visits each open stage, the first one certain at the start."""
    k = model.spec.open
    out = np.zeros(k)
    out[0] = 1.0
    for t in range(1, k):
        stay = np.clip(1 - np.diag(model.move[:, :k]), 1e-300, None)
        out[t] = sum(out[s] * model.move[s, t] / stay[s] for s in range(t))
    return out


def expected_actions(model: StageModel) -> np.ndarray:
    """Expected number of moves until the target from each open stage (infinite where it is out of reach)."""
    k = model.spec.open
    out = np.zeros(k)
    for s in range(k - 1, -1, -1):
        stay = model.move[s, s]
        out[s] = np.inf if stay >= 1 else (1 + sum(model.move[s, t] * out[t] for t in range(s + 1, k))) / (1 - stay)
    return out


def draw_model(spec: StageSpec, seed: int, min_self: float = 0.8, min_reach: float = 0.1, tries: int = 200_000) -> StageModel:
    """A random truth from the prior; draws with a short-lived or isolated stage are left out.

    The moves of each stage are drawn until its self-move is large enough,
    which is the same as leaving whole draws out, stage by stage.
    """
    rng = np.random.default_rng(seed)
    k = spec.open
    for _ in range(tries):
        move = np.zeros((k, k + 1))
        for s in range(k):
            row = rng.dirichlet(np.full(k + 1 - s, 1 + spec.pad_move))
            while row[0] < min_self:
                row = rng.dirichlet(np.full(k + 1 - s, 1 + spec.pad_move), 256)
                good = np.flatnonzero(row[:, 0] >= min_self)
                row = row[good[0]] if len(good) else np.zeros(k + 1 - s)
            move[s, s:] = row
        model = StageModel(spec, rng.dirichlet(np.full(len(spec.actions), 1 + spec.pad_emit), k), rng.dirichlet(np.full(max(spec.gaps, 1), 1 + spec.pad_wait), k), move)
        if (reach(model) >= min_reach).all():
            return model
    raise ValueError("no acceptable truth found")
