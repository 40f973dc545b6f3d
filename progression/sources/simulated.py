"""The simulator as a data source: ``spark.read.format("progression_sim")``."""

from __future__ import annotations

import json

from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from progression.operators.model import StageModel, StageSpec
from progression.operators.simulate import draw_user


class UserRange(InputPartition):
    """Users from ``start`` up to ``end``."""

    def __init__(self, start: int, end: int):
        super().__init__(None)
        self.start, self.end = start, end


class SimulatedReader(DataSourceReader):
    """Draws users partition by partition; every user's stream depends on the seed and its id alone."""

    def __init__(self, options: dict):
        spec = json.loads(options["spec"])
        self.model = StageModel.of_rows(StageSpec(**spec | {"actions": tuple(spec["actions"])}), [tuple(r) for r in json.loads(options["model"])])
        self.users, self.parts = int(options.get("users", 100)), int(options.get("partitions", 4))
        self.seed, self.most = int(options.get("seed", 0)), int(options.get("max_len", 100))

    def partitions(self):
        cuts = [self.users * k // self.parts for k in range(self.parts + 1)]
        return [UserRange(a, b) for a, b in zip(cuts, cuts[1:], strict=False)]

    def read(self, partition: UserRange):
        for u in range(partition.start, partition.end):
            user, n, hit, acts, gaps, truth = draw_user(self.model, u, self.seed, self.most, None)
            yield user, n, hit, [int(x) for x in acts], [int(x) for x in gaps], [int(x) for x in truth]


class SimulatedSource(DataSource):
    """Options: ``spec`` and ``model`` (JSON), ``users``, ``partitions``, ``seed``, ``max_len``."""

    @classmethod
    def name(cls) -> str:
        return "progression_sim"

    def schema(self) -> str:
        return "user_id long, n int, hit int, acts array<int>, gaps array<int>, truth array<int>"

    def reader(self, schema) -> SimulatedReader:
        return SimulatedReader(self.options)


def register(spark: SparkSession) -> None:
    """Make the format known to a session."""
    from progression.functions.shipping import ship

    ship(spark)
    spark.dataSource.register(SimulatedSource)


def options_of(model: StageModel) -> dict[str, str]:
    """A model as source options."""
    from dataclasses import asdict

    return {"spec": json.dumps(asdict(model.spec)), "model": json.dumps(model.rows())}
