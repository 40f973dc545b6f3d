"""SQL surface: views and functions of a fitted model."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from progression.functions.shipping import ship
from progression.operators.decode import assign, best_paths, explode_assigned
from progression.operators.model import StageModel
from progression.operators.pack import unpack


def stage_function(model: StageModel, end: str = "observed"):
    """``stage_of(acts, gaps, hit)``: the best path of each row, decoded a batch at a time."""

    @F.pandas_udf("array<int>")
    def stage_of(acts: pd.Series, gaps: pd.Series, hit: pd.Series) -> pd.Series:
        paths, _ = best_paths(list(acts), list(gaps), hit.to_numpy(), model, end)
        return pd.Series([p.astype(np.int32) for p in paths])

    return stage_of


@F.pandas_udf(DoubleType())
def weighted_f1_of(truth: pd.Series, guess: pd.Series) -> float:
    """F1 by label, weighted by its share of the truth, of one group."""
    total = 0.0
    for label, n in truth.value_counts().items():
        right = int(((truth == label) & (guess == label)).sum())
        total += n * 2 * right / (n + int((guess == label).sum()))
    return total / len(truth) if len(truth) else float("nan")


def explain_function(model: StageModel):
    """``explain_path(acts, gaps, hit)``: a table of one row for each position with its score parts."""
    tables = model.logs()

    @F.udtf(returnType="pos int, stage int, action string, act double, gap double, move double, outcome double")
    class ExplainPath:
        def eval(self, acts, gaps, hit):
            path, _ = best_paths([np.array(acts, np.int64)], [np.array(gaps, np.int64)], np.array([hit]), model)
            before = 0
            for j, (a, g, z) in enumerate(zip(acts, gaps, path[0].tolist(), strict=True)):
                end = 0.0 if j < len(acts) - 1 else float(tables["hit" if hit else "miss"][z - 1])
                yield j + 1, int(z), model.spec.actions[a], float(tables["emit"][z - 1, a]), 0.0 if g < 0 else float(tables["wait"][z - 1, g]), float(tables["move"][before, z - 1]), end
                before = z - 1

    return ExplainPath


def register_all(spark: SparkSession, seqs: DataFrame, model: StageModel) -> None:
    """Views ``progress_steps``, ``progress_stages``, ``progress_model`` and functions ``stage_of``, ``weighted_f1``, ``explain_path``."""
    ship(spark)
    unpack(seqs, model.spec.actions).createOrReplaceTempView("progress_steps")
    explode_assigned(assign(seqs, model), model.spec.actions).createOrReplaceTempView("progress_stages")
    model.frame(spark).createOrReplaceTempView("progress_model")
    spark.udf.register("stage_of", stage_function(model))
    spark.udf.register("weighted_f1", weighted_f1_of)
    spark.udtf.register("explain_path", explain_function(model))
