"""Next action, next gap and reachability: task frames, features, six approaches."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from progression.operators.classify import Task, guessed, label_counts, learn
from progression.operators.decode import assign
from progression.operators.model import StageModel
from progression.sources.shared import delete, stored

TASKS = ("action", "gap", "reach")
APPROACHES = ("random", "frequent", "lr", "model", "model_ahead", "kmeans_lr", "model_lr")
#: Fewest users of a stratum for a classifier of its own.
LEAST_USERS = 20
#: Weight of the squared coefficients (of standardised features) in every classifier: strata are small, so it is not small.
REGULARISATION = 0.03


def mixed(user: Column, seed: int = 0) -> Column:
    """A whole-number mix of a user id, from 0 to 1000002, that any engine computes alike; ids of any size and sign."""
    return F.pmod(F.pmod(user.cast("long"), F.lit(1000003)) * 2654435761 + seed * 40503 + 12345, F.lit(1000003))


def split_users(frame: DataFrame, seed: int = 0) -> DataFrame:
    """Users with ``half``: 0 trains, 1 tests."""
    return frame.withColumn("half", ((mixed(F.col("user_id"), seed) / 7).cast("long") % 2).cast("int"))


def prefixes(seqs: DataFrame, horizon: int = 20) -> DataFrame:
    """``user_id, cut, acts, gaps, hit, n``: the first half of each log, and ``label_<task>`` of every task (see ``task_frame``)."""
    cut = F.floor(F.col("n") / 2).cast("int")
    df = seqs.where("n >= 2").withColumn("cut", cut)
    label = {
        "action": F.element_at("acts", F.col("cut") + 1).cast("string"),
        "gap": F.element_at("gaps", F.col("cut") + 1).cast("string"),
        "reach": ((F.col("hit") == 1) & (F.col("n") - F.col("cut") <= horizon)).cast("int").cast("string"),
    }
    return df.select("user_id", "cut", F.slice("acts", F.lit(1), F.col("cut")).alias("acts"), F.slice("gaps", F.lit(1), F.col("cut")).alias("gaps"), "hit", F.col("cut").alias("n"), *[label[t].alias(f"label_{t}") for t in TASKS])


def task_frame(seqs: DataFrame, task: str, horizon: int = 20) -> DataFrame:
    """``user_id, cut, acts, gaps, hit, n, label``: the first half of each log, and what comes next.

    ``reach`` asks whether the target comes within ``horizon`` actions of the
    cut. ``n`` is the prefix length; users with fewer than two actions have no
    prefix to predict from.
    """
    df = prefixes(seqs, horizon)
    return df.select("user_id", "cut", "acts", "gaps", "hit", "n", F.col(f"label_{task}").alias("label"))


def features(frame: DataFrame, n_actions: int, n_gaps: int, relative: bool = True, within: Column | None = None) -> DataFrame:
    """Adds ``features``: counts of actions and gaps of the prefix, or their shares.

    ``within(stage_of_step)``: with ``stages`` in the frame and a stage column
    given, only the steps of that stage count.
    """
    acts, gaps = F.col("acts"), F.col("gaps")
    if within is not None:
        keep = lambda a: F.transform(F.filter(F.arrays_zip(a.alias("v"), F.col("stages").alias("s")), lambda x: x["s"] == within), lambda x: x["v"])
        frame = frame.withColumn("_acts", keep(acts)).withColumn("_gaps", keep(gaps))
        acts, gaps = F.col("_acts"), F.col("_gaps")
    count = lambda a, k: F.size(F.filter(a, lambda x: x == k)).cast("double")
    total = lambda a: F.greatest(F.size(F.filter(a, lambda x: x >= 0)), F.lit(1))
    cells = [count(acts, k) / total(acts) if relative else count(acts, k) for k in range(n_actions)]
    cells += [count(gaps, k) / total(gaps) if relative else count(gaps, k) for k in range(n_gaps)]
    return frame.withColumn("features", F.array(*cells)).drop("_acts", "_gaps")


def with_stage(frame: DataFrame, model: StageModel) -> DataFrame:
    """Adds ``stages`` and ``stage``, the current one, of the prefix; what follows the cut is unknown."""
    rest = tuple(c for c in frame.columns if c not in ("user_id", "n", "hit", "acts", "gaps", "stages", "score"))
    decoded = assign(frame, model, end="ignore", keep=rest).drop("score")
    return decoded.withColumn("stage", F.coalesce(F.try_element_at("stages", F.lit(-1)).cast("int"), F.lit(1)))


def frequent_label(train: DataFrame) -> DataFrame:
    """The commonest label, the least one of ties."""
    return train.groupBy("label").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "label").limit(1).select(F.col("label").alias("guess"))


def _classify(train: DataFrame, test: DataFrame, strata: str | None) -> DataFrame:
    """Logistic regression over ``features``, apart for each stratum where it has users and labels enough, else the common one."""
    found = learn(train, [Task("label", "features", strata)], LEAST_USERS, REGULARISATION)[0]
    return guessed(test, {"guess": found}, ("user_id", "label")).select("user_id", F.col("label").alias("truth"), "guess")


def clustering(train: DataFrame, features: str, clusters: int, seed: int = 0) -> Callable[[DataFrame, str], DataFrame]:
    """Clusters of the training users; what is returned adds a column with the cluster of each row of a frame."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    vector = lambda f: f.withColumn("_point", array_to_vector(features))
    fitted = KMeans(k=clusters, seed=seed + 1, featuresCol="_point", predictionCol="_cluster").fit(vector(train))
    return lambda frame, name: fitted.transform(vector(frame)).drop("_point").withColumnRenamed("_cluster", name)


def stage_labels(model: StageModel, task: str, ahead: bool = False) -> Column:
    """The most probable label of the stage in column ``stage``, or of the next one mixed by the moves."""
    table = model.emit if task == "action" else model.wait
    if ahead:
        moves = model.move[:, :-1]
        table = (moves / np.maximum(moves.sum(axis=1, keepdims=True), 1e-300)) @ table
    return F.element_at(F.array(*[F.lit(str(int(x))) for x in table.argmax(axis=1)]), F.col("stage"))


def model_guess(test: DataFrame, model: StageModel, task: str, ahead: bool = False) -> DataFrame:
    """The most probable label of each user's current stage, or of its next one mixed by the moves."""
    return with_stage(test, model).select("user_id", F.col("label").alias("truth"), stage_labels(model, task, ahead).alias("guess"))


def predict(train: DataFrame, test: DataFrame, task: str, approach: str, model: StageModel | None = None, n_actions: int = 0, n_gaps: int = 0, clusters: int | None = None, seed: int = 0, relative: bool | None = None) -> DataFrame:
    """``user_id, truth, guess`` of the test users (task frames in, see ``task_frame``).

    ``clusters`` of the clustering approach are as many as the model's open stages, unless given.
    """
    relative = task != "reach" if relative is None else relative
    if approach == "random":
        labels = train.select("label").distinct().groupBy().agg(F.sort_array(F.collect_set("label")).alias("labels"))
        pick = F.element_at("labels", (mixed(F.col("user_id"), seed + 1) % F.size("labels") + 1).cast("int"))
        return test.crossJoin(F.broadcast(labels)).select("user_id", F.col("label").alias("truth"), pick.alias("guess"))
    if approach == "frequent":
        return test.crossJoin(F.broadcast(frequent_label(train))).select("user_id", F.col("label").alias("truth"), "guess")
    if approach in ("model", "model_ahead"):
        if task == "reach":
            raise ValueError("the model alone does not predict reachability")
        return model_guess(test, model, task, approach == "model_ahead")
    full = lambda f: features(f, n_actions, n_gaps, relative)
    if approach == "lr":
        return _classify(full(train), full(test), None)
    if approach == "model_lr":
        own = lambda f: features(with_stage(f, model), n_actions, n_gaps, relative, within=F.col("stage"))
        return _classify(own(train), own(test), "stage")
    if approach == "kmeans_lr":
        if clusters is None and model is None:
            raise ValueError("give clusters, or a model to take their number from")
        place = clustering(full(train), "features", clusters or model.spec.open, seed)
        return _classify(place(full(train), "cluster"), place(full(test), "cluster"), "cluster")
    raise ValueError(f"unknown approach {approach}")


def compare(seqs: DataFrame, model: StageModel, n_actions: int, n_gaps: int, clusters: int | None = None, seed: int = 0) -> list[tuple[str, str, str | None, str | None, int]]:
    """``task, approach, truth, guess, users`` of every approach in every task (see ``predict``), counted over the test users.

    The tasks share prefixes, stages, features and clusters, all of which are
    made once for each user and written, so that no later job plans their
    making again; all classifiers are trained together.
    """
    clusters = clusters or model.spec.open
    staged = split_users(with_stage(prefixes(seqs), model), seed)
    for name, relative, within in (("shares", True, None), ("counts", False, None), ("own_shares", True, F.col("stage")), ("own_counts", False, F.col("stage"))):
        staged = features(staged, n_actions, n_gaps, relative, within).withColumnRenamed("features", name)
    labels = [f"label_{t}" for t in TASKS]
    base, path = stored(staged.select("user_id", "half", "stage", *labels, "shares", "counts", "own_shares", "own_counts"), "staged")
    try:
        rows, train = base, base.where("half = 0")
        kind = {t: "counts" if t == "reach" else "shares" for t in TASKS}
        for name in ("shares", "counts"):
            rows = clustering(train, name, clusters, seed)(rows, f"{name}_cluster")
        wanted = {}
        for t in TASKS:
            wanted[t, "lr"] = Task(f"label_{t}", kind[t])
            wanted[t, "kmeans_lr"] = Task(f"label_{t}", kind[t], f"{kind[t]}_cluster")
            wanted[t, "model_lr"] = Task(f"label_{t}", f"own_{kind[t]}", "stage")
        found = learn(rows.where("half = 0"), list(wanted.values()), LEAST_USERS, REGULARISATION)
        told = guessed(rows.where("half = 1"), {f"{t}_{a}": c for (t, a), c in zip(wanted, found, strict=True)}, ("user_id", "stage", *labels))
        seen = {t: sorted((-n, v) for k, _, v, n in label_counts(train, [Task(x, "") for x in labels]) if TASKS[k] == t) for t in TASKS}
        text = lambda v: F.lit(v).cast("string")
        guess = {(t, a): F.col(f"{t}_{a}") for t, a in wanted}
        for t in TASKS:
            every = sorted(v for _, v in seen[t])
            guess[t, "random"] = F.element_at(F.array(*map(text, every)), (mixed(F.col("user_id"), seed + 1) % len(every) + 1).cast("int")) if every else text(None)
            guess[t, "frequent"] = text(seen[t][0][1] if every else None)
            if t != "reach":
                guess[t, "model"], guess[t, "model_ahead"] = stage_labels(model, t), stage_labels(model, t, True)
        cells = [F.struct(F.lit(t).alias("task"), F.lit(a).alias("approach"), F.col(f"label_{t}").alias("truth"), g.alias("guess")) for (t, a), g in guess.items()]
        cells = told.select(F.explode(F.array(*cells)).alias("c")).select("c.*").groupBy("task", "approach", "truth", "guess").agg(F.count("*").alias("users"))
        return [tuple(r) for r in cells.collect()]
    finally:
        delete(seqs.sparkSession, path)
