"""Times the headline queries; prints one JSON line.

``BENCH_SF_DIR`` is the table folder (default /root/testdata/sf0.1),
``BENCH_CPUS`` the local cores. Beside the queries, ``scale`` has the time of a
training round over simulated logs (ten actions, ten gap bins, ten stages):
growing by users at 1000 actions each and by actions at a fixed number of
users, log-log slopes of both, actions a second and core, the speed-up by
tasks at a time, the ratio of a round of ``fit`` from disk to one over cached
users, what is cached, the largest worker, and rounds until training settles
on the event log by number of stages.
"""

from __future__ import annotations

import json
import math
import os
import sys
import time
from pathlib import Path

ROOT = Path(__file__).resolve().parent
sys.path.insert(0, str(ROOT))
os.environ["PYTHONPATH"] = f"{ROOT}:{os.environ.get('PYTHONPATH', '')}"

from pyspark.sql import SparkSession  # noqa: E402

from progression import registry  # noqa: E402
from progression.operators import measure  # noqa: E402
from progression.operators.model import StageModel, StageSpec, random_model  # noqa: E402
from progression.operators.simulate import simulate  # noqa: E402
from progression.operators.tally import round_counts  # noqa: E402
from progression.operators.train import one_round, prepared  # noqa: E402

HEADLINE = ("cut_connected", "cut_engaged", "cut_shipments", "assign_events", "tally_fused", "refit_round", "fit_two_rounds", "fit_history", "discriminative", "skip_rate", "pred_model_action", "task_reach", "features_rel", "agg_cube", "win_range_7d", "asof_last_click", "join_interval", "session_30m")


def timed(action) -> float:
    began = time.perf_counter()
    action()
    return time.perf_counter() - began


SIZES = (4_000_000, 16_000_000, 50_000_000)


def round_of(spark: SparkSession, model: StageModel, users: int, length: int, parts: int, repeats: int = 2) -> float:
    """Seconds of one training round over cached users, the better of some; the plan and the workers are warm."""
    data = simulate(spark, model, users, fixed_len=length, seed=1, partitions=parts).drop("truth").cache()
    data.count()
    run = lambda: round_counts(data, [model]).collect()
    run()
    sec = min(timed(run) for _ in range(repeats))
    data.unpersist(True)
    return sec


def slope(points: list[tuple[int, float]]) -> float:
    """Log-log slope between the last two sizes."""
    (n0, s0), (n1, s1) = points[-2:]
    return round(math.log(s1 / s0) / math.log(n1 / n0), 3)


def scale(spark: SparkSession, cpus: int, folder: str) -> dict:
    """Time of one round over growing logs, by cores, from memory and from disk."""
    spec = StageSpec(10, tuple(f"a{k}" for k in range(10)), 10)
    model = random_model(spec, 1)
    by_users = [(n, round_of(spark, model, n // 1000, 1000, 4 * cpus)) for n in SIZES]
    by_length = [(n, round_of(spark, model, 2000, n // 2000, 4 * cpus)) for n in SIZES]
    out: dict = {"round_sec": {str(n): round(s, 3) for n, s in by_users}, "slope": slope(by_users)}
    out |= {"round_sec_by_length": {str(n): round(s, 3) for n, s in by_length}, "slope_by_length": slope(by_length)}
    out["actions_per_sec_core"] = round(SIZES[-1] / by_users[-1][1] / cpus)
    tasks = [c for c in (1, 2, 4, 8) if c <= cpus]
    by_tasks = {c: round_of(spark, model, 8000, 1000, c) for c in tasks}
    out["speed_up"] = {str(c): round(by_tasks[1] / by_tasks[c], 2) for c in tasks}
    data = simulate(spark, model, SIZES[1] // 1000, fixed_len=1000, seed=1, partitions=4 * cpus).drop("truth")
    seconds = {}
    for storage in ("memory", "disk"):
        with prepared(data, storage) as kept:
            one_round(kept, [model])
            seconds[storage] = min(timed(lambda k=kept: one_round(k, [model])) for _ in range(2))
            out[f"{storage}_cached_mb"] = round(measure.cached_mb(spark), 1)
            out[f"{storage}_worker_mb"] = round(max(r["peak_mb"] for r in measure.worker_peaks(kept, model).collect()), 1)
    out["disk_over_memory"] = round(seconds["disk"] / seconds["memory"], 3)
    out["rounds_to_settle"] = {str(r["stages"]): r["rounds"] for r in registry.QUERIES["convergence_connected"](spark, folder).collect()}
    return out


def main() -> None:
    folder = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = int(os.environ.get("BENCH_CPUS", "4"))
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.driver.memory", "8g")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    # Code is compiled and workers are started before the clock runs.
    for name in ("cut_connected", "assign_events"):
        registry.QUERIES[name](spark, folder).write.format("noop").mode("overwrite").save()
    seconds = {}
    for name in HEADLINE:
        seconds[name] = round(timed(lambda n=name: registry.QUERIES[n](spark, folder).write.format("noop").mode("overwrite").save()), 3)
    print(json.dumps({"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(folder).name, "scale": scale(spark, cpus, folder)}))


if __name__ == "__main__":
    main()
