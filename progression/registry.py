"""Queries of the progression engine and their DuckDB counterparts."""

from __future__ import annotations

import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from progression.functions import oracles as o
from progression.operators import explain, measure, predict, relational
from progression.operators.decode import assign, assign_chunked, explode_assigned, path_score, scores_by_stage
from progression.operators.logs import DAY_EDGES, DEFAULT_EDGES, HOUR_EDGES, Milestone, cut_log, cut_users, gap_bin, never_started, ordered
from progression.operators.model import StageModel, StageSpec, first_moves
from progression.operators.pack import pack, unpack
from progression.operators.refit import collected, log_prior, refit, refit_frame
from progression.operators.seed import seed_assign, seed_model, seed_users
from progression.operators.simulate import simulate_for
from progression.operators.tally import round_counts, tally
from progression.operators.train import fit, fit_many, one_round
from progression.sources.adapters import events_log, orders_log, shipments_log, turns_log
from progression.sources.shared import delete, shared_dir, stored

EVENTS = ("click", "error", "purchase", "signup", "view")
TURNS = tuple(f"{r}-{b}" for r in ("assistant", "system", "user") for b in "lmsx")
#: Log, start, target, gap edges of the settings; conditions as (kind, arguments).
SETTINGS = {
    "connected": ("events", ("nth", "signup", 1), ("nth", "purchase", 12), HOUR_EDGES),
    "engaged": ("events", ("nth", "purchase", 3), ("active_weeks", 6, 3), HOUR_EDGES),
    "orders": ("orders", ("first",), ("total", 2_500_000), DAY_EDGES),
    "shipments": ("shipments", ("first",), ("total", 1000), DAY_EDGES),
    "turns": ("turns", ("first",), ("when", "seq = 5"), None),
    "first_signup": ("events", ("first",), ("nth", "signup", 1), HOUR_EDGES),
}
READERS = {"events": events_log, "orders": orders_log, "shipments": shipments_log, "turns": turns_log}


def by_rule(k: int, spec: StageSpec) -> StageModel:
    """A fixed model with well-separated probabilities, from a rule."""
    emit = np.array([[1.0 + ((5 * s + 3 * j + s * j) % 7) ** 2 / 3 for j in range(len(spec.actions))] for s in range(k)])
    wait = np.array([[1.0 + ((2 * s + 5 * d + s * d) % 6) ** 2 / 4 for d in range(max(1, spec.gaps))] for s in range(k)])
    move = first_moves(spec.stages, 0.3) * np.array([[1 + 0.1 * ((s + 2 * t) % 3) for t in range(k + 1)] for s in range(k)])
    norm = lambda x: np.round(x / x.sum(axis=1, keepdims=True), 9)
    return StageModel(spec, norm(emit), norm(wait), norm(move))


SPEC = StageSpec(stages=5, actions=EVENTS, gaps=7, seed_len=30)
MODEL = by_rule(4, SPEC)
TURN_SPEC = StageSpec(stages=4, actions=TURNS, gaps=0, seed_len=3)
TURN_MODEL = by_rule(3, TURN_SPEC)


def milestone(kind: str, *args) -> Milestone:
    return getattr(Milestone, kind)(*args)


def log_of(spark: SparkSession, d: str, name: str) -> DataFrame:
    return READERS[SETTINGS[name][0]](spark, d)


def steps_of(spark: SparkSession, d: str, name: str = "connected") -> DataFrame:
    _, start, target, edges = SETTINGS[name]
    return cut_log(log_of(spark, d, name), milestone(*start), milestone(*target), edges)


def users_of(spark: SparkSession, d: str, name: str = "connected") -> DataFrame:
    _, start, target, _ = SETTINGS[name]
    return cut_users(log_of(spark, d, name), milestone(*start), milestone(*target))


def seqs_of(spark: SparkSession, d: str, name: str = "connected", actions: tuple[str, ...] = EVENTS) -> DataFrame:
    return pack(steps_of(spark, d, name), actions)


def assigned_of(spark: SparkSession, d: str, strategy: str = "arrow", end: str = "observed") -> DataFrame:
    return assign(seqs_of(spark, d), MODEL, strategy, end)


def assigned_steps(spark: SparkSession, d: str) -> DataFrame:
    return explode_assigned(assigned_of(spark, d), EVENTS)


def ctes(name: str = "connected") -> list[str]:
    return o.cut_ctes(*SETTINGS[name])


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two training rounds on the event log at four stages; the three likeliest actions, gaps and moves of each."""
    spec = StageSpec(stages=4, actions=EVENTS, gaps=7, seed_len=10)
    model = fit(seqs_of(spark, sf_dir), spec, rounds=2).model
    parts = [explain.top_items(model, spark, k).select(F.lit(k).alias("kind"), "*") for k in ("emit", "wait", "move")]
    return parts[0].union(parts[1]).union(parts[2])


QUERIES: dict = {}
ORACLES: dict = {}


def add(name: str, query, oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLES[name] = oracle


DECODED = ctes() + o.decode_ctes(MODEL)
SEEDED = [*ctes(), o.seed_cte(5, 30)]
STEP = "user_id, pos, action, gap, hit, n"

# -- cutting, binning, packing -----------------------------------------------------------
for _name in ("connected", "engaged", "orders", "shipments"):
    add(f"cut_{_name}", lambda s, d, n=_name: steps_of(s, d, n).drop("ts"), o.sql(ctes(_name), f"SELECT {STEP} FROM steps"))
    add(f"users_{_name}", lambda s, d, n=_name: users_of(s, d, n), o.sql(ctes(_name), "SELECT user_id, n, hit FROM users"))
add("cut_turns", lambda s, d: steps_of(s, d, "turns").drop("ts"), o.sql(ctes("turns"), f"SELECT {STEP} FROM steps"))
add("empty_users", lambda s, d: users_of(s, d, "first_signup").where("n = 0"), o.sql(ctes("first_signup"), "SELECT user_id, n, hit FROM users WHERE n = 0"))
add("never_started", lambda s, d: never_started(events_log(s, d), Milestone.nth("signup", 12)), "SELECT user_id FROM events GROUP BY user_id HAVING count(*) FILTER (WHERE event_type = 'signup') < 12")
add(
    "active_weeks",
    lambda s, d: Milestone.active_weeks(4, 4).mark(events_log(s, d), "met").groupBy("user_id").agg(F.count_if("met").alias("records_after"), F.bool_or("met").alias("met")),
    o.sql(o.cut_ctes("events", ("first",), ("active_weeks", 4, 4), None), "SELECT user_id, count(*) FILTER (WHERE reached) AS records_after, bool_or(reached) AS met FROM went GROUP BY user_id"),
)


def _whole_gaps(s: SparkSession, d: str, edges: tuple[int, ...]) -> DataFrame:
    log = events_log(s, d)
    return log.withColumn("gap", gap_bin(F.unix_micros("ts") - F.unix_micros(F.lag("ts").over(ordered())), edges)).where("gap IS NOT NULL").groupBy("gap").agg(F.count("*").alias("n"))


def _whole_gaps_sql(edges: tuple[int, ...]) -> str:
    return o.sql(o.cut_ctes("events", ("first",), ("when", "false"), edges), "SELECT gap, count(*) AS n FROM steps WHERE gap IS NOT NULL GROUP BY gap")


add("gap_bins_default", lambda s, d: _whole_gaps(s, d, DEFAULT_EDGES), _whole_gaps_sql(DEFAULT_EDGES))
add("gap_bins_custom", lambda s, d: _whole_gaps(s, d, HOUR_EDGES), _whole_gaps_sql(HOUR_EDGES))
add("gap_histogram", lambda s, d: steps_of(s, d).groupBy("action", "gap").agg(F.count("*").alias("n")), o.sql(ctes(), "SELECT action, gap, count(*) AS n FROM steps GROUP BY ALL"))
add("packed_lengths", lambda s, d: seqs_of(s, d).select("user_id", "n", "hit", F.size("acts").alias("n_acts"), F.size("gaps").alias("n_gaps")), o.sql(ctes(), "SELECT user_id, n, hit, n AS n_acts, n AS n_gaps FROM users WHERE n > 0"))
add("unpack_roundtrip", lambda s, d: unpack(seqs_of(s, d), EVENTS), o.sql(ctes(), f"SELECT {STEP} FROM steps"))
add("duplicate_logs", lambda s, d: pack(steps_of(s, d, "turns"), TURNS).groupBy("acts", "hit").agg(F.count("*").alias("weight")).groupBy("weight").agg(F.count("*").alias("logs")), o.sql(ctes("turns"), "SELECT weight, count(*) AS logs FROM (SELECT p, hit, count(*) AS weight FROM (SELECT user_id, hit, string_agg(action, ',' ORDER BY pos) AS p FROM steps GROUP BY ALL) GROUP BY ALL) GROUP BY weight"))

# -- scores and paths --------------------------------------------------------------------
SCORE = "SELECT user_id, round(score, 6) AS score, string_agg(CAST(stage AS VARCHAR), ',' ORDER BY pos) AS stages FROM a JOIN scores USING (user_id) GROUP BY ALL"


def _shown(assigned: DataFrame) -> DataFrame:
    return assigned.select("user_id", F.round("score", 6).alias("score"), F.array_join("stages", ",").alias("stages"))


add("assign_events", lambda s, d: _shown(assigned_of(s, d)), o.sql(DECODED, SCORE))
add("assign_hof", lambda s, d: _shown(assigned_of(s, d, "hof")), o.sql(DECODED, SCORE))
add("assign_chunked", lambda s, d: _shown(assign_chunked(seqs_of(s, d), MODEL, chunk=7)), o.sql(DECODED, SCORE))
add("assign_ignore_end", lambda s, d: _shown(assigned_of(s, d, "arrow", "ignore")), o.sql(ctes() + o.decode_ctes(MODEL, end="ignore"), SCORE))
add("assign_bystage_score", lambda s, d: scores_by_stage(steps_of(s, d), MODEL).select("user_id", F.round("score", 6).alias("score")), o.sql(DECODED, "SELECT user_id, round(score, 6) AS score FROM scores"))
add("assign_bystage", lambda s, d: _shown(assigned_of(s, d, "bystage")), o.sql(DECODED, SCORE))
add(
    "assign_single",
    lambda s, d: _shown(assign(pack(steps_of(s, d).where("pos = 1").withColumn("n", F.lit(1)), EVENTS), MODEL)),
    o.sql([*ctes(), "one AS (SELECT user_id, pos, action, gap, hit, 1 AS n FROM steps WHERE pos = 1)", *o.decode_ctes(MODEL, "one")], SCORE),
)


def _enumerated() -> str:
    """All monotone paths of three stages, as two change points, scored and compared."""
    t = TURN_MODEL.logs()
    emit = "CASE stage " + " ".join(f"WHEN {s + 1} THEN CASE action " + " ".join(f"WHEN '{a}' THEN {o.double(x)}" for a, x in zip(TURNS, t["emit"][s], strict=True)) + " END" for s in range(3)) + " END"
    move = "CASE before * 10 + stage " + " ".join(f"WHEN {(s + 1) * 10 + q + 1} THEN {o.double(t['move'][s, q])}" for s in range(3) for q in range(s, 3)) + " END"
    end = lambda name: "CASE stage " + " ".join(f"WHEN {s + 1} THEN {o.double(t[name][s])}" for s in range(3)) + " END"
    return o.sql(
        [
            *ctes("turns"),
            "cand AS (SELECT u.user_id, x.i AS c1, y.i AS c2 FROM users u, range(0, 6) x(i), range(0, 6) y(i) WHERE u.n > 0 AND x.i <= y.i AND y.i <= u.n)",
            "placed AS (SELECT s.*, c1, c2, CASE WHEN pos <= c1 THEN 1 WHEN pos <= c2 THEN 2 ELSE 3 END AS stage FROM steps s JOIN cand USING (user_id))",
            "chain AS (SELECT *, coalesce(lag(stage) OVER (PARTITION BY user_id, c1, c2 ORDER BY pos), 1) AS before FROM placed)",
            f"scored AS (SELECT user_id, c1, c2, sum({emit} + {move} + CASE WHEN pos < n THEN 0e0 WHEN hit = 1 THEN {end('hit')} ELSE {end('miss')} END) AS score, string_agg(CAST(stage AS VARCHAR), ',' ORDER BY pos) AS stages FROM chain GROUP BY ALL)",
            "best AS (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY round(score, 9) DESC, c1 DESC, c2 DESC) AS k FROM scored)",
        ],
        "SELECT user_id, round(score, 6) AS score, stages FROM best WHERE k = 1",
    )


add("assign_conversations", lambda s, d: _shown(assign(pack(steps_of(s, d, "turns"), TURNS), TURN_MODEL)), _enumerated())


def _parts(s: SparkSession, d: str) -> DataFrame:
    out = path_score(seed_assign(steps_of(s, d), SPEC), MODEL)
    return out.select("user_id", *[F.round(c, 6).alias(c) for c in ("act", "gap_part", "move", "outcome", "total")])


_J = "JOIN model {x} ON {x}.kind = '{kind}' AND {x}.stage = {on} AND {x}.item = {item}"
add(
    "path_score_parts",
    _parts,
    o.sql(
        [*SEEDED, o.model_cte(MODEL), o.counts_cte()[0]],
        "SELECT user_id, round(sum(ln(e.p)), 6) AS act, round(sum(CASE WHEN pos > 1 THEN ln(w.p) ELSE 0 END), 6) AS gap_part, round(sum(ln(m.p)), 6) AS move,"
        " round(sum(CASE WHEN pos < n THEN 0 WHEN hit = 1 THEN ln(h.p) ELSE ln(1 - h.p) END), 6) AS outcome,"
        " round(sum(ln(e.p) + CASE WHEN pos > 1 THEN ln(w.p) ELSE 0 END + ln(m.p) + CASE WHEN pos < n THEN 0 WHEN hit = 1 THEN ln(h.p) ELSE ln(1 - h.p) END), 6) AS total FROM b "
        + _J.format(x="e", kind="emit", on="b.stage", item="b.action") + " LEFT " + _J.format(x="w", kind="wait", on="b.stage", item="CAST(b.gap AS VARCHAR)") + " "
        + _J.format(x="m", kind="move", on="b.before", item="CAST(b.stage AS VARCHAR)") + " " + _J.format(x="h", kind="move", on="b.stage", item="'5'") + " GROUP BY user_id",
    ),
)
add(
    "log_objective",
    lambda s, d: round_counts(seqs_of(s, d), [MODEL]).where("kind = 'score'").select(F.round(F.col("value") + F.lit(log_prior(MODEL)), 4).alias("objective")),
    o.sql([*DECODED, o.model_cte(MODEL)], "SELECT round((SELECT sum(score) FROM scores) + 0.1 * (SELECT sum(ln(p)) FROM model), 4) AS objective"),
)

# -- counts, refits, seeds ---------------------------------------------------------------
COUNTED = SEEDED + o.counts_cte()
MODELLED = COUNTED + o.refit_ctes(EVENTS, 7, 5)
for _q, _kind in (("actions", "act"), ("gaps", "gap"), ("moves", "move"), ("visits", "visit"), ("hits", "hit")):
    _items = _kind in ("act", "gap", "move")
    add(
        f"tally_{_q}",
        lambda s, d, k=_kind, i=_items: tally(seed_assign(steps_of(s, d), SPEC)).where(F.col("kind") == k).select("stage", *["item"] * i, "cnt"),
        o.sql(COUNTED, f"SELECT stage, {'item, ' if _items else ''}cnt FROM counts WHERE kind = '{_kind}'"),
    )
add(
    "tally_fused",
    lambda s, d: round_counts(seqs_of(s, d), [MODEL]).where("stage > 0").select("kind", "stage", "item", "cnt"),
    o.sql(DECODED + o.counts_cte(), "SELECT kind, stage, item, cnt FROM counts"),
)
add(
    "tally_with_empty",
    lambda s, d: tally(seed_assign(steps_of(s, d, "first_signup"), StageSpec(3, EVENTS, 7, seed_len=2)), users_of(s, d, "first_signup")),
    o.sql([*ctes("first_signup"), o.seed_cte(3, 2), *o.counts_cte(True)], "SELECT kind, stage, item, cnt FROM counts"),
)


def counted_model(steps: DataFrame) -> StageModel:
    """The model of the segment counts of a log's steps."""
    return refit(collected(tally(seed_assign(steps, SPEC))), SPEC)


def _refitted(s: SparkSession, d: str) -> DataFrame:
    return refit_frame(tally(seed_assign(steps_of(s, d), SPEC)), SPEC).withColumn("p", F.round("p", 6))


GAPS = [str(k) for k in range(7)]
add("refit_emit", lambda s, d: _refitted(s, d).where("kind = 'emit'").select("stage", "item", "p"), o.sql(COUNTED, o.share_sql("act", list(EVENTS), 5, 0.1)))
add("refit_wait", lambda s, d: _refitted(s, d).where("kind = 'wait'").select("stage", "item", "p"), o.sql(COUNTED, o.share_sql("gap", GAPS, 5, 0.1)))
add("refit_hit", lambda s, d: _refitted(s, d).where("kind = 'move' AND item = '5'").select("stage", "p"), o.sql(COUNTED, o.moves_sql(5, 0.1, True)))
add("refit_move", lambda s, d: _refitted(s, d).where("kind = 'move' AND item <> '5'").select("stage", "item", "p"), o.sql(COUNTED, o.moves_sql(5, 0.1, False)))
add("seed_users", lambda s, d: seed_users(users_of(s, d), SPEC).select("user_id", "n"), o.sql(ctes(), "SELECT user_id, n FROM users WHERE n >= 30"))
add("seed_assign", lambda s, d: seed_assign(steps_of(s, d), SPEC).select("user_id", "pos", "stage"), o.sql(SEEDED, "SELECT user_id, pos, stage FROM a"))


def _seeded(kind: str):
    return lambda s, d: seed_model(seqs_of(s, d), SPEC).frame(s).where(F.col("kind") == kind).select("stage", "item", F.round("p", 6).alias("p"))


add("seed_emit", _seeded("emit"), o.sql(COUNTED, o.share_sql("act", list(EVENTS), 5, 0.1)))
add("seed_wait", _seeded("wait"), o.sql(COUNTED, o.share_sql("gap", GAPS, 5, 0.1)))
add("seed_move", _seeded("move"), "SELECT CAST(s AS INTEGER) AS stage, CAST(t AS VARCHAR) AS item, round(power(0.5, t - s) / sum(power(0.5, t - s)) OVER (PARTITION BY s), 6) AS p FROM range(1, 5) a(s) JOIN range(1, 6) b(t) ON t >= s")
add(
    "refit_round",
    lambda s, d: one_round(seqs_of(s, d), [MODEL])[0][0].frame(s).where("kind = 'emit'").select("stage", "item", F.round("p", 6).alias("p")),
    o.sql(DECODED + o.counts_cte(), o.share_sql("act", list(EVENTS), 5, 0.1)),
)


# -- training ------------------------------------------------------------------------------
ROUNDS = 3


def _fit_history(s: SparkSession, d: str, name: str = "connected") -> DataFrame:
    """Objectives of the first rounds."""
    found = fit(seqs_of(s, d, name), SPEC, rounds=ROUNDS)
    return s.createDataFrame([(k + 1, round(float(v), 3)) for k, v in enumerate(found.history)], "round int, objective double")


def _history_sql(name: str) -> str:
    rounds = " UNION ALL ".join(f"SELECT {r} AS round, round(value, 3) AS objective FROM objective{r}" for r in range(1, ROUNDS + 1))
    return o.sql([*ctes(name), *o.trained_ctes(EVENTS, 7, 5, 30, ROUNDS)], rounds)


add("fit_two_rounds", lambda s, d: fit(seqs_of(s, d), SPEC, rounds=2).model.frame(s).withColumn("p", F.round("p", 6)), o.sql([*ctes(), *o.trained_ctes(EVENTS, 7, 5, 30, 2)], "SELECT kind, stage, item, round(p, 6) AS p FROM model2"))
add("fit_history", _fit_history, _history_sql("connected"))
add("fit_history_engaged", lambda s, d: _fit_history(s, d, "engaged"), _history_sql("engaged"))
add("simulate_rows", lambda s, d: simulate_for(users_of(s, d).select("user_id"), counted_model(steps_of(s, d)), max_len=60, seed=7).select("user_id", "n", "hit", F.array_join("truth", ",").alias("truth")))


def _roundtrip(s: SparkSession, d: str) -> DataFrame:
    path = f"{shared_dir(s)}/model-{uuid.uuid4().hex}"
    counted_model(steps_of(s, d)).write(s, path)
    try:
        return StageModel.read(s, path).frame(s).withColumn("p", F.round("p", 6))
    finally:
        delete(s, path)


add("model_roundtrip", _roundtrip, o.sql(MODELLED, "SELECT kind, CAST(stage AS INTEGER) AS stage, item, round(p, 6) AS p FROM model"))

# -- description ---------------------------------------------------------------------------
BAND = "CAST(CASE WHEN p >= 0.8 THEN 4 WHEN p >= 0.6 THEN 3 WHEN p >= 0.3 THEN 2 WHEN p >= 0.1 THEN 1 ELSE 0 END AS INTEGER)"
for _q, _kind in (("actions", "emit"), ("gaps", "wait"), ("moves", "move")):
    add(
        f"top_{_q}",
        lambda s, d, k=_kind: explain.top_items(counted_model(steps_of(s, d)), s, k),
        o.sql(MODELLED, f"SELECT CAST(stage AS INTEGER) AS stage, CAST(place AS INTEGER) AS place, item, round(p, 6) AS p, {BAND} AS marks FROM (SELECT *, row_number() OVER (PARTITION BY stage ORDER BY p DESC, item) AS place FROM model WHERE kind = '{_kind}') WHERE place <= 3"),
    )
add("bands", lambda s, d: counted_model(steps_of(s, d)).frame(s).groupBy("kind", explain.band(F.col("p")).alias("marks")).agg(F.count("*").alias("n")), o.sql(MODELLED, f"SELECT kind, {BAND} AS marks, count(*) AS n FROM model GROUP BY ALL"))
add(
    "skip_rate",
    lambda s, d: explain.skip_rate(assigned_of(s, d), 4),
    o.sql(
        [*DECODED, "v AS (SELECT user_id, max(hit) AS hit, max(stage) AS last, list_distinct(list(stage)) AS st FROM a GROUP BY user_id)", "r AS (SELECT CAST(s AS INTEGER) AS stage, last > s OR hit = 1 AS past, list_contains(st, s) AS inside FROM v, range(1, 5) q(s))"],
        "SELECT stage, count(*) FILTER (WHERE past OR inside) AS passed, count(*) FILTER (WHERE past AND NOT inside) AS skipped, round(count(*) FILTER (WHERE past AND NOT inside) / count(*) FILTER (WHERE past OR inside), 6) AS rate FROM r GROUP BY stage",
    ),
)
add(
    "top_paths",
    lambda s, d: explain.paths(assigned_of(s, d)),
    o.sql([*DECODED, "v AS (SELECT user_id, max(hit) AS hit, array_to_string(list_sort(list_distinct(list(stage))), '>') AS path FROM a GROUP BY user_id)"], "SELECT path, count(*) AS users, CAST(sum(hit) AS BIGINT) AS hits, round(sum(hit) / count(*), 6) AS share FROM v GROUP BY path"),
)
add(
    "discriminative",
    lambda s, d: explain.discriminative(assigned_of(s, d), 5, anchor=4, top=None),
    o.sql(
        [*DECODED, "v AS (SELECT user_id, max(hit) AS hit, bit_or(1 << stage) AS mask FROM a GROUP BY user_id)", "w AS (SELECT subset, hit, (mask & subset) = subset AS whole FROM v, (VALUES (4), (8), (12)) q(subset) WHERE (mask >> 4) & 1 = 1)",
         "z AS (SELECT subset, count(*) FILTER (WHERE whole) AS with_all, count(*) FILTER (WHERE NOT whole) AS without, coalesce(sum(hit) FILTER (WHERE whole), 0) AS h1, coalesce(sum(hit) FILTER (WHERE NOT whole), 0) AS h0 FROM w GROUP BY subset)"],
        "SELECT CAST(subset AS INTEGER) AS subset, CASE WHEN with_all > 0 AND without > 0 AND h0 > 0 THEN round((h1 / with_all) / (h0 / without), 6) END AS score, with_all, without FROM z",
    ),
)
add("dwell", lambda s, d: explain.dwell(assigned_steps(s, d)), o.sql(DECODED, "SELECT stage, count(*) AS users, CAST(sum(k) AS BIGINT) AS actions, round(avg(k), 6) AS mean_actions, max(k) AS longest FROM (SELECT user_id, stage, count(*) AS k FROM a GROUP BY ALL) GROUP BY stage"))
add("occupancy", lambda s, d: explain.occupancy(assigned_of(s, d)), o.sql(DECODED, "SELECT stage, count(*) AS actions, round(count(*) / sum(count(*)) OVER (), 6) AS share, count(DISTINCT user_id) AS users FROM a GROUP BY stage"))
add(
    "dwell_time",
    lambda s, d: explain.dwell_time(assigned_steps(s, d).select("user_id", "pos", "stage").join(steps_of(s, d), ["user_id", "pos"])),
    o.sql(
        [*DECODED, "i AS (SELECT a.user_id, a.stage, epoch_us(max(ts)) - epoch_us(min(ts)) AS t FROM a JOIN inside USING (user_id, pos) GROUP BY ALL)"],
        "SELECT stage, count(*) AS users, round(sum(t / 1000000), 3) AS seconds, round(avg(t / 1000000), 3) AS mean_seconds, round(max(t / 1000000), 3) AS longest FROM i GROUP BY stage",
    ),
)
add("stage_flow", lambda s, d: explain.flow(assigned_steps(s, d)), o.sql(DECODED + o.counts_cte()[:1], "SELECT before AS from_stage, stage AS to_stage, count(*) AS moves FROM b GROUP BY ALL"))
add(
    "cohort_segment",
    lambda s, d: _cohort(s, d, "c_mktsegment"),
    o.sql([*ctes("orders"), o.seed_cte(4, 3)], "SELECT c_mktsegment AS cohort, stage, count(*) AS n, count(DISTINCT user_id) AS users FROM a JOIN customer ON c_custkey = user_id GROUP BY ALL"),
)
add(
    "cohort_region",
    lambda s, d: _cohort(s, d, "r_name"),
    o.sql([*ctes("orders"), o.seed_cte(4, 3)], "SELECT r_name AS cohort, stage, count(*) AS n, count(DISTINCT user_id) AS users FROM a JOIN customer ON c_custkey = user_id JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL"),
)


def _cohort(s: SparkSession, d: str, column: str) -> DataFrame:
    from progression.sources.adapters import read_table

    staged = seed_assign(steps_of(s, d, "orders"), StageSpec(4, ("x",), 6, seed_len=3))
    people = read_table(s, d, "customer").join(F.broadcast(read_table(s, d, "nation").join(read_table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))), F.col("c_nationkey") == F.col("n_nationkey"))
    return staged.join(people, F.col("user_id") == F.col("c_custkey")).groupBy(F.col(column).alias("cohort"), "stage").agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"))


# -- prediction ----------------------------------------------------------------------------
MIX = "((((user_id % 1000003) + 1000003) % 1000003 * 2654435761 + {k} * 40503 + 12345) % 1000003)"
HALF = f"CAST(({MIX.format(k=0)} // 7) % 2 AS INTEGER)"
CODE = "CAST(list_position([" + ", ".join(f"'{a}'" for a in EVENTS) + "], action) - 1 AS VARCHAR)"
LABEL = {
    "action": f"max(CASE WHEN pos = n // 2 + 1 THEN {CODE} END)",
    "gap": "max(CASE WHEN pos = n // 2 + 1 THEN CAST(gap AS VARCHAR) END)",
    "reach": "CAST(CAST(hit = 1 AND n - n // 2 <= 20 AS INTEGER) AS VARCHAR)",
}


def _tasks(task: str) -> list[str]:
    return [*ctes(), f"task AS (SELECT user_id, CAST(n // 2 AS INTEGER) AS cut, {LABEL[task]} AS label, {HALF} AS half FROM steps WHERE n >= 2 GROUP BY user_id, n, hit)"]


def _frames(s: SparkSession, d: str, task: str) -> tuple[DataFrame, DataFrame]:
    both = predict.split_users(predict.task_frame(seqs_of(s, d), task))
    return both.where("half = 0"), both.where("half = 1")


def _learnt(s: SparkSession, d: str, name: str = "connected") -> StageModel:
    """A model of the training half of the users, trained until it settles."""
    return fit(predict.split_users(seqs_of(s, d, name)).where("half = 0").drop("half"), SPEC).model


def _predicted(task: str, approach: str, model: StageModel | None = MODEL):
    def run(s: SparkSession, d: str) -> DataFrame:
        train, test = _frames(s, d, task)
        model_here = _learnt(s, d) if approach == "model_lr" else model
        return predict.predict(train, test, task, approach, model_here, len(EVENTS), 7, clusters=SPEC.open).select("user_id", "truth", "guess")

    return run


FREQUENT = "g AS (SELECT label AS guess FROM task WHERE half = 0 GROUP BY label ORDER BY count(*) DESC, label LIMIT 1)"
GUESSED = "SELECT user_id, label AS truth, guess FROM task, g WHERE half = 1"
for _t in predict.TASKS:
    add({"action": "task_next_action", "gap": "task_next_gap", "reach": "task_reach"}[_t], lambda s, d, t=_t: predict.task_frame(seqs_of(s, d), t).select("user_id", "cut", "label"), o.sql(_tasks(_t), "SELECT user_id, cut, label FROM task"))
    add(f"base_frequent_{_t}", _predicted(_t, "frequent"), o.sql([*_tasks(_t), FREQUENT], GUESSED))
    add(f"pred_lr_{_t}", _predicted(_t, "lr"))
    add(f"pred_kmeans_lr_{_t}", _predicted(_t, "kmeans_lr"))
    add(f"pred_model_lr_{_t}", _predicted(_t, "model_lr"))
add("split_users", lambda s, d: predict.split_users(users_of(s, d)).select("user_id", "half"), o.sql(ctes(), f"SELECT user_id, {HALF} AS half FROM users"))
add(
    "base_random",
    _predicted("action", "random"),
    o.sql([*_tasks("action"), "l AS (SELECT list_sort(list(DISTINCT label)) AS labels FROM task WHERE half = 0)"], f"SELECT user_id, label AS truth, labels[CAST({MIX.format(k=1)} % len(labels) + 1 AS INTEGER)] AS guess FROM task, l WHERE half = 1"),
)
PREFIX = "pre AS (SELECT user_id, pos, action, gap, hit, CAST(n // 2 AS INTEGER) AS n FROM steps WHERE n >= 2 AND pos <= n // 2)"


def _model_sql(task: str, ahead: bool = False) -> str:
    table = MODEL.emit if task == "action" else MODEL.wait
    if ahead:
        table = (MODEL.move[:, :-1] / MODEL.move[:, :-1].sum(axis=1, keepdims=True)) @ table
    best = ", ".join(f"'{int(x)}'" for x in table.argmax(axis=1))
    return o.sql([*_tasks(task), PREFIX, *o.decode_ctes(MODEL, "pre", "ignore")], f"SELECT user_id, label AS truth, [{best}][stage] AS guess FROM a JOIN task USING (user_id) WHERE half = 1 AND pos = n")


for _t in ("action", "gap"):
    add(f"pred_model_{_t}", _predicted(_t, "model"), _model_sql(_t))
    add(f"pred_model_ahead_{_t}", _predicted(_t, "model_ahead"), _model_sql(_t, True))


def _feature_rows(frame: DataFrame) -> DataFrame:
    return frame.select("user_id", *[F.round(F.col("features")[k], 6).alias(f"f{k}") for k in range(12)])


def _feature_sql(relative: bool, source: str, where: str = "true") -> str:
    acts = [f"count(*) FILTER (WHERE {where} AND action = '{a}')" + (f" / greatest(count(*) FILTER (WHERE {where}), 1)" if relative else "") for a in EVENTS]
    gaps = [f"count(*) FILTER (WHERE {where} AND pos > 1 AND gap = {k})" + (f" / greatest(count(*) FILTER (WHERE {where} AND pos > 1 AND gap IS NOT NULL), 1)" if relative else "") for k in range(7)]
    return "SELECT user_id, " + ", ".join(f"round(CAST({c} AS DOUBLE), 6) AS f{k}" for k, c in enumerate(acts + gaps)) + f" FROM {source} GROUP BY user_id"


add("features_rel", lambda s, d: _feature_rows(predict.features(predict.task_frame(seqs_of(s, d), "action"), 5, 7, True)), o.sql([*ctes(), PREFIX], _feature_sql(True, "pre")))
add("features_abs", lambda s, d: _feature_rows(predict.features(predict.task_frame(seqs_of(s, d), "reach"), 5, 7, False)), o.sql([*ctes(), PREFIX], _feature_sql(False, "pre")))
add(
    "stage_features",
    lambda s, d: _feature_rows(predict.features(predict.with_stage(predict.task_frame(seqs_of(s, d), "action"), MODEL), 5, 7, False, within=F.col("stage"))),
    o.sql([*ctes(), PREFIX, *o.decode_ctes(MODEL, "pre", "ignore"), "c AS (SELECT *, max(stage) OVER (PARTITION BY user_id) AS own FROM a)"], _feature_sql(False, "c", "stage = own")),
)

# -- measures ------------------------------------------------------------------------------
add("accuracy", lambda s, d: measure.accuracy(_predicted("action", "model")(s, d)), o.sql([f"p AS ({_model_sql('action')})"], "SELECT count(*) AS users, round(avg(CAST(coalesce(truth = guess, false) AS INTEGER)), 6) AS accuracy FROM p"))
add(
    "weighted_f1",
    lambda s, d: measure.weighted_f1(_predicted("action", "model")(s, d)),
    o.sql([f"p AS ({_model_sql('action')})", "l AS (SELECT truth AS label, count(*) AS n, count(*) FILTER (WHERE truth = guess) AS tp FROM p GROUP BY truth)", "g AS (SELECT guess AS label, count(*) AS m FROM p GROUP BY guess)"], "SELECT round(sum(2 * tp / (n + coalesce(m, 0)) * n) / sum(n), 6) AS weighted_f1 FROM l LEFT JOIN g USING (label)"),
)


def _halves_cosine(s: SparkSession, d: str) -> DataFrame:
    """How alike the models of the two halves of the users are."""
    both = predict.split_users(steps_of(s, d))
    one, two = (counted_model(both.where(F.col("half") == k).drop("half")).frame(s) for k in (0, 1))
    return measure.cosine_frame(one, two)


_HALVES = [x for k in (0, 1) for x in (f"a{k} AS (SELECT * FROM a WHERE {HALF} = {k})", *o.counts_cte(tag=str(k)), *o.refit_ctes(EVENTS, 7, 5, tag=str(k)))]
add("cosine", _halves_cosine, o.sql([*SEEDED, *_HALVES], "SELECT kind, CAST(stage AS INTEGER) AS stage, round(sum(m.p * t.p) / sqrt(sum(m.p * m.p) * sum(t.p * t.p)), 6) AS cosine FROM model0 m JOIN model1 t USING (kind, stage, item) GROUP BY ALL"))
add(
    "stage_accuracy",
    lambda s, d: measure.stage_accuracy(assigned_steps(s, d), seed_assign(steps_of(s, d), SPEC)),
    o.sql([*DECODED, f"t AS (SELECT user_id, pos, CAST(1 + ((pos - 1) * 4) // n AS INTEGER) AS true_stage FROM steps WHERE n >= 30)"], "SELECT count(*) AS positions, round(avg(CAST(stage = true_stage AS INTEGER)), 6) AS stage_accuracy FROM a JOIN t USING (user_id, pos)"),
)

# -- the experiments on the given logs -----------------------------------------------------
#: Sizes of the descriptive study: eight stages, seeding users of 30 actions.
STUDY = StageSpec(stages=8, actions=EVENTS, gaps=7, seed_len=30)


def studied(s: SparkSession, d: str, name: str) -> tuple[DataFrame, StageModel]:
    """Packed users of a setting and the model trained on all of them until it settles."""
    seqs = seqs_of(s, d, name)
    return seqs, fit(seqs, STUDY).model


def _stage_table(s: SparkSession, d: str, name: str) -> DataFrame:
    """The three likeliest actions, gaps and moves of every stage."""
    model = studied(s, d, name)[1]
    parts = [explain.top_items(model, s, k).select(F.lit(k).alias("kind"), "*") for k in ("emit", "wait", "move")]
    return parts[0].union(parts[1]).union(parts[2])


def _prediction_table(s: SparkSession, d: str, name: str) -> DataFrame:
    """Accuracy and weighted F1 of every approach in every task; one half of the users trains model and classifiers, the other tests."""
    logs, path = stored(seqs_of(s, d, name), "logs")
    try:
        model = fit(predict.split_users(logs).where("half = 0").drop("half"), SPEC).model
        cells = predict.compare(logs, model, len(EVENTS), 7)
    finally:
        delete(s, path)
    cells = s.createDataFrame(cells, "task string, approach string, truth string, guess string, n long")
    every = [(t, a) for t in predict.TASKS for a in predict.APPROACHES if t != "reach" or a not in ("model", "model_ahead")]
    by = ("task", "approach")
    rows = s.createDataFrame([(k, *x) for k, x in enumerate(every)], "place int, task string, approach string")
    rows = rows.join(measure.accuracy(cells, by, "n"), list(by), "left").join(measure.weighted_f1(cells, by, "n"), list(by), "left").fillna(0, ["users"])
    return rows.orderBy("place").select(*by, "users", "accuracy", "weighted_f1")


def _convergence(s: SparkSession, d: str, name: str) -> DataFrame:
    """Rounds until training settles, and the last objective, by number of stages."""
    seqs = seqs_of(s, d, name)
    specs = [StageSpec(stages=k, actions=EVENTS, gaps=7, seed_len=30) for k in (5, 10, 15, 20)]
    found = fit_many(seqs, specs)
    return s.createDataFrame([(x.stages, r.rounds, float(r.history[0]), float(r.history[-1]), r.stop_reason) for x, r in zip(specs, found, strict=True)], "stages int, rounds int, first double, last double, stop_reason string")


for _name in ("connected", "engaged"):
    add(f"stages_{_name}", lambda s, d, n=_name: _stage_table(s, d, n))
    add(f"skip_{_name}", lambda s, d, n=_name: explain.skip_rate(assign(*studied(s, d, n)), STUDY.open).orderBy(F.col("rate").desc_nulls_last(), "stage"))
    add(f"discriminative_{_name}", lambda s, d, n=_name: explain.discriminative(assign(*studied(s, d, n)), STUDY.stages))
    add(f"prediction_{_name}", lambda s, d, n=_name: _prediction_table(s, d, n))
    add(f"convergence_{_name}", lambda s, d, n=_name: _convergence(s, d, n))

QUERIES |= relational.QUERIES
ORACLES |= relational.ORACLES
