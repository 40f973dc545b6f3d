"""DuckDB SQL for the progression queries, assembled from common table expressions."""

from __future__ import annotations

from progression.operators.model import StageModel

#: Columns of ``lineitem`` that order a customer's shipments within a day.
_LINE_TIE = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus"
LOGS = {
    "events": "SELECT user_id, event_id AS seq, ts, event_type AS action, value AS amount FROM events",
    "orders": "SELECT o_custkey AS user_id, o_orderkey AS seq, o_orderdate AS ts, o_orderpriority AS action, o_totalprice AS amount FROM orders",
    "shipments": f"SELECT o_custkey AS user_id, row_number() OVER (PARTITION BY o_custkey ORDER BY l_shipdate, {_LINE_TIE}) AS seq, l_shipdate AS ts, p_brand AS action, l_quantity AS amount"
    " FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey",
    "turns": "SELECT conv_id AS user_id, turn AS seq, CAST(NULL AS TIMESTAMP) AS ts, concat(role, '-', CASE WHEN length(text) <= 160 THEN 's' WHEN length(text) <= 300 THEN 'm' WHEN length(text) <= 800 THEN 'l' ELSE 'x' END) AS action, CAST(NULL AS DOUBLE) AS amount FROM conversations",
}
_W = "(PARTITION BY user_id ORDER BY ts, seq ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"


def double(x: float) -> str:
    """A number as a DOUBLE literal (a plain one would be a decimal)."""
    text = repr(float(x))
    return text if "e" in text else f"{text}e0"


def milestone_sql(kind: str, *args) -> str:
    """The running condition of a milestone."""
    if kind == "first":
        return "true"
    if kind == "nth":
        return f"count(*) FILTER (WHERE action = '{args[0]}') OVER {_W} >= {args[1]}"
    if kind == "total":
        return f"coalesce(round(sum(amount) OVER {_W}, 4) >= {args[0]}, false)"
    if kind == "when":
        return f"coalesce(bool_or({args[0]}) OVER {_W}, false)"
    if kind == "active_weeks":
        return f"count(*) FILTER (WHERE full_day) OVER {_W} >= {args[1]}"
    raise ValueError(kind)


def cut_ctes(log: str, start: tuple, target: tuple, edges: tuple[int, ...] | None) -> list[str]:
    """CTEs up to ``users`` (user_id, n, hit) and ``steps`` (user_id, pos, action, gap, hit, n)."""
    marked = "begun"
    out = [f"log AS ({LOGS[log]})", f"begun0 AS (SELECT *, {milestone_sql(*start)} AS b FROM log)", "begun AS (SELECT * EXCLUDE (b) FROM begun0 WHERE b)"]
    if target[0] == "active_weeks":
        out += [
            "days AS (SELECT *, date_trunc('week', ts) AS wk, coalesce(CAST(ts AS DATE) <> lag(CAST(ts AS DATE)) OVER (PARTITION BY user_id ORDER BY ts, seq), true) AS nd FROM begun)",
            f"weeks AS (SELECT *, nd AND count(*) FILTER (WHERE nd) OVER (PARTITION BY user_id, wk ORDER BY ts, seq ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) = {target[1]} AS full_day FROM days)",
        ]
        marked = "weeks"
    micros = "epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, seq))"
    gap = "CAST(NULL AS INTEGER)"
    if edges:
        gap = "CASE WHEN g IS NULL THEN NULL " + " ".join(f"WHEN g <= {e * 1_000_000} THEN {k}" for k, e in enumerate(edges)) + f" ELSE {len(edges)} END"
    out += [
        f"went AS (SELECT *, {milestone_sql(*target)} AS reached, row_number() OVER (PARTITION BY user_id ORDER BY ts, seq) AS pos FROM {marked})",
        "users AS (SELECT user_id, CAST(count(*) FILTER (WHERE NOT reached) AS INTEGER) AS n, max(CAST(reached AS INTEGER)) AS hit FROM went GROUP BY user_id)",
        f"inside AS (SELECT user_id, CAST(pos AS INTEGER) AS pos, ts, seq, action, {micros} AS g FROM went WHERE NOT reached)",
        f"steps AS (SELECT user_id, pos, action, {gap} AS gap, hit, n FROM inside JOIN users USING (user_id))",
    ]
    return out


def seed_cte(stages: int, seed_len: int) -> str:
    """``a``: steps of seeding users with segment stages."""
    return f"a AS (SELECT *, CAST(1 + ((pos - 1) * {stages - 1}) // n AS INTEGER) AS stage FROM steps WHERE n >= {seed_len})"


def model_cte(model: StageModel, name: str = "model") -> str:
    """A literal model in long form."""
    rows = ", ".join(f"('{k}', {s}, '{i}', CAST({p!r} AS DOUBLE))" for k, s, i, p in model.rows())
    return f"{name}(kind, stage, item, p) AS (VALUES {rows})"


def decode_ctes(model: StageModel, steps: str = "steps", end: str = "observed") -> list[str]:
    """Recursive CTEs: ``f`` suffix scores per position, ``path`` (user_id, pos, stage), ``scores`` (user_id, score), ``a`` assigned steps."""
    k = model.spec.open
    t = model.logs()
    lit = double
    by_item = lambda column, row, names: f"CASE {column} " + " ".join(f"WHEN {n} THEN {lit(x)}" for n, x in zip(names, row, strict=True)) + " END"
    acts = [f"'{a}'" for a in model.spec.actions]
    obs = []
    for s in range(k):
        wait = by_item("gap", t["wait"][s], range(t["wait"].shape[1]))
        obs.append(f"{by_item('action', t['emit'][s], acts)} + CASE WHEN pos = 1 OR gap IS NULL THEN 0e0 ELSE {wait} END AS o{s}")
    fin = [("0e0" if end == "ignore" else f"CASE WHEN hit = 1 THEN {lit(t['hit'][s])} ELSE {lit(t['miss'][s])} END") for s in range(k)]
    on = lambda s, f: [f"{lit(t['move'][s, to])} + {f}f{to}" for to in range(s, k)]
    best = lambda s, f: f"greatest({', '.join(on(s, f))})"

    def pick(s: int, f: str) -> str:
        c = on(s, f)
        whens = [f"WHEN {c[i]} >= greatest({', '.join(c[i + 1:])}) THEN {s + i + 1}" for i in range(len(c) - 1)]
        return f"CASE {' '.join(whens)} ELSE {k} END" if whens else str(k)

    return [
        f"obs AS (SELECT user_id, pos, n, hit, {', '.join(obs)} FROM {steps})",
        f"f AS (SELECT user_id, pos, {', '.join(f'o{s} + {fin[s]} AS f{s}' for s in range(k))}, {', '.join(f'0 AS h{s}' for s in range(k))} FROM obs WHERE pos = n"
        f" UNION ALL SELECT obs.user_id, obs.pos, {', '.join(f'o{s} + {best(s, chr(102) + chr(46))}' for s in range(k))}, {', '.join(pick(s, 'f.') for s in range(k))} FROM f JOIN obs ON obs.user_id = f.user_id AND obs.pos = f.pos - 1)",
        f"scores AS (SELECT user_id, {best(0, '')} AS score FROM f WHERE pos = 1)",
        f"path AS (SELECT user_id, pos, {pick(0, '')} AS stage FROM f WHERE pos = 1 UNION ALL SELECT f.user_id, f.pos + 1, CASE path.stage {' '.join(f'WHEN {s + 1} THEN f.h{s}' for s in range(k))} END FROM path JOIN f ON f.user_id = path.user_id AND f.pos = path.pos JOIN {steps} z ON z.user_id = f.user_id AND z.pos = f.pos AND f.pos < z.n)",
        f"a AS (SELECT s.*, CAST(path.stage AS INTEGER) AS stage FROM {steps} s JOIN path ON s.user_id = path.user_id AND s.pos = path.pos)",
    ]


def counts_cte(with_empty: bool = False, tag: str = "") -> list[str]:
    """``counts`` (kind, stage, item, cnt) of ``a``; ``tag`` lengthens all three names."""
    rows = [
        f"SELECT 'act' AS kind, stage, action AS item FROM b{tag}",
        f"SELECT 'gap', stage, CAST(gap AS VARCHAR) FROM b{tag} WHERE pos > 1 AND gap IS NOT NULL",
        f"SELECT 'move', before, CAST(stage AS VARCHAR) FROM b{tag}",
        f"SELECT 'visit', stage, NULL FROM b{tag}",
        f"SELECT 'visit', 1, NULL FROM b{tag} WHERE pos = 1",
        f"SELECT 'hit', stage, NULL FROM b{tag} WHERE pos = n AND hit = 1",
    ]
    if with_empty:
        rows += ["SELECT 'visit', 1, NULL FROM users WHERE n = 0", "SELECT 'hit', 1, NULL FROM users WHERE n = 0 AND hit = 1"]
    return [
        f"b{tag} AS (SELECT *, CAST(coalesce(lag(stage) OVER (PARTITION BY user_id ORDER BY pos), 1) AS INTEGER) AS before FROM a{tag})",
        f"counts{tag} AS (SELECT kind, CAST(stage AS INTEGER) AS stage, item, count(*) AS cnt FROM ({' UNION ALL '.join(rows)}) GROUP BY ALL)",
    ]


def refit_ctes(actions: tuple[str, ...], gaps: int, stages: int, pad: float = 0.1, tag: str = "") -> list[str]:
    """``model`` (kind, stage, item, p): the closed forms from ``counts``, not rounded; ``tag`` lengthens both names."""
    share = lambda kind, of, items: (
        f"SELECT '{kind}' AS kind, CAST(s AS INTEGER) AS stage, v.item, (coalesce(cnt, 0) + {double(pad)}) / ({double(len(items) * pad)} + coalesce(sum(cnt) OVER (PARTITION BY s), 0)) AS p"
        f" FROM range(1, {stages}) r(s) CROSS JOIN (VALUES {', '.join(f'({i!r})' for i in items)}) v(item) LEFT JOIN (SELECT stage, item, cnt FROM counts{tag} WHERE kind = '{of}') c ON c.stage = s AND c.item = v.item"
    )
    onward = f"SELECT 'move', h.stage, CAST(q.t AS VARCHAR), (1 - hp) * ({double(pad)} + coalesce(m.cnt, 0)) / (({stages} - h.stage) * {double(pad)} + coalesce(w.total, 0)) FROM hits{tag} h JOIN range(1, {stages}) q(t) ON q.t >= h.stage LEFT JOIN moves{tag} m ON m.stage = h.stage AND m.t = q.t LEFT JOIN (SELECT stage, sum(cnt) AS total FROM moves{tag} GROUP BY stage) w ON w.stage = h.stage"
    return [
        f"hits{tag} AS (SELECT CAST(s AS INTEGER) AS stage, ({double(pad)} + coalesce(max(cnt) FILTER (WHERE kind = 'hit'), 0)) / (({stages} - s + 1) * {double(pad)} + coalesce(max(cnt) FILTER (WHERE kind = 'visit'), 0)) AS hp FROM range(1, {stages}) r(s) LEFT JOIN counts{tag} ON stage = s AND kind IN ('hit', 'visit') GROUP BY s)",
        f"moves{tag} AS (SELECT stage, CAST(item AS INTEGER) AS t, cnt FROM counts{tag} WHERE kind = 'move')",
        f"model{tag} AS (" + " UNION ALL ".join([share("emit", "act", actions), share("wait", "gap", [str(k) for k in range(gaps)]), onward, f"SELECT 'move', stage, '{stages}', hp FROM hits{tag}"]) + ")",
    ]


def trained_ctes(actions: tuple[str, ...], gaps: int, stages: int, seed_len: int, rounds: int, pad: float = 0.1, decay: float = 0.5) -> list[str]:
    """Training unrolled over ``steps``: ``model0`` (the start) to ``model<rounds>`` and ``objective1`` to ``objective<rounds>``.

    Models are long tables (kind, stage, item, p); decoding reads them as one row of logs.
    """
    k = stages - 1
    bins = [str(d) for d in range(gaps)]
    cells = [("emit", s + 1, a) for s in range(k) for a in actions] + [("wait", s + 1, d) for s in range(k) for d in bins] + [("move", s + 1, str(t + 1)) for s in range(k) for t in range(s, k + 1)]
    name = {c: f"x{j}" for j, c in enumerate(cells)}
    share = lambda kind, of, items: (
        f"SELECT '{kind}' AS kind, CAST(s AS INTEGER) AS stage, v.item, (coalesce(cnt, 0) + {double(pad)}) / ({double(len(items) * pad)} + coalesce(sum(cnt) OVER (PARTITION BY s), 0)) AS p"
        f" FROM range(1, {stages}) r(s) CROSS JOIN (VALUES {', '.join(f'({i!r})' for i in items)}) v(item) LEFT JOIN (SELECT stage, item, cnt FROM COUNTS WHERE kind = '{of}') c ON c.stage = s AND c.item = v.item"
    )

    def counted(a: str, tag: str) -> list[str]:
        rows = [
            f"SELECT 'act' AS kind, stage, action AS item FROM b{tag}",
            f"SELECT 'gap', stage, CAST(gap AS VARCHAR) FROM b{tag} WHERE pos > 1 AND gap IS NOT NULL",
            f"SELECT 'move', before, CAST(stage AS VARCHAR) FROM b{tag}",
            f"SELECT 'visit', stage, NULL FROM b{tag}",
            f"SELECT 'visit', 1, NULL FROM b{tag} WHERE pos = 1",
            f"SELECT 'hit', stage, NULL FROM b{tag} WHERE pos = n AND hit = 1",
        ]
        return [
            f"b{tag} AS (SELECT *, CAST(coalesce(lag(stage) OVER (PARTITION BY user_id ORDER BY pos), 1) AS INTEGER) AS before FROM {a})",
            f"counts{tag} AS MATERIALIZED (SELECT kind, CAST(stage AS INTEGER) AS stage, item, count(*) AS cnt FROM ({' UNION ALL '.join(rows)}) GROUP BY ALL)",
        ]

    start = f"SELECT 'move' AS kind, CAST(s AS INTEGER) AS stage, CAST(t AS VARCHAR) AS item, power({double(decay)}, t - s) / sum(power({double(decay)}, t - s)) OVER (PARTITION BY s) AS p FROM range(1, {stages}) a(s) JOIN range(1, {stages + 1}) b(t) ON t >= s"
    out = [f"a0 AS (SELECT *, CAST(1 + ((pos - 1) * {k}) // n AS INTEGER) AS stage FROM steps WHERE n >= {seed_len})", *counted("a0", "0")]
    out.append("model0 AS MATERIALIZED (" + " UNION ALL ".join([share("emit", "act", actions).replace("COUNTS", "counts0"), share("wait", "gap", bins).replace("COUNTS", "counts0"), start]) + ")")
    for r in range(1, rounds + 1):
        out.append(f"q{r} AS MATERIALIZED (SELECT " + ", ".join([f"max(CASE WHEN kind = '{kind}' AND stage = {s} AND item = '{i}' THEN ln(p) END) AS {name[kind, s, i]}" for kind, s, i in cells]
                   + [f"max(CASE WHEN kind = 'move' AND stage = {s + 1} AND item = '{stages}' THEN ln(1 - p) END) AS miss{s}" for s in range(k)]) + f" FROM model{r - 1})")
        obs = []
        for s in range(k):
            emit = "CASE action " + " ".join(f"WHEN '{a}' THEN {name['emit', s + 1, a]}" for a in actions) + " END"
            wait = "CASE gap " + " ".join(f"WHEN {d} THEN {name['wait', s + 1, d]}" for d in bins) + " END"
            obs.append(f"{emit} + CASE WHEN pos = 1 OR gap IS NULL THEN 0e0 ELSE {wait} END AS o{s}")
        move = lambda s, t: name["move", s + 1, str(t + 1)]
        on = lambda s, f: [f"{move(s, t)} + {f}f{t}" for t in range(s, k)]
        best = lambda s, f: f"greatest({', '.join(on(s, f))})"

        def pick(s: int, f: str, on=on) -> str:
            c = on(s, f)
            whens = [f"WHEN {c[i]} >= greatest({', '.join(c[i + 1:])}) THEN {s + i + 1}" for i in range(len(c) - 1)]
            return f"CASE {' '.join(whens)} ELSE {k} END" if whens else str(k)

        final = [f"CASE WHEN hit = 1 THEN {move(s, k)} ELSE miss{s} END" for s in range(k)]
        out += [
            f"obs{r} AS MATERIALIZED (SELECT user_id, pos, n, hit, {', '.join(obs)} FROM steps, q{r})",
            f"f{r} AS (SELECT user_id, pos, {', '.join(f'o{s} + {final[s]} AS f{s}' for s in range(k))}, {', '.join(f'0 AS h{s}' for s in range(k))} FROM obs{r}, q{r} WHERE pos = n"
            f" UNION ALL SELECT o.user_id, o.pos, {', '.join(f'o{s} + {best(s, chr(102) + chr(46))}' for s in range(k))}, {', '.join(pick(s, 'f.') for s in range(k))} FROM f{r} f JOIN obs{r} o ON o.user_id = f.user_id AND o.pos = f.pos - 1, q{r})",
            f"scores{r} AS (SELECT user_id, {best(0, '')} AS score FROM f{r}, q{r} WHERE pos = 1)",
            f"path{r} AS (SELECT user_id, pos, {pick(0, '')} AS stage FROM f{r}, q{r} WHERE pos = 1 UNION ALL SELECT f.user_id, f.pos + 1, CASE p.stage {' '.join(f'WHEN {s + 1} THEN f.h{s}' for s in range(k))} END FROM path{r} p JOIN f{r} f ON f.user_id = p.user_id AND f.pos = p.pos JOIN steps z ON z.user_id = f.user_id AND z.pos = f.pos AND f.pos < z.n)",
            f"a{r} AS (SELECT s.*, CAST(p.stage AS INTEGER) AS stage FROM steps s JOIN path{r} p ON s.user_id = p.user_id AND s.pos = p.pos)",
            *counted(f"a{r}", str(r)),
            f"objective{r} AS (SELECT (SELECT sum(score) FROM scores{r}) + {double(pad)} * (SELECT sum(ln(p)) FROM model{r - 1}) AS value)",
            f"h{r} AS (SELECT CAST(s AS INTEGER) AS stage, ({double(pad)} + coalesce(max(cnt) FILTER (WHERE kind = 'hit'), 0)) / (({stages} - s + 1) * {double(pad)} + coalesce(max(cnt) FILTER (WHERE kind = 'visit'), 0)) AS hp FROM range(1, {stages}) r(s) LEFT JOIN counts{r} ON stage = s AND kind IN ('hit', 'visit') GROUP BY s)",
            f"m{r} AS (SELECT stage, CAST(item AS INTEGER) AS t, cnt, sum(cnt) OVER (PARTITION BY stage) AS total FROM counts{r} WHERE kind = 'move')",
        ]
        onward = f"SELECT 'move' AS kind, h.stage, CAST(t.t AS VARCHAR) AS item, (1 - hp) * ({double(pad)} + coalesce(m.cnt, 0)) / (({stages} - h.stage) * {double(pad)} + coalesce(o.total, 0)) AS p FROM h{r} h JOIN range(1, {stages}) t(t) ON t.t >= h.stage LEFT JOIN m{r} m ON m.stage = h.stage AND m.t = t.t LEFT JOIN (SELECT stage, max(total) AS total FROM m{r} GROUP BY stage) o ON o.stage = h.stage"
        target = f"SELECT 'move' AS kind, stage, '{stages}' AS item, hp AS p FROM h{r}"
        out.append(f"model{r} AS MATERIALIZED (" + " UNION ALL ".join([share("emit", "act", actions).replace("COUNTS", f"counts{r}"), share("wait", "gap", bins).replace("COUNTS", f"counts{r}"), onward, target]) + ")")
    return out


def share_sql(kind: str, items: list[str], stages: int, pad: float) -> str:
    """Smoothed shares of one kind of counts."""
    values = ", ".join(f"('{i}')" for i in items)
    return (
        f"SELECT CAST(s AS INTEGER) AS stage, v.item, round((coalesce(cnt, 0) + {pad}) / ({len(items) * pad} + coalesce(sum(cnt) OVER (PARTITION BY s), 0)), 6) AS p"
        f" FROM range(1, {stages}) r(s) CROSS JOIN (VALUES {values}) v(item) LEFT JOIN (SELECT stage, item, cnt FROM counts WHERE kind = '{kind}') c ON c.stage = s AND c.item = v.item"
    )


def moves_sql(stages: int, pad: float, hit_only: bool) -> str:
    """Refitted moves to the target, or onward."""
    base = (
        f"WITH h AS (SELECT CAST(s AS INTEGER) AS stage, ({pad} + coalesce(max(cnt) FILTER (WHERE kind = 'hit'), 0)) / (({stages} - s + 1) * {pad} + coalesce(max(cnt) FILTER (WHERE kind = 'visit'), 0)) AS hp"
        f" FROM range(1, {stages}) r(s) LEFT JOIN counts ON stage = s AND kind IN ('hit', 'visit') GROUP BY s)"
    )
    if hit_only:
        return f"SELECT stage, round(hp, 6) AS p FROM ({base} SELECT * FROM h)"
    return (
        f"SELECT stage, item, p FROM ({base}, m AS (SELECT stage, CAST(item AS INTEGER) AS t, cnt, sum(cnt) OVER (PARTITION BY stage) AS total FROM counts WHERE kind = 'move'), o AS (SELECT stage, max(total) AS total FROM m GROUP BY stage)"
        f" SELECT h.stage, CAST(q.t AS VARCHAR) AS item, round((1 - hp) * ({pad} + coalesce(m.cnt, 0)) / (({stages} - h.stage) * {pad} + coalesce(o.total, 0)), 6) AS p"
        f" FROM h JOIN range(1, {stages}) q(t) ON q.t >= h.stage LEFT JOIN m ON m.stage = h.stage AND m.t = q.t LEFT JOIN o ON o.stage = h.stage)"
    )


def sql(ctes: list[str], select: str) -> str:
    """One statement."""
    return "WITH RECURSIVE " + ",\n".join(ctes) + "\n" + select
