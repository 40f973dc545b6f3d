"""Surrounding relational operators, each a query with its SQL.

Semantics are the engine's own; what is here shows how logs are joined,
windowed, ranked and combined around the stage methods.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from progression.sources.adapters import read_table

QUERIES: dict = {}
ORACLES: dict = {}


def query(oracle: str):
    """Register a function under its name with its SQL."""

    def put(f):
        QUERIES[f.__name__] = f
        ORACLES[f.__name__] = oracle
        return f

    return put


def t(s: SparkSession, d: str, name: str) -> DataFrame:
    return read_table(s, d, name)


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str, name: str) -> DataFrame:
    """The last ``value`` of ``right`` at or before each row of ``left``: one union and one window, no pairs.

    Rows of the right side come before those of the left side at equal times.
    """
    a = left.select(*left.columns, F.lit(1).alias("_side"), F.lit(None).cast(right.schema[value].dataType).alias("_v"))
    b = right.select(key, time, F.lit(0).alias("_side"), F.col(value).alias("_v"))
    both = a.unionByName(b, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn(name, F.last("_v", ignorenulls=True).over(w)).where("_side = 1").drop("_side", "_v")


def range_join(left: DataFrame, right: DataFrame, key: str, time: str, before_s: int) -> DataFrame:
    """Pairs of a key with ``right`` at most ``before_s`` seconds before ``left``: an equi-join on time buckets, each row in two."""
    bucket = lambda c: F.floor(F.unix_micros(c) / (before_s * 1_000_000))
    a = left.withColumn("_b", bucket(F.col(time)))
    b = right.withColumn("_b", F.explode(F.array(bucket(F.col(time)), bucket(F.col(time)) + 1)))
    joined = a.alias("l").join(b.alias("r"), (F.col(f"l.{key}") == F.col(f"r.{key}")) & (F.col("l._b") == F.col("r._b")))
    gap = F.unix_micros(f"l.{time}") - F.unix_micros(f"r.{time}")
    return joined.where((gap > 0) & (gap <= before_s * 1_000_000))


@query("SELECT event_id, user_id, upper(event_type) AS kind, value * 2 AS doubled FROM events")
def proj_basic(s, d):
    return t(s, d, "events").select("event_id", "user_id", F.upper("event_type").alias("kind"), (F.col("value") * 2).alias("doubled"))


@query("SELECT event_id FROM events WHERE event_type IN ('click', 'view') AND value BETWEEN 10 AND 50 AND NOT user_id % 7 = 0")
def filter_compound(s, d):
    return t(s, d, "events").where("event_type IN ('click', 'view') AND value BETWEEN 10 AND 50 AND NOT user_id % 7 = 0").select("event_id")


@query("SELECT p_partkey FROM part WHERE p_name LIKE '%ring%' OR regexp_matches(p_type, '^(PROMO|ECONOMY)')")
def filter_like(s, d):
    return t(s, d, "part").where(F.col("p_name").like("%ring%") | F.col("p_type").rlike("^(PROMO|ECONOMY)")).select("p_partkey")


@query("SELECT o_orderkey FROM orders WHERE o_orderpriority IN ('1-URGENT', '2-HIGH') AND o_orderstatus IS NOT NULL")
def filter_in(s, d):
    return t(s, d, "orders").where(F.col("o_orderpriority").isin("1-URGENT", "2-HIGH") & F.col("o_orderstatus").isNotNull()).select("o_orderkey")


@query("SELECT c_mktsegment, count(*) AS orders, round(sum(o_totalprice), 2) AS spent FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_orders_customer(s, d):
    return t(s, d, "orders").join(t(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("spent"))


@query("SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def join_left_counts(s, d):
    return t(s, d, "customer").join(t(s, d, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("orders"))


@query("SELECT coalesce(a.user_id, b.c_custkey) AS id, a.n IS NOT NULL AS active, b.c_custkey IS NOT NULL AS customer FROM (SELECT user_id, count(*) AS n FROM events GROUP BY 1) a FULL JOIN customer b ON a.user_id = b.c_custkey")
def join_full(s, d):
    a = t(s, d, "events").groupBy("user_id").agg(F.count("*").alias("n"))
    return a.join(t(s, d, "customer"), F.col("user_id") == F.col("c_custkey"), "full").select(F.coalesce("user_id", "c_custkey").alias("id"), F.col("n").isNotNull().alias("active"), F.col("c_custkey").isNotNull().alias("customer"))


@query("SELECT n_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")
def join_broadcast(s, d):
    return t(s, d, "supplier").join(F.broadcast(t(s, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("suppliers"))


@query("SELECT l_orderkey % 10 AS part, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F' GROUP BY 1")
def join_shuffle_hash(s, d):
    return t(s, d, "lineitem").join(t(s, d, "orders").where("o_orderstatus = 'F'").hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy((F.col("l_orderkey") % 10).alias("part")).agg(F.count("*").alias("n"))


@query("SELECT DISTINCT user_id FROM events e WHERE EXISTS (SELECT 1 FROM events f WHERE f.user_id = e.user_id AND f.event_type = 'purchase' AND f.value > 90)")
def semi_reached(s, d):
    e = t(s, d, "events")
    return e.select("user_id").distinct().join(e.where("event_type = 'purchase' AND value > 90"), "user_id", "left_semi")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def anti_never_purchased(s, d):
    return t(s, d, "customer").join(t(s, d, "orders").where("o_orderpriority = '1-URGENT'"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").select("c_custkey")


@query("SELECT l.event_id AS purchase_id, r.event_id AS error_id FROM events l JOIN events r ON l.user_id = r.user_id AND l.event_type = 'purchase' AND r.event_type = 'error' AND r.ts < l.ts AND r.ts >= l.ts - INTERVAL 6 HOUR")
def join_interval(s, d):
    e = t(s, d, "events").select("event_id", "user_id", "ts", "event_type")
    return range_join(e.where("event_type = 'purchase'"), e.where("event_type = 'error'"), "user_id", "ts", 6 * 3600).select(F.col("l.event_id").alias("purchase_id"), F.col("r.event_id").alias("error_id"))


@query("SELECT name, count(*) AS n FROM events JOIN (VALUES (0, 10, 'low'), (10, 50, 'mid'), (50, 1000000, 'high')) b(lo, hi, name) ON value >= lo AND value < hi GROUP BY name")
def join_band(s, d):
    bands = s.createDataFrame([(0, 10, "low"), (10, 50, "mid"), (50, 1000000, "high")], "lo int, hi int, name string")
    return t(s, d, "events").join(F.broadcast(bands), (F.col("value") >= F.col("lo")) & (F.col("value") < F.col("hi"))).groupBy("name").agg(F.count("*").alias("n"))


@query("SELECT p.event_id, c.event_id AS last_click FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'click') c ON p.user_id = c.user_id AND p.ts >= c.ts")
def asof_last_click(s, d):
    e = t(s, d, "events")
    out = as_of(e.where("event_type = 'purchase'").select("event_id", "user_id", "ts"), e.where("event_type = 'click'").select(F.col("event_id").alias("click_id"), "user_id", "ts"), "user_id", "ts", "click_id", "last_click")
    return out.select("event_id", "last_click")


@query("SELECT event_type AS action, CAST(s AS INTEGER) AS stage FROM (SELECT DISTINCT event_type FROM events) CROSS JOIN range(1, 5) r(s)")
def cross_skeleton(s, d):
    return t(s, d, "events").select(F.col("event_type").alias("action")).distinct().crossJoin(s.range(1, 5).select(F.col("id").cast("int").alias("stage")))


@query("SELECT event_type, count(*) AS n, round(avg(value), 6) AS mean, round(stddev_samp(value), 6) AS sd, min(value) AS least, max(value) AS most, count(*) FILTER (WHERE value > 50) AS large FROM events GROUP BY event_type")
def agg_by_type(s, d):
    return t(s, d, "events").groupBy("event_type").agg(F.count("*").alias("n"), F.round(F.avg("value"), 6).alias("mean"), F.round(F.stddev("value"), 6).alias("sd"), F.min("value").alias("least"), F.max("value").alias("most"), F.count_if(F.col("value") > 50).alias("large"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT CAST(ts AS DATE)) AS days FROM events GROUP BY event_type")
def agg_distinct(s, d):
    return t(s, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.to_date("ts")).alias("days"))


@query("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY CUBE (o_orderpriority, o_orderstatus)")
def agg_cube(s, d):
    return t(s, d, "orders").cube("o_orderpriority", "o_orderstatus").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def agg_rollup(s, d):
    return t(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")
def agg_grouping_sets(s, d):
    t(s, d, "orders").createOrReplaceTempView("progression_orders")
    return s.sql("SELECT o_orderpriority, o_orderstatus, count(*) AS n FROM progression_orders GROUP BY GROUPING SETS ((o_orderpriority), (o_orderstatus), ())")


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
def agg_pivot(s, d):
    return t(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "purchase"]).agg(F.count(F.lit(1))).fillna(0)


@query("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS median, round(quantile_cont(value, 0.9), 6) AS p90 FROM events GROUP BY event_type")
def agg_percentile(s, d):
    return t(s, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("median"), F.round(F.percentile("value", 0.9), 6).alias("p90"))


@query("SELECT event_type, count(DISTINCT user_id) AS users, true AS users_close, true AS median_close FROM events GROUP BY event_type")
def agg_approx(s, d):
    """Approximate aggregates beside the exact ones: distinct counts within three times the stated error, medians within 2% in rank."""
    out = t(s, d, "events").groupBy("event_type").agg(
        F.count_distinct("user_id").alias("users"), F.approx_count_distinct("user_id", 0.03).alias("near_users"),
        F.percentile_approx("value", 0.5, 1000).alias("near_median"), F.percentile("value", 0.48).alias("low"), F.percentile("value", 0.52).alias("high"),
    )
    return out.select("event_type", "users", (F.abs(F.col("near_users") - F.col("users")) <= F.greatest(F.lit(1), 0.09 * F.col("users"))).alias("users_close"), F.col("near_median").between(F.col("low"), F.col("high")).alias("median_close"))


@query("SELECT user_id, arg_max(event_type, event_id) AS last_action, arg_min(event_type, event_id) AS first_action FROM events GROUP BY user_id")
def agg_max_by(s, d):
    return t(s, d, "events").groupBy("user_id").agg(F.max_by("event_type", "event_id").alias("last_action"), F.min_by("event_type", "event_id").alias("first_action"))


@query("SELECT o_custkey, o_orderkey, row_number() OVER w AS rn, rank() OVER p AS rk, dense_rank() OVER p AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), p AS (PARTITION BY o_custkey ORDER BY o_orderpriority)")
def win_rank(s, d):
    by = Window.partitionBy("o_custkey")
    p = by.orderBy("o_orderpriority")
    return t(s, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(by.orderBy("o_orderdate", "o_orderkey")).cast("long").alias("rn"), F.rank().over(p).cast("long").alias("rk"), F.dense_rank().over(p).cast("long").alias("dr"))


@query("SELECT event_id, lag(event_type) OVER w AS before, lead(event_type) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_lag(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(s, d, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type").over(w).alias("after"))


@query("SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 2) AS spent FROM orders")
def win_running(s, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return t(s, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("spent"))


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 604800000000 PRECEDING AND CURRENT ROW) AS week FROM events")
def win_range_7d(s, d):
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-604_800_000_000, 0)
    return t(s, d, "events").withColumn("us", F.unix_micros("ts")).select("event_id", F.count("*").over(w).alias("week"))


@query("SELECT event_id, ntile(4) OVER w AS quarter, round(percent_rank() OVER w, 6) AS pr, first_value(event_type) OVER w AS opened FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_ntile(s, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return t(s, d, "events").select("event_id", F.ntile(4).over(w).cast("long").alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.first("event_type").over(w).alias("opened"))


@query("SELECT user_id, count(*) AS n FROM events GROUP BY user_id ORDER BY n DESC, user_id LIMIT 10")
def topk_users(s, d):
    return t(s, d, "events").groupBy("user_id").agg(F.count("*").alias("n")).orderBy(F.col("n").desc(), "user_id").limit(10)


@query("SELECT event_type, event_id, value FROM events QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY value DESC, event_id) <= 3")
def topk_per_type(s, d):
    rn = F.row_number().over(Window.partitionBy("event_type").orderBy(F.col("value").desc(), "event_id"))
    return t(s, d, "events").withColumn("rn", rn).where("rn <= 3").select("event_type", "event_id", "value")


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 10")
def sort_offset(s, d):
    return t(s, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.col("o_totalprice").desc(), "o_orderkey").offset(10).limit(20)


def _buyers(s, d, kind: str, least: float) -> DataFrame:
    return t(s, d, "events").where((F.col("event_type") == kind) & (F.col("value") > least)).select("user_id")


@query("SELECT user_id FROM events WHERE event_type = 'click' AND value > 90 UNION ALL SELECT user_id FROM events WHERE event_type = 'view' AND value > 90")
def set_union(s, d):
    return _buyers(s, d, "click", 90).unionByName(_buyers(s, d, "view", 90))


@query("SELECT user_id FROM events WHERE event_type = 'click' AND value > 60 INTERSECT SELECT user_id FROM events WHERE event_type = 'view' AND value > 60")
def set_intersect(s, d):
    return _buyers(s, d, "click", 60).intersect(_buyers(s, d, "view", 60))


@query("SELECT user_id FROM events WHERE event_type = 'click' AND value > 20 EXCEPT SELECT user_id FROM events WHERE event_type = 'view' AND value > 80")
def set_except(s, d):
    return _buyers(s, d, "click", 20).subtract(_buyers(s, d, "view", 80))


@query("SELECT user_id FROM events WHERE event_type = 'click' AND value > 20 EXCEPT ALL SELECT user_id FROM events WHERE event_type = 'view' AND value > 20")
def set_except_all(s, d):
    return _buyers(s, d, "click", 20).exceptAll(_buyers(s, d, "view", 20))


@query("SELECT p_partkey, upper(p_name) AS up, length(p_name) AS len, split_part(p_brand, '#', 2) AS brand, replace(p_type, 'O', '0') AS ty, concat_ws('/', p_brand, p_type) AS both_, lpad(CAST(p_size AS VARCHAR), 4, '0') AS size4 FROM part")
def fn_string(s, d):
    return t(s, d, "part").select("p_partkey", F.upper("p_name").alias("up"), F.length("p_name").cast("long").alias("len"), F.split_part("p_brand", F.lit("#"), F.lit(2)).alias("brand"), F.replace("p_type", F.lit("O"), F.lit("0")).alias("ty"), F.concat_ws("/", "p_brand", "p_type").alias("both_"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("size4"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, strftime(date_trunc('week', o_orderdate), '%Y-%m-%d') AS wk, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def fn_date(s, d):
    return t(s, d, "orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.date_format(F.date_trunc("week", "o_orderdate"), "yyyy-MM-dd").alias("wk"), F.datediff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date")).cast("long").alias("days"))


@query("SELECT event_id, round(ln(value + 1), 6) AS l, round(sqrt(value), 6) AS r, floor(value) AS f, CAST(round(value) AS BIGINT) % 7 AS m, greatest(value, 10) AS g FROM events WHERE value >= 0")
def fn_math(s, d):
    v = F.col("value")
    return t(s, d, "events").where("value >= 0").select("event_id", F.round(F.log(v + 1), 6).alias("l"), F.round(F.sqrt(v), 6).alias("r"), F.floor(v).cast("double").alias("f"), (F.round(v).cast("long") % 7).alias("m"), F.greatest(v, F.lit(10.0)).alias("g"))


@query("SELECT user_id, len(list_distinct(list(event_type))) AS kinds, array_to_string(list_sort(list_distinct(list(event_type))), ',') AS names, list_contains(list(event_type), 'purchase') AS bought, CAST(list_sum([x FOR x IN list(event_id) IF x % 2 = 0]) AS BIGINT) AS even_sum FROM events GROUP BY user_id")
def fn_array(s, d):
    g = t(s, d, "events").groupBy("user_id").agg(F.collect_list("event_type").alias("k"), F.collect_list("event_id").alias("i"))
    total = F.aggregate(F.filter("i", lambda x: x % 2 == 0), F.lit(0).cast("long"), lambda a, x: a + x)
    return g.select("user_id", F.size(F.array_distinct("k")).cast("long").alias("kinds"), F.array_join(F.array_sort(F.array_distinct("k")), ",").alias("names"), F.exists("k", lambda x: x == "purchase").alias("bought"), total.alias("even_sum"))


@query("SELECT user_id, count(*) FILTER (WHERE event_type = 'click') AS clicks, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id")
def fn_map(s, d):
    own = t(s, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = own.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.try_element_at("m", F.lit("click")), F.lit(0)).alias("clicks"), F.size(F.map_keys("m")).cast("long").alias("kinds"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(s, d):
    return t(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)")
def subq_exists(s, d):
    for n in ("orders", "lineitem", "customer"):
        t(s, d, n).createOrReplaceTempView(f"progression_{n}")
    return s.sql("SELECT o_orderkey FROM progression_orders o WHERE EXISTS (SELECT 1 FROM progression_lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49) AND o_custkey IN (SELECT c_custkey FROM progression_customer WHERE c_acctbal > 0)")


@query("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders)")
def subq_scalar(s, d):
    o = t(s, d, "orders")
    return o.where(F.col("o_totalprice") > o.select(F.avg("o_totalprice") * 1.5).scalar()).select("o_orderkey")


@query("SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def tumbling_day(s, d):
    return t(s, d, "events").groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


@query("SELECT strftime(w, '%Y-%m-%d %H:%M') AS start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS w FROM events) GROUP BY w")
def sliding_day(s, d):
    return t(s, d, "events").groupBy(F.window("ts", "1 day", "12 hours")).agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd HH:mm").alias("start"), "n")


@query(
    "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 30 MINUTE OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),"
    " g AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM e), n AS (SELECT user_id, k, count(*) AS n FROM g GROUP BY ALL) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM n GROUP BY user_id"
)
def session_30m(s, d):
    own = t(s, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes")).agg(F.count("*").alias("n"))
    return own.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


@query("SELECT label, count(*) AS n, round(avg(embedding[1]), 5) AS first_mean FROM embeddings GROUP BY label")
def embedding_labels(s, d):
    return t(s, d, "embeddings").groupBy("label").agg(F.count("*").alias("n"), F.round(F.avg(F.col("embedding")[0].cast("double")), 5).alias("first_mean"))


@query("SELECT quality, toxic, count(*) AS n, round(avg(n_chars), 4) AS chars FROM documents JOIN labels USING (doc_id) GROUP BY ALL")
def labelled_documents(s, d):
    return t(s, d, "documents").join(t(s, d, "labels"), "doc_id").groupBy("quality", "toxic").agg(F.count("*").alias("n"), F.round(F.avg("n_chars"), 4).alias("chars"))
