"""Relational surroundings of the methods: one Spark query and one SQL text for each key."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators import series
from ..sources import tables as T

QUERIES: dict = {}
SQL: dict[str, str] = {}

# --- fixtures in SQL -----------------------------------------------------------------------
EV = "ev AS (SELECT event_id, user_id, event_type, value, props, floor(epoch(ts))::BIGINT AS s, round(value*100)::BIGINT AS cents, ts FROM events)"
DAILY = (
    "daily AS (SELECT (floor(epoch(l_shipdate)/86400)::BIGINT - 9131) AS tick, l_suppkey AS controller, n_name AS nation, r_name AS partition, round(l_extendedprice*100)::BIGINT AS cents "
    "FROM lineitem JOIN supplier ON l_suppkey=s_suppkey JOIN nation ON s_nationkey=n_nationkey JOIN region ON n_regionkey=r_regionkey)"
)
JOBS = (
    "jobs AS (SELECT o_orderkey AS job_id, o_custkey AS usr, c_nationkey::BIGINT AS nation, o_orderpriority AS config, (floor(epoch(o_orderdate)/86400)::BIGINT - 9131) AS start_day, "
    "(floor(epoch(o_orderdate)/86400)::BIGINT - 9131) + 30 + o_orderkey % 11 AS end_day FROM orders JOIN customer ON o_custkey=c_custkey)"
)
MARKED = (
    "m0 AS (SELECT event_id, user_id, s, CAST(json_extract(props,'$.k') AS INT) AS k, CASE WHEN s - lag(s) OVER w > 14400 THEN 1 WHEN lag(s) OVER w IS NULL THEN 1 ELSE 0 END AS nw FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY s, event_id)), "
    "m1 AS (SELECT *, sum(nw) OVER (PARTITION BY user_id ORDER BY s, event_id) AS n FROM m0), "
    "sess AS (SELECT user_id, n::BIGINT AS n, min(s) AS start_s, max(s) AS end_s, count(*) AS n_events, arg_min(k, (s, event_id)) AS k FROM m1 GROUP BY user_id, n)"
)


def add(sql: str | None):
    def put(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return put


def _ev(spark, d) -> DataFrame:
    return T.events(spark, d)


# --- filter and projection -------------------------------------------------------------------


@add(f"WITH {EV} SELECT event_id, user_id, value FROM ev WHERE value >= 100 AND s >= 1704067200 + 5*86400 AND s < 1704067200 + 10*86400 AND event_type IN ('view','error')")
def q_filter_window(spark, d):
    day = F.to_timestamp_ntz(F.lit("2024-01-06 00:00:00")), F.to_timestamp_ntz(F.lit("2024-01-11 00:00:00"))
    return T.table(spark, d, "events").where((F.col("value") >= 100) & (F.col("ts") >= day[0]) & (F.col("ts") < day[1]) & F.col("event_type").isin("view", "error")).select("event_id", "user_id", "value")


@add(f"WITH {EV} SELECT event_id, ((s - 1704067200)//600)::BIGINT AS tick, cents FROM ev")
def q_project_throughput(spark, d):
    return _ev(spark, d).select("event_id", F.floor((F.col("s") - T.ORIGIN_2024) / 600).alias("tick"), "cents")


@add(f"WITH {EV} SELECT CASE WHEN cents < 1000 THEN 'idle' WHEN cents < 10000 THEN 'low' ELSE 'high' END AS level, count(*) AS n FROM ev GROUP BY 1")
def q_case_level(spark, d):
    return _ev(spark, d).groupBy(F.when(F.col("cents") < 1000, "idle").when(F.col("cents") < 10000, "low").otherwise("high").alias("level")).agg(F.count("*").alias("n"))


# --- joins ----------------------------------------------------------------------------------


@add("SELECT r_name AS region, strftime(l_shipdate, '%Y-%m') AS month, sum(round(l_extendedprice*100)::BIGINT)::BIGINT AS cents FROM lineitem JOIN supplier ON l_suppkey=s_suppkey JOIN nation ON s_nationkey=n_nationkey JOIN region ON n_regionkey=r_regionkey GROUP BY 1,2")
def q_join_inner(spark, d):
    t = lambda n: T.table(spark, d, n)
    j = t("lineitem").join(t("supplier"), F.col("l_suppkey") == F.col("s_suppkey")).join(t("nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy(F.col("r_name").alias("region"), F.date_format("l_shipdate", "yyyy-MM").alias("month")).agg(F.sum(T.cents("l_extendedprice")).alias("cents"))


@add("SELECT r_name AS region, count(*) AS n FROM supplier JOIN nation ON s_nationkey=n_nationkey JOIN region ON n_regionkey=r_regionkey GROUP BY 1")
def q_join_broadcast(spark, d):
    t = lambda n: T.table(spark, d, n)
    # nation and region have fixed sizes
    return t("supplier").join(F.broadcast(t("nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t("region")), F.col("n_regionkey") == F.col("r_regionkey")).groupBy(F.col("r_name").alias("region")).agg(F.count("*").alias("n"))


@add("SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey=o_custkey GROUP BY 1")
def q_join_left(spark, d):
    n = T.table(spark, d, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n"))
    return T.table(spark, d, "customer").select("c_custkey").join(n, "c_custkey", "left").select("c_custkey", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


@add(f"WITH {EV}, r AS (SELECT ((s-1704067200)//600)::BIGINT AS tick, event_type, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT coalesce(a.tick,b.tick) AS tick, coalesce(a.c,0)::BIGINT AS v, coalesce(b.c,0)::BIGINT AS e FROM (SELECT * FROM r WHERE event_type='view') a FULL JOIN (SELECT * FROM r WHERE event_type='error') b ON a.tick=b.tick")
def q_join_full(spark, d):
    r = T.readings_events(spark, d)
    a, b = (r.where(F.col("partition") == p).select("tick", F.col("cents").alias(c)) for p, c in (("view", "v"), ("error", "e")))
    return a.join(b, "tick", "full").select("tick", F.coalesce("v", F.lit(0)).cast("long").alias("v"), F.coalesce("e", F.lit(0)).cast("long").alias("e"))


def _busy(spark, d):
    """Job windows, and the days with any traffic."""
    li = T.readings_daily(spark, d).select("tick")
    return T.jobs_orders(spark, d), li


_BUSY = f"WITH {DAILY}, {JOBS}, days AS MATERIALIZED (SELECT DISTINCT tick FROM daily) SELECT job_id FROM jobs WHERE {{}} EXISTS (SELECT 1 FROM days WHERE tick >= start_day AND tick < end_day)"


@add(_BUSY.format(""))
def q_join_semi(spark, d):
    jobs, li = _busy(spark, d)
    return series.interval_join(li.distinct(), jobs, at="tick", start="start_day", end="end_day", bucket=32).select("job_id").distinct()


@add(_BUSY.format("NOT"))
def q_join_anti(spark, d):
    jobs, li = _busy(spark, d)
    hit = series.interval_join(li.distinct(), jobs, at="tick", start="start_day", end="end_day", bucket=32).select("job_id").distinct()
    return jobs.join(hit, "job_id", "left_anti").select("job_id")


@add(f"WITH {DAILY}, {JOBS}, t AS (SELECT tick, sum(cents)::BIGINT AS cents FROM daily GROUP BY 1) SELECT job_id, count(tick) AS n_ticks, coalesce(sum(cents),0)::BIGINT AS cents FROM jobs LEFT JOIN t ON tick >= start_day AND tick < end_day GROUP BY 1")
def q_interval_cut(spark, d):
    log = T.readings_daily(spark, d).groupBy("tick").agg(F.sum("cents").alias("cents"))
    jobs = T.jobs_orders(spark, d)
    hit = series.interval_join(log, jobs, at="tick", start="start_day", end="end_day", bucket=32).groupBy("job_id").agg(F.count("*").alias("n_ticks"), F.sum("cents").alias("cents"))
    return jobs.select("job_id").join(hit, "job_id", "left").select("job_id", F.coalesce("n_ticks", F.lit(0)).alias("n_ticks"), F.coalesce("cents", F.lit(0)).alias("cents"))


_SESS = f"WITH {EV}, {MARKED}, js AS (SELECT user_id::VARCHAR || '-' || n::VARCHAR AS job_id, user_id, start_s, end_s FROM sess WHERE n_events >= 2)"


@add(_SESS + " SELECT a.job_id, count(b.job_id) AS n_overlaps FROM js a LEFT JOIN js b ON a.job_id <> b.job_id AND a.start_s <= b.end_s AND b.start_s <= a.end_s GROUP BY 1")
def q_concurrency(spark, d):
    """Overlapping runs of each run, counted from sorted starts and ends: those begun by my end, less those ended before my start, less myself."""
    j = T.jobs_sessions(spark, d).select("job_id", "start_s", "end_s")
    hour = lambda c: F.floor(F.col(c) / 3600)
    spread = j.withColumn("b", F.explode(F.sequence(hour("start_s"), hour("end_s"))))
    a, b = spread.alias("a"), spread.alias("b")
    # a pair is counted in the hour where the later of the two begins
    pair = a.join(b, (F.col("a.b") == F.col("b.b")) & (F.col("a.job_id") != F.col("b.job_id")) & (F.col("a.start_s") <= F.col("b.end_s")) & (F.col("b.start_s") <= F.col("a.end_s")) & (F.floor(F.greatest("a.start_s", "b.start_s") / 3600) == F.col("a.b")))
    n = pair.groupBy(F.col("a.job_id").alias("job_id")).agg(F.count("*").alias("n"))
    return j.select("job_id").join(n, "job_id", "left").select("job_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_overlaps"))


@add(f"WITH {DAILY}, t AS (SELECT tick, sum(cents)::BIGINT AS cents FROM daily WHERE partition='ASIA' GROUP BY 1), o AS (SELECT o_orderkey, (floor(epoch(o_orderdate)/86400)::BIGINT - 9131) AS d FROM orders) SELECT o_orderkey, tick AS day, cents FROM o ASOF JOIN t ON o.d >= t.tick")
def q_asof_reading(spark, d):
    log = T.readings_daily(spark, d).where("partition = 'ASIA'").groupBy("tick").agg(F.sum("cents").alias("cents"))
    from ..operators.relational import asof_join

    orders = T.table(spark, d, "orders").select("o_orderkey", T.day_of("o_orderdate").alias("tick"))
    return asof_join(orders, log.withColumnRenamed("tick", "day"), left_on="tick", right_on="day").select("o_orderkey", "day", "cents").where("day is not null")


# --- aggregation -----------------------------------------------------------------------------


@add(f"WITH {EV} SELECT ((s-1704067200)//3600)::BIGINT AS hour, count(*) AS n, count(DISTINCT user_id) AS users, sum(cents)::BIGINT AS cents, min(cents) AS mn, max(cents) AS mx FROM ev GROUP BY 1")
def q_agg_tick(spark, d):
    return _ev(spark, d).groupBy(F.floor((F.col("s") - T.ORIGIN_2024) / 3600).alias("hour")).agg(F.count("*").alias("n"), F.count_distinct("user_id").alias("users"), F.sum("cents").alias("cents"), F.min("cents").alias("mn"), F.max("cents").alias("mx"))


@add("SELECT event_type, round(quantile_cont(value, 0.5), 6) AS p50, round(quantile_cont(value, 0.95), 6) AS p95 FROM events GROUP BY 1")
def q_percentiles(spark, d):
    return T.table(spark, d, "events").groupBy("event_type").agg(F.round(F.percentile("value", 0.5), 6).alias("p50"), F.round(F.percentile("value", 0.95), 6).alias("p95"))


@add(None)
def q_approx_distinct(spark, d):
    return T.table(spark, d, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id").alias("users"))


@add(f"WITH {EV} SELECT event_type, count(DISTINCT user_id) AS users, count(DISTINCT user_id % 7) AS groups, sum(cents)::BIGINT AS cents FROM ev GROUP BY 1")
def q_agg_distinct(spark, d):
    """Two distinct counts beside a sum in one grouping."""
    return _ev(spark, d).groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count_distinct(F.col("user_id") % 7).alias("groups"), F.sum("cents").alias("cents"))


@add(f"WITH {EV} SELECT user_id, count(*) FILTER (WHERE event_type='error') AS n_err, coalesce(sum(cents) FILTER (WHERE event_type='view'),0)::BIGINT AS cents_view FROM ev GROUP BY 1")
def q_agg_filter(spark, d):
    return _ev(spark, d).groupBy("user_id").agg(F.count_if(F.col("event_type") == "error").alias("n_err"), F.coalesce(F.sum(F.when(F.col("event_type") == "view", F.col("cents"))), F.lit(0)).alias("cents_view"))


@add(f"WITH {DAILY} SELECT partition AS region, nation, (grouping(partition)*2 + grouping(nation))::BIGINT AS g, sum(cents)::BIGINT AS cents FROM daily GROUP BY ROLLUP(partition, nation)")
def q_rollup_partition(spark, d):
    return T.readings_daily(spark, d).rollup(F.col("partition").alias("region"), "nation").agg(F.grouping_id().cast("long").alias("g"), F.sum("cents").alias("cents"))


@add(f"WITH {EV}, x AS (SELECT event_type, ((s-1704067200)//86400)::BIGINT AS day FROM ev) SELECT coalesce(event_type,'all') AS event_type, coalesce(day,-1)::BIGINT AS day, count(*) AS n FROM x GROUP BY CUBE(event_type, day)")
def q_cube_usertype(spark, d):
    return _ev(spark, d).withColumn("day", F.floor((F.col("s") - T.ORIGIN_2024) / 86400)).cube("event_type", "day").agg(F.count("*").alias("n")).na.fill("all", ["event_type"]).na.fill(-1, ["day"])


@add(f"WITH {EV}, x AS (SELECT event_type, ((s-1704067200)//86400)::BIGINT AS day FROM ev) SELECT coalesce(event_type,'all') AS event_type, coalesce(day,-1)::BIGINT AS day, count(*) AS n FROM x GROUP BY GROUPING SETS ((event_type, day), (event_type), ())")
def q_grouping_sets(spark, d):
    return _ev(spark, d).withColumn("day", F.floor((F.col("s") - T.ORIGIN_2024) / 86400)).groupingSets([["event_type", "day"], ["event_type"], []], "event_type", "day").agg(F.count("*").alias("n")).na.fill("all", ["event_type"]).na.fill(-1, ["day"])


# --- windows ---------------------------------------------------------------------------------


@add(f"WITH {EV}, u AS (SELECT user_id, sum(cents)::BIGINT AS c FROM ev GROUP BY 1) SELECT user_id, rank() OVER (ORDER BY c DESC) AS rk, dense_rank() OVER (ORDER BY c DESC) AS dr, row_number() OVER (ORDER BY c DESC, user_id) AS rn FROM u")
def q_rank_users(spark, d):
    """Global ranks without one task for all: ranks inside ranges of the volume, shifted by the rows before each range."""
    from ..operators.relational import global_ranks

    u = _ev(spark, d).groupBy("user_id").agg(F.sum("cents").alias("c"))
    return global_ranks(u, by="c", tie="user_id").select("user_id", "rk", "dr", "rn")


@add(f"WITH {EV} SELECT event_id, (sum(cents) OVER (PARTITION BY user_id ORDER BY s, event_id ROWS UNBOUNDED PRECEDING))::BIGINT AS run FROM ev")
def q_running_volume(spark, d):
    return _ev(spark, d).select("event_id", F.sum("cents").over(Window.partitionBy("user_id").orderBy("s", "event_id").rowsBetween(Window.unboundedPreceding, 0)).alias("run"))


@add(f"WITH {EV} SELECT event_id, (sum(cents) OVER (PARTITION BY event_type ORDER BY s RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW))::BIGINT AS c FROM ev")
def q_range_frame(spark, d):
    return _ev(spark, d).select("event_id", F.sum("cents").over(Window.partitionBy("event_type").orderBy("s").rangeBetween(-3600, 0)).alias("c"))


@add(f"WITH {EV}, u AS (SELECT event_type, user_id, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT event_type, user_id, ntile(4) OVER (PARTITION BY event_type ORDER BY c, user_id)::BIGINT AS q FROM u")
def q_ntile(spark, d):
    u = _ev(spark, d).groupBy("event_type", "user_id").agg(F.sum("cents").alias("c"))
    return u.select("event_type", "user_id", F.ntile(4).over(Window.partitionBy("event_type").orderBy("c", "user_id")).cast("long").alias("q"))


@add(f"WITH {EV} SELECT user_id, arg_min(cents, (s, event_id)) AS f, arg_max(cents, (s, event_id)) AS l FROM ev GROUP BY 1")
def q_first_last(spark, d):
    at = F.struct("s", "event_id")
    return _ev(spark, d).groupBy("user_id").agg(F.min_by("cents", at).alias("f"), F.max_by("cents", at).alias("l"))


@add(f"WITH {EV}, r AS (SELECT event_type AS partition, ((s-1704067200)//600)::BIGINT AS tick, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT partition, tick, c - lag(c) OVER (PARTITION BY partition ORDER BY tick) AS diff FROM r QUALIFY diff IS NOT NULL")
def q_lag_diff(spark, d):
    return T.readings_events(spark, d).select("partition", "tick", (F.col("cents") - F.lag("cents").over(Window.partitionBy("partition").orderBy("tick"))).alias("diff")).where("diff is not null")


@add(f"WITH {EV}, r AS (SELECT event_type AS partition, ((s-1704067200)//600)::BIGINT AS tick, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT partition, tick, round(avg(c) OVER (PARTITION BY partition ORDER BY tick ROWS BETWEEN 3 PRECEDING AND 3 FOLLOWING), 6) AS ma FROM r")
def q_moving_avg(spark, d):
    return T.readings_events(spark, d).select("partition", "tick", F.round(F.avg("cents").over(Window.partitionBy("partition").orderBy("tick").rowsBetween(-3, 3)), 6).alias("ma"))


# --- sort, limit, sets, pivot ------------------------------------------------------------------


@add(f"WITH {EV} SELECT user_id, sum(cents)::BIGINT AS cents FROM ev GROUP BY 1 ORDER BY cents DESC, user_id LIMIT 10")
def q_topk_users(spark, d):
    return _ev(spark, d).groupBy("user_id").agg(F.sum("cents").alias("cents")).orderBy(F.desc("cents"), "user_id").limit(10)


@add(f"WITH {EV}, u AS (SELECT event_type, user_id, sum(cents)::BIGINT AS cents FROM ev GROUP BY 1,2) SELECT event_type, user_id, cents FROM u QUALIFY row_number() OVER (PARTITION BY event_type ORDER BY cents DESC, user_id) <= 3")
def q_topk_per_group(spark, d):
    from ..operators.relational import top_k

    return top_k(_ev(spark, d).groupBy("event_type", "user_id").agg(F.sum("cents").alias("cents")), by=["event_type"], order=[F.desc("cents"), F.asc("user_id")], k=3)


@add(f"WITH {EV} SELECT event_id, user_id FROM ev WHERE event_type='view' UNION ALL SELECT event_id, user_id FROM ev WHERE event_type='error'")
def q_union_logs(spark, d):
    e = _ev(spark, d)
    return e.where("event_type = 'view'").select("event_id", "user_id").unionByName(e.where("event_type = 'error'").select("event_id", "user_id"))


def _two(spark, d):
    e = _ev(spark, d)
    return e.where("event_type = 'view'").select("user_id"), e.where("event_type = 'error'").select("user_id")


@add(f"WITH {EV} SELECT user_id FROM ev WHERE event_type='view' INTERSECT SELECT user_id FROM ev WHERE event_type='error'")
def q_intersect_users(spark, d):
    a, b = _two(spark, d)
    return a.intersect(b)


@add(f"WITH {EV} SELECT user_id FROM ev WHERE event_type='view' EXCEPT SELECT user_id FROM ev WHERE event_type='error'")
def q_except_users(spark, d):
    a, b = _two(spark, d)
    return a.subtract(b)


@add(f"WITH {EV} SELECT DISTINCT user_id, event_type FROM ev")
def q_distinct(spark, d):
    return _ev(spark, d).select("user_id", "event_type").distinct()


_TYPES = ("click", "error", "purchase", "signup", "view")


@add(f"WITH {EV} SELECT ((s-1704067200)//86400)::BIGINT AS day, " + ", ".join(f"coalesce(sum(cents) FILTER (WHERE event_type='{t}'),0)::BIGINT AS {t}" for t in _TYPES) + " FROM ev GROUP BY 1")
def q_pivot_partition(spark, d):
    e = _ev(spark, d).withColumn("day", F.floor((F.col("s") - T.ORIGIN_2024) / 86400))
    return e.groupBy("day").pivot("event_type", list(_TYPES)).agg(F.sum("cents")).select("day", *[F.coalesce(t, F.lit(0)).alias(t) for t in _TYPES])


@add(f"WITH {EV}, p AS (SELECT ((s-1704067200)//86400)::BIGINT AS day, " + ", ".join(f"coalesce(sum(cents) FILTER (WHERE event_type='{t}'),0)::BIGINT AS {t}" for t in _TYPES) + " FROM ev GROUP BY 1) UNPIVOT p ON click, error, purchase, signup, view INTO NAME type VALUE cents")
def q_unpivot_metrics(spark, d):
    return q_pivot_partition(spark, d).unpivot(["day"], list(_TYPES), "type", "cents")


# --- scalars -----------------------------------------------------------------------------------


@add("SELECT event_id, hour(ts)::BIGINT AS h, (dayofweek(ts)+1)::BIGINT AS dow, floor(epoch(date_trunc('day', ts)))::BIGINT AS day_s, floor(epoch(ts))::BIGINT // 60 AS minute FROM events")
def q_date_parts(spark, d):
    e = T.table(spark, d, "events")
    return e.select("event_id", F.hour("ts").cast("long").alias("h"), F.dayofweek("ts").cast("long").alias("dow"), (F.floor(T.epoch("ts") / 86400) * 86400).alias("day_s"), F.floor(T.epoch("ts") / 60).alias("minute"))


@add("SELECT o_orderkey, lower(o_orderpriority) || '/' || o_custkey::VARCHAR AS app, split_part(o_orderpriority, '-', 1) AS level, length(o_orderpriority)::BIGINT AS n FROM orders")
def q_string_keys(spark, d):
    o = T.table(spark, d, "orders")
    return o.select("o_orderkey", F.concat_ws("/", F.lower("o_orderpriority"), F.col("o_custkey").cast("string")).alias("app"), F.split_part("o_orderpriority", F.lit("-"), F.lit(1)).alias("level"), F.length("o_orderpriority").cast("long").alias("n"))


@add("SELECT CAST(json_extract(props,'$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def q_json_props(spark, d):
    return T.table(spark, d, "events").groupBy(F.from_json("props", "k BIGINT")["k"].alias("k")).agg(F.count("*").alias("n"))


@add(f"WITH {EV} SELECT event_id, ceil(value)::BIGINT AS c, floor(value)::BIGINT AS f, round(sqrt(value),6) AS r, round(ln(value+1),6) AS l, greatest(cents, 5000) AS g FROM ev")
def q_math(spark, d):
    return _ev(spark, d).select("event_id", F.ceil("value").alias("c"), F.floor("value").alias("f"), F.round(F.sqrt("value"), 6).alias("r"), F.round(F.log(F.col("value") + 1), 6).alias("l"), F.greatest("cents", F.lit(5000)).alias("g"))


@add("WITH f AS (SELECT embedding AS e0 FROM embeddings WHERE vec_id = 0) SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: x::DOUBLE)), 6) AS total, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS pos, round(list_sum(list_transform(list_zip(embedding, e0), lambda p: p[1]::DOUBLE * p[2]::DOUBLE)), 6) + 0.0 AS dot FROM embeddings, f")
def q_array_hof(spark, d):
    e = T.table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("e"))
    first = F.broadcast(e.where("vec_id = 0").select(F.col("e").alias("e0")))
    add_ = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x)
    return e.crossJoin(first).select("vec_id", F.round(add_("e"), 6).alias("total"), F.size(F.filter("e", lambda x: x > 0)).cast("long").alias("pos"), (F.round(add_(F.zip_with("e", "e0", lambda x, y: x * y)), 6) + 0.0).alias("dot"))


@add("SELECT label::BIGINT AS label, i::BIGINT AS i, round(avg(x), 6) + 0.0 AS x FROM (SELECT label, generate_subscripts(embedding, 1) - 1 AS i, unnest(embedding)::DOUBLE AS x FROM embeddings) GROUP BY 1, 2")
def q_array_explode(spark, d):
    e = T.table(spark, d, "embeddings").select(F.col("label").cast("long").alias("label"), F.posexplode("embedding").alias("i", "x"))
    return e.groupBy("label", F.col("i").cast("long").alias("i")).agg((F.round(F.avg(F.col("x").cast("double")), 6) + 0.0).alias("x"))


@add(f"WITH {EV}, p AS (SELECT user_id, event_type, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT user_id, count(*) AS kinds, max(c) FILTER (WHERE event_type='view') AS view_cents FROM p GROUP BY 1")
def q_map_metrics(spark, d):
    p = _ev(spark, d).groupBy("user_id", "event_type").agg(F.sum("cents").alias("c"))
    bag = p.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "c"))).alias("bag"))  # one entry for each type
    return bag.select("user_id", F.size("bag").cast("long").alias("kinds"), F.try_element_at("bag", F.lit("view")).alias("view_cents"))


@add("SELECT event_type AS grp, round(corr(value, hour(ts)), 6) + 0.0 AS rho FROM events GROUP BY 1")
def q_corr(spark, d):
    return T.table(spark, d, "events").groupBy(F.col("event_type").alias("grp")).agg((F.round(F.corr("value", F.hour("ts").cast("double")), 6) + 0.0).alias("rho"))


@add("SELECT o_orderpriority AS grp, round(regr_slope(o_totalprice, o_custkey), 6) + 0.0 AS slope, round(regr_r2(o_totalprice, o_custkey), 6) + 0.0 AS r2 FROM orders GROUP BY 1")
def q_regr(spark, d):
    return T.table(spark, d, "orders").groupBy(F.col("o_orderpriority").alias("grp")).agg((F.round(F.regr_slope("o_totalprice", "o_custkey"), 6) + 0.0).alias("slope"), (F.round(F.regr_r2("o_totalprice", "o_custkey"), 6) + 0.0).alias("r2"))


@add("SELECT event_type AS grp, round(stddev_samp(value), 6) AS sd, round(var_pop(value), 5) AS vp FROM events GROUP BY 1")
def q_stddev(spark, d):
    return T.table(spark, d, "events").groupBy(F.col("event_type").alias("grp")).agg(F.round(F.stddev_samp("value"), 6).alias("sd"), F.round(F.var_pop("value"), 5).alias("vp"))


# --- time windows and sessions -------------------------------------------------------------------


@add(f"WITH {EV} SELECT (s//3600)*3600 AS start_s, sum(cents)::BIGINT AS cents FROM ev GROUP BY 1")
def q_tumbling(spark, d):
    e = T.normalise_time(T.table(spark, d, "events").select("ts", T.cents("value").alias("cents")))
    return e.groupBy(F.window("ts", "1 hour")).agg(F.sum("cents").alias("cents")).select(F.unix_seconds("window.start").alias("start_s"), "cents")


@add(f"WITH {EV}, x AS (SELECT (s//900)*900 - 900*k AS start_s, cents FROM ev, range(4) t(k)) SELECT start_s::BIGINT AS start_s, sum(cents)::BIGINT AS cents FROM x GROUP BY 1")
def q_sliding(spark, d):
    e = T.normalise_time(T.table(spark, d, "events").select("ts", T.cents("value").alias("cents")))
    return e.groupBy(F.window("ts", "1 hour", "15 minutes")).agg(F.sum("cents").alias("cents")).select(F.unix_seconds("window.start").alias("start_s"), "cents")


_SESSIONS = f"WITH {EV}, {MARKED} SELECT user_id, start_s, end_s, n_events AS n FROM sess WHERE n_events >= 2"


@add(_SESSIONS)
def q_sessionize(spark, d):
    return T.jobs_sessions(spark, d).select("user_id", "start_s", "end_s", F.col("n_events").alias("n"))


@add(_SESSIONS)
def q_session_window(spark, d):
    """Whole seconds, as a pause of exactly the gap stays inside a session."""
    e = T.table(spark, d, "events").select("user_id", F.timestamp_seconds(T.epoch("ts")).alias("ts"))
    s = e.groupBy("user_id", F.session_window("ts", "4 hours")).agg(F.count("*").alias("n")).where("n >= 2")
    return s.select("user_id", F.unix_seconds("session_window.start").alias("start_s"), (F.unix_seconds("session_window.end") - 14400).alias("end_s"), "n")


@add(f"WITH {EV}, t AS (SELECT (s-1704067200)//86400 AS day, ((s-1704067200)%86400)//600 AS tod, sum(cents)::BIGINT AS c FROM ev GROUP BY 1,2) SELECT tod::BIGINT AS tick_of_day, sum(c)::BIGINT AS cents FROM t GROUP BY 1")
def w_day_profile(spark, d):
    return _ev(spark, d).groupBy(F.floor(F.pmod(F.col("s") - T.ORIGIN_2024, F.lit(86400)) / 600).alias("tick_of_day")).agg(F.sum("cents").alias("cents"))


@add(f"WITH {JOBS}, n AS (SELECT usr, config, count(*) AS runs FROM jobs GROUP BY 1,2), u AS (SELECT usr, row_number() OVER (ORDER BY sum(runs) DESC, usr) AS rk FROM n GROUP BY 1) SELECT n.usr AS user, config, runs, rk AS user_rank FROM n JOIN u USING (usr) WHERE rk <= 7")
def x_repeatability(spark, d):
    from ..plans.metrics import repeatability

    return repeatability(T.jobs_orders(spark, d))


@add(f"WITH {DAILY} SELECT CASE WHEN grouping(partition)=1 THEN 'system' ELSE 'partition' END AS level, coalesce(partition,'all') AS partition, tick, sum(cents)::BIGINT AS cents FROM daily GROUP BY GROUPING SETS ((tick, partition), (tick))")
def m_log_rollup(spark, d):
    return series.rollup(T.readings_daily(spark, d))


@add(f"WITH {EV}, r AS (SELECT ((s-1704067200)//600)::BIGINT AS tick, sum(cents)::BIGINT AS c FROM ev GROUP BY 1), g AS (SELECT unnest(range((SELECT min(tick) FROM r), (SELECT max(tick) FROM r)+1)) AS tick) SELECT g.tick, coalesce(c,0)::BIGINT AS cents FROM g LEFT JOIN r USING (tick)")
def m_regularise(spark, d):
    r = T.readings_events(spark, d).groupBy("tick").agg(F.sum("cents").alias("cents"))
    return series.regularise(r, value="cents").select("tick", F.col("cents").cast("long").alias("cents"))


@add(f"WITH {JOBS} SELECT nation, config, job_id, run FROM (SELECT nation, config, job_id, row_number() OVER (PARTITION BY nation, config ORDER BY start_day, job_id) AS run, count(*) OVER (PARTITION BY nation, config) AS n FROM jobs) WHERE n >= 5 AND run <= 10")
def m_applications(spark, d):
    return series.applications(T.jobs_orders(spark, d), ("nation", "config"), start="start_day", first=10).select("nation", "config", "job_id", "run")
