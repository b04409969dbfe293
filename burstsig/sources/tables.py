"""Readers and writers, fixed schemas, and the derived fixtures of the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

READING = T.StructType([T.StructField("ts", T.TimestampType()), T.StructField("partition", T.StringType()), T.StructField("controller", T.LongType()), T.StructField("cents", T.LongType())])
SERIES = T.StructType([T.StructField("tick", T.LongType()), T.StructField("amt", T.LongType())])
JOBS = T.StructType([T.StructField("app", T.StringType()), T.StructField("r", T.LongType()), T.StructField("start_tick", T.LongType()), T.StructField("end_tick", T.LongType())])
SAMPLES = T.StructType([T.StructField("app", T.StringType()), T.StructField("r", T.LongType()), T.StructField("v", T.ArrayType(T.DoubleType()))])


class SchemaError(ValueError):
    pass


def require(df: DataFrame, schema: T.StructType) -> DataFrame:
    """The frame itself if it has the columns of the schema with their types; else an error that lists what differs."""
    have = {f.name: f.dataType for f in df.schema}
    wrong = [f"{f.name}: {'missing' if f.name not in have else have[f.name].simpleString() + ' is not ' + f.dataType.simpleString()}" for f in schema if have.get(f.name) != f.dataType]
    if wrong:
        raise SchemaError("; ".join(wrong))
    return df


def read(spark: SparkSession, path: str, fmt: str = "parquet", schema: T.StructType | None = None, **options) -> DataFrame:
    """Parquet, ORC, CSV, JSON, text or JDBC; a given schema is used by text formats and checked for all."""
    reader = spark.read.format(fmt).options(**options)
    if schema is not None and fmt in ("csv", "json"):
        reader = reader.schema(schema)
    df = reader.load(path) if path else reader.load()
    return df if schema is None else require(df, schema)


def write(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    """Write a frame; a log is best partitioned by day.  The format ``noop`` runs the plan and keeps nothing."""
    writer = df.write.format(fmt).mode("append" if fmt == "noop" else mode)
    writer = writer.partitionBy(*partition_by) if partition_by else writer
    writer.save(path) if fmt != "noop" else writer.save()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def normalise_time(df: DataFrame, column: str = "ts") -> DataFrame:
    """Time stamps without a zone become UTC instants, as streams need them."""
    return df.withColumn(column, F.col(column).cast("timestamp"))


def cents(column: str | F.Column) -> F.Column:
    """Integer minor units: sums don't depend on order."""
    return F.round(F.col(column) * 100 if isinstance(column, str) else column * 100).cast("long")


def epoch(column: str) -> F.Column:
    """Whole seconds since 1970, the clock reading taken as UTC whatever the session's zone."""
    return F.timestamp_diff("SECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), F.col(column).cast("timestamp_ntz")).cast("long")


ORIGIN_2024 = 1704067200  # 2024-01-01 in seconds
ORIGIN_1995 = 9131  # 1995-01-01 in days


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events with whole seconds ``s`` and integer ``cents``."""
    return table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "value", "props", epoch("ts").alias("s"), cents("value").alias("cents"))


def readings_events(spark: SparkSession, sf_dir: str, step_s: int = 600) -> DataFrame:
    """``tick, partition, cents``: one row for each tick and partition with traffic."""
    ev = events(spark, sf_dir)
    return ev.groupBy(F.floor((F.col("s") - ORIGIN_2024) / step_s).alias("tick"), F.col("event_type").alias("partition")).agg(F.sum("cents").alias("cents"))


def day_of(column: str) -> F.Column:
    """Days since 1995-01-01."""
    return (F.floor(epoch(column) / 86400) - ORIGIN_1995).cast("long")


def readings_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``tick, controller, nation, partition, cents`` of the daily log: supplier, nation and region of each shipment."""
    li = table(spark, sf_dir, "lineitem").select(day_of("l_shipdate").alias("tick"), F.col("l_suppkey").alias("controller"), cents("l_extendedprice").alias("cents"))
    su = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("controller"), F.col("s_nationkey").alias("n_nationkey"))
    na = table(spark, sf_dir, "nation").select("n_nationkey", F.col("n_name").alias("nation"), F.col("n_regionkey").alias("r_regionkey"))
    re = table(spark, sf_dir, "region").select("r_regionkey", F.col("r_name").alias("partition"))
    return li.join(su, "controller").join(na, "n_nationkey").join(re, "r_regionkey").select("tick", "controller", "nation", "partition", "cents")


def jobs_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``job_id, user, nation, config, start_day, end_day``: windows on the daily log; the end is made from the key."""
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", day_of("o_orderdate").alias("start_day"))
    cu = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("o_custkey"), F.col("c_nationkey").cast("long").alias("nation"))
    return orders.join(cu, "o_custkey").select(
        F.col("o_orderkey").alias("job_id"), F.col("o_custkey").alias("user"), "nation", F.col("o_orderpriority").alias("config"), "start_day", (F.col("start_day") + 30 + F.col("o_orderkey") % 11).alias("end_day")
    )


def session_events(spark: SparkSession, sf_dir: str, gap_s: int = 4 * 3600) -> DataFrame:
    """``event_id, user_id, n, s, event_type, cents, k``: events with the number of their session, 1 up for each user."""
    ev = events(spark, sf_dir).select("event_id", "user_id", "s", "event_type", "cents", F.from_json("props", "k INT")["k"].alias("k"))
    w = Window.partitionBy("user_id").orderBy("s", "event_id")
    return ev.withColumn("new", F.coalesce((F.col("s") - F.lag("s").over(w) > gap_s).cast("int"), F.lit(1))).withColumn("n", F.sum("new").over(w)).drop("new")


def _nodes(k: str) -> F.Column:
    return (160 * F.pow(F.lit(2), F.pmod(F.col(k), F.lit(4)))).cast("long")


def jobs_sessions(spark: SparkSession, sf_dir: str, gap_s: int = 4 * 3600, least: int = 2) -> DataFrame:
    """``job_id, user_id, nodes, start_s, end_s, n_events``: each user's sessions as job runs."""
    first = F.min_by("k", F.struct("s", "event_id"))
    runs = session_events(spark, sf_dir, gap_s).groupBy("user_id", "n").agg(F.min("s").alias("start_s"), F.max("s").alias("end_s"), F.count("*").alias("n_events"), first.alias("k"))
    return runs.where(F.col("n_events") >= least).select(
        F.concat_ws("-", F.col("user_id").cast("string"), F.col("n").cast("string")).alias("job_id"), "user_id", _nodes("k").alias("nodes"), "start_s", "end_s", "n_events"
    )


def session_runs(spark: SparkSession, sf_dir: str, least: int = 2) -> DataFrame:
    """``user_id, n, job, event_type, nodes, vol, peak``: sessions with their first event and its type, their cents and their largest event."""
    first = F.min_by(F.struct("event_id", "event_type", "k"), F.struct("s", "event_id"))
    runs = session_events(spark, sf_dir).groupBy("user_id", "n").agg(F.count("*").alias("n_events"), first.alias("f"), F.sum("cents").alias("vol"), F.max("cents").alias("peak"))
    return runs.where(F.col("n_events") >= least).select("user_id", "n", F.col("f.event_id").alias("job"), "f.event_type", _nodes("f.k").alias("nodes"), "vol", "peak")


def session_bursts(spark: SparkSession, sf_dir: str, within_s: int = 600) -> DataFrame:
    """``app, r, j, start, len2``: each user is an application, each session a run from 0 up; events at most ``within_s`` apart are one burst.  Seconds from the run's start."""
    w = Window.partitionBy("user_id", "n").orderBy("s", "event_id")
    e = session_events(spark, sf_dir).withColumn("j", F.sum(F.coalesce((F.col("s") - F.lag("s").over(w) > within_s).cast("int"), F.lit(0))).over(w)).withColumn("t0", F.min("s").over(Window.partitionBy("user_id", "n")))
    b = e.groupBy("user_id", "n", "j").agg((F.min("s") - F.min("t0")).alias("start"), (F.max("s") - F.min("s") + 1).alias("len2"))
    return b.select(F.col("user_id").cast("string").alias("app"), (F.col("n") - 1).alias("r"), "j", "start", "len2")


def client_traces(spark: SparkSession, sf_dir: str, step_s: int = 600) -> DataFrame:
    """``app, process, tick, amt``: what each user's process traces of an event type."""
    ev = events(spark, sf_dir)
    return ev.groupBy(F.col("event_type").alias("app"), F.col("user_id").alias("process"), F.floor((F.col("s") - ORIGIN_2024) / step_s).alias("tick")).agg(F.sum("cents").alias("amt"))


def daily_profiles(spark: SparkSession, sf_dir: str, step_s: int = 600) -> DataFrame:
    """``app, sig``: cents of each event type by the tick of the day, over the days of the log."""
    ev = events(spark, sf_dir).where(F.col("s").isNotNull() & F.col("event_type").isNotNull()).select(F.col("event_type").alias("app"), F.floor(F.pmod("s", F.lit(86400)) / step_s).cast("int").alias("i"), F.floor(F.col("s") / 86400).alias("day"), "cents")
    days = ev.agg((F.max("day") - F.min("day") + 1).alias("days"))
    got = ev.groupBy("app", "i").agg(F.sum("cents").alias("x")).groupBy("app").agg(F.map_from_entries(F.collect_list(F.struct("i", "x"))).alias("at"))
    each = F.transform(F.sequence(F.lit(0), F.lit(86400 // step_s - 1)), lambda i: F.coalesce(F.try_element_at("at", i), F.lit(0)).cast("double") / F.col("days"))
    return got.crossJoin(F.broadcast(days)).select("app", each.alias("sig"))  # days: one row


def series_embeddings(spark: SparkSession, sf_dir: str, length: int | None = None) -> DataFrame:
    """``app, r, v``: the ready-made 64-point arrays, shifted by 1."""
    e = F.col("embedding") if length is None else F.slice("embedding", 1, length)
    return table(spark, sf_dir, "embeddings").select(F.col("label").cast("string").alias("app"), F.col("vec_id").alias("r"), F.transform(e, lambda x: x.cast("double") + 1).alias("v"))


def series_conversations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``app, r, v``: text lengths by turn, very short series."""
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", F.coalesce(F.length("text"), F.lit(0)).cast("double").alias("x")))).alias("t"))
    return turns.select(F.lit("0").alias("app"), F.col("conv_id").alias("r"), F.transform("t", lambda t: t["x"]).alias("v"))
