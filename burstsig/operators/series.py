"""Log rollup, regular ticks, sample selection and cutting."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rollup(readings: DataFrame) -> DataFrame:
    """``level, partition, tick, cents``: controllers summed to partitions and to the system in one grouping."""
    g = readings.groupingSets([["tick", "partition"], ["tick"]], "tick", "partition").agg(F.sum("cents").alias("cents"), F.grouping("partition").alias("g"))
    return g.select(F.when(F.col("g") == 1, "system").otherwise("partition").alias("level"), F.coalesce("partition", F.lit("all")).alias("partition"), "tick", "cents")


def regularise(series: DataFrame, *, tick: str = "tick", value: str = "amt", fill: str = "zero", step: int = 1) -> DataFrame:
    """Every tick from the first to the last; missing values by ``fill``: zero, previous or linear.

    Each row fills the gap behind it, so rows move once, by blocks of ticks.  The
    neighbour of a block's last row comes from the block's bounds.
    """
    if fill not in ("zero", "previous", "linear"):
        raise ValueError(fill)
    block = F.floor(F.col(tick) / 4096)
    s = series.select(F.col(tick).alias("t"), F.col(value).cast("double").alias("x"), block.alias("block"))
    heads = s.groupBy("block").agg(F.min_by(F.struct("t", "x"), "t").alias("head"))
    nxt = heads.select("block", F.lead("head").over(Window.orderBy("block")).alias("after"))  # one row for each 4096 ticks
    w = Window.partitionBy("block").orderBy("t")
    s = s.join(nxt, "block").select("t", "x", F.coalesce(F.lead(F.struct("t", "x")).over(w), F.col("after")).alias("n"))
    each = s.select("t", "x", "n", F.explode(F.sequence(F.col("t"), F.coalesce(F.col("n.t") - step, F.col("t")), F.lit(step))).alias("at"))
    gap = {"zero": F.lit(0.0), "previous": F.col("x"), "linear": F.col("x") + (F.col("n.x") - F.col("x")) * (F.col("at") - F.col("t")) / (F.col("n.t") - F.col("t"))}[fill]
    return each.select(F.col("at").alias(tick), F.when(F.col("at") == F.col("t"), F.col("x")).otherwise(gap).alias(value))


def applications(job_log: DataFrame, by: tuple[str, ...] = ("user", "nodes"), *, start: str = "start_tick", key: str = "job_id", min_runs: int = 5, first: int | None = None) -> DataFrame:
    """Jobs of one user and size with a run number (1 up by start); groups with fewer than ``min_runs`` runs are left out."""
    w = Window.partitionBy(*by)
    out = job_log.withColumn("n_runs", F.count("*").over(w)).withColumn("run", F.row_number().over(w.orderBy(start, key)).cast("long")).where(F.col("n_runs") >= min_runs)
    return out if first is None else out.where(F.col("run") <= first)


def interval_join(points: DataFrame, intervals: DataFrame, *, at: str, start: str, end: str, bucket: int = 256, broadcast_rows: int = 200_000) -> DataFrame:
    """Points inside [start, end): an equi-join on time buckets with the range as residual.

    A point meets an interval only in its own bucket, so no pair comes twice.  The
    intervals are broadcast only while they are few, which is counted.
    """
    spread = intervals.withColumn("_b", F.explode(F.sequence(F.floor(F.col(start) / bucket), F.floor((F.col(end) - 1) / bucket))))
    few = intervals.limit(broadcast_rows + 1).count() <= broadcast_rows
    side = F.broadcast(spread) if few else spread
    return points.withColumn("_b", F.floor(F.col(at) / bucket)).join(side, "_b").where((F.col(at) >= F.col(start)) & (F.col(at) < F.col(end))).drop("_b")


def cut(log: DataFrame, jobs: DataFrame, *, keys: tuple[str, ...] = ("app", "r"), fraction: float = 1.0, bucket: int = 256) -> DataFrame:
    """``keys, v``: one array of amounts for each run, zeros where the log has no row.  ``fraction`` cuts the first part of long runs."""
    n = F.col("end_tick") - F.col("start_tick")
    if fraction < 1:
        jobs = jobs.withColumn("end_tick", F.col("start_tick") + F.greatest(F.lit(1), F.floor(n * fraction)))
    jobs = jobs.where("end_tick > start_tick").select(*keys, "start_tick", "end_tick")
    hit = interval_join(log.select("tick", "amt"), jobs, at="tick", start="start_tick", end="end_tick", bucket=bucket)
    got = hit.groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct((F.col("tick") - F.col("start_tick")).cast("int").alias("i"), F.col("amt").cast("double").alias("x")))).alias("e"))
    size = n.cast("int")
    zeros = lambda k: F.array_repeat(F.lit(0.0), k)
    filled = F.flatten(F.transform("e", lambda x, k: F.concat(F.array(x["x"]), zeros(F.coalesce(F.get("e", k + 1)["i"], size) - x["i"] - 1))))
    v = F.when(F.col("e").isNull(), zeros(size)).otherwise(F.concat(zeros(F.get("e", F.lit(0))["i"]), filled))
    return jobs.join(got, list(keys), "left").select(*keys, v.alias("v"))


def long_form(samples: DataFrame, value: str = "v", as_name: str = "x", keys: tuple[str, ...] = ("app", "r")) -> DataFrame:
    return samples.select(*keys, F.posexplode(value).alias("i", as_name)).withColumn("i", F.col("i").cast("long"))


def features(samples: DataFrame) -> DataFrame:
    """``app, r, dur, vol`` of each run."""
    return samples.select("app", "r", F.size("v").cast("long").alias("dur"), F.aggregate("v", F.lit(0.0), lambda a, x: a + x).alias("vol"))


def interval_volume(series: DataFrame, jobs: DataFrame, *, block: int = 4096, keys: tuple[str, ...] = ("app", "r")) -> DataFrame:
    """``keys, dur, vol`` by running totals: each job asks twice, its ticks are not joined to it.

    Bounds stand between the ticks of their block, and one running sum of the block
    answers all of them.  Blocks are shifted by those before, so no window spans the
    log; a bound in a block without ticks gets its shift as well.
    """
    ticks = series.select(F.floor(F.col("tick") / block).alias("b"), "tick", F.lit(1).alias("kind"), "amt")
    bounds = jobs.select(F.struct(*keys).alias("job"), F.explode(F.array(F.struct(F.lit(-1).alias("sign"), F.col("start_tick").cast("long").alias("at")), F.struct(F.lit(1).alias("sign"), F.col("end_tick").cast("long").alias("at")))).alias("x"))
    asked = bounds.select(F.floor(F.col("x.at") / block).alias("b"), F.col("x.at").alias("tick"), F.lit(0).alias("kind"), "job", F.col("x.sign").alias("sign"))
    both = ticks.unionByName(asked, allowMissingColumns=True)
    own = F.coalesce(F.sum("amt").over(Window.partitionBy("b").orderBy("tick", "kind").rowsBetween(Window.unboundedPreceding, Window.currentRow)), F.lit(0))
    per = both.groupBy("b").agg(F.coalesce(F.sum("amt"), F.lit(0)).alias("n"))
    before = per.select("b", (F.sum("n").over(Window.orderBy("b")) - F.col("n")).alias("base"))  # one row for each block
    total = both.withColumn("own", own).where("kind = 0").join(before, "b").groupBy("job").agg(F.sum(F.col("sign") * (F.col("base") + F.col("own"))).alias("vol"))
    return total.join(jobs.select(F.struct(*keys).alias("job"), (F.col("end_tick") - F.col("start_tick")).alias("dur")), "job").select("job.*", "dur", "vol")


def bernoulli(df: DataFrame, key: str, share: float, seed: int = 0) -> DataFrame:
    """A repeatable sample: rows whose mixed integer key falls in the share."""
    return df.where(F.pmod(F.col(key) * 48271 + F.lit(seed), F.lit(65_537)) < int(share * 65_537))
