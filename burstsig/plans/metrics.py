"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def pair(x: DataFrame, y: DataFrame, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """Two long series ``keys, i, x`` and ``keys, i, y`` side by side; a place that one lacks is zero there."""
    on = [*keys, "i"]
    return x.select(*on, "x").join(y.select(*on, "y"), on, "full").select(*on, F.coalesce("x", F.lit(0.0)).alias("x"), F.coalesce("y", F.lit(0.0)).alias("y"))


def correlation(pairs: DataFrame, length: DataFrame | None = None, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """``keys, rho``: Pearson at lag 0.  ``length(keys, n)`` states how long the series are where zeros are left out."""
    s = pairs.groupBy(*keys).agg(F.count("*").alias("k"), *[F.sum(e).alias(n) for n, e in (("sx", F.col("x")), ("sy", F.col("y")), ("sxx", F.col("x") * F.col("x")), ("syy", F.col("y") * F.col("y")), ("sxy", F.col("x") * F.col("y")))])
    s = s.join(length, list(keys)) if length is not None else s.withColumn("n", F.col("k"))
    n = F.greatest("n", "k")
    spread = (n * F.col("sxx") - F.col("sx") * F.col("sx")) * (n * F.col("syy") - F.col("sy") * F.col("sy"))
    return s.select(*keys, (F.round(F.when(spread > 1e-9, (n * F.col("sxy") - F.col("sx") * F.col("sy")) / F.sqrt(spread)).otherwise(0.0), 6) + 0.0).alias("rho"))


def cross_correlation(pairs: DataFrame, max_lag: int, keys: tuple[str, ...] = ("app",), centred: bool = False) -> DataFrame:
    """``keys, lag, xc``: the largest normalised sum of products over lags up to ``max_lag``; ties to the smaller lag."""
    spark = pairs.sparkSession
    if centred:
        m = pairs.groupBy(*keys).agg(F.avg("x").alias("mx"), F.avg("y").alias("my"))
        pairs = pairs.join(m, list(keys)).select(*keys, "i", (F.col("x") - F.col("mx")).alias("x"), (F.col("y") - F.col("my")).alias("y"))
    norm = pairs.groupBy(*keys).agg(F.sqrt(F.sum(F.col("x") * F.col("x")) * F.sum(F.col("y") * F.col("y"))).alias("norm"))
    lags = F.broadcast(spark.range(-max_lag, max_lag + 1).withColumnRenamed("id", "lag"))  # a stated number of lags
    x = pairs.where("x <> 0").select(*keys, "i", "x").crossJoin(lags).select(*keys, "lag", (F.col("i") + F.col("lag")).alias("i"), "x")
    dots = x.join(pairs.where("y <> 0").select(*keys, "i", "y"), [*keys, "i"]).groupBy(*keys, "lag").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    best = dots.join(norm, list(keys)).select(*keys, "lag", F.round(F.col("dot") / F.col("norm"), 6).alias("xc"))
    return best.groupBy(*keys).agg(F.max_by(F.struct("lag", "xc"), F.struct("xc", -F.abs("lag"), -F.col("lag"))).alias("b")).select(*keys, "b.lag", "b.xc")


def volume(series: DataFrame, value: str, step_s: float = 1.0, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """``keys, volume``: the area under the curve."""
    return series.groupBy(*keys).agg((F.sum(value) * step_s).alias("volume"))


def volume_error(pairs: DataFrame, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """``keys, err``: extracted volume over true volume, less one; below zero is low."""
    return pairs.groupBy(*keys).agg(F.round(F.sum("x") / F.sum("y") - 1, 6).alias("err"))


def burst_match(truth: DataFrame, found: DataFrame, tolerance: int = 10, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """``keys, matched, missed, false``: true bursts ``keys, j, s, e`` with a found crest ``keys, c`` inside them or near, and crests without one."""
    t, f = truth.select(*keys, "j", "s", "e"), found.select(*keys, "c").distinct()
    near = (F.col("c") >= F.col("s") - tolerance) & (F.col("c") < F.col("e") + tolerance)
    hit = t.join(f, list(keys)).where(near)
    n = t.groupBy(*keys).agg(F.count("*").alias("n"))
    m = hit.select(*keys, "j").distinct().groupBy(*keys).agg(F.count("*").alias("matched"))
    out = f.groupBy(*keys).agg(F.count("*").alias("k"))
    good = hit.select(*keys, "c").distinct().groupBy(*keys).agg(F.count("*").alias("g"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long")
    all_ = n.join(m, list(keys), "left").join(out, list(keys), "left").join(good, list(keys), "left")
    return all_.select(*keys, zero("matched").alias("matched"), (F.col("n") - zero("matched")).alias("missed"), (zero("k") - zero("g")).alias("false"))


def factor(ours: DataFrame, theirs: DataFrame, value: str, keys: tuple[str, ...] = ("app",)) -> DataFrame:
    """``keys, factor``: one method's measure over another's, null where that is 0."""
    return ours.select(*keys, F.col(value).alias("a")).join(theirs.select(*keys, F.col(value).alias("b")), list(keys)).select(*keys, F.round(F.try_divide("a", "b"), 6).alias("factor"))


def op_counts(samples: DataFrame, *, taps: int = 61, level: int = 2, grids: int = 25, points_each: int = 16) -> DataFrame:
    """``app, wt, grid, dtw``: multiply-adds of the wavelet, point placements, and cells of progressive alignment."""
    s = samples.select("app", F.size("v").cast("long").alias("n"))
    g = s.groupBy("app").agg(F.sum("n").alias("total"), F.count("*").alias("s"), F.min("n").alias("m"), F.max("n").alias("x"))
    return g.select("app", (F.col("total") * taps * level).alias("wt"), (F.col("s") * points_each * grids).alias("grid"), ((F.col("s") - 1) * F.col("m") * F.col("x")).alias("dtw"))


def duration_spread(samples: DataFrame) -> DataFrame:
    """``app, spread``: longest over shortest duration, less one."""
    return samples.groupBy("app").agg(F.round(F.max(F.size("v")) / F.min(F.size("v")) - 1, 6).alias("spread"))


def weak_scaling(runs: DataFrame) -> DataFrame:
    """``user, slope, r2, peak_ratio`` of ``user, nodes, vol, peak``: volume against nodes, and the largest over the smallest peak.

    Whole volumes and nodes have an exact slope, which often lies halfway between two last digits, so it is made from sums
    and rounded in whole millionths.
    """
    both = F.col("vol").isNotNull() & F.col("nodes").isNotNull()
    x, y = (F.when(both, F.col(c).cast("double")) for c in ("nodes", "vol"))
    slope = F.try_divide(F.count(x) * F.sum(x * y) - F.sum(x) * F.sum(y), F.count(x) * F.sum(x * x) - F.sum(x) * F.sum(x))
    return runs.groupBy("user").agg((F.floor(slope * 1e6 + 0.5) / 1e6).alias("slope"), F.round(F.regr_r2("vol", "nodes"), 6).alias("r2"), F.round(F.try_divide(F.max("peak"), F.min("peak")), 6).alias("peak_ratio"))


def repeatability(job_log: DataFrame, top_users: int = 7) -> DataFrame:
    """``user, config, runs, user_rank``: runs by configuration of the users with most runs (ties to the smaller user)."""
    n = job_log.groupBy("user", "config").agg(F.count("*").alias("runs"))
    users = n.groupBy("user").agg(F.sum("runs").alias("k")).orderBy(F.desc("k"), "user").limit(top_users)
    from pyspark.sql import Window

    ranked = users.withColumn("user_rank", F.row_number().over(Window.orderBy(F.desc("k"), "user")).cast("long"))  # a few rows
    return n.join(F.broadcast(ranked), "user").select("user", "config", "runs", "user_rank")
