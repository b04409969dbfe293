"""Plain baselines: point-wise mean, pairwise correlation, the shortest sample, first difference, moving average."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.series import long_form


def mean_signature(samples: DataFrame) -> DataFrame:
    """``app, i, v``: the mean of the samples at each place."""
    return long_form(samples).groupBy("app", "i").agg(F.round(F.avg("x"), 6).alias("v"))


def pairwise_corr(samples: DataFrame) -> DataFrame:
    """``app, a, b, rho`` over the places that both samples have."""
    x = long_form(samples)
    y = x.select("app", "i", F.col("r").alias("b"), F.col("x").alias("y"))
    return x.withColumnRenamed("r", "a").join(y, ["app", "i"]).where("a < b").groupBy("app", "a", "b").agg((F.round(F.corr("x", "y"), 6) + 0.0).alias("rho"))


def shortest_sample(samples: DataFrame) -> DataFrame:
    """``app, r, dur`` of the run with the least time."""
    n = samples.select("app", "r", F.size("v").cast("long").alias("dur"))
    return n.groupBy("app").agg(F.min_by(F.struct("r", "dur"), F.struct("dur", "r")).alias("x")).select("app", "x.r", "x.dur")


def first_difference(samples: DataFrame, threshold: float) -> DataFrame:
    """``app, r, s, e``: a burst starts where the step up exceeds the threshold and ends at the next step down beyond it."""
    w = Window.partitionBy("app", "r").orderBy("i")
    d = long_form(samples).withColumn("d", F.col("x") - F.lag("x").over(w))
    edge = d.where((F.col("d") > threshold) | (F.col("d") < -threshold)).withColumn("up", (F.col("d") > 0).cast("int"))
    edge = edge.withColumn("before", F.lag("up").over(w)).where(F.col("before").isNull() | (F.col("before") != F.col("up")))
    return edge.withColumn("e", F.lead("i").over(w)).where("up = 1 and e is not null").select("app", "r", F.col("i").alias("s"), "e")


def moving_average(samples: DataFrame, half: int = 5) -> DataFrame:
    """``app, r, i, ma, inside``: centred mean of 2*half+1 points, and whether it lies above the sample's mean."""
    one = Window.partitionBy("app", "r")
    w = one.orderBy("i").rowsBetween(-half, half)
    return long_form(samples).select("app", "r", "i", F.round(F.avg("x").over(w), 6).alias("ma"), F.avg("x").over(one).alias("m")).select("app", "r", "i", "ma", (F.col("ma") > F.round("m", 6)).cast("long").alias("inside"))
