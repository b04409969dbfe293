"""Refinement, duration correction and noise reduction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .outliers import lof
from .series import features


def to_rate(samples: DataFrame, step_s: float) -> DataFrame:
    """Amounts of a step become amounts of a second."""
    return samples.withColumn("v", F.transform("v", lambda x: x / step_s))


def refine(samples: DataFrame) -> DataFrame:
    """A mean between any two neighbours: n points become 2n-1."""
    n = F.size("v")
    p = F.sequence(F.lit(0), 2 * n - 2)
    return samples.withColumn("v", F.when(n > 0, F.transform(p, lambda q: F.when(q % 2 == 0, F.get("v", F.floor(q / 2).cast("int"))).otherwise((F.get("v", F.floor(q / 2).cast("int")) + F.get("v", F.floor(q / 2).cast("int") + 1)) / 2))).otherwise(F.col("v")))


def shrink(samples: DataFrame, guard: float | None = 0.10) -> DataFrame:
    """Drop points at regular places so that all samples of an application are as long as its shortest; ``long_sample`` marks those beyond the guard."""
    least = samples.groupBy("app").agg(F.min(F.size("v")).cast("long").alias("m"))
    n, m = F.size("v").cast("long"), F.col("m")
    e = n - m
    base = F.when(e > m, n).otherwise(m)

    def stays(x, p):
        p = p.cast("long")
        k = F.floor((p * e + base - 1) / base)  # the first removal at or after p
        return ~((k < e) & (F.floor(k * base / e) == p))

    out = samples.join(least, "app").withColumn("long_sample", F.lit(False) if guard is None else n > m * (1 + guard))
    return out.withColumn("v", F.when(e == 0, F.col("v")).otherwise(F.filter("v", stays))).drop("m")


def background(samples: DataFrame) -> DataFrame:
    """``app, level, n_below``: mean of the points below the mean of all points of the application."""
    total = lambda c: F.aggregate("v", F.lit(0.0), c)
    mean = samples.groupBy("app").agg((F.sum(total(lambda a, x: a + x)) / F.sum(F.size("v"))).alias("mean"))
    low = samples.join(mean, "app").select("app", F.filter("v", lambda x: x < F.col("mean")).alias("v"))
    return low.groupBy("app").agg(F.sum(total(lambda a, x: a + x)).alias("sum"), F.sum(F.size("v")).cast("long").alias("n_below")).select("app", F.when(F.col("n_below") > 0, F.col("sum") / F.col("n_below")).otherwise(0.0).alias("level"), "n_below")


def denoise(samples: DataFrame) -> DataFrame:
    """Lower every point by the background level, not below zero."""
    return samples.join(background(samples).select("app", "level"), "app").withColumn("v", F.transform("v", lambda x: F.greatest(x - F.col("level"), F.lit(0.0)))).drop("level")


def trimmed(before: DataFrame, after: DataFrame) -> DataFrame:
    """``app, r, trimmed``: share of the volume that noise reduction removed."""
    total = F.aggregate("v", F.lit(0.0), lambda a, x: a + x)
    return before.select("app", "r", total.alias("b")).join(after.select("app", "r", total.alias("a")), ["app", "r"]).select("app", "r", F.when(F.col("b") > 0, 1 - F.col("a") / F.col("b")).otherwise(0.0).alias("trimmed"))


def drop_outliers(samples: DataFrame, **k) -> DataFrame:
    """Runs that the outlier factor keeps."""
    good = lof(features(samples), **k).where("is_outlier = 0").select("app", "r")
    return samples.join(good, ["app", "r"], "left_semi")


STEPS = ("lof", "refine", "shrink", "denoise")


def crop(samples: DataFrame) -> DataFrame:
    """Cut every sample to the application's shortest (what is left of duration correction without it)."""
    least = samples.groupBy("app").agg(F.min(F.size("v")).alias("m"))
    return samples.join(least, "app").withColumn("v", F.slice("v", F.lit(1), F.col("m"))).drop("m")


def prepare(samples: DataFrame, steps=STEPS, *, step_s: float = 2.0, guard: float | None = 0.10, lof_options: dict | None = None) -> DataFrame:
    """Samples of amounts by 2-second tick to clean samples by second; any of the steps may be left out."""
    if unknown := set(steps) - set(STEPS):
        raise ValueError(f"unknown steps {sorted(unknown)}")
    out = drop_outliers(samples, **(lof_options or {})) if "lof" in steps else samples
    out = to_rate(out, step_s)
    out = refine(out) if "refine" in steps else out
    out = shrink(out, guard).drop("long_sample") if "shrink" in steps else crop(out)
    return denoise(out) if "denoise" in steps else out
