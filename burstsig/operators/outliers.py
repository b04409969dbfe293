"""Outlier runs by the local outlier factor in the (duration, volume) plane (A3)."""

from __future__ import annotations

from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Runs that a neighbourhood asks for at most, where the caller does not say.
MOST_NEIGHBOURS = 20
#: Points of an application that one task owns; it meets the stretches around as well.
STRETCH = 16_384
#: Distances that are held at once.
MOST_DISTANCES = 1 << 21
#: More than the rounding of a distance.
_MARGIN = 2e-9


def _rounded(x: np.ndarray, digits: int) -> np.ndarray:
    return np.floor(x * 10.0**digits + 0.5) / 10.0**digits


def _nearest(z: np.ndarray, o: np.ndarray, m: np.ndarray, k: int):
    """(k-distances, and i, j, d of every neighbour) among points in the order of z with m runs each; a point's other runs are neighbours at distance 0.

    Rows first meet those next to them in z.  Where the k-th distance reaches
    further, they meet all that can be as near.
    """
    n = len(z)
    kdist, found = np.full(n, np.inf), []

    def meet(rows: np.ndarray, low: int, high: int) -> np.ndarray:
        d = _rounded(np.sqrt((z[rows, None] - z[None, low:high]) ** 2 + (o[rows, None] - o[None, low:high]) ** 2), 9)
        alone = np.flatnonzero(m[rows] == 1)
        d[alone, rows[alone] - low] = np.inf
        most = min(k, high - low)
        first = np.argpartition(d, most - 1, axis=1)[:, :most]
        near = np.take_along_axis(d, first, axis=1)
        order = np.argsort(near, axis=1, kind="stable")
        near, first = np.take_along_axis(near, order, axis=1), np.take_along_axis(first, order, axis=1) + low
        upto = np.cumsum(np.where(np.isfinite(near), m[first] - (first == rows[:, None]), 0), axis=1)
        far = np.where(upto[:, -1] >= k, near[np.arange(len(rows)), np.argmax(upto >= k, axis=1)], np.inf)
        reach = far + _MARGIN
        whole = ((low == 0) | (z[rows] - reach > z[low])) & ((high == n) | (z[rows] + reach < z[high - 1]))
        kdist[rows] = far
        at, to = np.nonzero((d <= far[:, None]) & np.isfinite(d) & whole[:, None])
        found.append((rows[at], to + low, d[at, to]))
        return rows[~whole]

    beside, block, later = max(64, 6 * k), 256, []
    for start in range(0, n, block):
        rows = np.arange(start, min(n, start + block))
        step = max(1, MOST_DISTANCES // (len(rows) + 2 * beside))
        later += [meet(rows[a : a + step], max(0, rows[a] - beside), min(n, rows[min(len(rows), a + step) - 1] + beside + 1)) for a in range(0, len(rows), step)]
    later = [x for x in later if len(x)]
    while later:
        rows = later.pop()
        reach = kdist[rows] + _MARGIN
        low, high = int(np.searchsorted(z, z[rows] - reach).min()), int(np.searchsorted(z, z[rows] + reach, "right").max())
        low, high = max(0, low - 1), min(n, high + 1)
        if len(rows) > 1 and len(rows) * (high - low) > MOST_DISTANCES:
            later += [rows[: len(rows) // 2], rows[len(rows) // 2 :]]
        elif len(rest := meet(rows, low, high)):
            later.append(rest)
    return kdist, *(np.concatenate(x) for x in zip(*found, strict=True))


def factors(z: np.ndarray, o: np.ndarray, m: np.ndarray, k: int, low: float = -np.inf, high: float = np.inf) -> tuple[np.ndarray, np.ndarray]:
    """(factor, known) of points in the order of z.  ``low`` and ``high`` are where further points of the set may begin; a factor that these could change is not known."""
    n = len(z)
    kdist, i, j, d = _nearest(z, o, m, k)
    known = ((low == -np.inf) | (z - kdist - _MARGIN > low)) & ((high == np.inf) | (z + kdist + _MARGIN < high))
    weight = (m[j] - (i == j)).astype(float)
    per = np.bincount(i, weight, n)
    some = per > 0
    average = lambda x: np.divide(np.bincount(i, weight * x, n), per, out=np.zeros(n), where=some)
    # density is the inverse; whole numbers, as averages of nine digits often lie halfway between two
    mean = _rounded(average(np.rint(np.maximum(kdist[j], d) * 1e9)), 0)
    with np.errstate(divide="ignore", invalid="ignore"):
        one = np.where(mean[j] > 0, mean[i] / mean[j], np.where(mean[i] == 0, 1.0, np.inf))
    out = np.where(some & np.isfinite(kdist), _rounded(average(one), 6), 1.0)
    for _ in range(2):  # the mean asks for the neighbours' distances, the factor for their means
        known &= np.bincount(i, ~known[j], n) == 0
    return out, known


def _scores(points: DataFrame) -> DataFrame:
    """``app, x, y, lof`` of ``app, x, y, m, k``: stretches of each application along its more varied axis, each with those around it.

    A factor depends on the neighbours of the neighbours' neighbours.  A stretch
    with a point for which these may lie further away is done again with more
    stretches around it, in the end with all; so every factor is exact.
    """
    from ..plans.tables import stash

    along = points.groupBy("app").agg((F.approx_count_distinct("y") >= F.approx_count_distinct("x")).alias("by_y"), F.count("*").alias("n"))
    points = points.join(along, "app").select("app", "x", "y", "m", "k", "n", F.when(F.col("by_y"), F.col("y")).otherwise(F.col("x")).alias("z"), F.when(F.col("by_y"), F.col("x")).otherwise(F.col("y")).alias("o"))
    place = F.row_number().over(Window.partitionBy("app").orderBy("z", "o")) - 1
    points = stash(points.select("app", "x", "y", "m", "k", "z", "o", F.floor(place / STRETCH).alias("c"), F.floor((F.col("n") - 1) / STRETCH).alias("last")))
    schema = T.StructType([points.schema["app"], T.StructField("t", T.LongType()), T.StructField("x", T.DoubleType()), T.StructField("y", T.DoubleType()), T.StructField("lof", T.DoubleType())])

    def run(got: pa.Table) -> pa.Table:
        got = got.sort_by([("z", "ascending"), ("o", "ascending")])
        z, o, m, c = (got[x].to_numpy() for x in ("z", "o", "m", "c"))
        low, high = -np.inf if c.min() == 0 else z[0], np.inf if c.max() == got["last"][0].as_py() else z[-1]
        lof, known = factors(z, o, m, got["k"][0].as_py(), low, high)
        return got.select(["app", "t", "x", "y"]).append_column("lof", pa.array(lof, mask=~known)).filter(pa.array(c == got["t"].to_numpy()))

    parts, around, left = [], 1, None
    while True:
        t = F.explode(F.sequence(F.greatest(F.lit(0), F.col("c") - around), F.least(F.col("last"), F.col("c") + around))).alias("t")
        each = points.select("*", t)
        out = stash((each if left is None else each.join(left, ["app", "t"], "left_semi")).groupBy("app", "t").applyInArrow(run, schema))
        left = out.where("lof IS NULL").select("app", "t").distinct()
        if left.isEmpty():
            return reduce(DataFrame.unionByName, [*parts, out]).drop("t")
        parts.append(out.join(left, ["app", "t"], "left_anti"))
        around *= 4


def lof(features: DataFrame, *, k: int | None = None, scale: str = "minmax", threshold="mean", min_keep: float = 0.5, app: str = "app", run: str = "r") -> DataFrame:
    """``app, r, lof, is_outlier`` for each run of ``app, r, dur, vol``.

    ``k`` is half the runs if not given (at least 2, at most ``MOST_NEIGHBOURS`` and
    one less than the runs); neighbourhoods include ties.  A run is an outlier if its factor exceeds the
    threshold: ``mean`` of the set, a number, or ("sigma", z).  The best
    ``min_keep`` of the runs are never outliers, and sets of fewer than 3 runs have
    none (factor 1).

    Runs of equal features are one point with a count, and a point meets only those
    near it along one axis: no pair table is made and no neighbours are stored.
    """
    from ..plans.tables import stash

    f = features.select(F.col(app).alias("app"), F.col(run).alias("r"), F.col("dur").cast("double").alias("x"), F.col("vol").cast("double").alias("y"))
    bounds = f.groupBy("app").agg(*[g(c).alias(f"{c}{n}") for c in "xy" for n, g in ((0, F.min), (1, F.max), (2, F.avg), (3, F.stddev_pop))], F.count("*").alias("s"))
    f = f.join(bounds, "app")

    def scaled(c: str) -> F.Column:
        if scale == "none":
            return F.col(c)
        low, span = (F.col(f"{c}0"), F.col(f"{c}1") - F.col(f"{c}0")) if scale == "minmax" else (F.col(f"{c}2"), F.col(f"{c}3"))
        return F.when(span > 0, (F.col(c) - low) / span).otherwise(F.lit(0.0))

    if scale not in ("minmax", "zscore", "none"):
        raise ValueError(scale)
    size = F.lit(k) if k else F.least(F.greatest(F.lit(2), F.ceil(F.col("s") / 2)), F.lit(MOST_NEIGHBOURS))
    f = f.select("app", "r", "s", scaled("x").alias("x"), scaled("y").alias("y"), F.least(size, F.col("s") - 1).cast("long").alias("k"))
    f = stash(f)  # read several times below
    held = ~(F.isnull("x") | F.isnull("y") | F.isnan("x") | F.isnan("y")) & (F.col("s") >= 3)
    scores = _scores(f.where(held).groupBy("app", "x", "y").agg(F.count("*").alias("m"), F.first("k").alias("k")))
    out = f.join(scores, ["app", "x", "y"], "left").select("app", "r", "s", F.when(F.col("s") < 3, 1.0).otherwise(F.coalesce("lof", F.lit(1.0))).alias("lof"))
    w = Window.partitionBy("app")
    bound = F.avg("lof").over(w) if threshold == "mean" else F.avg("lof").over(w) + threshold[1] * F.stddev_pop("lof").over(w) if isinstance(threshold, tuple) else F.lit(float(threshold))
    place = F.row_number().over(w.orderBy("lof", "r"))
    return out.withColumn("over", F.col("lof") > F.round(bound, 9)).withColumn("place", place).select(
        F.col("app").alias(app), F.col("r").alias(run), "lof", ((F.col("s") >= 3) & F.col("over") & (F.col("place") > F.ceil(F.col("s") * F.lit(min_keep)))).cast("long").alias("is_outlier")
    )
