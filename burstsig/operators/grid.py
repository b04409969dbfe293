"""Cross-sample identification: bursts as points, grids, dense units, neighbourhoods, voting."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .bursts import offsets


def points(bursts: DataFrame, reference: DataFrame, support: str = "resample") -> DataFrame:
    """``app, r, b, t, c``: crest time, and correlation with the reference (null: 0).

    ``resample`` compares shapes, both stretched to 64 points; ``union`` compares over
    the union of the supports, aligned on the crest, zero where one has no value.
    """
    if support == "resample":
        return _shape_points(bursts, reference)
    if support != "union":
        raise ValueError(support)
    whole = reference.groupBy("app").agg(F.count("*").alias("n"), F.sum("v").alias("sy"), F.sum(F.col("v") * F.col("v")).alias("syy"))
    x = offsets(bursts).join(reference, ["app", "offset"], "left").groupBy("app", "r", "b").agg(
        F.sum("x").alias("sx"), F.sum(F.col("x") * F.col("x")).alias("sxx"), F.sum(F.col("x") * F.coalesce("v", F.lit(0.0))).alias("sxy"), F.count_if(F.col("v").isNull()).alias("more")
    )
    n = F.col("n") + F.col("more")
    spread = (n * F.col("sxx") - F.col("sx") * F.col("sx")) * (n * F.col("syy") - F.col("sy") * F.col("sy"))
    c = F.when(spread > 1e-9, (n * F.col("sxy") - F.col("sx") * F.col("sy")) / F.sqrt(spread)).otherwise(0.0)
    return bursts.select("app", "r", "b", "c").withColumnRenamed("c", "t").join(x, ["app", "r", "b"]).join(whole, "app").select("app", "r", "b", "t", (F.round(c, 6) + 0.0).alias("c"))


def _shape_points(bursts: DataFrame, reference: DataFrame) -> DataFrame:
    @F.pandas_udf("double")
    def shape(x: pd.Series, y: pd.Series) -> pd.Series:
        to = lambda v: np.interp(np.linspace(0, len(v) - 1, 64), np.arange(len(v)), v)

        def one(a, b):
            a, b = to(a), to(b)
            return float(np.corrcoef(a, b)[0, 1]) if a.std() > 1e-9 and b.std() > 1e-9 else 0.0

        return pd.Series([one(a, b) for a, b in zip(x, y, strict=True)])

    ref = reference.groupBy("app").agg(F.array_sort(F.collect_list(F.struct("offset", "v"))).alias("e")).select("app", F.transform("e", lambda p: p["v"]).alias("ref"))  # one burst's length
    return bursts.join(ref, "app").select("app", "r", "b", F.col("c").alias("t"), (F.round(shape("vals", "ref"), 6) + 0.0).alias("c"))


def configs(bursts: DataFrame, *, n_w: int = 5, n_h: int = 5, h: tuple[float, float] = (0.05, 0.25), single: tuple[float, float] | None = None) -> DataFrame:
    """``app, cfg, w, h``: cell widths from the mean burst duration to the mean gap between crests, heights in their range, evenly spaced."""
    if single:
        return bursts.select("app").distinct().select("app", F.lit(0).cast("long").alias("cfg"), F.lit(float(single[0])).alias("w"), F.lit(float(single[1])).alias("h"))
    gap = F.col("c") - F.lag("c").over(Window.partitionBy("app", "r").orderBy("b"))
    m = bursts.select("app", (F.col("e") - F.col("s")).alias("dur"), gap.alias("gap")).groupBy("app").agg(F.avg("dur").alias("d"), F.avg("gap").alias("g"))
    m = m.select("app", F.least("d", F.coalesce("g", "d")).alias("lo"), F.greatest("d", F.coalesce("g", "d")).alias("hi"))
    i, j = F.floor(F.col("cfg") / n_h), F.col("cfg") % n_h
    each = m.select("app", "lo", "hi", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n_w * n_h - 1).cast("long"))).alias("cfg"))
    return each.select("app", "cfg", F.round(F.col("lo") + (F.col("hi") - F.col("lo")) * i / max(1, n_w - 1), 6).alias("w"), F.round(F.lit(h[0]) + F.lit(h[1] - h[0]) * j / max(1, n_h - 1), 6).alias("h"))


def cells(pts: DataFrame, cfgs: DataFrame) -> DataFrame:
    """Every point in every grid: ``app, cfg, w, h, r, b, t, c, ix, iy``; a few dozen grids an application, joined by it."""
    row = F.floor(F.round((F.col("c") + 1) / F.col("h"), 9))
    return pts.join(cfgs, "app").select(
        "app", "cfg", "w", "h", "r", "b", "t", "c", F.floor(F.round(F.col("t") / F.col("w"), 9)).alias("ix"), F.least(row, F.ceil(F.round(2 / F.col("h"), 9)) - 1).alias("iy")
    )


def units(placed: DataFrame, density: str = "samples") -> DataFrame:
    """``app, cfg, ix, iy, n_samples, n_points``, and ``n``: the density by samples (ours) or by points (classic)."""
    u = placed.groupBy("app", "cfg", "ix", "iy").agg(F.count_distinct("r").alias("n_samples"), F.count("*").alias("n_points"))
    return u.withColumn("n", F.col("n_samples" if density == "samples" else "n_points"))


def _check(x: float) -> float:
    if not 0 < x <= 1:
        raise ValueError(f"a share must be in (0, 1], not {x}")
    return x


def need(share: float, s: F.Column | str = "s") -> F.Column:
    """Samples that a share of them asks for, rounded up."""
    return F.ceil(F.round(F.lit(_check(share)) * F.col(s) if isinstance(s, str) else F.lit(share) * s, 9))


def sample_counts(samples: DataFrame) -> DataFrame:
    return samples.groupBy("app").agg(F.count_distinct("r").alias("s"))


def dense(unit: DataFrame, counts: DataFrame, gamma: float = 0.5) -> DataFrame:
    return unit.join(counts, "app").where(F.col("n") >= need(gamma)).drop("s")


def _around(shape: int) -> F.Column:
    """Offsets of a cell and its neighbours: all eight, or the four that share a side."""
    cells_ = [(x, y) for x in (-1, 0, 1) for y in (-1, 0, 1) if shape == 8 or abs(x) + abs(y) < 2]
    return F.explode(F.array(*[F.struct(F.lit(x).alias("dx"), F.lit(y).alias("dy")) for x, y in cells_]))


def neighbourhoods(dense_units: DataFrame, placed: DataFrame, counts: DataFrame, *, kappa: float = 0.9, gamma: float = 0.5, shape: int = 8) -> DataFrame:
    """Members of every neighbourhood with enough samples: centre ``cx, cy``, its rank figures, and the point."""
    if kappa < gamma:
        raise ValueError("kappa must not be below gamma")
    near = dense_units.select("app", "cfg", F.col("ix").alias("cx"), F.col("iy").alias("cy"), F.col("n_samples").alias("us"), F.col("n_points").alias("up"), _around(shape).alias("o")).select(
        "app", "cfg", "cx", "cy", "us", "up", (F.col("cx") + F.col("o.dx")).alias("ix"), (F.col("cy") + F.col("o.dy")).alias("iy")
    )
    member = near.join(placed, ["app", "cfg", "ix", "iy"])
    centre = Window.partitionBy("app", "cfg", "cx", "cy")
    # distinct samples of a centre: its members are a few bursts of each sample
    return member.withColumn("ns", F.size(F.collect_set("r").over(centre)).cast("long")).join(counts, "app").where(F.col("ns") >= need(kappa)).drop("ix", "iy")


def resolve(members: DataFrame, *, kappa: float = 0.9, overlap: str = "greedy") -> DataFrame:
    """Overlapping neighbourhoods: ``greedy`` takes centres by rank and none next to one taken; ``local_max`` takes centres that no better one touches; ``keep`` takes all.

    A point that several taken centres see goes to the nearest, then to the better.
    Neighbourhoods that lose too many samples by that are dropped.
    """
    order = ["ns", "us", "up", "cx", "cy"]
    centres = members.select("app", "cfg", *order).distinct()
    best_first = F.struct(-F.col("ns"), -F.col("us"), -F.col("up"), F.col("cx").alias("cx"), F.col("cy").alias("cy"))
    if overlap == "keep":
        taken = centres.select("app", "cfg", "cx", "cy", F.row_number().over(Window.partitionBy("app", "cfg").orderBy(best_first)).cast("long").alias("nb"))
    elif overlap == "local_max":
        a, b = centres.withColumn("k", best_first).alias("a"), centres.withColumn("k", best_first).alias("b")
        beaten = a.join(b, (F.col("a.app") == F.col("b.app")) & (F.col("a.cfg") == F.col("b.cfg")) & (F.abs(F.col("a.cx") - F.col("b.cx")) <= 1) & (F.abs(F.col("a.cy") - F.col("b.cy")) <= 1) & (F.col("b.k") < F.col("a.k")), "left_anti")
        taken = beaten.select("app", "cfg", "cx", "cy", F.row_number().over(Window.partitionBy("app", "cfg").orderBy("k")).cast("long").alias("nb"))
    elif overlap == "greedy":
        ranked = centres.groupBy("app", "cfg").agg(F.array_sort(F.collect_list(best_first)).alias("all"))  # dense cells of one grid
        cell = "array<struct<cx:bigint,cy:bigint>>"
        chosen = F.aggregate("all", F.array().cast(cell), lambda acc, c: F.when(F.exists(acc, lambda o: (F.abs(o["cx"] - c["cx"]) <= 1) & (F.abs(o["cy"] - c["cy"]) <= 1)), acc).otherwise(F.concat(acc, F.array(F.struct(c["cx"].alias("cx"), c["cy"].alias("cy"))).cast(cell))))
        taken = ranked.select("app", "cfg", F.posexplode(chosen).alias("nb", "c")).select("app", "cfg", F.col("c.cx").alias("cx"), F.col("c.cy").alias("cy"), (F.col("nb") + 1).cast("long").alias("nb"))
    else:
        raise ValueError(overlap)
    own = members.join(taken, ["app", "cfg", "cx", "cy"])
    far = F.round(F.pow(F.col("t") / F.col("w") - F.col("cx") - 0.5, 2) + F.pow((F.col("c") + 1) / F.col("h") - F.col("cy") - 0.5, 2), 6)
    if overlap != "keep":
        first = F.row_number().over(Window.partitionBy("app", "cfg", "r", "b").orderBy(far, "nb"))
        own = own.withColumn("_n", first).where("_n = 1").drop("_n")
    nb = Window.partitionBy("app", "cfg", "nb")
    return own.withColumn("ns", F.size(F.collect_set("r").over(nb)).cast("long")).where(F.col("ns") >= need(kappa)).select("app", "cfg", "w", "h", "nb", "cx", "cy", "r", "b", "t", "c")


def vote(members: DataFrame, *, peers: str = "all", rule: str | None = "nearest") -> DataFrame:
    """``dist`` to the peers in cells, and ``sel``: 1 for the point of each sample with the least; without a rule every point stays."""
    other = members.select("app", "cfg", "nb", F.col("r").alias("r2"), F.col("b").alias("b2"), F.col("t").alias("t2"), F.col("c").alias("c2"))
    differs = (F.col("r") != F.col("r2")) if peers == "other_samples" else (F.col("r") != F.col("r2")) | (F.col("b") != F.col("b2"))
    d = F.when(differs, F.sqrt(F.pow((F.col("t") - F.col("t2")) / F.col("w"), 2) + F.pow((F.col("c") - F.col("c2")) / F.col("h"), 2))).otherwise(0.0)
    summed = members.join(other, ["app", "cfg", "nb"]).groupBy("app", "cfg", "w", "h", "nb", "r", "b", "t", "c").agg((F.round(F.sum(d), 6) + 0.0).alias("dist"))
    best = F.row_number().over(Window.partitionBy("app", "cfg", "nb", "r").orderBy("dist", "b"))
    return summed.withColumn("sel", (best == 1).cast("long") if rule else F.lit(1).cast("long"))


def choose(votes: DataFrame) -> DataFrame:
    """``app, cfg, n_selected`` of the grid that identifies most points; ties to the smaller cell."""
    n = votes.groupBy("app", "cfg", "w", "h").agg(F.sum("sel").alias("n_selected"))
    best = F.row_number().over(Window.partitionBy("app").orderBy(F.desc("n_selected"), "w", "h", "cfg"))
    return n.withColumn("_n", best).where("_n = 1").select("app", "cfg", "n_selected")


def classic(placed: DataFrame, *, least: int, density: str = "points", most: int = 64) -> DataFrame:
    """Clusters without the two changes: ``app, cfg, ix, iy, cluster, n_points`` for dense units joined over shared sides.

    Labels name cells.  In each round a cell takes the least label of its neighbours
    and of the cells that hold its own and their labels, so labels jump along the
    cluster and rounds grow with the logarithm of its length.
    """
    from ..plans.tables import stash

    u = units(placed, density).where(F.col("n") >= least)
    name = lambda x, y: F.concat_ws(":", F.lpad(x.cast("string"), 8, "0"), F.lpad(y.cast("string"), 8, "0"))
    now = stash(u.select("app", "cfg", "ix", "iy", "n_points", name(F.col("ix"), F.col("iy")).alias("cell"), name(F.col("ix"), F.col("iy")).alias("cluster")))
    for _ in range(most):
        near = now.select("app", "cfg", "cluster", "ix", "iy", _around(4).alias("o")).select("app", "cfg", (F.col("ix") + F.col("o.dx")).alias("ix"), (F.col("iy") + F.col("o.dy")).alias("iy"), F.col("cluster").alias("m"))
        met = near.groupBy("app", "cfg", "ix", "iy").agg(F.min("m").alias("m"))
        # a label's cell hears of the least label that any of its cells met, and passes its own on
        heard = now.join(met, ["app", "cfg", "ix", "iy"]).select("app", "cfg", F.col("cluster").alias("cell"), "m").groupBy("app", "cfg", "cell").agg(F.min("m").alias("m"))
        root = heard.join(now.select("app", "cfg", "cell", F.col("cluster").alias("own")), ["app", "cfg", "cell"]).select("app", "cfg", F.col("cell").alias("cluster"), F.least("m", "own").alias("root"))
        new = stash(now.join(root, ["app", "cfg", "cluster"]).select("app", "cfg", "ix", "iy", "n_points", "cell", F.col("root").alias("cluster"), (F.col("root") != F.col("cluster")).alias("moved")))
        now = new.drop("moved")
        if not new.where("moved").limit(1).count():
            return now.drop("cell")
    raise RuntimeError("labels did not settle")
