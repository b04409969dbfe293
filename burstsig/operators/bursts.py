"""Crests, troughs and candidate bursts of a wave (A8, A9) and the reference burst (A10)."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def extrema(wave: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(crest places, trough places, ends of flat idle runs).

    Runs of equal values count once.  A crest or trough is a run above or below both
    of its neighbours, at its centre; the first and last run have one neighbour and
    are neither.  A run of zeros longer than a point gives both of its ends.
    """
    w = np.asarray(wave, float)
    none = np.zeros(0, np.int64)
    if not len(w):
        return none, none, none
    w = np.where(np.abs(w) < 1e-9 * max(np.abs(w).max(), 0), 0.0, w)
    start = np.concatenate(([0], np.flatnonzero(np.diff(w)) + 1))
    end = np.concatenate((start[1:] - 1, [len(w) - 1]))
    v = w[start]
    mid = np.arange(1, len(v) - 1)
    crest = mid[(v[mid] > v[mid - 1]) & (v[mid] > v[mid + 1])]
    trough = mid[(v[mid] < v[mid - 1]) & (v[mid] < v[mid + 1])]
    idle = np.flatnonzero((v == 0) & (end > start))
    centre = (start + end) // 2
    return centre[crest], centre[trough], np.unique(np.concatenate((start[idle], end[idle])))


def find(wave: np.ndarray, min_crest: float = 1.0) -> list[tuple[int, int, int, float]]:
    """(start, end, crest, height) of each candidate burst, end exclusive.

    Troughs below the mean crest height cut; a segment stays if its crest reaches
    ``min_crest`` times that mean.  A wave without a crest has no burst.
    """
    w = np.asarray(wave, float)
    crests, troughs, idle = extrema(w)
    if not len(crests):
        return []
    level = round(float(w[crests].mean()), 6)
    cuts = np.unique(np.concatenate(([0, len(w)], troughs[w[troughs] < level], idle if level > 0 else idle[:0])).astype(np.int64))
    out = []
    for a, z in zip(cuts[:-1], cuts[1:], strict=True):
        top = int(a + np.argmax(w[a:z]))
        if w[top] >= min_crest * level:
            out.append((int(a), int(z), top, float(w[top])))
    return out


BURSTS = "app string, r long, b long, s long, e long, c long, height double, vals array<double>"


def detect(waves: DataFrame, *, min_crest: float = 1.0) -> DataFrame:
    """One row for each candidate burst, with the values before smoothing (columns of ``BURSTS``)."""

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            rows = [
                (app, r, b, s, e, c, height, list(v[s:e]))
                for app, r, v, wave in zip(f["app"], f["r"], f["v"], f["wave"], strict=True)
                for b, (s, e, c, height) in enumerate(find(wave, min_crest))
            ]
            yield pd.DataFrame(rows, columns=["app", "r", "b", "s", "e", "c", "height", "vals"])

    return waves.select("app", "r", "v", "wave").mapInPandas(run, BURSTS)


def detect_long(waves: DataFrame, *, min_crest: float = 1.0) -> DataFrame:
    """The same bursts (without values) by windows over long rows ``app, r, i, wave``: built-in operators only."""
    from pyspark.sql import Window

    one = Window.partitionBy("app", "r")
    w = one.orderBy("i")
    x = waves.withColumn("new", (F.coalesce(F.lag("wave").over(w) != F.col("wave"), F.lit(True))).cast("int")).withColumn("run", F.sum("new").over(w))
    runs = x.groupBy("app", "r", "run").agg(F.min("i").alias("s"), F.max("i").alias("e"), F.first("wave").alias("x"))
    o = one.orderBy("run")
    runs = runs.withColumn("p", F.lag("x").over(o)).withColumn("n", F.lead("x").over(o))
    crest, trough = (F.col("x") > F.col("p")) & (F.col("x") > F.col("n")), (F.col("x") < F.col("p")) & (F.col("x") < F.col("n"))
    runs = runs.withColumn("level", F.round(F.avg(F.when(crest, F.col("x"))).over(one), 6)).where("level is not null")
    centre = F.floor((F.col("s") + F.col("e")) / 2)
    cut = runs.select("app", "r", "level", F.explode(F.array_compact(F.array(
        F.when(trough & (F.col("x") < F.col("level")), centre), F.when((F.col("x") == 0) & (F.col("e") > F.col("s")) & (F.col("level") > 0), F.col("s")),
        F.when((F.col("x") == 0) & (F.col("e") > F.col("s")) & (F.col("level") > 0), F.col("e")), F.when(F.col("p").isNull(), F.lit(0).cast("long")),
    ))).alias("i")).distinct()
    marked = x.join(cut, ["app", "r", "i"], "left").withColumn("b", F.sum(F.when(F.col("level").isNotNull(), 1).otherwise(0)).over(w)).withColumn("level", F.max("level").over(one))
    segments = marked.where("level is not null").groupBy("app", "r", "b", "level").agg(F.min("i").alias("s"), (F.max("i") + 1).alias("e"), F.max(F.struct(F.col("wave"), (-F.col("i")).alias("ni"))).alias("top"))
    kept = segments.where(F.col("top.wave") >= min_crest * F.col("level"))
    b = F.row_number().over(one.orderBy("s")) - 1
    return kept.select("app", "r", b.cast("long").alias("b"), "s", "e", (-F.col("top.ni")).alias("c"), F.col("top.wave").alias("height"))


def offsets(bursts: DataFrame) -> DataFrame:
    """Burst values by place from the crest."""
    return bursts.select("app", "r", "b", (F.col("s") - F.col("c")).alias("from"), F.posexplode("vals").alias("k", "x")).select("app", "r", "b", (F.col("from") + F.col("k")).alias("offset"), "x")


def reference(bursts: DataFrame, which: str = "average", given: DataFrame | None = None) -> DataFrame:
    """``app, offset, v`` of the reference burst: the average of all (places without a value count as zero), the first, the largest, or one ``given`` as ``offset, v``."""
    if which == "given":
        return bursts.select("app").distinct().crossJoin(F.broadcast(given.select("offset", "v")))
    if which == "average":
        n = bursts.groupBy("app").agg(F.count("*").alias("n"))
        return offsets(bursts).groupBy("app", "offset").agg(F.sum("x").alias("x")).join(n, "app").select("app", "offset", F.round(F.col("x") / F.col("n"), 6).alias("v"))
    order = {"first": F.struct("r", "b"), "largest": F.struct(-F.col("height"), "r", "b")}[which]
    one = bursts.groupBy("app").agg(F.min_by(F.struct("r", "b"), order).alias("k")).select("app", "k.r", "k.b")
    return offsets(bursts.join(one, ["app", "r", "b"], "left_semi")).select("app", "offset", F.round("x", 6).alias("v"))
