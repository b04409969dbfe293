"""Use of signatures in scheduling: the partition with least interference, and staggered starts."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def rank_partitions(signature: DataFrame, load: DataFrame, *, start: int = 0, capacity: float | None = None) -> DataFrame:
    """``partition, rho, overlap, over, rk``: signature ``i, sig`` placed at a start tick against each partition's ``partition, tick, v``.

    ``rho`` is the normalised product sum at that start (lower is better), ``overlap``
    the volume that both use at once, ``over`` what exceeds the capacity.
    """
    at = load.select("partition", (F.col("tick") - start).alias("i"), "v").join(F.broadcast(signature.select("i", "sig")), "i")
    norm = signature.agg(F.sum(F.col("sig") * F.col("sig")).alias("ss"))
    g = at.groupBy("partition").agg(
        F.sum(F.col("sig") * F.col("v")).alias("sv"), F.sum(F.col("v") * F.col("v")).alias("vv"), F.sum(F.least("sig", "v")).alias("overlap"),
        F.sum(F.greatest(F.col("sig") + F.col("v") - F.lit(float("inf") if capacity is None else capacity), F.lit(0.0))).alias("over"),
    )
    out = g.crossJoin(F.broadcast(norm)).select("partition", F.round(F.try_divide(F.col("sv"), F.sqrt(F.col("ss") * F.col("vv"))), 6).alias("rho"), F.round("overlap", 6).alias("overlap"), F.round("over", 6).alias("over"))
    return out.withColumn("rk", F.row_number().over(Window.orderBy("rho", "partition")).cast("long"))  # one row for each partition


def stagger(first: DataFrame, second: DataFrame, offsets: DataFrame) -> DataFrame:
    """``offset, overlap, rk``: volume that two jobs ``i, sig`` use at once if the second starts ``offset`` later; the least first."""
    moved = second.crossJoin(F.broadcast(offsets)).select("offset", (F.col("i") + F.col("offset")).alias("i"), F.col("sig").alias("other"))
    both = moved.join(first, "i").groupBy("offset").agg(F.sum(F.least("sig", "other")).alias("overlap"))
    out = offsets.join(both, "offset", "left").select("offset", F.coalesce("overlap", F.lit(0)).alias("overlap"))
    return out.withColumn("rk", F.row_number().over(Window.orderBy("overlap", "offset")).cast("long"))  # one row for each offset


def place_jobs(signatures: DataFrame, queue: DataFrame, *, candidates: int = 10, step: int = 30) -> DataFrame:
    """``partition, job, start, overlap``: each partition's queue ``partition, job, app`` in order, every job at the candidate start of least overlap with those placed.

    Serial within a partition; one task holds one partition's queue.
    """
    import numpy as np
    import pandas as pd

    def run(f: pd.DataFrame, g: pd.DataFrame) -> pd.DataFrame:
        sigs = {app: np.ascontiguousarray(s, float) for app, s in zip(g["app"], g["sig"], strict=True)}
        f = f[f["app"].isin(sigs)].sort_values("job")
        span = max(map(len, sigs.values()), default=0) + candidates * step
        load, rows = np.zeros(span), []
        at = {n: np.lib.stride_tricks.sliding_window_view(load, n)[: candidates * step : step] for n in set(map(len, sigs.values()))}  # the load as it grows
        for job, app in zip(f["job"].tolist(), f["app"].tolist(), strict=True):
            s = sigs[app]
            cost = np.minimum(at[len(s)], s).sum(axis=1)
            k = int(cost.argmin())
            load[k * step : k * step + len(s)] += s
            rows.append((job, k * step, round(float(cost[k]), 6)))
        out = pd.DataFrame(rows, columns=["job", "start", "overlap"])
        return out.assign(partition=f["partition"].iloc[0] if len(f) else None)[["partition", "job", "start", "overlap"]]

    each = signatures.crossJoin(queue.select(F.col("partition").alias("to")).distinct())  # signatures travel once to a partition, not with every job
    return queue.groupBy("partition").cogroup(each.groupBy("to")).applyInPandas(run, "partition string, job long, start long, overlap double")
