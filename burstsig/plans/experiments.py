"""The experiment workloads, each shaped like the data of its figure."""

from __future__ import annotations

import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines import dtw, simple
from ..operators import series
from ..operators.preprocess import prepare
from ..sources import planting
from . import metrics
from .miner import Mined, MinerConfig, mine
from .tables import stash

#: Without outlier runs the mean threshold still drops ordinary runs, so studies of single steps on runs 0-7 leave that step out.
SAFE = MinerConfig(steps=("refine", "shrink", "denoise"))
METHODS = ("miner", "miner_refine_only", "dtw", "mean")


def samples(spark: SparkSession, sf_dir: str, apps=("A", "B", "C"), scene: int = 1, runs: int = 8, **k) -> DataFrame:
    log = planting.planted_log(spark, sf_dir, scene, **k)
    jobs = planting.jobs(spark, planting.SCENES[scene], **k).where(F.col("r") < runs).where(F.col("app").isin(*apps))
    return stash(series.cut(log, jobs))


def truth_seconds(spark: SparkSession, apps) -> DataFrame:
    """``app, i, y``: the clean run by second, in MB a second."""
    t = planting.truth(spark, tuple(apps))
    return t.select("app", F.explode(F.array(2 * F.col("tick"), 2 * F.col("tick") + 1)).alias("i"), (F.col("amt") / 2).alias("y"))


def true_bursts(spark: SparkSession, apps) -> DataFrame:
    """``app, j, s, e`` in seconds."""
    return planting.clean_bursts(spark, tuple(apps)).select("app", "j", (2 * F.col("off")).alias("s"), (2 * (F.col("off") + F.col("len"))).alias("e"))


def _long(sig: DataFrame) -> DataFrame:
    return sig.select("app", F.posexplode("sig").alias("i", "x")).select("app", F.col("i").cast("long").alias("i"), "x")


def _measures(spark, name: str, sig: DataFrame, apps, crests: DataFrame, max_lag: int = 60) -> DataFrame:
    p = stash(metrics.pair(sig, truth_seconds(spark, apps)))
    n = spark.createDataFrame([(a, 2 * planting.BASE[a]) for a in apps], "app string, n long")
    out = metrics.cross_correlation(p, max_lag).join(metrics.correlation(p, n), "app").join(metrics.volume_error(p), "app").join(metrics.burst_match(true_bursts(spark, apps), crests), "app", "left")
    return out.select(F.lit(name).alias("method"), "app", "lag", "xc", "rho", "err", "matched", "missed", "false")


def mined_crests(m: Mined) -> DataFrame:
    from ..operators.signature import align

    selected = m.votes.where("sel = 1").join(m.chosen.select("app", "cfg"), ["app", "cfg"], "left_semi")
    return align(selected).select("app", F.col("at").cast("long").alias("c")).distinct()


def _series_crests(sig: DataFrame) -> DataFrame:
    """Crests of any extracted curve, found as for samples."""
    from ..operators.bursts import detect
    from ..operators.wavelet import approx

    arrays = sig.groupBy("app").agg(F.array_sort(F.collect_list(F.struct("i", "x"))).alias("e")).select("app", F.lit(0).cast("long").alias("r"), F.transform("e", lambda p: p["x"]).alias("v"))
    return detect(approx(arrays)).select("app", "c")


def accuracy(spark: SparkSession, sf_dir: str, apps=("A", "B", "C"), scene: int = 1, config: MinerConfig | None = None, methods=METHODS, runs: int = 10, **how) -> DataFrame:
    """``method, app, lag, xc, rho, err, matched, missed, false``.

    All runs, the outliers too, and the whole preprocessing, unless stated.  Without
    preprocessing the outliers stay.
    """
    config = config or MinerConfig()
    raw = samples(spark, sf_dir, apps, scene, runs, **how)
    out = []
    for name in methods:
        if name.startswith("miner"):
            m = mine(raw, config if name == "miner" else replace(config, steps=("refine",)))
            sig, crests = m.signature.select("app", "i", F.col("sig").alias("x")), mined_crests(m)
        else:
            clean = stash(prepare(raw, config.steps, guard=config.guard))
            sig = _long(dtw.progressive(clean)) if name == "dtw" else simple.mean_signature(clean).withColumnRenamed("v", "x")
            sig = stash(sig)
            crests = _series_crests(sig)
        out.append(_measures(spark, name, sig, apps, crests))
    return reduce(DataFrame.unionByName, out)


def sensitivity(spark: SparkSession, sf_dir: str, parameter: str, values, apps=("A", "B", "C"), **how) -> DataFrame:
    """``value, app, xc, rho, matched, n_selected`` for each value of one parameter; samples are prepared once."""
    clean = stash(prepare(samples(spark, sf_dir, apps, runs=10, **how)))
    out = []
    for x in values:
        config = replace(MinerConfig(), **{parameter: x})
        if config.kappa < config.gamma:
            config = replace(config, kappa=config.gamma)
        elif parameter == "kappa" and config.gamma > x:
            config = replace(config, gamma=x)
        m = mine(clean, config, prepared=True)
        one = _measures(spark, str(x), m.signature.select("app", "i", F.col("sig").alias("x")), apps, mined_crests(m))
        out.append(one.join(m.chosen, "app").select(F.lit(float(x)).alias("value"), "app", "xc", "rho", "matched", "n_selected"))
    return reduce(DataFrame.unionByName, out)


def without(spark: SparkSession, sf_dir: str, step: str, apps=("A", "B", "C"), **how) -> DataFrame:
    """The miner's accuracy with one step of the preprocessing left out."""
    steps = tuple(s for s in MinerConfig().steps if s != step)
    return accuracy(spark, sf_dir, apps, config=MinerConfig(steps=steps), methods=("miner",), **how)


def by_samples(spark: SparkSession, sf_dir: str, counts=(3, 5, 8), app: str = "B") -> DataFrame:
    """``n, app, xc, rho, matched, missed`` with the first n runs."""
    raw, out = samples(spark, sf_dir, (app,)), []
    for n in counts:
        m = mine(raw.where(F.col("r") < n), SAFE)
        one = _measures(spark, str(n), m.signature.select("app", "i", F.col("sig").alias("x")), (app,), mined_crests(m))
        out.append(one.select(F.lit(n).alias("n"), "app", "xc", "rho", "matched", "missed"))
    return reduce(DataFrame.unionByName, out)


def by_bandwidth(spark: SparkSession, sf_dir: str, rates=(1, 10)) -> DataFrame:
    """``rate, xc, rho`` of A with slow and fast bursts under the same traffic of others."""
    out = []
    for rate in rates:
        m = mine(samples(spark, sf_dir, ("A",), rate=rate), SAFE)
        truth = truth_seconds(spark, ("A",)).withColumn("y", F.col("y") * rate)
        p = metrics.pair(m.signature.select("app", "i", F.col("sig").alias("x")), truth)
        both = metrics.cross_correlation(p, 60).join(metrics.correlation(p, spark.createDataFrame([("A", 2 * planting.BASE["A"])], "app string, n long")), "app")
        out.append(both.select(F.lit(rate).alias("rate"), "xc", "rho"))
    return reduce(DataFrame.unionByName, out)


def partial(spark: SparkSession, sf_dir: str, fraction: float = 0.5) -> DataFrame:
    """``app, c`` of the common bursts found in the first part of each run."""
    log, jobs = planting.planted_log(spark, sf_dir), planting.jobs(spark, planting.SCENES[1]).where("app = 'A' and r < 8")
    return mined_crests(mine(series.cut(log, jobs, fraction=fraction), SAFE))


def _seconds(df: DataFrame) -> float:
    began = time.perf_counter()
    df.write.format("noop").mode("append").save()
    return time.perf_counter() - began


def timing(spark: SparkSession, sf_dir: str, *, counts=(), lengths=(), grids=(5, 10), repeat: int = 1) -> list[dict]:
    """Seconds of each method by number of samples (run copies of A) or by length (A with more bursts)."""
    rows = []
    base = samples(spark, sf_dir, ("A",)) if counts else None
    work = [("samples", n, stash(base.withColumn("k", F.explode(F.sequence(F.lit(0), F.lit(-(-n // 8) - 1)))).select("app", (F.col("r") + 8 * F.col("k")).alias("r"), "v").where(F.col("r") < n))) for n in counts]
    work += [("bursts", n, samples(spark, sf_dir, ("A",), bursts=n)) for n in lengths]
    for kind, n, s in work:
        clean = stash(prepare(s, SAFE.steps))
        jobs = {f"miner_{g * g}": (lambda g=g: mine(clean, replace(SAFE, n_w=g, n_h=g), prepared=True).signature) for g in grids} | {"dtw": lambda: dtw.progressive(clean)}
        for method, make in jobs.items():
            best = min(_timed(make) for _ in range(repeat))
            rows.append({"by": kind, "n": n, "method": method, "seconds": round(best, 3)})
    return rows


def _timed(make) -> float:
    began = time.perf_counter()
    make().write.format("noop").mode("append").save()
    return time.perf_counter() - began


def archive(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``step, n``: jobs of a whole archive, those in repeated configurations, kept runs, and applications mined on the 5-minute log."""
    from ..operators.outliers import lof
    from ..sources import tables

    jobs, log, fit = archive_inputs(spark, sf_dir)
    kept = lof(series.interval_volume(log, fit), threshold="mean").where("is_outlier = 0")
    count = lambda name, df: df.agg(F.count("*").alias("n")).select(F.lit(name).alias("step"), "n")
    return reduce(DataFrame.unionByName, [count("1 jobs", jobs), count("2 repeated", fit), count("3 kept", kept), count("4 applications", fit.select("app").distinct())])


def archive_inputs(spark: SparkSession, sf_dir: str):
    """(all jobs, the 5-minute system log, repeated jobs as app, r, start_tick, end_tick)."""
    from ..sources import tables

    jobs = stash(tables.jobs_sessions(spark, sf_dir))
    ev = tables.events(spark, sf_dir)
    log = stash(ev.groupBy(F.floor((F.col("s") - tables.ORIGIN_2024) / 300).alias("tick")).agg(F.sum("cents").alias("amt")))
    tick = lambda c: F.floor((F.col(c) - tables.ORIGIN_2024) / 300)
    group = jobs.select("job_id", (F.col("user_id") % 16).alias("user"), "nodes", tick("start_s").alias("start_tick"), (tick("end_s") + 1).alias("end_tick"))
    fit = series.applications(group, min_runs=5)
    return jobs, log, stash(fit.select(F.concat_ws("/", F.col("user").cast("string"), F.col("nodes").cast("string")).alias("app"), F.col("run").alias("r"), "start_tick", "end_tick"))


def archive_run(spark: SparkSession, sf_dir: str) -> dict:
    """Mine every repeated configuration of the archive; jobs a second."""
    began = time.perf_counter()
    jobs, log, fit = archive_inputs(spark, sf_dir)
    cut = series.cut(log, fit)
    n = jobs.count()
    m = mine(cut, MinerConfig(step_s=300.0, guard=None))
    _seconds(m.signature)
    took = time.perf_counter() - began
    return {"jobs": n, "seconds": round(took, 2), "jobs_per_second": round(n / took, 2)}


def archive_mined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``app, runs, n, volume``: every repeated configuration of the archive with the places and the volume of its signature."""
    _, log, fit = archive_inputs(spark, sf_dir)
    sig = mine(series.cut(log, fit), MinerConfig(step_s=300.0, guard=None)).signature
    got = sig.groupBy("app").agg(F.count("*").alias("n"), F.round(F.sum("sig"), 2).alias("volume"))
    return fit.groupBy("app").agg(F.count("*").alias("runs")).join(got, "app", "left").select("app", "runs", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("volume", F.lit(0.0)).alias("volume"))


def weak_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``user, nodes, vol, peak``: volume and largest event of all of a user's sessions of one size."""
    from ..sources import tables

    return tables.session_runs(spark, sf_dir).groupBy(F.col("user_id").alias("user"), "nodes").agg(F.sum("vol").alias("vol"), F.max("peak").alias("peak"))


def scaled_jobs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Samples of all three sizes as one application, shrunk to the shortest."""
    parts = [samples(spark, sf_dir, (f"W{n}",), scene).withColumn("r", F.col("r") + 100 * k).withColumn("app", F.lit("W")) for k, (n, scene) in enumerate(((160, 4), (320, 5), (640, 6)))]
    return reduce(DataFrame.unionByName, parts)
