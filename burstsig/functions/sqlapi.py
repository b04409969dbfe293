"""Views and functions so that the main methods run from SQL text."""

from __future__ import annotations

from pyspark.sql import SparkSession

from ..operators import bursts, preprocess, series
from ..operators.wavelet import approx
from ..plans import experiments
from ..plans.miner import mine
from ..plans.tables import stash
from ..sources import planting, tables
from . import udx

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def install(spark: SparkSession, sf_dir: str, scene: int = 1) -> None:
    """The given tables, and the views throughput, job_log, samples, bursts and signatures of a planted scene."""
    for t in TABLES:
        tables.table(spark, sf_dir, t).createOrReplaceTempView(t)
    udx.register(spark)
    log, jobs = stash(planting.planted_log(spark, sf_dir, scene)), stash(planting.jobs(spark, planting.SCENES[scene]).where("r < 8"))
    log.createOrReplaceTempView("throughput")
    jobs.createOrReplaceTempView("job_log")
    samples = stash(series.cut(log, jobs))
    samples.createOrReplaceTempView("samples")
    clean = stash(preprocess.prepare(samples, experiments.SAFE.steps))
    bursts.detect(approx(clean)).createOrReplaceTempView("bursts")
    mine(clean, experiments.SAFE, prepared=True).signature.createOrReplaceTempView("signatures")
