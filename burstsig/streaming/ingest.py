"""The log daemon's side on Structured Streaming: rollups, run detection, joins with jobs, sample assembly, refresh.

Every stream takes a reading frame ``event_id, ts, partition, user_id, cents``
(``ts`` a time stamp with zone) and gives the same rows as its batch twin once the
watermark has passed.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

READINGS = "event_id long, ts timestamp, partition string, user_id long, cents long"


def source(spark: SparkSession, path: str, *, files_each: int = 1) -> DataFrame:
    """Parquet files as they land, with a fixed schema."""
    return spark.readStream.schema(READINGS).option("maxFilesPerTrigger", files_each).parquet(path)


def dedup(readings: DataFrame, delay: str = "10 minutes") -> DataFrame:
    """Readings sent again within the delay count once."""
    return readings.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def rollup(readings: DataFrame, *, step: str = "5 minutes", slide: str | None = None, delay: str = "10 minutes") -> DataFrame:
    """``start, partition, cents`` for each window; sliding windows are the moving average's sums."""
    w = F.window("ts", step, slide) if slide else F.window("ts", step)
    return readings.withWatermark("ts", delay).groupBy(w, "partition").agg(F.sum("cents").alias("cents")).select(F.col("window.start").alias("start"), "partition", "cents")


def runs(readings: DataFrame, *, gap: str = "4 hours", delay: str = "10 minutes") -> DataFrame:
    """``user_id, start, end, n``: sessions of a user as job runs."""
    s = readings.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"), F.sum("cents").alias("cents"))
    return s.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n", "cents")


def with_jobs(readings: DataFrame, jobs: DataFrame, *, bucket_s: int = 3600) -> DataFrame:
    """Stream-static join: readings inside the known jobs ``job_id, start_s, end_s`` (end exclusive), by time buckets."""
    spread = jobs.withColumn("_b", F.explode(F.sequence(F.floor(F.col("start_s") / bucket_s), F.floor((F.col("end_s") - 1) / bucket_s))))
    s = F.unix_seconds("ts")
    return readings.withColumn("_s", s).withColumn("_b", F.floor(s / bucket_s)).join(spread, "_b").where((F.col("_s") >= F.col("start_s")) & (F.col("_s") < F.col("end_s"))).drop("_b", "_s")


def with_job_ends(readings: DataFrame, ends: DataFrame, *, delay: str = "10 minutes", longest: str = "1 day") -> DataFrame:
    """Stream-stream join: readings with the job-end events ``job_id, user_id, began, ended`` of their user whose run holds them."""
    r = readings.withWatermark("ts", delay).alias("r")
    e = ends.withWatermark("ended", delay).alias("e")
    inside = (F.col("r.user_id") == F.col("e.user_id")) & (F.col("r.ts") >= F.col("e.began")) & (F.col("r.ts") <= F.col("e.ended")) & (F.col("r.ts") >= F.col("e.ended") - F.expr(f"INTERVAL {longest}"))
    return r.join(e, inside).select("e.job_id", "r.event_id", "r.ts", "r.cents")


SAMPLE = "user_id long, start_s long, n long, v array<double>"


def assemble(readings: DataFrame, *, gap_s: int = 4 * 3600, step_s: int = 300, delay: str = "10 minutes") -> DataFrame:
    """``user_id, start_s, n, v``: the ticks of each run, held as state until the run has been silent for the gap.

    The state of a user is the ticks of open runs, not the readings.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        ticks: dict[int, list] = {}
        if state.exists:
            at, cents, n, last = state.get
            ticks = {a: [c, k, z] for a, c, k, z in zip(at, cents, n, last, strict=True)}
        for f in frames:
            for when, cents in zip(f["s"], f["cents"], strict=True):
                t = ticks.setdefault(int(when) // step_s, [0, 0, 0])
                t[0], t[1], t[2] = t[0] + int(cents), t[1] + 1, max(t[2], int(when))
        now = state.getCurrentWatermarkMs() // 1000
        groups: list[list[int]] = []
        for a in sorted(ticks):
            if groups and a * step_s - ticks[groups[-1][-1]][2] <= gap_s:
                groups[-1].append(a)
            else:
                groups.append([a])
        out, open_ = [], []
        for g in groups:
            if ticks[g[-1]][2] + gap_s < now:
                v = [0.0] * (g[-1] - g[0] + 1)
                for a in g:
                    v[a - g[0]] = float(ticks[a][0])
                out.append((key[0], g[0] * step_s, sum(ticks[a][1] for a in g), v))
            else:
                open_ += g
        if open_:
            state.update(([*open_], [ticks[a][0] for a in open_], [ticks[a][1] for a in open_], [ticks[a][2] for a in open_]))
            state.setTimeoutTimestamp(max(now * 1000 + 1, (max(ticks[a][2] for a in open_) + gap_s + 1) * 1000))
        elif state.exists:
            state.remove()
        if out:
            yield pd.DataFrame(out, columns=["user_id", "start_s", "n", "v"])

    held = "at array<long>, cents array<long>, n array<long>, last array<long>"
    keyed = readings.withWatermark("ts", delay).select("user_id", "ts", F.unix_seconds("ts").alias("s"), "cents").groupBy("user_id")
    return keyed.applyInPandasWithState(step, SAMPLE, held, "append", GroupStateTimeout.EventTimeTimeout)


def refresher(mine: Callable[[DataFrame], DataFrame], store: str) -> Callable[[DataFrame, int], None]:
    """For ``foreachBatch``: keep all samples of ``app, r, v`` in a table, and mine again only the applications that a batch touches.

    Each batch writes its own folder, so a batch that is played again gives the same tables.
    """

    def run(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        batch.write.mode("overwrite").parquet(f"{store}/samples/batch={number}")
        touched = batch.select("app").distinct()
        known = spark.read.parquet(f"{store}/samples").where(F.col("batch") <= number).join(touched, "app", "left_semi").select("app", "r", "v")
        mine(known).write.mode("overwrite").parquet(f"{store}/signatures/batch={number}")

    return run


def latest(spark: SparkSession, store: str) -> DataFrame:
    """The newest signature of each application."""
    s = spark.read.parquet(f"{store}/signatures")
    newest = s.groupBy("app").agg(F.max("batch").alias("batch"))
    return s.join(newest, ["app", "batch"]).drop("batch")


def run_once(stream: DataFrame, name: str, checkpoint: str, mode: str = "append", path: str | None = None):
    """Take all input that is there into a memory table, or into Parquet files at a path; with files the checkpoint makes a restart go on where it ended."""
    w = stream.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    q = w.format("parquet").start(path) if path else w.format("memory").queryName(name).start()
    q.awaitTermination()
    return q


def late_rows(query) -> int:
    """Rows that came after their watermark and were dropped, over all progress reports."""
    return sum(o.numRowsDroppedByWatermark for p in query.recentProgress for o in p.stateOperators)
