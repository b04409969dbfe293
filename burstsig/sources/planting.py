"""Planted inputs with known truth, computed from ``events`` and integer ranges.

Nothing is stored: bursts, their distortion by run, the schedule and the
background are integer arithmetic, so every engine gets the same log.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import tables

#: Seconds of a tick, and MB of a tick at full rate.
STEP_S, FULL = 2, 4000
#: Ticks of an undisturbed run, and the first tick of run 0.
BASE = {"A": 750, "B": 600, "C": 600, "T": 700, "W160": 510, "W320": 510, "W640": 510, "I": 480}
FIRST = {"A": 100, "B": 1100, "C": 1850, "T": 300, "W160": 200, "W320": 200, "W640": 200, "I": 200}
CYCLE = 2600
SCENES = {1: ("A", "B", "C", "F"), 2: ("A", "B", "C", "F", "T"), 3: ("I",), 4: ("W160",), 5: ("W320",), 6: ("W640",)}


def burst_list(app: str, bursts: int | None = None, rate: int = 1) -> list[tuple[str, int, int, int, int]]:
    """(app, j, offset, volume, length) of each clean burst; ``bursts`` and ``rate`` make longer and faster variants."""
    made = {
        "A": [(60 + 150 * j, 128_000) for j in range(bursts or 5)],
        "B": [(24 + 60 * j, (64_000, 16_000)[j % 2]) for j in range(bursts or 10)],
        "C": [(24 + 60 * j, (64_000, 32_000, 16_000)[j % 3]) for j in range(bursts or 10)],
        "T": [(40 + 110 * j, 61_200) for j in range(bursts or 6)],
        "I": list(zip((20, 60, 155, 225, 355, 400), (32_000, 64_000, 32_000, 16_000, 64_000, 32_000), strict=True)),
        "F": [(75 * j, 32_000) for j in range(6)],
    } | {f"W{160 * x}": [(30 + 120 * j, 16_000 * x) for j in range(bursts or 4)] for x in (1, 2, 4)}
    return [(app, j, off, vol * rate, 16 + 4 * (j % 3) if app == "T" else vol // FULL) for j, (off, vol) in enumerate(made[app])]


def clean_bursts(spark: SparkSession, apps: tuple[str, ...], **k) -> DataFrame:
    """A few rows for each application."""
    return spark.createDataFrame([b for a in apps for b in burst_list(a, **k)], "app string, j long, off long, vol long, len long")


def swing(app: str, drift: int, bursts: int | None = None) -> int:
    """Ticks that a burst may move either way: a share of the spacing, 0 without drift."""
    n = len(burst_list(app, bursts))
    return (150 * bursts if bursts else BASE[app]) // (drift * n) if drift else 0


def run_bursts(spark: SparkSession, apps: tuple[str, ...], runs: int = 10, shift: int = 0, drift: int = 0, **k) -> DataFrame:
    """``app, r, j, vol, start, len2, t0, ticks``: every burst as run r distorts it; run 0 is undisturbed, runs from 8 on are outliers.

    ``shift`` gives a second schedule: other distortion and later starts.  ``drift``
    lets every burst of a run move on its own by up to one ``drift``-th of the mean
    spacing either way, more than a burst's length, while runs last as long.
    """
    jobs = [a for a in apps if a != "F"]
    r, j = F.col("r"), F.col("j")
    late = F.when(r >= 8, 1).otherwise(0)
    b = clean_bursts(spark, tuple(jobs), **k).crossJoin(F.broadcast(spark.range(runs).withColumnRenamed("id", "r")))
    st = F.when(r == 0, 0).otherwise((5 * r + 2 * j + shift) % 4 + 4 * late)
    b = b.withColumn("len2", F.when(r == 0, F.col("len")).otherwise(F.floor((F.col("len") * (8 + st) + 7) / 8))).withColumn("dl", F.when(r == 0, 0).otherwise((7 * r + 3 * j + F.floor(j / 2) + shift) % 3 + 12 * late))
    w = Window.partitionBy("app", "r").orderBy("j")
    whole = Window.partitionBy("app", "r")
    base = F.create_map(*[F.lit(x) for a in jobs for x in (a, BASE[a] if not k.get("bursts") else 150 * k["bursts"])])[F.col("app")]
    first = F.create_map(*[F.lit(x) for a in jobs for x in (a, FIRST[a])])[F.col("app")]
    extra = F.col("len2") - F.col("len")
    most = F.create_map(*[F.lit(x) for a in jobs for x in (a, swing(a, drift, k.get("bursts")))])[F.col("app")]
    moved = F.when(r == 0, 0).otherwise((11 * r + 7 * j + 3 * r * j) % (2 * most + 1) - most)
    t0 = CYCLE * r + first + F.when(F.col("app") == "T", (53 * r * r) % 400).otherwise(0) + 137 * (shift > 0)
    return b.select(
        "app", "r", "j", "vol", (F.col("off") + F.sum("dl").over(w) + F.sum(extra).over(w) - extra + moved).alias("start"), "len2", t0.alias("t0"), (base + F.sum("dl").over(whole) + F.sum(extra).over(whole)).alias("ticks")
    ).select("app", "r", "j", "vol", *[F.col(c).cast("long").alias(c) for c in ("start", "len2", "t0", "ticks")])


def jobs(spark: SparkSession, apps: tuple[str, ...], runs: int = 10, shift: int = 0, **k) -> DataFrame:
    """``app, user, nodes, r, start_tick, end_tick`` (end exclusive)."""
    b = run_bursts(spark, apps, runs, shift, **k).groupBy("app", "r").agg(F.first("t0").alias("start_tick"), (F.first("t0") + F.first("ticks")).alias("end_tick"))
    nodes = F.when(F.col("app").startswith("W"), F.regexp_extract("app", r"(\d+)", 1)).otherwise(F.lit("256")).cast("long")
    return b.select("app", F.left("app", F.lit(1)).alias("user"), nodes.alias("nodes"), "r", "start_tick", "end_tick")


def _spread(b: DataFrame, at: F.Column) -> DataFrame:
    """One row for each tick of each burst; the volume is cut in whole MB and conserved."""
    n, k = F.col("len2"), F.col("k")
    e = b.withColumn("k", F.explode(F.sequence(F.lit(0).cast("long"), n - 1)))
    return e.withColumn("tick", at + k).withColumn("amt", F.expr("(vol * (k + 1)) div len2 - (vol * k) div len2"))


def own_traffic(spark: SparkSession, apps: tuple[str, ...], runs: int = 10, shift: int = 0, **k) -> DataFrame:
    """``app, r, tick, amt`` of every run, on the log's clock."""
    return _spread(run_bursts(spark, apps, runs, shift, **k), F.col("t0") + F.col("start")).select("app", "r", "tick", "amt")


def truth(spark: SparkSession, apps: tuple[str, ...], **k) -> DataFrame:
    """``app, tick, amt`` of the clean run, on its own clock; ticks without traffic are left out."""
    b = clean_bursts(spark, apps, **k).withColumnRenamed("len", "len2")
    return _spread(b, F.col("off")).select("app", "tick", "amt")


def background(spark: SparkSession, sf_dir: str, heavy: DataFrame | None = None) -> DataFrame:
    """``tick, amt``: events compressed 48 times; four-fold inside the intervals of ``heavy(start_tick, end_tick)``."""
    ev = tables.events(spark, sf_dir)
    n = ev.agg(F.count("*").alias("n"))
    b = ev.crossJoin(F.broadcast(n)).select(F.floor((F.col("s") - tables.ORIGIN_2024) / 96).alias("tick"), F.expr("(cents * 120000) div (100 * n)").alias("amt"))
    b = b.groupBy("tick").agg(F.sum("amt").alias("amt"))
    if heavy is None:
        return b
    inside = heavy.select(F.explode(F.sequence("start_tick", F.col("end_tick") - 1)).alias("tick")).distinct().withColumn("heavy", F.lit(1))
    return b.join(inside, "tick", "left").select("tick", F.when(F.col("heavy") == 1, 4 * F.col("amt")).otherwise(F.col("amt")).alias("amt"))


def planted_log(spark: SparkSession, sf_dir: str, scene: int = 1, runs: int = 10, shift: int = 0, **k) -> DataFrame:
    """``tick, amt``: the scene's system log, one row for each tick with traffic."""
    apps = SCENES[scene]
    own = own_traffic(spark, apps, runs, shift, **k).select("tick", "amt")
    late = jobs(spark, apps, runs, shift, **k).where("r >= 8")
    parts = own.unionByName(background(spark, sf_dir, late))
    if "F" in apps:
        f = clean_bursts(spark, ("F",)).withColumnRenamed("len", "len2").crossJoin(F.broadcast(spark.createDataFrame([(1,), (4,), (7,)], "r long")))
        parts = parts.unionByName(_spread(f, 100 + CYCLE * F.col("r") + (71 * F.col("r")) % 300 + F.col("off")).select("tick", "amt"))
    return parts.groupBy("tick").agg(F.sum("amt").alias("amt"))
