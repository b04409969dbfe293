"""The driver's contract, plans, streams and SQL functions."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

import __spark_entry__ as entry
from burstsig.functions import sqlapi
from burstsig.operators import series
from burstsig.operators.relational import asof_join, global_ranks
from burstsig.sources import planting, tables
from burstsig.streaming import ingest


def test_entry_and_names(spark):
    assert entry.entry(spark).count() > 0
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("key", ["q_interval_cut", "q_rank_users", "m_run_features", "m_votes", "m_signature", "q_agg_distinct", "v_overlap_keep", "w_stagger"])
def test_sql_agrees(spark, small, key):
    import duckdb

    con = duckdb.connect()
    for t in sqlapi.TABLES:
        con.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    want = con.execute(entry.oracle_sql()[key])
    names = [c[0] for c in want.description]
    got = entry.queries()[key](spark, small).select(*names).collect()
    assert sorted(map(str, map(tuple, got))) == sorted(map(str, want.fetchall()))


@pytest.mark.parametrize("key", ["e_client_trace", "e_drift_and_scaling", "w_place_jobs", "w_stagger", "x_weak_scaling"])
def test_tasks_read_a_given_table(spark, small, key):
    import duckdb

    df = entry.queries()[key](spark, small)
    assert df.inputFiles() and not spark.createDataFrame([(1,)], "a int").inputFiles()
    if key == "w_stagger":  # stored between steps
        assert df.agg(F.sum("overlap")).first()[0] > 0
    else:
        assert any("events.parquet" in f for f in df.inputFiles())
    if sql := entry.oracle_sql().get(key):
        want = duckdb.connect().execute(sql.replace(" FROM events", f" FROM '{small}/events.parquet'"))
        names = [c[0] for c in want.description]
        assert sorted(map(str, map(tuple, df.select(*names).collect()))) == sorted(map(str, want.fetchall()))


def test_jobs_are_placed_one_after_another(spark, small):
    from burstsig.plans import contention

    sigs = {r["app"]: r["sig"] for r in tables.daily_profiles(spark, small).collect()}
    jobs = tables.session_runs(spark, small).select((F.col("user_id") % 3).cast("string").alias("partition"), "job", F.col("event_type").alias("app"))
    got = {(r["partition"], r["job"]): (r["start"], r["overlap"]) for r in contention.place_jobs(tables.daily_profiles(spark, small), jobs).collect()}
    rows, load = sorted(map(tuple, jobs.collect())), {}
    assert len(got) == len(rows) and all(len(s) == 144 for s in sigs.values())
    for partition, job, app in rows:
        held, s = load.setdefault(partition, [0.0] * 444), sigs[app]
        cost = [sum(min(held[30 * k + i], x) for i, x in enumerate(s)) for k in range(10)]
        start, overlap = got[partition, job]
        assert abs(cost[start // 30] - min(cost)) < 1e-6 and abs(overlap - min(cost)) < 1e-5
        for i, x in enumerate(s):
            held[start + i] += x


def test_all_pairs_of_the_planted_samples(spark, small):
    from itertools import combinations

    from burstsig.baselines import dtw
    from burstsig.queries import methods

    samples = [list(r["v"]) for r in methods._clean(spark, small).orderBy("r").collect()]
    merged = [dtw.align(a, b)[2] for a, b in combinations(samples, 2)]
    want = [sum(m[i] for m in merged if len(m) > i) / sum(len(m) > i for m in merged) for i in range(max(map(len, merged)))]
    got = [r["v"] for r in entry.queries()["b_dtw_all_pairs"](spark, small).orderBy("i").collect()]
    assert len(samples) > 2 and len(got) == len(want) and all(abs(x - y) < 1e-3 for x, y in zip(got, want, strict=True))


def _plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans_have_no_nested_loop_or_single_task(spark, small):
    log, jobs = planting.planted_log(spark, small), planting.jobs(spark, planting.SCENES[1])
    cut = _plan(series.cut(log, jobs))
    assert "CartesianProduct" not in cut
    hit = _plan(series.interval_join(tables.readings_daily(spark, small), tables.jobs_orders(spark, small), at="tick", start="start_day", end="end_day"))
    assert "NestedLoop" not in hit and "CartesianProduct" not in hit
    scan = _plan(entry.queries()["q_filter_window"](spark, small))
    assert "PushedFilters" in scan and "props" not in scan.split("ReadSchema")[1]


def test_features_and_outliers_join_on_equality(spark, small):
    for key in ("m_run_features_daily", "m_lof_daily", "w_archive"):
        plan = _plan(entry.queries()[key](spark, small))
        assert "NestedLoop" not in plan and "CartesianProduct" not in plan, key


def test_asof_and_ranks(spark):
    left = spark.createDataFrame([(i,) for i in (0, 1, 70, 500)], "t long")
    right = spark.createDataFrame([(1, 10), (3, 30), (65, 65)], "day long, x long")
    out = {r["t"]: r["x"] for r in asof_join(left, right, left_on="t", right_on="day").collect()}
    assert out == {0: None, 1: 10, 70: 65, 500: 65}
    r = global_ranks(spark.createDataFrame([(i, v) for i, v in enumerate([5, 9, 9, 1])], "id long, c long"), by="c", tie="id")
    assert sorted((x["id"], x["rk"], x["dr"], x["rn"]) for x in r.collect()) == [(0, 3, 2, 3), (1, 1, 1, 1), (2, 1, 1, 2), (3, 4, 3, 4)]


def test_two_burst_finders_agree(spark, small):
    q = entry.queries()
    rows = lambda k: sorted(map(tuple, q[k](spark, small).collect()))
    assert rows("m_bursts") == rows("m_bursts_long")
    assert rows("m_wt_joined") == rows("m_wt_dmey_2")


# --- streams --------------------------------------------------------------------------------


@pytest.fixture(scope="module")
def readings(spark, small, tmp_path_factory):
    """Events in four files by time, one file sent twice, and a closing row that moves the watermark past all others."""
    path = str(tmp_path_factory.mktemp("in"))
    ev = tables.normalise_time(tables.table(spark, small, "events")).select("event_id", "ts", F.col("event_type").alias("partition"), "user_id", tables.cents("value").alias("cents"))
    n = ev.count()
    for k in range(4):
        part = ev.where(f"event_id >= {n * k // 4} and event_id < {n * (k + 1) // 4}").coalesce(1)
        part.write.mode("append").parquet(path)
    last = spark.createDataFrame([(10**9, dt.datetime(2024, 6, 1), "view", -1, 0)], ingest.READINGS)
    last.coalesce(1).write.mode("append").parquet(path)
    return path, ev


def _taken(spark, stream, name, tmp_path):
    ingest.run_once(stream, name, str(tmp_path / name))
    return spark.table(name)


def test_rollup_is_batch(spark, readings, tmp_path):
    path, ev = readings
    got = _taken(spark, ingest.rollup(ingest.source(spark, path, files_each=100)), "roll", tmp_path).where("start < '2024-05-01'")
    want = ev.groupBy(F.window("ts", "5 minutes"), "partition").agg(F.sum("cents").alias("cents")).select("window.start", "partition", "cents")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_sliding_rollup_is_batch(spark, readings, tmp_path):
    path, ev = readings
    got = _taken(spark, ingest.rollup(ingest.source(spark, path, files_each=100), step="10 minutes", slide="5 minutes"), "slide", tmp_path).where("start < '2024-05-01'")
    want = ev.groupBy(F.window("ts", "10 minutes", "5 minutes"), "partition").agg(F.sum("cents").alias("cents")).select("window.start", "partition", "cents")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())) and want.count() > 0


def test_runs_are_sessions(spark, small, readings, tmp_path):
    path, ev = readings
    got = _taken(spark, ingest.runs(ingest.source(spark, path, files_each=100)), "runs", tmp_path).where("user_id >= 0 and n >= 2")
    want = ev.groupBy("user_id", F.session_window("ts", "4 hours")).agg(F.count("*").alias("n")).where("n >= 2")
    assert got.count() == want.count()


def test_dedup_and_replay(spark, readings, tmp_path):
    path, ev = readings
    stream = ingest.source(spark, path, files_each=100)
    twice = stream.union(stream)
    out = str(tmp_path / "kept")
    for _ in range(2):  # the checkpoint knows that all was taken
        ingest.run_once(ingest.dedup(twice), "", str(tmp_path / "once"), path=out)
        assert spark.read.parquet(out).count() == ev.count() + 1


def test_late_rows_are_counted(spark, tmp_path):
    (tmp_path / "late").mkdir()
    path = str(tmp_path / "late")
    row = lambda i, day: spark.createDataFrame([(i, dt.datetime(2024, 1, day), "view", 1, 5)], ingest.READINGS).coalesce(1)
    stream = ingest.rollup(ingest.source(spark, path))
    for i, day in ((1, 5), (2, 9), (3, 1)):  # the third comes four days after the watermark
        row(i, day).write.mode("append").parquet(path)
        q = ingest.run_once(stream, "", str(tmp_path / "ck"), path=str(tmp_path / "out"))
    assert ingest.late_rows(q) == 1


def test_static_join(spark, readings, tmp_path):
    path, ev = readings
    jobs = spark.createDataFrame([("a", 1704067200, 1704067200 + 7200), ("b", 1704070000, 1704160000)], "job_id string, start_s long, end_s long")
    got = _taken(spark, ingest.with_jobs(ingest.source(spark, path, files_each=100), jobs).select("job_id", "event_id"), "static", tmp_path)
    want = ev.join(jobs, (F.unix_seconds("ts") >= F.col("start_s")) & (F.unix_seconds("ts") < F.col("end_s"))).select("job_id", "event_id")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_assembled_samples_hold_all(spark, readings, tmp_path):
    path, ev = readings
    got = _taken(spark, ingest.assemble(ingest.source(spark, path, files_each=100)), "made", tmp_path).where("user_id >= 0")
    r = got.agg(F.sum("n").alias("n"), F.sum(F.aggregate("v", F.lit(0.0), lambda a, x: a + x)).alias("v")).first()
    w = ev.agg(F.count("*"), F.sum("cents")).first()
    assert (r["n"], r["v"]) == (w[0], w[1])


def test_refresh_mines_touched_only(spark, tmp_path):
    s = spark.createDataFrame([("A", 0, [1.0, 3.0]), ("B", 0, [5.0])], "app string, r long, v array<double>")
    run = ingest.refresher(lambda k: k.groupBy("app").agg(F.count("*").alias("runs")), str(tmp_path / "store"))
    run(s, 0)
    run(s.where("app = 'A'").withColumn("r", F.lit(1).cast("long")), 1)
    assert {r["app"]: r["runs"] for r in ingest.latest(spark, str(tmp_path / "store")).collect()} == {"A": 2, "B": 1}


# --- SQL -------------------------------------------------------------------------------------


def test_sql_surface(spark, small):
    sqlapi.install(spark, small)
    one = lambda q: spark.sql(q).first()[0]
    assert one("SELECT refine_series(array(1D, 3D, 7D))") == [1, 2, 3, 5, 7]
    assert one("SELECT size(shrink_series(transform(sequence(1, 1040), x -> double(x)), 1000))") == 1000
    assert one("SELECT series_volume(array(1D, 2D, 3D), 1D)") == 6
    assert one("SELECT dtw_distance(array(0D, 1D, 2D), array(0D, 0D, 1D, 2D), -1)") == 0
    assert abs(one("SELECT xcorr_max(array(1D, 5D, 2D, 0D), array(0D, 1D, 5D, 2D))") - 1) < 1e-9
    assert one("SELECT background_level(x) FROM VALUES (0D), (2D), (1D), (9D) AS t(x)") == 1
    assert one("SELECT wt_approx(array(1D, 3D, 5D, 5D), 'haar', 1)") == [2, 2, 5, 5]
    assert one("SELECT count(*) FROM detect_bursts(array(0D, 4D, 1D, 4D, 0D, 6D, 0D), 0D)") == 3
    assert one("SELECT count(*) FROM grid_configs(20D, 100D, 5, 5)") == 25
    assert spark.sql("SELECT app, count(*) FROM bursts GROUP BY app").count() == 3
    assert spark.sql("SELECT app, series_volume(collect_list(sig), 1D) FROM signatures GROUP BY app").count() > 0
