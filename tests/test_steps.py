"""Worked examples and invariants of the miner's steps."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from burstsig.baselines import dtw
from burstsig.operators import bursts as B
from burstsig.operators import grid as G
from burstsig.operators import outliers, preprocess, series, signature, wavelet
from burstsig.plans import metrics
from burstsig.plans.miner import MinerConfig, mine
from burstsig.sources import planting, tables


def samples(spark, *series_, app="A"):
    return spark.createDataFrame([(app, r, [float(x) for x in v]) for r, v in enumerate(series_)], "app string, r long, v array<double>")


def values(df, column="v"):
    return {r["r"]: r[column] for r in df.collect()}


def test_refine(spark):
    assert values(preprocess.refine(samples(spark, [1, 3, 7], [5], []))) == {0: [1, 2, 3, 5, 7], 1: [5], 2: []}


def test_shrink_removes_at_regular_places(spark):
    out = values(preprocess.shrink(samples(spark, range(1, 1041), range(1000))))
    gone = sorted(set(range(1, 1041)) - set(map(int, out[0])))
    assert gone == list(range(1, 977, 25)) and len(out[0]) == 1000
    assert values(preprocess.shrink(samples(spark, [1, 2], [3, 4]))) == {0: [1, 2], 1: [3, 4]}


@pytest.mark.parametrize("n,m", [(7, 5), (10, 3), (11, 2), (4, 4), (100, 1)])
def test_shrink_lengths(spark, n, m):
    out = values(preprocess.shrink(samples(spark, range(n), range(m))))
    assert len(out[0]) == m and sorted(out[0]) == out[0]


def test_denoise(spark):
    s = samples(spark, [0, 2, 1, 9])
    assert preprocess.background(s).first()["level"] == 1
    assert values(preprocess.denoise(s))[0] == [0, 1, 0, 8]
    assert values(preprocess.denoise(samples(spark, [4, 4, 4])))[0] == [4, 4, 4]


def test_unknown_step(spark):
    with pytest.raises(ValueError):
        preprocess.prepare(samples(spark, [1]), ("lof", "polish"))


def test_haar_and_constants():
    assert np.allclose(wavelet.smooth([1, 3, 5, 5], "haar", 1), [2, 2, 5, 5])
    for family in ("haar", "db2", "db3", "db4", "coif1", "dmey"):
        for level in (1, 2, 3):
            assert np.allclose(wavelet.smooth([7.0] * 37, family, level), 7, atol=1e-3)
    first, h = wavelet.taps("dmey")
    assert abs(sum(h) - np.sqrt(2)) < 1e-5 and np.allclose(h[30:34], [0.74375, 0.44409, -0.03505, -0.13270], atol=1e-5)


@settings(max_examples=25, deadline=None)
@given(st.lists(st.floats(-100, 100), min_size=1, max_size=12), st.sampled_from(["haar", "db2", "db4", "coif1", "dmey"]))
def test_perfect_reconstruction(x, family):
    x = np.repeat(np.array(x), 8)[: 8 * len(x)] + np.arange(8 * len(x))
    assert np.allclose(wavelet.reconstruct(wavelet.decompose(x, family, 2), family), x, atol=1e-4 * max(1.0, np.abs(x).max()))


def test_short_and_linear():
    for n in (1, 2, 3, 5):
        assert len(wavelet.smooth(np.arange(n), "dmey", 2)) == n
    rng = np.random.default_rng(0)
    a, b = rng.random(50), rng.random(50)
    assert np.allclose(wavelet.smooth(2 * a + b), 2 * wavelet.smooth(a) + wavelet.smooth(b))


def test_detect_examples():
    assert [b[2] for b in B.find([0, 4, 1, 4, 0, 6, 0])] == [5]
    assert [b[2] for b in B.find([0, 4, 1, 4, 0, 6, 0], 0)] == [1, 3, 5]
    assert [b[2] for b in B.find([0, 8, 7, 8, 0, 4, 0])] == [1]
    for dull in ([], [1.0], [0, 0, 0], [3, 3, 3]):
        assert B.find(dull) == []


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(0, 9), max_size=60))
def test_bursts_are_disjoint(x):
    found = B.find(x, 0)
    for s, e, c, _ in found:
        assert s <= c < e
    assert all(a[1] <= b[0] for a, b in zip(found, found[1:], strict=False))


def placed(spark, pts, w=10.0, h=0.25):
    p = spark.createDataFrame([("A", r, b, t, c) for r, b, t, c in pts], "app string, r long, b long, t long, c double")
    return G.cells(p, spark.createDataFrame([("A", 0, w, h)], "app string, cfg long, w double, h double"))


def test_density_counts_samples(spark):
    p = placed(spark, [(1, 0, 3, 0.9), (1, 1, 4, 0.9), (2, 0, 5, 0.9), (3, 0, 85, 0.9), (4, 0, 185, 0.9)])
    counts = G.sample_counts(p)
    u = G.units(p)
    assert {(r["ix"], r["n_samples"], r["n_points"]) for r in u.collect()} == {(0, 2, 3), (8, 1, 1), (18, 1, 1)}
    d = G.dense(u, counts, 0.5)
    assert [r["ix"] for r in d.collect()] == [0]
    assert G.neighbourhoods(d, p, counts).count() == 0  # 0.9 of four samples is all four
    with pytest.raises(ValueError):
        G.neighbourhoods(d, p, counts, kappa=0.4)
    with pytest.raises(ValueError):
        G.dense(u, counts, 1.5)


def test_vote_rejects_the_far_point(spark):
    p = placed(spark, [(1, 0, 10, 0.9), (2, 0, 11, 0.9), (3, 0, 12, 0.9), (3, 1, 25, 0.2), (4, 0, 10, 0.9)], w=20.0)
    c = G.sample_counts(p)
    v = G.vote(G.resolve(G.neighbourhoods(G.dense(G.units(p), c), p, c)))
    rows = {(r["r"], r["b"]): r["sel"] for r in v.collect()}
    assert rows[(3, 0)] == 1 and rows.get((3, 1), 0) == 0 and sum(rows.values()) == 4


def test_generate_averages(spark):
    found = spark.createDataFrame([("A", r, 0, 4, 7, 5, 1.0, v) for r, v in ((0, [2.0, 4.0, 2.0]), (1, [4.0, 6.0, 4.0]))], B.BURSTS)
    selected = spark.createDataFrame([("A", 1, r, 0, 5) for r in (0, 1)], "app string, nb long, r long, b long, t long")
    length = spark.createDataFrame([("A", 10)], "app string, n long")
    out = signature.generate(selected, found, length)
    assert [(r["i"], r["sig"]) for r in out.orderBy("i").collect()] == [(4, 3), (5, 5), (6, 3)]
    assert signature.dense_arrays(out, length).first()["sig"] == [0, 0, 0, 0, 3, 5, 3, 0, 0, 0]


def test_generate_options(spark):
    """Places that a burst lacks count as zero or not at all; overlapping bursts take the larger value or the sum."""
    b = spark.createDataFrame([("A", 0, 0, 0, 2, 1, 4.0, [2.0, 4.0]), ("A", 1, 0, 1, 2, 1, 6.0, [6.0]), ("A", 0, 1, 2, 4, 2, 8.0, [8.0, 1.0])], B.BURSTS)
    sel = spark.createDataFrame([("A", 1, 0, 0, 1), ("A", 1, 1, 0, 1), ("A", 2, 0, 1, 1)], "app string, nb long, r long, b long, t long")
    n = spark.createDataFrame([("A", 6)], "app string, n long")
    got = lambda **k: {r["i"]: r["sig"] for r in signature.generate(sel, b, n, **k).collect()}
    assert got() == {0: 1.0, 1: 8.0, 2: 1.0} and got(divisor="present") == {0: 2.0, 1: 8.0, 2: 1.0}
    assert got(overlap="sum") == {0: 1.0, 1: 13.0, 2: 1.0}


def brute_lof(rows, k):
    import math

    lo, hi = [min(r[i] for r in rows) for i in (0, 1)], [max(r[i] for r in rows) for i in (0, 1)]
    p = [tuple((r[i] - lo[i]) / (hi[i] - lo[i]) if hi[i] > lo[i] else 0.0 for i in (0, 1)) for r in rows]
    far = [[round(math.hypot(a[0] - b[0], a[1] - b[1]), 9) for b in p] for a in p]
    n = len(p)
    kd = [sorted(far[i][j] for j in range(n) if j != i)[k - 1] for i in range(n)]
    near = [[j for j in range(n) if j != i and far[i][j] <= kd[i]] for i in range(n)]
    mean = [round(sum(max(kd[j], far[i][j]) for j in near[i]) / len(near[i]), 9) for i in range(n)]
    return [sum(mean[i] / mean[j] if mean[j] > 0 else 1.0 if mean[i] == 0 else math.inf for j in near[i]) / len(near[i]) for i in range(n)]


@pytest.mark.parametrize("k", [2, 7, 20])
def test_lof_by_brute_force(spark, k):
    """Clusters of different density, ties and a far point."""
    rng = np.random.default_rng(k)
    rows = [(int(x), int(y)) for x, y in np.concatenate((rng.normal(100, 2, (60, 2)), rng.normal(400, 60, (60, 2)), [[100, 100]] * 25, [[5000, 9000]]))]
    got = {r["r"]: r["lof"] for r in outliers.lof(spark.createDataFrame([("A", i, x, y) for i, (x, y) in enumerate(rows)], "app string, r long, dur long, vol long"), k=k).collect()}
    for i, want in enumerate(brute_lof(rows, k)):
        assert got[i] == want or abs(got[i] - want) < 1e-4 * max(1, want)


def test_lof_of_one_large_application(spark):
    """A hundred thousand runs of one application, a third of them equal."""
    runs = spark.range(100_000).selectExpr("'A' AS app", "id AS r", "CASE WHEN id % 3 = 0 THEN 500 ELSE 400 + pmod(xxhash64(id), 997) END AS dur", "CASE WHEN id % 3 = 0 THEN 70000 ELSE pmod(xxhash64(id, 1), 100003) END AS vol")
    out = outliers.lof(runs)
    assert out.count() == 100_000 and out.where("is_outlier = 1").count() <= 50_000
    assert {r["lof"] for r in out.where("r % 3 = 0").select("lof").distinct().collect()} == {1.0}


@pytest.mark.parametrize("shape", ["cloud", "line", "copies"])
def test_lof_over_stretches(spark, monkeypatch, shape):
    """Stretches far smaller than the set give the factors of the whole set, and what is stored stays near the number of runs."""
    rng = np.random.default_rng(5)
    xy = np.concatenate((rng.normal(100, 9, (400, 2)), rng.normal(600, 90, (200, 2)), [[3000, 9000]])) if shape == "cloud" else rng.integers(0, 40, (600, 2)) if shape == "copies" else np.stack((rng.integers(0, 3000, 400), np.full(400, 7)), axis=1)
    rows = [(int(x), int(y)) for x, y in xy]
    from burstsig.plans import tables

    stored, real = [], tables.stash
    monkeypatch.setattr(tables, "stash", lambda df: stored.append(real(df)) or stored[-1])
    runs = spark.createDataFrame([("A", i, x, y) for i, (x, y) in enumerate(rows)], "app string, r long, dur long, vol long")
    outliers.lof(runs).count()
    assert sum(s.count() for s in stored) <= 4 * len(rows)
    monkeypatch.setattr(outliers, "STRETCH", 70)
    got = {r["r"]: r["lof"] for r in outliers.lof(runs).collect()}
    for i, want in enumerate(brute_lof(rows, 20)):
        assert got[i] == want or abs(got[i] - want) < 1e-4 * max(1, want)


def test_lof_edge_cases(spark):
    f = lambda rows: spark.createDataFrame([("A", r, d, float(v)) for r, (d, v) in enumerate(rows)], "app string, r long, dur long, vol double")
    assert [r["is_outlier"] for r in outliers.lof(f([(1, 1), (9, 9)])).collect()] == [0, 0]
    assert {r["lof"] for r in outliers.lof(f([(5, 5)] * 4)).collect()} == {1.0}
    far = outliers.lof(f([(1, 1), (1, 2), (2, 1), (2, 2), (1, 1.5), (50, 60)])).collect()
    assert [r["r"] for r in far if r["is_outlier"]] == [5]


def test_cut_fills_gaps_and_outside(spark):
    log = spark.createDataFrame([(5, 50), (7, 70)], "tick long, amt long")
    jobs = spark.createDataFrame([("A", 0, 4, 9), ("A", 1, 100, 103), ("A", 2, 9, 9)], "app string, r long, start_tick long, end_tick long")
    assert values(series.cut(log, jobs)) == {0: [0, 50, 0, 70, 0], 1: [0, 0, 0]}


def test_regularise_fills(spark):
    s = spark.createDataFrame([(1, 2), (4, 8), (9000, 1)], "tick long, amt long")
    for fill, want in (("zero", [2, 0, 0, 8]), ("previous", [2, 2, 2, 8]), ("linear", [2, 4, 6, 8])):
        out = [r["amt"] for r in series.regularise(s, fill=fill).orderBy("tick").limit(4).collect()]
        assert out == want


def test_planted_outliers_and_bursts(spark):
    d = "/root/testdata/sf0.01"
    log, jobs = planting.planted_log(spark, d), planting.jobs(spark, planting.SCENES[1])
    f = series.interval_volume(log, jobs)
    assert {(r["app"], r["r"]) for r in outliers.lof(f).where("is_outlier = 1").collect()} == {(a, r) for a in "ABC" for r in (8, 9)}
    m = mine(series.cut(log, jobs.where("app = 'B'")), MinerConfig(steps=("refine", "shrink", "denoise"), gamma=0.5))
    assert m.votes.where("sel = 1").groupBy("app", "cfg", "nb", "r").count().where("count > 1").count() == 0
    assert m.signature.where("sig < 0 or i < 0").count() == 0


def test_dtw():
    x = [0, 1, 5, 2]
    total, path, merged = dtw.align(x, x)
    assert total == 0 and path == [(i, i) for i in range(4)] and np.allclose(merged, x)
    assert dtw.distance([0, 1, 2], [0, 0, 1, 2]) == 0
    assert np.allclose(dtw.fold([x] * 4), x)


def test_dtw_many_pairs_and_long_ones(monkeypatch):
    rng = np.random.default_rng(3)
    for band in (None, 3):
        a, b = rng.random((20, 17)), rng.random((20, 23))
        assert np.allclose(dtw.distances(a, b, band), [dtw.distance(x, y, band) for x, y in zip(a, b)])
    x, y = rng.random(80).cumsum(), rng.random(70).cumsum()
    whole = dtw.align(x, y)
    monkeypatch.setattr(dtw, "MOST_CELLS", 100)  # the path is cut again and again
    total, path, _ = dtw.align(x, y)
    assert abs(total - whole[0]) < 1e-9 and abs(sum(abs(x[i] - y[j]) for i, j in path) - total) < 1e-9


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(-5, 5), min_size=1, max_size=12), st.lists(st.integers(-5, 5), min_size=1, max_size=12))
def test_dtw_against_plain_recurrence(a, b):
    cost = np.full((len(a) + 1, len(b) + 1), np.inf)
    cost[0, 0] = 0
    for i in range(1, len(a) + 1):
        for j in range(1, len(b) + 1):
            cost[i, j] = abs(a[i - 1] - b[j - 1]) + min(cost[i - 1, j - 1], cost[i - 1, j], cost[i, j - 1])
    assert dtw.distance(a, b) == cost[-1, -1] == dtw.distance(b, a)


def test_measures(spark):
    x = spark.createDataFrame([("A", i, float(v)) for i, v in enumerate([1, 5, 2])], "app string, i long, x double")
    y = spark.createDataFrame([("A", i + 5, float(v)) for i, v in enumerate([1, 5, 2])], "app string, i long, y double")
    p = metrics.pair(x, y)
    best = metrics.cross_correlation(p, 10).first()
    assert (best["lag"], best["xc"]) == (5, 1.0)
    assert metrics.volume_error(p).first()["err"] == 0
    truth = spark.createDataFrame([("A", 0, 10, 20), ("A", 1, 100, 120)], "app string, j long, s long, e long")
    found = spark.createDataFrame([("A", 15), ("A", 60)], "app string, c long")
    r = metrics.burst_match(truth, found).first()
    assert (r["matched"], r["missed"], r["false"]) == (1, 1, 1)


def test_schema_check(spark):
    with pytest.raises(tables.SchemaError, match="amt: missing"):
        tables.require(spark.range(1).withColumnRenamed("id", "tick"), tables.SERIES)


def test_dtw_search_meets_all_rows(spark, small):
    """Queries, every hundredth row, against all others of their label; odd rows and lengths."""
    from burstsig.queries import methods

    e = tables.series_embeddings(spark, small).collect()
    want = sorted((q["app"], q["r"], x["r"]) for q in e for x in e if q["r"] % 100 == 0 and q["app"] == x["app"] and q["r"] != x["r"])
    got = methods.QUERIES["b_dtw_pair"](spark, small).collect()
    assert sorted((g["app"], g["a"], g["b"]) for g in got) == want
    v = {x["r"]: x["v"] for x in e}
    assert all(abs(g["dist"] - dtw.distance(v[g["a"]], v[g["b"]])) < 1e-5 for g in got[::40])
    s = spark.createDataFrame([("A", 0, [1.0, 2.0]), ("A", 1, [1.0, 2.0, 2.0]), ("A", 2, []), ("A", 3, None), ("B", 4, [5.0]), (None, 5, [1.0])], "app string, r long, v array<double>")
    assert {(g["a"], g["b"]): g["dist"] for g in dtw.search(s.where("r = 0"), s).collect()} == {(0, 1): 0.0, (0, 2): float("inf"), (0, 3): None}
    assert {(g["a"], g["b"]): g["dist"] for g in dtw.pairs(s.where("r < 2")).collect()} == {(0, 1): 0.0}
