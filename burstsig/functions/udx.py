"""SQL functions, aggregates and table functions of the methods; ``register`` names them in a session."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from ..baselines.dtw import distance
from ..operators import bursts
from ..operators.wavelet import clean_wave


@pandas_udf(T.ArrayType(T.DoubleType()))
def wt_approx(v: pd.Series, family: pd.Series, level: pd.Series) -> pd.Series:
    return pd.Series([None if x is None else clean_wave(x, f, int(k)) for x, f, k in zip(v, family, level, strict=True)])


@pandas_udf(T.DoubleType())
def dtw_distance(a: pd.Series, b: pd.Series, band: pd.Series) -> pd.Series:
    return pd.Series([None if x is None or y is None else distance(x, y, None if k is None or k < 0 else int(k)) for x, y, k in zip(a, b, band, strict=True)])


@pandas_udf(T.DoubleType())
def xcorr_max(a: pd.Series, b: pd.Series) -> pd.Series:
    """Largest normalised product sum over all lags; 0 if one is all zero."""

    def one(x, y):
        if x is None or y is None:
            return None
        norm = np.sqrt(np.dot(x, x) * np.dot(y, y))
        return float(np.correlate(x, y, "full").max() / norm) if norm > 0 else 0.0

    return pd.Series([one(x, y) for x, y in zip(a, b, strict=True)])


@pandas_udf(T.DoubleType())
def background_level(v: pd.Series) -> float:
    """Mean of the values below their mean; 0 if there is none."""
    low = v[v < v.mean()]
    return float(low.mean()) if len(low) else 0.0


@pandas_udf(T.DoubleType())
def lof_max(duration: pd.Series, volume: pd.Series) -> float:
    """Largest outlier factor of a set of runs (half of them as neighbours, both features scaled to 0..1)."""
    x = np.column_stack([duration, volume]).astype(float)
    s = len(x)
    if s < 3:
        return 1.0
    span = np.ptp(x, axis=0)
    x = np.where(span > 0, (x - x.min(axis=0)) / np.where(span > 0, span, 1), 0)
    d = np.sqrt(((x[:, None] - x[None]) ** 2).sum(axis=2)) + np.diag([np.inf] * s)
    k = min(max(2, -(-s // 2)), s - 1)
    far = np.sort(d, axis=1)[:, k - 1]
    near = [np.flatnonzero(d[i] <= far[i]) for i in range(s)]
    mean = np.array([np.maximum(far[n], d[i, n]).mean() for i, n in enumerate(near)])
    ratio = lambda m, o: np.where(mean[o] > 0, m / np.where(mean[o] > 0, mean[o], 1), 1.0 if m == 0 else np.inf)
    return float(max(ratio(mean[i], n).mean() for i, n in enumerate(near)))


@udtf(returnType="s: long, e: long, c: long, height: double")
class DetectBursts:
    """Rows of the candidate bursts of a wave."""

    def eval(self, wave: list, min_crest: float):
        for row in bursts.find(wave or [], 1.0 if min_crest is None else min_crest):
            yield row


@udtf(returnType="cfg: long, w: double, h: double")
class GridConfigs:
    """Evenly spaced cell sizes between a mean burst duration and a mean gap, and from 0.05 to 0.25."""

    def eval(self, duration: float, gap: float, n_w: int, n_h: int):
        low, high = min(duration, gap), max(duration, gap)
        for cfg in range(n_w * n_h):
            yield cfg, round(low + (high - low) * (cfg // n_h) / max(1, n_w - 1), 6), round(0.05 + 0.2 * (cfg % n_h) / max(1, n_h - 1), 6)


#: Functions that are SQL themselves: they stay in the engine.
SQL_FUNCTIONS = {
    "series_volume(v ARRAY<DOUBLE>, step DOUBLE) RETURNS DOUBLE": "aggregate(v, 0D, (a, x) -> a + x) * step",
    "refine_series(v ARRAY<DOUBLE>) RETURNS ARRAY<DOUBLE>": "CASE WHEN size(v) < 2 THEN v ELSE transform(sequence(0, 2 * size(v) - 2), q -> CASE WHEN q % 2 = 0 THEN get(v, q div 2) ELSE (get(v, cast(q div 2 AS INT)) + get(v, cast(q div 2 + 1 AS INT))) / 2 END) END",
    "shrink_series(v ARRAY<DOUBLE>, m INT) RETURNS ARRAY<DOUBLE>": "CASE WHEN size(v) <= m THEN v ELSE filter(v, (x, p) -> NOT (floor((p * (size(v) - m) + greatest(m, CASE WHEN size(v) - m > m THEN size(v) ELSE m END) - 1) / CASE WHEN size(v) - m > m THEN size(v) ELSE m END) < size(v) - m AND floor(floor((p * (size(v) - m) + CASE WHEN size(v) - m > m THEN size(v) ELSE m END - 1) / CASE WHEN size(v) - m > m THEN size(v) ELSE m END) * CASE WHEN size(v) - m > m THEN size(v) ELSE m END / (size(v) - m)) = p)) END",
    "pearson_arrays(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE": "(SELECT corr(x.a, x.b) FROM (SELECT explode(arrays_zip(a, b)) AS x))",
}


def register(spark: SparkSession) -> None:
    for f in (wt_approx, dtw_distance, xcorr_max, background_level, lof_max):
        spark.udf.register(f.__name__, f)
    spark.udtf.register("detect_bursts", DetectBursts)
    spark.udtf.register("grid_configs", GridConfigs)
    for head, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {head} RETURN {body}")
