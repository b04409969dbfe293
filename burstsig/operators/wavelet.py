"""Wavelet smoothing (A7): low-frequency approximation, full decomposition and its inverse."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf

#: Orthonormal low-pass taps of the classic families.
_SHORT = {
    "haar": (0.7071067811865476, 0.7071067811865476),
    "db2": (0.48296291314469025, 0.836516303737469, 0.22414386804185735, -0.12940952255092145),
    "db3": (0.3326705529509569, 0.8068915093133388, 0.4598775021193313, -0.13501102001039084, -0.08544127388224149, 0.035226291882100656),
    "db4": (0.23037781330885523, 0.7148465705525415, 0.6308807679295904, -0.02798376941698385, -0.18703481171888114, 0.030841381835986965, 0.032883011666982945, -0.010597401784997278),
    "coif1": (-0.0156557281354645, -0.0727326195128539, 0.3848648468642029, 0.8525720202122554, 0.3378976624578092, -0.0727326195128539),
}


@lru_cache(8)
def meyer_taps(half: int = 30) -> tuple[float, ...]:
    """Low-pass of the Meyer scaling function: its frequency response, sampled and transformed back at -half..half."""
    x = (np.arange(1 << 14) + 0.5) / (1 << 14) * np.pi
    u = np.clip(3 * x / np.pi - 1, 0, 1)  # the response falls between a third and two thirds of the band
    smooth = u**4 * (35 - 84 * u + 70 * u**2 - 20 * u**3)
    h = np.sqrt(2) * np.cos(np.pi / 2 * smooth)
    return tuple(float((h * np.cos(k * x)).mean()) for k in range(-half, half + 1))


@lru_cache(16)
def taps(family: str) -> tuple[int, tuple[float, ...]]:
    """(first index, taps) of a family."""
    if family == "dmey":
        return -30, meyer_taps(30)
    if family not in _SHORT:
        raise ValueError(f"family {family!r}; known: dmey, {', '.join(_SHORT)}")
    return 0, _SHORT[family]


def _padding(n_taps: int, level: int) -> int:
    need, unit = (n_taps - 1) * (2**level - 1), 2**level
    return -(-need // unit) * unit


def _extended(x: np.ndarray, before: int, after: int, mode: str) -> np.ndarray:
    n = len(x)
    i = np.arange(-before, n + after)
    if mode == "symmetric":
        q = np.mod(i, 2 * n)
        return x[np.minimum(q, 2 * n - 1 - q)]
    if mode == "periodic":
        return x[np.mod(i, n)]
    if mode == "zero":
        return np.where((i >= 0) & (i < n), x[np.clip(i, 0, n - 1)], 0.0)
    raise ValueError(mode)


def _analyse(x: np.ndarray, h: np.ndarray, first: int) -> np.ndarray:
    """a[k] = sum over m of x[m] h[m-2k], for places of x from 0; needs what is before or after as 0."""
    full = np.correlate(np.concatenate((np.zeros(len(h)), x, np.zeros(len(h)))), h, "valid")
    return full[(np.arange(len(x) // 2) * 2 + first + len(h))]


def _synthesise(a: np.ndarray, h: np.ndarray, first: int, n: int) -> np.ndarray:
    up = np.zeros(n)
    up[::2] = a
    full = np.convolve(up, h)
    at = np.arange(n) - first
    ok = (at >= 0) & (at < len(full))
    return np.where(ok, full[np.clip(at, 0, len(full) - 1)], 0.0)


def _high(h: np.ndarray, first: int) -> tuple[np.ndarray, int]:
    """The mirrored high-pass: g[k] = (-1)^k h[1-k]."""
    last = first + len(h) - 1
    k = np.arange(1 - last, 1 - first + 1)
    return np.where(k % 2 == 0, 1.0, -1.0) * h[::-1], 1 - last


def _layout(n: int, n_taps: int, level: int) -> tuple[int, int]:
    pad, unit = _padding(n_taps, level), 2**level
    return pad, pad + (-(n + 2 * pad)) % unit


def smooth(x: np.ndarray, family: str = "dmey", level: int = 2, mode: str = "symmetric") -> np.ndarray:
    """The approximation of a series at a level, as long as the series; details are set to zero."""
    x = np.asarray(x, float)
    if not len(x) or level == 0:
        return x.copy()
    first, h = taps(family)
    h = np.array(h)
    before, after = _layout(len(x), len(h), level)
    a, sizes = _extended(x, before, after, mode), []
    for _ in range(level):
        sizes.append(len(a))
        a = _analyse(a, h, first)
    for n in reversed(sizes):
        a = _synthesise(a, h, first, n)
    return a[before : before + len(x)]


def decompose(x: np.ndarray, family: str = "dmey", level: int = 2) -> list[np.ndarray]:
    """Coefficients [approximation, detail of the top level, ..., detail of level 1] of the periodic transform; the length must be a multiple of 2**level."""
    first, h = taps(family)
    h = np.array(h)
    g, g_first = _high(h, first)
    a, out = np.asarray(x, float), []
    if len(a) % 2**level:
        raise ValueError("length is no multiple of 2**level")
    for _ in range(level):
        n = len(a)
        k = np.arange(n // 2)[:, None] * 2
        out.append((a[np.mod(k + g_first + np.arange(len(g)), n)] * g).sum(axis=1))
        a = (a[np.mod(k + first + np.arange(len(h)), n)] * h).sum(axis=1)
    return [a, *out[::-1]]


def reconstruct(parts: list[np.ndarray], family: str = "dmey") -> np.ndarray:
    first, h = taps(family)
    h = np.array(h)
    g, g_first = _high(h, first)
    a = parts[0]
    for d in parts[1:]:
        n = 2 * len(d)
        out = np.zeros(n)
        k = np.arange(len(d))[:, None] * 2
        np.add.at(out, np.mod(k + first + np.arange(len(h)), n), a[:, None] * h)
        np.add.at(out, np.mod(k + g_first + np.arange(len(g)), n), d[:, None] * g)
        a = out
    return a


def clean_wave(x: np.ndarray, family: str, level: int, mode: str = "symmetric") -> np.ndarray:
    """The wave in 6 decimals, no negative zero."""
    return np.round(smooth(x, family, level, mode), 6) + 0.0


def approx(samples: DataFrame, *, family: str = "dmey", level: int = 2, mode: str = "symmetric", value: str = "v") -> DataFrame:
    """``wave`` beside each sample; Arrow batches, no exchange."""
    taps(family)

    @pandas_udf("array<double>")
    def run(v: pd.Series) -> pd.Series:
        return v.map(lambda x: clean_wave(x, family, level, mode))

    return samples.withColumn("wave", run(value))


def approx_sql(samples: DataFrame, *, family: str = "dmey", level: int = 2, keys: tuple[str, ...] = ("app", "r"), value: str = "v") -> DataFrame:
    """``keys, i, wave`` by joins of points with taps: the same transform as built-in operators only."""
    spark = samples.sparkSession
    first, h = taps(family)
    pad, _ = _layout(1, len(h), level)
    t = F.broadcast(spark.createDataFrame([(first + k, x) for k, x in enumerate(h)], "t long, h double"))
    n = F.size(value).cast("long")
    at = F.explode(F.sequence(F.lit(-pad).cast("long"), n - 1 + pad))
    q = F.pmod(F.col("m"), 2 * n)
    x = samples.select(*keys, n.alias("n"), value, at.alias("m")).select(*keys, "n", "m", F.get(value, F.least(q, 2 * n - 1 - q).cast("int")).alias("x"))
    for _ in range(level):  # a plan of fixed depth
        x = x.join(t, F.pmod(F.col("m") - F.col("t"), F.lit(2)) == 0).groupBy(*keys, "n", ((F.col("m") - F.col("t")) / 2).cast("long").alias("k")).agg(F.sum(F.col("x") * F.col("h")).alias("x")).withColumnRenamed("k", "m")
    for _ in range(level):
        x = x.join(t, F.lit(True)).groupBy(*keys, "n", (2 * F.col("m") + F.col("t")).alias("k")).agg(F.sum(F.col("x") * F.col("h")).alias("x")).withColumnRenamed("k", "m")
    return x.where("m >= 0 and m < n").select(*keys, F.col("m").alias("i"), (F.round("x", 6) + 0.0).alias("wave"))
