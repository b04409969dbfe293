"""Dynamic time warping: pairs, progressive over many samples, all pairs, and a band."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Cells whose directions are held at once; a longer alignment is cut in two on its best path.
MOST_CELLS = 16_000_000
_DIAGONAL, _UP, _LEFT = 0, 1, 2
#: Pairs whose alignments are swept side by side, and parts that one label's samples are dealt to.
BLOCK, PARTS = 256, 64


def _sweep(a: np.ndarray, b: np.ndarray, reach: float, shift: int = 0, move: np.ndarray | None = None, row: int | None = None):
    """Total cost by anti-diagonals, of which two are held; ties go to the diagonal, then up.

    ``move`` takes the direction of each cell; with ``row`` the costs of that row come
    back as well.  Cells further than ``reach`` from the diagonal (of the whole
    alignment, which this part is ``shift`` away from) are closed.
    """
    n, m, far = len(a), len(b), np.inf
    two, one = np.full(n, far), np.full(n, far)  # costs by row on the last two anti-diagonals
    kept = np.full(m, far)
    for s in range(n + m - 1):
        low, high = max(0, s - m + 1), min(n - 1, s)
        i = np.arange(low, high + 1)
        j = s - i
        step = np.abs(a[i] - b[j])
        up = np.where(i > 0, one[np.maximum(i - 1, 0)], far)
        left = np.where(j > 0, one[i], far)
        diagonal = np.where((i > 0) & (j > 0), two[np.maximum(i - 1, 0)], far)
        best = np.minimum(diagonal, np.minimum(up, left))
        if s == 0:
            best = np.zeros(1)
        if move is not None:
            move[i, j] = np.where(diagonal <= best, _DIAGONAL, np.where(up <= best, _UP, _LEFT))
        now = np.full(n, far)
        now[i] = np.where(np.abs(i - j + shift) <= reach, step + best, far)
        if row is not None and low <= row <= high:
            kept[s - row] = now[row]
        two, one = one, now
    return float(one[n - 1]), kept


def _path(a: np.ndarray, b: np.ndarray, reach: float, shift: int = 0) -> list[tuple[int, int]]:
    """Cells of the best path.  Beyond MOST_CELLS the path is cut where it leaves the middle row, and both parts are searched on their own."""
    n, m = len(a), len(b)
    if n * m > MOST_CELLS and n > 1:
        middle = n // 2
        there = _sweep(a[: middle + 1], b, reach, shift, row=middle)[1]
        back = _sweep(a[middle:][::-1], b[::-1], reach, (m - 1) - (n - 1) - shift, row=n - 1 - middle)[1][::-1]
        j = int(np.argmin(there + back - np.abs(a[middle] - b)))
        return _path(a[: middle + 1], b[: j + 1], reach, shift) + [(x + middle, y + j) for x, y in _path(a[middle:], b[j:], reach, shift + middle - j)[1:]]
    move = np.zeros((n, m), np.int8)
    _sweep(a, b, reach, shift, move)
    i, j, path = n - 1, m - 1, []
    while True:
        path.append((i, j))
        if i == 0 and j == 0:
            return path[::-1]
        if i == 0:
            j -= 1
        elif j == 0:
            i -= 1
        elif move[i, j] == _DIAGONAL:
            i, j = i - 1, j - 1
        elif move[i, j] == _UP:
            i -= 1
        else:
            j -= 1


def _reach(a, b, band: int | None) -> float:
    return np.inf if band is None else max(band, abs(len(a) - len(b)))


def distance(a, b, band: int | None = None) -> float:
    """Least summed absolute difference over warping paths; an empty series: infinite, two: 0."""
    a, b = np.asarray(a, float), np.asarray(b, float)
    if not len(a) or not len(b):
        return 0.0 if len(a) == len(b) else float("inf")
    return _sweep(a, b, _reach(a, b, band))[0]


def distances(a: np.ndarray, b: np.ndarray, band: int | None = None) -> np.ndarray:
    """Distances of many pairs of one size, row by row of ``a`` (pairs x n) and ``b`` (pairs x m), by anti-diagonals of a block of pairs at once."""
    pairs, n, m = len(a), a.shape[1], b.shape[1]
    if not n or not m:
        return np.full(pairs, 0.0 if n == m else np.inf)
    reach, far, out = _reach(a[0], b[0], band), np.inf, np.empty(pairs)
    for at in range(0, pairs, BLOCK):
        x, y = np.ascontiguousarray(a[at : at + BLOCK].T), np.ascontiguousarray(b[at : at + BLOCK, ::-1].T)  # pairs lie side by side, b backwards
        two, one, now = (np.full((n + 1, x.shape[1]), far) for _ in range(3))  # a closed column before row 0
        best, step = np.empty_like(x), np.empty_like(x)
        for s in range(n + m - 1):
            low, high = max(0, s - m + 1), min(n - 1, s)
            c, d = best[: high - low + 1], step[: high - low + 1]
            np.abs(np.subtract(x[low : high + 1], y[m - 1 - s + low : m - s + high], out=d), out=d)
            # what comes from the left stays in its row, the other two come from the row above
            if s:
                np.minimum(two[low : high + 1], one[low : high + 1], out=c)
                np.minimum(c, one[low + 1 : high + 2], out=c)
                d += c
            now[low + 1 : high + 2] = d
            now[low] = far
            if high + 2 <= n:
                now[high + 2] = far
            if reach < far:
                i = np.arange(low, high + 1)
                now[1 + i[np.abs(2 * i - s) > reach]] = far
            two, one, now = one, now, two
        out[at : at + BLOCK] = one[n]
    return out


def align(a, b, band: int | None = None, weights: tuple[float, float] = (0.5, 0.5)) -> tuple[float, list[tuple[int, int]], np.ndarray]:
    """(distance, path, merged series): values averaged along the path stand at the mean place, on the grid of the shorter series."""
    a, b = np.asarray(a, float), np.asarray(b, float)
    if not len(a) or not len(b):
        return distance(a, b), [], a if len(a) else b
    total, path = distance(a, b, band), _path(a, b, _reach(a, b, band))
    p = np.array(path)
    place = p.mean(axis=1)
    value = weights[0] * a[p[:, 0]] + weights[1] * b[p[:, 1]]
    keep, first = np.unique(place, return_index=True)
    n = min(len(a), len(b))
    grid = np.linspace(0, keep[-1], n) if n > 1 else np.zeros(1)
    return total, path, np.interp(grid, keep, value[first])


def fold(series: list, band: int | None = None, by_count: bool = False) -> np.ndarray:
    """Merge the first two, align the result with the next, and so on."""
    out = np.asarray(series[0], float)
    for k, s in enumerate(series[1:], 2):
        out = align(out, s, band, ((k - 1) / k, 1 / k) if by_count else (0.5, 0.5))[2]
    return out


def progressive(samples: DataFrame, *, band: int | None = None, weights: str = "equal") -> DataFrame:
    """``app, sig``: the fold over an application's samples in their order.  It is serial within an application; one task holds one application's few samples."""

    def run(f: pd.DataFrame) -> pd.DataFrame:
        f = f.sort_values("r")
        return pd.DataFrame({"app": [f["app"].iloc[0]], "sig": [fold(list(f["v"]), band, weights == "count")]})

    return samples.select("app", "r", "v").groupBy("app").applyInPandas(run, "app string, sig array<double>")


def _pairs(samples: DataFrame) -> DataFrame:
    a = samples.select("app", F.col("r").alias("a"), F.col("v").alias("va"))
    b = samples.select("app", F.col("r").alias("b"), F.col("v").alias("vb"))
    return a.join(b, "app").where("a < b")


def _with_distance(met: DataFrame, band: int | None) -> DataFrame:
    """``app, a, b, dist`` of ``app, a, b, va, vb``; without one of the series the distance is null."""

    def run(batches):
        for batch in batches:
            size = np.stack([pc.fill_null(pc.list_value_length(batch[c]), -1).to_numpy() for c in ("va", "vb")], axis=1)
            out = np.full(len(size), np.nan)
            for n, m in np.unique(size[(size >= 0).all(axis=1)], axis=0):
                mine = np.flatnonzero((size == (n, m)).all(axis=1))
                flat = [pc.fill_null(batch[c].take(pa.array(mine)).flatten(), float("nan")).to_numpy().reshape(len(mine), k) for c, k in (("va", n), ("vb", m))]
                out[mine] = distances(*flat, band)
            yield pa.RecordBatch.from_arrays([*(batch[c] for c in ("app", "a", "b")), pa.array(out, mask=(size < 0).any(axis=1))], ["app", "a", "b", "dist"])

    schema = T.StructType([*(met.schema[c] for c in ("app", "a", "b")), T.StructField("dist", T.DoubleType())])
    return met.select("app", "a", "b", "va", "vb").mapInArrow(run, schema).withColumn("dist", F.round("dist", 6))


def pairs(samples: DataFrame, *, band: int | None = None) -> DataFrame:
    """``app, a, b, dist`` of every pair of an application's samples."""
    return _with_distance(_pairs(samples), band)


def search(queries: DataFrame, samples: DataFrame, *, band: int | None = None) -> DataFrame:
    """``app, a, b, dist`` of every query ``app, r, v`` against every other sample of its application.

    Samples are dealt to parts and queries go to each, so a large application is not one task's work.
    """
    ours = queries.select("app", F.col("r").alias("a"), F.col("v").alias("va"), F.explode(F.sequence(F.lit(0), F.lit(PARTS - 1))).alias("part"))
    theirs = samples.select("app", F.col("r").alias("b"), F.col("v").alias("vb"), F.pmod(F.monotonically_increasing_id(), F.lit(PARTS)).cast("int").alias("part"))
    return _with_distance(ours.join(theirs, ["app", "part"]).where(~F.col("a").eqNullSafe(F.col("b"))), band)


def all_pairs(samples: DataFrame, *, band: int | None = None) -> DataFrame:
    """``app, sig``: the mean of the merges of all pairs; pairs run in parallel."""

    @F.pandas_udf("array<double>")
    def run(x: pd.Series, y: pd.Series) -> pd.Series:
        return pd.Series([align(p, q, band)[2] for p, q in zip(x, y, strict=True)])

    merged = _pairs(samples).select("app", F.posexplode(run("va", "vb")).alias("i", "x"))
    return merged.groupBy("app", "i").agg(F.avg("x").alias("x")).groupBy("app").agg(F.array_sort(F.collect_list(F.struct("i", "x"))).alias("e")).select("app", F.transform("e", lambda p: p["x"]).alias("sig"))
