"""Shared helpers: shared-folder tables, Arrow text views and vectorised hashes.

Texts reach Python as Arrow buffers.  The kernels here work on the raw UTF-8
bytes of many documents at once, so no Python code runs per row, and they cut a
batch into runs of a few MB so that memory does not follow the batch size.
"""

from __future__ import annotations

import atexit
import ctypes
import os
import tempfile
import uuid
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Bytes of text that one vectorised step works on; a longer document is one step of its own.
STEP_BYTES = 1 << 20

_MUL1 = np.uint64(0xBF58476D1CE4E5B9)
_MUL2 = np.uint64(0x94D049BB133111EB)
_GOLD = np.uint64(0x9E3779B97F4A7C15)


# --- tables in the shared folder -------------------------------------------------


def shared_folder(spark: SparkSession) -> str:
    """The folder that all executors share, as the cluster names it in spark.checkpoint.dir.

    Where the setting is missing a temporary folder serves a session on one machine;
    on a cluster it would lose rows, so there it is an error.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not named and not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return (named or f"file://{tempfile.gettempdir()}/burstsig-shared-{os.getpid()}").rstrip("/")


_swept: set[str] = set()


def stash(df: DataFrame, name: str, compression: str = "snappy", by: str | None = None) -> DataFrame:
    """Write a frame to the shared folder and read it back: lineage is cut, a lost executor loses nothing.

    The tables of an application stand in one folder, which is removed when its
    driver ends; ``discard`` removes one earlier.
    """
    spark = df.sparkSession
    home = f"{shared_folder(spark)}/burstsig-{spark.sparkContext.applicationId}"
    if home not in _swept:
        _swept.add(home)
        atexit.register(_remove, spark, home)
    path = f"{home}/{name}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(by) if by else df.write
    writer.parquet(path, compression=compression)
    out = spark.read.schema(df.schema).parquet(path)
    out._stashed = path
    return out


def discard(stashed: DataFrame) -> None:
    """Remove a stashed table that no later plan reads."""
    _remove(stashed.sparkSession, stashed._stashed)


def _remove(spark: SparkSession, path: str) -> None:
    try:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
    except Exception:  # noqa: BLE001 - the session may be gone; then the folder's owner clears it
        pass


def text_or_empty(column: str = "text") -> F.Column:
    """Null text reads as empty text."""
    return F.coalesce(F.col(column).cast("string"), F.lit(""))


def bounded_batches(spark: SparkSession, most_bytes: int = 8 << 20, most_rows: int = 2_000) -> None:
    """Keep Arrow batches small for long documents; settings of a running session, only ever lowered."""
    for key, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", most_rows), ("spark.sql.execution.arrow.maxBytesPerBatch", most_bytes)):
        try:
            now = spark.conf.get(key)
        except Exception:  # a version without the setting
            continue
        if not now.isdigit() or not 0 < int(now) <= most:
            spark.conf.set(key, str(most))


def tidy() -> None:
    """Give memory that a batch no longer needs back to the system, as Python processes live on between tasks."""
    pa.default_memory_pool().release_unused()
    if (trim := _trim()) is not None:
        trim(0)


@lru_cache(1)
def _trim():
    try:
        return ctypes.CDLL("libc.so.6").malloc_trim
    except (OSError, AttributeError):
        return None


# --- Arrow text views --------------------------------------------------------------


def utf8(column: pa.Array | pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and row offsets (int64, one more than rows) of a string or binary column; nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], column.type)
    binary = column.type in (pa.binary(), pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"" if binary else "")
    large = column.type in (pa.large_string(), pa.large_binary())
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    kind, width = (np.int64, 8) if large else (np.int32, 4)
    at = np.frombuffer(offsets, kind, len(column) + 1, column.offset * width).astype(np.int64)
    if data is None:
        return np.zeros(0, np.uint8), np.zeros(len(column) + 1, np.int64)
    return np.frombuffer(data, np.uint8)[at[0] : at[-1]], at - at[0]


def runs(offsets: np.ndarray, most: int = STEP_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges of about ``most`` bytes each, at least one row."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + most, "right")) - 1)
        yield i, min(j, n)
        i = min(j, n)
    tidy()


def n_code_points(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Code points of each row: its bytes that do not continue a character."""
    return sums((data & 0xC0) != 0x80, offsets)


def sums(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sum of each row's values, 0 for an empty row."""
    total = np.zeros(len(values) + 1, np.int64 if values.dtype.kind in "biu" else np.float64)
    np.cumsum(values, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]


# --- hashes -----------------------------------------------------------------------


def mix(h: np.ndarray) -> np.ndarray:
    """Avalanche of 64-bit values (the splitmix finaliser)."""
    h = (h ^ (h >> np.uint64(30))) * _MUL1
    h = (h ^ (h >> np.uint64(27))) * _MUL2
    return h ^ (h >> np.uint64(31))


def stream(seed: int, n: int) -> np.ndarray:
    """n fixed pseudo-random 64-bit values."""
    return mix((np.arange(1, n + 1, dtype=np.uint64) + np.uint64((seed << 32) % (1 << 64))) * _GOLD)


_BASE = 0x2545F4914F6CDD1D
_INVERSE = pow(_BASE, -1, 1 << 64)
_powers: dict[str, np.ndarray] = {}


def _power(base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) modulo 2**64, kept by process."""
    key = str(base)
    have = _powers.get(key)
    if have is None or len(have) < n:
        size = max(1 << 16, 1 << (n - 1).bit_length())
        out = np.ones(size, np.uint64)
        done = 1
        while done < size:
            out[done : 2 * done] = out[:done] * np.uint64(pow(base, done, 1 << 64))
            done *= 2
        _powers[key] = have = out
    return have[:n]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 1) -> np.ndarray:
    """A 64-bit hash of the bytes of each span [start, end): differences of one running polynomial sum."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    table = stream(seed, 256)
    total = np.zeros(len(data) + 1, np.uint64)
    np.cumsum(table[data] * _power(_BASE, len(data)), out=total[1:])
    h = (total[ends] - total[starts]) * _power(_INVERSE, len(data) + 1)[starts]
    return mix(h + (ends - starts).astype(np.uint64) * _GOLD)


# --- words -------------------------------------------------------------------------

#: White space that ends a word: the space and the five control characters from tab to carriage return.
_SPACE = np.zeros(256, bool)
_SPACE[[0x20, *range(0x09, 0x0E)]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[0x41:0x5B] += 32


def ascii_lower(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


def words(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and the row offsets into that list of words."""
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(offsets), np.int64)
    inside = ~_SPACE[data]
    edge = np.zeros(n + 1, bool)
    edge[offsets] = True
    before = np.empty(n, bool)
    before[0], before[1:] = False, inside[:-1]
    after = np.empty(n, bool)
    after[-1], after[:-1] = False, inside[1:]
    starts = np.flatnonzero(inside & (~before | edge[:n]))
    ends = np.flatnonzero(inside & (~after | edge[1:])) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def shingles(hashes: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of every k neighbouring words of a row, and the row of each.

    A row of fewer than k words, but not none, gives one value for the whole sequence.
    """
    counts = np.diff(offsets)
    n = len(hashes)
    weight = stream(77, k) | np.uint64(1)
    row = np.repeat(np.arange(len(counts)), counts)
    left = offsets[1:][row] - np.arange(n) if n else np.zeros(0, np.int64)  # words from here to the row's end
    total = np.zeros(n, np.uint64)
    for j in range(k):
        if j < n:
            part = hashes[j:] * weight[j]
            total[: n - j] += np.where(left[: n - j] > j, part, np.uint64(0))
    short = counts < k
    first = np.zeros(n, bool)
    first[offsets[:-1][short & (counts > 0)]] = True
    use = (left >= k) | first
    size = np.minimum(left, k)[use].astype(np.uint64)
    return mix(total[use] + size * _GOLD), row[use]
