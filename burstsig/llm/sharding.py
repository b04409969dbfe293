"""Sharding by histogram sort (operator 9).

A narrow table of (key, size) is made in one pass over the texts.  The key
orders rows by a hash of their text, then by a hash of their id, so equal texts
stand together and a very large group of them can still be cut.  Each round
counts, in every partition, the exact bytes and rows below candidate boundaries,
and narrows the bracket of each splitter, until the splitters meet a tolerance.
Then the whole rows, texts and all, are exchanged once, to their final places.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import stash, text_or_empty

_TOP = 1 << 62


def _key(id_: F.Column, text: F.Column) -> F.Column:
    """62 bits: the upper 31 from the text, the lower 31 from the id."""
    low = F.lit((1 << 31) - 1)
    return F.shiftleft(F.xxhash64(text).bitwiseAND(low), 31).bitwiseOR(F.xxhash64(F.coalesce(id_.cast("string"), F.lit("null"))).bitwiseAND(low))


def _counter(probes: np.ndarray):
    """Bytes and rows of a partition in each cell between neighbouring probes."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        size, rows = np.zeros(len(probes) + 1, np.int64), np.zeros(len(probes) + 1, np.int64)
        for batch in batches:
            keys, sizes = (batch.column(i).to_numpy(zero_copy_only=False) for i in (0, 1))
            cell = np.searchsorted(probes, keys, "right")
            order = np.argsort(cell, kind="stable")
            cut = np.searchsorted(cell[order], np.arange(len(probes) + 2))
            total = np.concatenate(([0], np.cumsum(sizes[order])))
            size += total[cut[1:]] - total[cut[:-1]]
            rows += np.diff(cut)
        some = np.flatnonzero(rows)
        yield pa.record_batch([pa.array(some), pa.array(size[some]), pa.array(rows[some])], ["cell", "size", "rows"])

    return count


def _below(narrow: DataFrame, probes: np.ndarray) -> np.ndarray:
    """Bytes and rows with a key below each of the sorted probes."""
    got = narrow.select("key", "size").mapInArrow(_counter(probes), "cell long, size long, rows long").groupBy("cell").agg(F.sum("size"), F.sum("rows"))
    cells = np.zeros((len(probes) + 1, 2), np.int64)
    for cell, size, rows in got.collect():  # at most one row for each probe
        cells[cell] = size, rows
    return np.cumsum(cells, axis=0)[:-1]


def keep_groups(narrow: DataFrame, splitters: np.ndarray, weights: np.ndarray, share: float = 0.01):
    """Splitters moved to the nearer end of the group of equal texts that they cut, with bytes and rows below.

    A group that is so large that this would miss the target by more than ``share``
    of the mean part (and by more than the splitter does) is still cut.
    """
    total = narrow.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    target = np.round(np.asarray(weights) * total)
    mine = np.unique(np.concatenate([splitters, splitters >> 31 << 31, (splitters >> 31 << 31) + (1 << 31)]).astype(np.int64))
    under = _below(narrow, mine)
    at = lambda keys: under[np.searchsorted(mine, keys)]
    out = []
    for s, want in zip(splitters, target, strict=True):
        ends = [s >> 31 << 31, (s >> 31 << 31) + (1 << 31)]
        best = min(ends, key=lambda k: abs(at(k)[0] - want))
        out.append(best if abs(at(best)[0] - want) <= max(share * total / (len(weights) + 1), abs(at(s)[0] - want)) else s)
    out = np.maximum.accumulate(np.array(out, np.int64)) if out else splitters
    return out, at(out)[:, 1] if len(out) else np.zeros(0, np.int64)


#: Probes of one round, whatever the number of splitters.
MOST_PROBES = 1 << 17


def find_splitters(narrow: DataFrame, weights: np.ndarray, *, tolerance=0.0005, rounds: int = 64):
    """Keys that cut ``narrow(key, size)`` near the given cumulative shares of its bytes.

    Returns (splitters, bytes below, rows below) as arrays.  A round counts at most
    ``MOST_PROBES`` cells, 64 for a splitter if there are that many.  A splitter
    is done when it misses its target by at most ``tolerance`` of the mean part (one
    number, or one for each), or when no key is left between its bounds.
    """
    probes_each = int(max(2, min(64, MOST_PROBES // max(1, len(weights)))))
    total = narrow.agg(F.coalesce(F.sum("size"), F.lit(0)), F.count("*")).first()
    n = len(weights)
    target = np.round(np.asarray(weights) * total[0]).astype(np.int64)
    lo, hi = np.zeros(n, np.int64), np.full(n, _TOP, np.int64)  # bytes below lo <= target <= bytes below hi
    best = np.zeros(n, np.int64)
    below = np.zeros((n, 2), np.int64)
    allowed = np.broadcast_to(np.asarray(tolerance) * total[0] / (n + 1), n)
    far = np.full(n, np.iinfo(np.int64).max, np.int64)
    for _ in range(rounds):
        todo = np.flatnonzero((far > allowed) & (hi - lo > 1))
        if not total[1] or not len(todo):
            break
        probes = {0, _TOP}
        for i in todo:
            a, b = int(lo[i]), int(hi[i])
            probes.update(a + (b - a) * j // probes_each for j in range(probes_each + 1))
        probes = np.array(sorted(probes), np.int64)
        under = _below(narrow, probes)
        for i in todo:
            at = int(np.searchsorted(under[:, 0], target[i], "right"))
            for p in (at - 1, at):
                if 0 <= p < len(probes) and abs(under[p, 0] - target[i]) < far[i]:
                    far[i], best[i], below[i] = abs(under[p, 0] - target[i]), probes[p], under[p]
            lo[i] = probes[max(at - 1, 0)]
            hi[i] = probes[min(at, len(probes) - 1)]
    order = np.argsort(best, kind="stable")
    return best[order], below[order, 0], below[order, 1]


def _part(splitters: np.ndarray) -> F.Column:
    """How many splitters are at most the key: a binary search without Python, as the rows are wide."""
    sorted_keys = F.lit([int(x) for x in splitters]) if len(splitters) else F.array().cast("array<long>")
    steps = F.lit([1 << k for k in reversed(range(len(splitters).bit_length()))] or [0])
    hit = lambda at, step: F.coalesce(F.get(sorted_keys, at + step - 1) <= F.col("_key"), F.lit(False))
    return F.aggregate(steps, F.lit(0), lambda at, step: F.when(hit(at, step), at + step).otherwise(at))


#: Parts of all shards at most; more rows make larger parts.
MOST_PARTS = 1 << 14


def histogram_shards(docs: DataFrame, *, shards: int = 16, id_col: str = "doc_id", text_col: str = "text", rows_each: int = 100_000) -> DataFrame:
    """All rows and columns of ``docs`` with ``shard`` and ``slot``: shards of near equal bytes in key order.

    A row counts the UTF-8 bytes of its text (null: none) plus 1.  Equal texts share a
    shard unless their group is too large for that.  Slots run from 0 without gaps in
    key order.  A shard is cut into parts of about ``rows_each`` rows (``MOST_PARTS`` in all, which
    bounds what the driver holds) with looser splitters of the same search, so no task
    gets a whole shard; the slot is the row's place in its part plus the counted rows
    before the part.  The rows are exchanged once, whole, by their part, and leave in
    the order of their slots within it.

    Null ids and texts, repeated rows and ties are placed like any other row (ties
    of the key stand in the order of id and text).  ``docs`` is read twice, once for
    the counts, so it should be a stored table.  Columns of the input named like the
    results are replaced, any other name may occur.  An empty table gives no rows.
    """
    kept = [c for c in docs.columns if c not in ("shard", "slot")]
    id_, text = F.col(id_col).cast("long"), text_or_empty(text_col)
    narrow = stash(docs.select(_key(id_, text).alias("key"), (F.octet_length(text).cast("long") + 1).alias("size")), "keys")
    n = narrow.count()
    fine = max(1, min(-(-n // (shards * rows_each)), MOST_PARTS // shards))
    parts = shards * fine
    weights = np.arange(1, parts) / parts
    outer = np.arange(1, parts) % fine == 0
    splitters, _, rows = find_splitters(narrow, weights, tolerance=np.where(outer, 0.0005 * fine, 0.2))
    if n and shards > 1:
        splitters[outer], rows[outer] = keep_groups(narrow, splitters[outer], weights[outer])
        # inner splitters stay between those of their shard
        low = np.maximum.accumulate(np.where(outer, splitters, 0))
        high = np.minimum.accumulate(np.where(outer, splitters, _TOP)[::-1])[::-1]
        splitters = np.clip(splitters, low, high)
        rows = np.clip(rows, np.maximum.accumulate(np.where(outer, rows, 0)), np.minimum.accumulate(np.where(outer, rows, n)[::-1])[::-1])
    before = np.concatenate(([0], rows))
    # rows before a part within its shard; as many entries as parts
    shift = [int(before[p] - before[p - p % fine]) for p in range(parts)]
    placed = docs.select(F.struct(*kept).alias("row"), _key(id_, text).alias("_key")).withColumn("part", _part(splitters))
    of = lambda c: F.col("row").getField(c)
    rank = F.row_number().over(Window.partitionBy("part").orderBy("_key", of(id_col), of(text_col)))
    slot = F.col("rank") - 1 + F.element_at(F.lit(shift), F.col("part") + 1)
    return placed.withColumn("rank", rank).select("row.*", F.floor(F.col("part") / fine).cast("int").alias("shard"), slot.cast("long").alias("slot"))
