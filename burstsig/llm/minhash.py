"""MinHash near-duplicate detection (operator 10).

One-permutation hashing with optimal densification gives each distinct shingle
set a signature; bands of it name buckets.  In every bucket each member is tied
to one centre (a star), so candidates grow with the members and not with their
pairs.  Every candidate is confirmed on the full sets.

A star can miss a pair whose centre is like neither.  So the members of buckets that
did not end in one component are joined once more, by their rarest shingles: two
sets that reach the likeness share one of them (a prefix filter), while passages
that many documents share, which put them into one bucket, are their most frequent
shingles and pair nobody.  The stars lose no link by that, and no bucket's pairs are
ever listed.

Copies never multiply: documents with equal sets are one class, held by its
smallest id, before any bucket is made.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import _GOLD, ascii_lower, bounded_batches, mix, runs, shingles, span_hashes, stash, stream, text_or_empty, utf8, words
from .components import connected_components

#: Rows of one shingle that a task of the prefix join takes on its smaller side.
ROWS_EACH = 500


# --- signatures ----------------------------------------------------------------------


@lru_cache(2)
def _first_hit(bins: int, tries: int = 24) -> tuple[np.ndarray, np.ndarray]:
    """The universal probe sequence: probes[t, i] is the bin that bin i tries at step t; rank[i, b] the step at which it first tries b."""
    at = np.arange(bins, dtype=np.uint64)
    probe = lambda t: (mix(at * _GOLD + np.uint64((t + 1) * 0xD1B54A32D192ED03 % (1 << 64))) % np.uint64(bins)).astype(np.int64)
    probes = np.stack([probe(t) for t in range(tries)])
    rank = np.full((bins, bins), np.iinfo(np.int32).max, np.int32)
    rows = np.arange(bins)
    for t in range(bins * 16):
        p = probe(t)
        rank[rows, p] = np.minimum(rank[rows, p], t)
    # a bin that a sequence has not met by then comes later, in the order of its number
    late = rank == np.iinfo(np.int32).max
    rank[late] = (bins * 16 + np.broadcast_to(rows, rank.shape))[late]
    return probes, rank


def one_permutation(hashes: np.ndarray, rows: np.ndarray, n_rows: int, bins: int) -> np.ndarray:
    """Signatures (n_rows x bins) of sets given as (row, hash) sorted by row, then hash; a row without hashes is all zeros.

    The top bits of a hash choose its bin and each bin keeps its least value.  An
    empty bin borrows from the first non-empty bin of its own fixed probe sequence.
    """
    shift = np.uint64(64 - (bins - 1).bit_length())
    cell = (hashes >> shift).astype(np.int64) + rows * bins
    first = np.ones(len(cell), bool)
    first[1:] = cell[1:] != cell[:-1]
    out = np.zeros(n_rows * bins, np.uint64)
    full = np.zeros(n_rows * bins, bool)
    out[cell[first]], full[cell[first]] = hashes[first], True
    out, full = out.reshape(n_rows, bins), full.reshape(n_rows, bins)
    probes, rank = _first_hit(bins)
    lack_r, lack_b = np.nonzero(~full & full.any(axis=1)[:, None])
    for t in range(len(probes)):
        if not len(lack_r):
            break
        tried = probes[t][lack_b]
        hit = full[lack_r, tried]
        out[lack_r[hit], lack_b[hit]] = out[lack_r[hit], tried[hit]]
        lack_r, lack_b = lack_r[~hit], lack_b[~hit]
    if len(lack_r):  # few bins are filled: look up which of them comes first
        cuts = np.flatnonzero(np.diff(lack_r)) + 1
        for some in np.split(np.arange(len(lack_r)), cuts):
            r, b = lack_r[some[0]], lack_b[some]
            have = np.flatnonzero(full[r])
            out[r, b] = out[r, have[np.argmin(rank[b][:, have], axis=1)]]
    return out


def band_keys(signatures: np.ndarray, bands: int) -> np.ndarray:
    """One 64-bit key for each row and band."""
    n, bins = signatures.shape
    each = bins // bands
    weight = stream(991, each) | np.uint64(1)
    parts = signatures[:, : bands * each].reshape(n, bands, each)
    return mix((mix(parts) * weight).sum(axis=2, dtype=np.uint64) + stream(992, bands))


def set_rows(data: np.ndarray, offsets: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row's lower-cased words as (row, hash), sorted."""
    data = ascii_lower(data)
    starts, ends, at = words(data, offsets)
    hashes, rows = shingles(span_hashes(data, starts, ends), at, k)
    order = np.lexsort((hashes, rows))
    hashes, rows = hashes[order], rows[order]
    new = np.ones(len(hashes), bool)
    new[1:] = (hashes[1:] != hashes[:-1]) | (rows[1:] != rows[:-1])
    return hashes[new], rows[new]


SKETCH = "id long, n_shingles long, set_hi long, set_lo long, bands array<long>"


def _sketcher(k: int, bins: int, bands: int):
    def sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids, (data, offsets) = batch.column(0), utf8(batch.column(1))
            for i, j in runs(offsets):
                part = offsets[i : j + 1] - offsets[i]
                hashes, rows = set_rows(data[offsets[i] : offsets[j]], part, k)
                at = np.searchsorted(rows, np.arange(j - i + 1))
                n = np.diff(at)
                total = np.zeros((2, len(hashes) + 1), np.uint64)
                np.cumsum(hashes, out=total[0, 1:])
                np.cumsum(mix(hashes ^ _GOLD), out=total[1, 1:])
                keys = [mix(t[at[1:]] - t[at[:-1]] + n.astype(np.uint64)) for t in total]
                bands_of = band_keys(one_permutation(hashes, rows, j - i, bins), bands).view(np.int64)[n > 0]
                yield pa.record_batch(
                    [
                        ids.slice(i, j - i).cast(pa.int64()),
                        pa.array(n, pa.int64()),
                        pa.array(keys[0].view(np.int64)),
                        pa.array(keys[1].view(np.int64)),
                        pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum((n > 0) * bands))).astype(np.int32)), pa.array(bands_of.ravel())),
                    ],
                    ["id", "n_shingles", "set_hi", "set_lo", "bands"],
                )

    return sketch


def _setter(k: int):
    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The full set of each text: its 64-bit shingle hashes, ascending."""
        for batch in batches:
            ids, (data, offsets) = batch.column(0), utf8(batch.column(1))
            for i, j in runs(offsets):
                hashes, rows = set_rows(data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], k)
                at = np.searchsorted(rows, np.arange(j - i + 1)) * 8
                packed = hashes.astype("<u8").tobytes()
                yield pa.record_batch([ids.slice(i, j - i), pa.array([packed[a:b] for a, b in zip(at[:-1], at[1:], strict=True)], pa.binary())], ["id", "items"])

    return sets


def _unset(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, n, item) for every member of every set."""
    for batch in batches:
        for some in (batch.slice(low, 256) for low in range(0, batch.num_rows, 256)):
            data, offsets = utf8(some.column(1))
            n = np.diff(offsets) // 8
            ids = np.repeat(some.column(0).to_numpy(zero_copy_only=False), n)
            yield pa.record_batch([pa.array(ids), pa.array(np.repeat(n, n)), pa.array(np.frombuffer(data.tobytes(), "<i8"))], ["id", "n", "item"])


def _unband(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(bucket, id) of every band."""
    for batch in batches:
        bands = batch.column(1)
        ids = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), np.diff(bands.offsets.to_numpy()))
        yield pa.record_batch([bands.flatten(), pa.array(ids)], ["bucket", "id"])


def _confirm(least: int):
    def confirm(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            u, v, a, b = (batch.column(i) for i in range(4))
            keep = np.zeros(len(u), bool)
            for i in range(len(u)):
                x, y = (np.frombuffer(side[i].as_buffer(), "<u8") for side in (a, b))
                short, long = sorted((len(x), len(y)))
                if 100 * short >= least * long:
                    both = np.concatenate((x, y))
                    both.sort(kind="stable")
                    same = int((both[1:] == both[:-1]).sum())
                    keep[i] = 100 * same >= least * (len(both) - same)
            yield pa.record_batch([u.filter(pa.array(keep)), v.filter(pa.array(keep))], ["u", "v"])

    return confirm


# --- the operator ------------------------------------------------------------------------


def confirmed(pairs: DataFrame, sets: DataFrame, least: int) -> DataFrame:
    """The pairs (u, v) whose full sets reach ``least`` hundredths of likeness."""
    left = pairs.join(sets.select(F.col("id").alias("u"), F.col("items").alias("a")), "u")
    both = left.join(sets.select(F.col("id").alias("v"), F.col("items").alias("b")), "v")
    return both.select("u", "v", "a", "b").mapInArrow(_confirm(least), "u long, v long")


def rare_pairs(sets: DataFrame, component: DataFrame, least: int) -> DataFrame:
    """Pairs (u, v) of ``sets(id, items)`` that may reach ``least`` and are in different components (``id, component``; else its own id).

    All shingles are put in one order, the rarest of these sets first.  If two sets
    reach the likeness, the first n - least*n/100 + 1 of the larger one and the first
    n - 2*least*n/(100+least) + 1 of the smaller one have a shingle in common, at
    places that leave enough behind them for the rest of what they must share.  A shingle of only
    one set pairs nothing, so only shared ones are exchanged a second time.  A very
    frequent one is split by its smaller sides, ``ROWS_EACH`` a part.
    """
    items = stash(sets.mapInArrow(_unset, "id long, n long, item long"), "items")
    often = items.groupBy("item").agg(F.count("*").alias("df")).where("df > 1")
    ranked = items.join(often, "item").withColumn("at", F.col("n") - F.row_number().over(Window.partitionBy("id").orderBy(F.desc("df"), F.desc("item"))))
    front = ranked.where(F.col("at") <= F.col("n") - F.ceil(least * F.col("n") / 100)).select("item", "id", "n", "at")
    front = stash(front.join(component, "id", "left").withColumn("c", F.coalesce("component", "id")).drop("component"), "prefixes")
    small = F.col("at") <= F.col("n") - F.ceil(2 * least * F.col("n") / (100 + least))
    # shingles of one component pair nothing; parts follow the count of smaller sides
    live = front.groupBy("item").agg(F.count_if(small).alias("few"), F.min("c").alias("c0"), F.max("c").alias("c1")).where("c0 < c1 and few > 0").select("item", (1 + F.floor(F.col("few") / ROWS_EACH)).cast("int").alias("parts"))
    front = front.join(live, "item")
    left = front.where(small).withColumn("part", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")).select("item", "part", F.col("id").alias("u"), F.col("n").alias("nu"), F.col("at").alias("au"), F.col("c").alias("cu"))
    right = front.withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("item", "part", "id", "n", "at", "c")
    enough = F.least(F.col("nu") - F.col("au"), F.col("n") - F.col("at")) * (100 + least) >= least * (F.col("nu") + F.col("n"))
    smaller = (F.col("nu") < F.col("n")) | ((F.col("nu") == F.col("n")) & (F.col("u") < F.col("id")))
    return (
        left.join(right, ["item", "part"])
        .where(smaller & (100 * F.col("nu") >= least * F.col("n")) & enough & (F.col("cu") != F.col("c")))
        .select(F.least("u", "id").alias("u"), F.greatest("u", "id").alias("v"))
        .distinct()
    )


def near_duplicates(
    docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", words_each: int = 5, least: int = 80, bins: int = 128, bands: int = 25
) -> DataFrame:
    """One row for each input row: ``id, n_shingles, component_id``.

    With 25 bands of 5 bins, two sets at a likeness of 0.8 share no bucket with
    probability 5e-5 (``bins`` must be a power of two).

    Words are runs of bytes that are not ASCII white space, A-Z lower-cased; the
    set of a document holds its distinct ``words_each``-word shingles, or its whole
    sequence if it has fewer words.  Two documents are linked if 100 x shared >=
    least x union.  ``component_id`` is the least id that links reach.

    Null or empty texts and texts without words have an empty set and are linked
    with nothing (their component is their own id).  Rows with one id are one node.
    A row with a null id takes the component of the documents that have its set,
    null if none has an id.  Other columns are not read.  An empty table gives no rows.
    """
    bounded_batches(docs.sparkSession)
    source = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text"))
    sketched = stash(source.mapInArrow(_sketcher(words_each, bins, bands), SKETCH), "sketches")
    some = sketched.where("n_shingles > 0")
    classes = stash(some.groupBy("set_hi", "set_lo", "n_shingles").agg(F.min("id").alias("rep")), "classes")
    # the bands of one member of each class
    member = some.where("id is not null").select("id", "bands").join(classes.select(F.col("rep").alias("id")), "id", "left_semi").mapInArrow(_unband, "bucket long, id long")
    centre = member.groupBy("bucket").agg(F.min("id").alias("centre"), F.max("id").alias("top")).where("centre < top").select("bucket", "centre")
    # no row follows its bucket from here but the members of buckets that hold two sets or more
    star = stash(member.join(centre, "bucket").where("id > centre"), "stars")
    # full sets are made only for documents that share a bucket with another
    asked = star.select("id").unionByName(star.select(F.col("centre").alias("id"))).distinct()
    sets = stash(source.join(asked, "id", "left_semi").mapInArrow(_setter(words_each), "id long, items binary"), "sets")
    tried = star.select(F.col("centre").alias("u"), F.col("id").alias("v")).distinct()
    links = stash(confirmed(tried, sets, least), "confirmed")
    found = stash(connected_components(links), "labels")

    # buckets whose members are not in one component: their members meet by rare shingles
    now = star.join(found.withColumnRenamed("node", "id"), "id", "left").select("bucket", "id", F.coalesce("component", "id").alias("component"))
    spread = now.groupBy("bucket").agg(F.min("component").alias("c0"), F.max("component").alias("c1")).where("c0 < c1").select("bucket")
    unsure = stash(now.join(spread, "bucket", "left_semi").select("id").distinct(), "open")
    more = rare_pairs(sets.join(unsure, "id", "left_semi"), found.withColumnRenamed("node", "id"), least)
    new = stash(confirmed(more, sets, least), "confirmed")
    if not new.isEmpty():
        found = stash(connected_components(links.unionByName(new)), "labels")

    label = classes.join(found.withColumnRenamed("node", "rep"), "rep", "left").select(
        "set_hi", "set_lo", "n_shingles", F.coalesce("component", "rep").alias("component_id")
    )
    return (
        sketched.select("id", "n_shingles", "set_hi", "set_lo")
        .join(label, ["set_hi", "set_lo", "n_shingles"], "left")
        .select("id", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("component_id")).otherwise(F.col("id")).alias("component_id"))
    )
