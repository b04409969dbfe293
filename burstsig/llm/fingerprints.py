"""Document fingerprints by content-defined chunking (operator 2).

A gear hash of the last 32 bytes stands at every byte; a chunk ends where its
upper bits are zero.  The test is stricter before the normal size than after it
(normalised chunking), so sizes gather near the normal one.  A fingerprint is the
set of chunk digests with their lengths.  An edit moves only the chunks around it,
so shared length over own length measures containment.
"""

from __future__ import annotations

import base64
import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import runs, span_hashes, stash, stream, text_or_empty
from .sharding import find_splitters

LEAST, NORMAL, MOST = 16, 64, 256
#: Bits that must be zero before and after the normal size.
STRICT_BITS, LOOSE_BITS = 7, 5

_GEAR = (stream(4242, 256) >> np.uint64(32)).astype(np.uint32)


def gear(data: np.ndarray) -> np.ndarray:
    """Gear hash of the 32 bytes up to each byte: a sum of shifted table values, doubled five times."""
    h = _GEAR[data]
    for step in (1, 2, 4, 8, 16):
        if len(h) > step:
            h[step:] += h[:-step] << np.uint32(step)
    return h


def chunk_ends(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """End of every chunk and the row of each, rows ascending; an empty row has none.

    All rows advance together, one chunk a step.  A hash that reaches back before
    the row's first byte can't decide a cut, as no cut comes before ``LEAST`` bytes
    and the window is cleared of other rows by hashing padded rows.
    """
    h = gear(data)
    strict = np.flatnonzero(h >> np.uint32(32 - STRICT_BITS) == 0) + 1
    loose = np.flatnonzero(h >> np.uint32(32 - LOOSE_BITS) == 0) + 1
    at, stop = offsets[:-1].copy(), offsets[1:]
    live = np.flatnonzero(at < stop)
    ends, rows = [], []
    nearest = lambda cuts, low: np.append(cuts, np.iinfo(np.int64).max)[np.searchsorted(cuts, low)]
    while len(live):
        a, z = at[live], stop[live]
        cut = nearest(strict, a + LEAST)
        later = nearest(loose, a + NORMAL)
        cut = np.where(cut < a + NORMAL, cut, np.minimum(later, a + MOST))
        cut = np.minimum(cut, z)
        ends.append(cut)
        rows.append(live)
        at[live] = cut
        live = live[cut < z]
    if not ends:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    ends, rows = np.concatenate(ends), np.concatenate(rows)
    order = np.argsort(ends, kind="stable")
    return ends[order], rows[order]


_PAD = 32


def fingerprints(texts: list[bytes]) -> list[bytes]:
    """Fingerprints of whole texts: sorted 6-byte digests of the distinct chunks, each with its length in 2 bytes."""
    out: list[bytes] = []
    sizes = np.array([len(t) for t in texts], np.int64)
    edges = np.concatenate(([0], np.cumsum(sizes + _PAD)))
    for i, j in runs(edges):
        # zero bytes in front of each row keep its hashes free of the row before
        data = np.frombuffer(b"".join(bytes(_PAD) + t for t in texts[i:j]), np.uint8)
        stops = edges[i + 1 : j + 1] - edges[i]
        starts = stops - sizes[i:j]
        both = np.ravel(np.column_stack((starts, stops)))
        ends, spans = chunk_ends(data, np.append(both, both[-1:]) if len(both) else np.zeros(1, np.int64))
        mine = spans % 2 == 0  # odd spans are padding
        ends, rows = ends[mine], spans[mine] // 2
        first = np.ones(len(ends), bool)
        first[1:] = rows[1:] != rows[:-1]
        begins = np.where(first, starts[rows], np.concatenate(([0], ends[:-1])) if len(ends) else ends)
        length = ends - begins
        digest = span_hashes(data, begins, ends, seed=9) >> np.uint64(16)
        order = np.lexsort((digest, rows))
        digest, length, rows = digest[order], length[order], rows[order]
        new = np.ones(len(rows), bool)
        new[1:] = (digest[1:] != digest[:-1]) | (rows[1:] != rows[:-1])
        packed = (digest[new] | (length[new].astype(np.uint64) << np.uint64(48))).astype("<u8")
        at = np.searchsorted(rows[new], np.arange(j - i + 1))
        out.extend(packed[a:b].tobytes() for a, b in zip(at[:-1], at[1:], strict=True))
    return out


def weights(fingerprint: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Digests and lengths of a fingerprint."""
    packed = np.frombuffer(fingerprint, "<u8")
    return packed & np.uint64((1 << 48) - 1), (packed >> np.uint64(48)).astype(np.int64)


def containment(a: bytes, b: bytes) -> float:
    """Length of a's distinct chunks that b has too, over that of all of a's; an empty a: 1 if b is empty, else 0."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    da, wa = weights(a)
    db, _ = weights(b)
    at = np.minimum(np.searchsorted(db, da), len(db) - 1)
    return float(wa[db[at] == da].sum() / wa.sum())


def resemblance(a: bytes, b: bytes) -> float:
    """Shared length over the length of all distinct chunks of both."""
    if a == b:
        return 1.0
    if not a or not b:
        return 0.0
    shared = containment(a, b) * weights(a)[1].sum()
    return float(shared / (weights(a)[1].sum() + weights(b)[1].sum() - shared))


def show(fingerprint: bytes) -> str:
    return base64.b64encode(fingerprint).decode()


def read(shown: str) -> bytes:
    return base64.b64decode(shown)


def fingerprint_documents(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, fingerprint`` (base64 text) of each row; null texts are empty and have the empty fingerprint."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array([show(x) for x in fingerprints([(t or "").encode() for t in batch.column(1).to_pylist()])], pa.string())], ["id", "fingerprint"])

    return docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).mapInArrow(run, "id long, fingerprint string")


# --- neighbours in id order ---------------------------------------------------------------


def _block_of(splitters: list[int]) -> F.Column:
    """Number of splitters at or below the key: a binary search over a literal array."""
    if not splitters:
        return F.lit(0)
    steps = F.lit([1 << k for k in reversed(range(len(splitters).bit_length()))])
    cuts, n = F.lit(splitters), F.lit(len(splitters))
    return F.aggregate(steps, F.lit(0), lambda at, s: F.when((at + s <= n) & (F.element_at(cuts, F.least(at + s, n)) <= F.col("key")), at + s).otherwise(at))


def with_next(docs: DataFrame, *, block_bytes: int = 1 << 20, most_blocks: int = 1 << 14) -> DataFrame:
    """``block, guest, id, text``, partitioned and sorted so that each row is followed by the next in id order.

    Blocks are id ranges of near equal text bytes (their bounds come from counted
    histograms of the ids), ``most_blocks`` of them at most, which bounds what the
    driver holds; beyond, blocks grow and sort on disk.  Each block ends with a guest:
    a copy of the first row of the next block, or of the first row of all.  Texts move
    once.  Rows of one id stand in the order of their texts.  Null ids come before
    all, in the order of a hash of their texts, so that they make blocks as well.
    """
    spark = docs.sparkSession
    # eight ids share a key, so that every long fits the splitters' range
    nobody = F.shiftrightunsigned(F.xxhash64("text"), 4)
    docs = docs.select("id", "text", F.coalesce(F.shiftright("id", 3) + F.lit(1 << 61), nobody).alias("key"))
    narrow = stash(docs.select("key", (F.octet_length("text").cast("long") + 1).alias("size")), "sizes")
    total = narrow.agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]
    blocks = int(min(max(1, total // block_bytes), most_blocks))
    cuts, _, _ = find_splitters(narrow, np.arange(1, blocks) / blocks, tolerance=0.2)
    placed = docs.withColumn("block", _block_of([int(x) for x in np.unique(cuts)]))
    first = placed.groupBy("block").agg(F.min(F.struct("key", "id")).alias("first"))
    heads = sorted(first.select("block", "first.key", "first.id").collect(), key=lambda r: r[0])  # one row for each block
    if not heads:
        return placed.select("block", F.lit(False).alias("guest"), "id", "text")
    wanted = spark.createDataFrame([(b, heads[i - 1][0], key, x) for i, (b, key, x) in enumerate(heads)], "block int, goes_to int, first_key long, first long")
    guests = (
        placed.join(F.broadcast(wanted), "block")
        .where((F.col("key") == F.col("first_key")) & F.col("id").eqNullSafe(F.col("first")))
        .groupBy("goes_to")
        .agg(F.min(F.struct("id", "text", "key")).alias("row"))
        .select(F.col("goes_to").alias("block"), F.lit(True).alias("guest"), "row.id", "row.text", "row.key")
    )
    both = placed.select("block", F.lit(False).alias("guest"), "id", "text", "key").unionByName(guests)
    tasks = int(min(blocks, max(1, total // (4 * block_bytes))))
    return both.repartition(tasks, "block").sortWithinPartitions("block", "guest", "key", "id", "text").drop("key")


EDITED = "id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Each row waits for the one after it; only a slice of a batch is held as Python text."""
    held: list[tuple] = []
    for whole in batches:
        for low in range(0, whole.num_rows, 500):
            batch = whole.slice(low, 500)
            rows = held + list(zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True))
            held = [] if rows[-1][1] else [rows[-1]]
            pairs = [(i, i + 1) for i in range(len(rows) - 1) if rows[i][0] == rows[i + 1][0]]
            if not pairs:
                continue
            edited = []
            for i, j in pairs:
                text, half = rows[i][3], len(rows[i][3]) // 2
                edited.append((text[: len(text) - half] + rows[j][3][:half]).encode())
            prints, changed = fingerprints([r[3].encode() for r in rows]), fingerprints(edited)
            out = [
                (rows[i][2], len(rows[i][3]), hashlib.sha256(e).hexdigest(), show(prints[i]), show(c), containment(prints[i], c), containment(prints[i], prints[j]))
                for (i, j), e, c in zip(pairs, edited, changed, strict=True)
            ]
            types = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
            yield pa.record_batch([pa.array(x, t) for x, t in zip(zip(*out, strict=True), types, strict=True)], [x.split()[0] for x in EDITED.split(", ")])


def edit_study(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 1 << 20) -> DataFrame:
    """Fingerprints of every text and of its edited text, and how near they are (columns of ``EDITED``).

    The edited text has its last half replaced by as many first characters (or all)
    of the next document in ascending id order; after the last comes the first.
    ``near_edited`` and ``near_next`` are the containment of the document's own
    fingerprint in that of the edited text and of the next document.

    Null texts are empty; two empty texts are alike (1), an empty and another are not
    (0).  Null ids come first, in the order of a hash of their texts; rows of one id
    stand in the order of their texts.
    Other columns are not read.  An empty table gives no rows.
    """
    source = docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text"))
    return with_next(source, block_bytes=block_bytes).mapInArrow(_compare, EDITED)
