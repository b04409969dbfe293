"""Best-fit packing by length histogram (operator 1).

Documents are turned into pieces of at most ``capacity`` tokens.  The plan is made
over the histogram of piece lengths: at most ``capacity`` counts, however many
pieces there are.  Best fit places whole runs of equal lengths at once, so the
plan is a short list of (length, first rank, count, first sequence, offset).  Then
each piece takes a planned slot by its rank within its length.
"""

from __future__ import annotations

import bisect
import json
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, stash, text_or_empty

PLAN = "length int, rank_from long, n long, first_sequence long, at int"


# --- tokens -----------------------------------------------------------------------------


@lru_cache(2)
def byte_bpe(path: str):
    """Encoder of a byte-level BPE file: the file's own vocabulary as merge ranks and its added tokens, read once by process."""
    from burstsig import _tokenizer_assets
    import tiktoken

    with open(path, encoding="utf-8") as f:
        parsed = json.load(f)
    vocab, added = parsed["model"]["vocab"], {x["content"]: x["id"] for x in parsed.get("added_tokens") or ()}
    # the printable stand-ins of such files: a byte that is printable stands for itself, the others count up from 256
    plain = [*range(33, 127), *range(161, 173), *range(174, 256)]
    to_byte = {chr(b): b for b in plain} | {chr(256 + i): b for i, b in enumerate(b for b in range(256) if b not in set(plain))}
    ranks = {bytes(to_byte[c] for c in token): i for token, i in vocab.items() if token not in added and all(c in to_byte for c in token)}
    return tiktoken.Encoding("byte_bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens=added)


def encode_text(path: str, text: str) -> list[int]:
    """The ids that a plain call of the file's own library gives: an added token spelled in the text is that token."""
    encoder = byte_bpe(path)
    if any(x in text for x in encoder.special_tokens_set):
        return encoder.encode(text, allowed_special="all")
    return encoder.encode_ordinary(text)


#: ``ids`` holds the piece's token ids, four little-endian bytes each; ``number`` tells stored pieces apart.
PIECES = "id long, piece int, start long, length int, ids binary, number long"


def _piecer(path: str, end_id: int, capacity: int):
    def pieces(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        number = TaskContext.get().partitionId() << 40
        for batch in batches:
            out: tuple[list, ...] = ([], [], [], [], [])
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = encode_text(path, text.as_py() or "")
                ids.append(end_id)
                raw = np.array(ids, "<u4").tobytes()
                n = len(ids)
                # only the first piece of a cut document may be shorter
                cuts = [0, *range((n - 1) % capacity + 1, n + 1, capacity)]
                for k, (a, b) in enumerate(zip(cuts[:-1], cuts[1:], strict=True)):
                    for column, value in zip(out, (doc, k, a, b - a, raw[4 * a : 4 * b]), strict=True):
                        column.append(value)
            n = len(out[0])
            columns = [pa.array(x, t) for x, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.binary()), strict=True)]
            yield pa.record_batch([*columns, pa.array(np.arange(number, number + n))], ["id", "piece", "start", "length", "ids", "number"])
            number += n

    return pieces


def token_pieces(docs: DataFrame, *, tokenizer: str, end_id: int = 0, capacity: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pieces of each document's ids followed by ``end_id``; a longer document is cut, its first piece taking the remainder."""
    return docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).mapInArrow(_piecer(tokenizer, end_id, capacity), PIECES)


# --- the plan -----------------------------------------------------------------------------


def best_fit_plan(counts: dict[int, int], capacity: int) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Best fit, longest first, over counts: rows (length, first rank, n, first sequence, offset), and the number of sequences.

    Sequences with equal room are kept as runs of numbers, so a step places as many
    equal pieces as the tightest room has sequences.
    """
    room: dict[int, list[tuple[int, int]]] = {}  # free tokens -> runs (first sequence, how many)
    order: list[int] = []  # the free sizes in use, ascending
    plan, made = [], 0

    def add(free: int, first: int, n: int) -> None:
        if free not in room:
            room[free] = []
            bisect.insort(order, free)
        room[free].append((first, n))

    for length in sorted((x for x, n in counts.items() if n), reverse=True):
        rank, left = 0, counts[length]
        while left:
            i = bisect.bisect_left(order, length)
            if i == len(order):  # no room anywhere: new sequences, each filled with as many as fit
                each = capacity // length
                n = -(-left // each)
                add(capacity, made, n)
                made += n
                continue
            free = order[i]
            first, n = room[free].pop()
            if not room[free]:
                del room[free]
                order.pop(i)
            take = min(n, left)
            if take < n:
                add(free, first + take, n - take)
            plan.append((length, rank, take, first, capacity - free))
            if free > length:
                add(free - length, first, take)
            rank, left = rank + take, left - take
    return plan, made


def pack(pieces: DataFrame, *, capacity: int = 2048, length_col: str = "length", number_col: str | None = None, rows_each: int = 2_000) -> DataFrame:
    """``pieces`` with ``sequence_id`` and ``offset``: gapless places in sequences of at most ``capacity``.

    The input needs a length column (1 to ``capacity``; others raise).  ``number_col``
    names a column of a stored table that tells its rows apart and is left out of the
    result; without it the input is numbered and stored.  Ranks within a length are
    taken in groups by a hash of that number, one for each ``rows_each`` rows of that length, and
    shifted by the groups before them, so neither a length that holds most of the
    pieces nor any number of equal rows is a single task.  Columns of the input named
    ``sequence_id`` or ``offset`` are replaced, any other name may occur.  Nulls in other
    columns, ties and repeated rows are packed like any row.  An empty table gives no rows.
    """
    spark = pieces.sparkSession
    kept = [c for c in pieces.columns if c not in ("sequence_id", "offset", number_col)]
    number = F.col(number_col) if number_col else F.monotonically_increasing_id()
    work = pieces.select(F.struct(*kept).alias("row"), F.col(length_col).cast("int").alias("length"), number.alias("number"))
    if not number_col:
        work = stash(work, "numbered", "zstd")
    stats = work.agg(F.count("*"), F.min("length"), F.max("length"), F.count("length")).first()
    if stats[0] and not (stats[0] == stats[3] and stats[1] >= 1 and stats[2] <= capacity):
        raise ValueError(f"lengths must be 1 to {capacity}, not {stats[1]} to {stats[2]}, without nulls")
    histogram = dict(work.groupBy("length").count().collect())  # at most `capacity` rows
    plan, _ = best_fit_plan(histogram, capacity)
    groups = F.element_at(F.lit([1 + histogram.get(x, 0) // rows_each for x in range(1, capacity + 1)]), F.col("length"))
    salted = work.withColumn("salt", F.pmod(F.xxhash64("number"), groups).cast("int"))
    sizes = stash(salted.groupBy("length", "salt").agg(F.count("*").alias("size")), "lengths")
    before = sizes.select("length", "salt", (F.sum("size").over(Window.partitionBy("length").orderBy("salt")) - F.col("size")).alias("before"))
    place = F.row_number().over(Window.partitionBy("length", "salt").orderBy("number"))
    ranked = salted.withColumn("place", place - 1).join(before, ["length", "salt"]).select("row", "length", (F.col("place") + F.col("before")).alias("rank"))
    # the plan follows the number of different lengths, not the number of pieces
    slots = F.broadcast(spark.createDataFrame(plan, PLAN).withColumnRenamed("length", "of"))
    slot = ranked.join(slots, (F.col("length") == F.col("of")) & (F.col("rank") >= F.col("rank_from")) & (F.col("rank") < F.col("rank_from") + F.col("n")))
    return slot.select("row.*", (F.col("first_sequence") + F.col("rank") - F.col("rank_from")).alias("sequence_id"), F.col("at").cast("long").alias("offset"))


def pack_documents(docs: DataFrame, *, tokenizer: str, end_id: int = 0, capacity: int = 2048, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Pack whole documents: ``id, piece, start, length, ids, sequence_id, offset`` for each piece.

    ``ids`` are the piece's tokens as little-endian 32-bit integers: those of a
    sequence, put together in the order of ``offset``, are its training data.
    Null and empty texts are the end id alone.  Null ids, repeated rows and ties are
    packed like any other.  Other columns are not read.  An empty table gives no rows.
    """
    bounded_batches(docs.sparkSession)
    return pack(stash(token_pieces(docs, tokenizer=tokenizer, end_id=end_id, capacity=capacity, id_col=id_col, text_col=text_col), "pieces", "zstd"), capacity=capacity, number_col="number")
