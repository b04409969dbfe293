"""Media columns: PNG in binary columns (operator 3).

Writing makes grey 8-bit images from any payload; reading walks the chunks with
checksum tests, inflates and undoes the five row filters with numpy.  The feature
is a hash of the low-frequency terms of a cosine transform.
"""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, text_or_empty

#: Fixed values of the file format.
SIGNATURE = b"\x89PNG\r\n\x1a\n"
NONE, SUB, UP, AVERAGE, PAETH = range(5)
#: Samples of a pixel by colour type.
SAMPLES = {0: 1, 2: 3, 3: 1, 4: 2, 6: 4}


class MediaError(ValueError):
    """The bytes are no valid image."""


def _chunk(kind: bytes, body: bytes) -> bytes:
    return struct.pack(">I", len(body)) + kind + body + struct.pack(">I", zlib.crc32(kind + body))


def encode_png(pixels: np.ndarray, *, filters: tuple[int, ...] = (NONE, SUB, UP), level: int = 1) -> bytes:
    """A grey (h x w) or colour (h x w x 2, 3, 4) image of 8-bit samples.  Each row takes the filter of the least sum of absolute differences."""
    h, w = pixels.shape[:2]
    depth = 1 if pixels.ndim == 2 else pixels.shape[2]
    rows = np.ascontiguousarray(pixels, np.uint8).reshape(h, w * depth)
    above = np.vstack((np.zeros((1, w * depth), np.uint8), rows[:-1]))
    left = np.hstack((np.zeros((h, depth), np.uint8), rows[:, :-depth])) if w > 1 else np.zeros_like(rows)
    corner = np.vstack((np.zeros((1, w * depth), np.uint8), left[:-1]))
    made = []
    for f in filters:
        if f == NONE:
            made.append(rows)
        elif f == SUB:
            made.append(rows - left)
        elif f == UP:
            made.append(rows - above)
        elif f == AVERAGE:
            made.append(rows - ((left.astype(np.int16) + above) >> 1).astype(np.uint8))
        else:
            made.append(rows - _paeth(left, above, corner))
    cost = np.stack([np.minimum(m, np.negative(m)).sum(axis=1, dtype=np.int64) for m in made])
    pick = cost.argmin(axis=0)
    body = np.empty((h, w * depth + 1), np.uint8)
    body[:, 0] = np.asarray(filters, np.uint8)[pick]
    for i, m in enumerate(made):
        body[pick == i, 1:] = m[pick == i]
    colour = {1: 0, 2: 4, 3: 2, 4: 6}[depth]
    head = struct.pack(">IIBBBBB", w, h, 8, colour, 0, 0, 0)
    return SIGNATURE + _chunk(b"IHDR", head) + _chunk(b"IDAT", zlib.compress(body.tobytes(), level)) + _chunk(b"IEND", b"")


def _paeth(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
    a16, b16, c16 = a.astype(np.int16), b.astype(np.int16), c.astype(np.int16)
    pa_, pb, pc = np.abs(b16 - c16), np.abs(a16 - c16), np.abs(a16 + b16 - 2 * c16)
    return np.where((pa_ <= pb) & (pa_ <= pc), a, np.where(pb <= pc, b, c))


def unfilter(kinds: np.ndarray, body: np.ndarray, depth: int) -> np.ndarray:
    """Undo row filters.  Neighbouring rows of one kind are undone together where no row needs the one before it."""
    h, width = body.shape
    out = np.empty_like(body)
    if h and kinds.max() > PAETH:
        raise MediaError("unknown row filter")
    cuts = np.concatenate(([0], np.flatnonzero(np.diff(kinds)) + 1, [h]))
    for a, z in zip(cuts[:-1], cuts[1:], strict=True):
        kind = kinds[a] if a < h else NONE
        above = out[a - 1] if a else np.zeros(width, np.uint8)
        if kind == NONE:
            out[a:z] = body[a:z]
        elif kind == SUB:
            out[a:z] = np.cumsum(body[a:z].reshape(z - a, -1, depth), axis=1, dtype=np.uint8).reshape(z - a, width)
        elif kind == UP:
            out[a:z] = np.cumsum(body[a:z], axis=0, dtype=np.uint8) + above
        else:
            for y in range(a, z):
                _undo_serial(kind, body[y], above, out[y], depth)
                above = out[y]
    return out


def _undo_serial(kind: int, row: np.ndarray, above: np.ndarray, out: np.ndarray, depth: int) -> None:
    left, corner = np.zeros(depth, np.uint8), np.zeros(depth, np.uint8)
    for x in range(0, len(row), depth):
        up = above[x : x + depth]
        guess = ((left.astype(np.int16) + up) >> 1).astype(np.uint8) if kind == AVERAGE else _paeth(left, up, corner)
        out[x : x + depth] = row[x : x + depth] + guess
        left, corner = out[x : x + depth], up


def decode_png(raw: bytes) -> np.ndarray:
    """Pixels (h x w, or h x w x samples) of an 8-bit, not interlaced image.  Raises MediaError if a checksum, a length or a format doesn't hold."""
    if raw[:8] != SIGNATURE:
        raise MediaError("no signature")
    at, head, parts, ended = 8, None, [], False
    while at + 12 <= len(raw) and not ended:
        size, kind = struct.unpack_from(">I4s", raw, at)
        if at + 12 + size > len(raw):
            raise MediaError("a chunk is cut off")
        body = raw[at + 8 : at + 8 + size]
        if zlib.crc32(kind + body) != struct.unpack_from(">I", raw, at + 8 + size)[0]:
            raise MediaError(f"checksum of {kind!r}")
        if kind == b"IHDR":
            if size != 13:
                raise MediaError("header size")
            head = struct.unpack(">IIBBBBB", body)
        elif kind == b"IDAT":
            parts.append(body)
        elif kind == b"IEND":
            ended = True
        elif not kind[0] & 0x20 and kind != b"PLTE":
            raise MediaError(f"unknown critical chunk {kind!r}")
        at += 12 + size
    if head is None or not ended:
        raise MediaError("no header or no end")
    w, h, bits, colour, packing, filtering, laced = head
    if bits != 8 or colour not in SAMPLES or packing or filtering or laced or not w or not h:
        raise MediaError("format that isn't read")
    depth = SAMPLES[colour]
    try:
        data = zlib.decompress(b"".join(parts))
    except zlib.error as e:
        raise MediaError(str(e)) from e
    if len(data) != h * (w * depth + 1):
        raise MediaError("data size")
    table = np.frombuffer(data, np.uint8).reshape(h, w * depth + 1)
    out = unfilter(table[:, 0], table[:, 1:], depth)
    return out if depth == 1 else out.reshape(h, w, depth)


# --- features -------------------------------------------------------------------------------


@lru_cache(8)
def _cosines(n: int, terms: int) -> np.ndarray:
    return np.cos(np.pi * np.arange(terms)[:, None] * (2 * np.arange(n) + 1)[None, :] / (2 * n))


@lru_cache(4096)
def _shrinker(n: int, to: int) -> np.ndarray:
    """Area means from n samples to ``to`` as a matrix (to x n)."""
    edges = np.arange(to + 1) * n / to
    low, high = np.arange(n)[None, :], np.arange(1, n + 1)[None, :]
    over = np.minimum(high, edges[1:, None]) - np.maximum(low, edges[:-1, None])
    return (np.clip(over, 0, None) * to / n).astype(np.float64)


def cosine_hash(pixels: np.ndarray, *, side: int = 32, terms: int = 8) -> str:
    """terms x terms low-frequency signs against their median (the mean term left out of it), as hex."""
    grey = pixels.astype(np.float64) if pixels.ndim == 2 else pixels[..., :3].mean(axis=2)
    h, w = grey.shape
    if h > 4 * side:  # whole rows are gathered first; the exact area means follow
        edges = np.arange(side + 1) * h / side
        total = np.vstack((np.zeros((1, w)), np.cumsum(grey, axis=0)))
        whole = np.minimum(edges.astype(np.int64), h - 1)
        upto = total[whole] + (edges - whole)[:, None] * grey[whole]
        tall = np.diff(upto, axis=0) * side / h
    else:
        tall = _shrinker(h, side) @ grey
    small = tall @ _shrinker(w, side).T
    low = _cosines(side, terms) @ small @ _cosines(side, terms).T
    flat = np.round(low.ravel(), 6)
    bits = flat > np.median(flat[1:])
    return np.packbits(bits).tobytes().hex()


# --- columns --------------------------------------------------------------------------------


def payload_image(payload: bytes, width: int = 64) -> np.ndarray:
    """Bytes as grey rows: zero bytes are appended up to a positive multiple of the width."""
    size = max(width, -(-len(payload) // width) * width)
    return np.frombuffer(payload.ljust(size, b"\0"), np.uint8).reshape(-1, width)


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for whole in batches:
        for low in range(0, whole.num_rows, 1000):
            batch = whole.slice(low, 1000)
            raw = [(x.as_py() or "").encode() for x in batch.column(1)]
            media = [encode_png(payload_image(x)) for x in raw]
            yield pa.record_batch([batch.column(0), pa.array([len(x) for x in raw], pa.int64()), pa.array(media, pa.binary())], ["id", "n_bytes", "media"])


def store_texts(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, n_bytes, media``: each whole text (null: empty) as a PNG, 64 samples wide, in a binary column."""
    bounded_batches(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).mapInArrow(_store, "id long, n_bytes long, media binary")


FEATURES = "id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, error string"


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = [x.split()[0] for x in FEATURES.split(", ")]
    types = [pa.int64() if x.endswith("long") else pa.string() for x in FEATURES.split(", ")]
    for batch in batches:
        rows = []
        for key, n, cell in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            raw = cell.as_py()
            if raw is None:
                rows.append((key, n, *[None] * 7))
                continue
            tail = (len(raw), hashlib.sha256(raw).hexdigest())
            try:
                pixels = decode_png(raw)
            except MediaError as e:
                rows.append((key, n, None, None, None, *tail, None, str(e)))
                continue
            payload = pixels.tobytes()
            rows.append((key, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), *tail, cosine_hash(pixels), None))
        yield pa.record_batch([pa.array(x, t) for x, t in zip(zip(*rows, strict=True) if rows else [[]] * len(names), types, strict=True)], names)


def media_features(media: DataFrame, *, id_col: str = "id", size_col: str = "n_bytes", media_col: str = "media") -> DataFrame:
    """Read images of a binary column back: digests of the samples and of the stored form, and the cosine hash (columns of ``FEATURES``).

    A null image gives nulls.  Bytes that are no valid image give nulls with the reason
    in ``error``; no row is lost.  An empty table gives no rows.
    """
    return media.select(F.col(id_col).cast("long").alias("id"), F.col(size_col).cast("long").alias("n_bytes"), F.col(media_col).alias("media")).mapInArrow(_read, FEATURES)
