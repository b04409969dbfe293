"""Quality classifier: a byte-level convolutional network in numpy (operator 6).

Learned filters over overlapping windows of embedded bytes cover the whole
document.  Their responses are max-pooled in overlapping chunks, each chunk goes
through a small hidden layer, and the chunks' hidden values are max-pooled again
and combined into one probability.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, runs, utf8
from .langid import held_out

#: Bytes of a window, bytes between windows, and windows of half a chunk (chunks overlap by half).
WIDTH, STRIDE, HALF = 8, 4, 32
BLOCK = STRIDE * HALF


@dataclass
class Network:
    embed: np.ndarray  # 257 x d, the last for padding
    filters: np.ndarray  # WIDTH*d x f
    filter_bias: np.ndarray
    hidden: np.ndarray  # f x h
    hidden_bias: np.ndarray
    out: np.ndarray  # h
    out_bias: np.ndarray

    def parts(self) -> list[np.ndarray]:
        return [self.embed, self.filters, self.filter_bias, self.hidden, self.hidden_bias, self.out, self.out_bias]


def new_network(seed: int = 11, d: int = 8, f: int = 32, h: int = 24) -> Network:
    rng = np.random.default_rng(seed)
    draw = lambda *shape, scale: (rng.standard_normal(shape) * scale).astype(np.float32)
    return Network(draw(257, d, scale=0.5), draw(WIDTH * d, f, scale=1 / np.sqrt(WIDTH * d)), np.zeros(f, np.float32), draw(f, h, scale=1 / np.sqrt(f)), np.zeros(h, np.float32), draw(h, scale=1 / np.sqrt(h)), np.zeros(1, np.float32))


def _laid_out(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes of all rows padded to whole blocks (each row at least one), the first block of each row, and the place of each block.

    The last window of a block reads WIDTH - STRIDE bytes beyond it.  Each row has as
    much padding behind its last block, so no window sees another row.
    """
    sizes = np.diff(offsets)
    blocks = np.maximum(1, -(-sizes // BLOCK))
    first = np.concatenate(([0], np.cumsum(blocks)))
    place = np.arange(first[-1]) * BLOCK + np.repeat(np.arange(len(sizes)) * (WIDTH - STRIDE), blocks)
    codes = np.full(first[-1] * BLOCK + len(sizes) * (WIDTH - STRIDE), 256, np.int16)
    codes[np.repeat(place[first[:-1]] - offsets[:-1], sizes) + np.arange(len(data))] = data
    return codes, first, place


def forward(net: Network, data: np.ndarray, offsets: np.ndarray, keep: bool = False):
    """Log-odds of each row, a function of that row's bytes alone; with ``keep`` also what the gradient needs."""
    codes, first, place = _laid_out(data, offsets)
    n, f = first[-1], net.filters.shape[1]
    block, which = np.empty((n, f), net.filters.dtype), np.empty((n, f), np.int16) if keep else None
    inside = (np.arange(HALF)[:, None] * STRIDE + np.arange(WIDTH)).ravel()
    for a in range(0, n, 256):
        z = min(a + 256, n)
        response = (net.embed[codes[place[a:z, None] + inside]].reshape((z - a) * HALF, -1) @ net.filters).reshape(z - a, HALF, f)
        if keep:
            which[a:z] = response.argmax(axis=1)
        block[a:z] = response.max(axis=1)
    last = np.zeros(n, bool)
    last[first[1:] - 1] = True
    after = np.vstack((block[1:], block[-1:]))
    chunk = np.where(last[:, None], block, np.maximum(block, after)) + net.filter_bias
    np.maximum(chunk, 0, out=chunk)
    inner = chunk @ net.hidden + net.hidden_bias
    pooled = np.maximum(np.maximum.reduceat(inner, first[:-1], axis=0), 0)
    odds = (pooled * net.out).sum(axis=1) + net.out_bias[0]
    return (odds, (codes, first, place, block, which, last, chunk, inner, pooled)) if keep else odds


def _gradient(net: Network, kept, slope: np.ndarray) -> list[np.ndarray]:
    codes, first, place, block, which, last, chunk, inner, pooled = kept
    grad = [np.zeros_like(p) for p in net.parts()]
    grad[5] += slope @ pooled
    grad[6] += slope.sum()
    back = slope[:, None] * net.out * (pooled > 0)  # rows x h
    h, f = net.hidden.shape[1], net.filters.shape[1]
    rows = len(slope)
    # the chunk that won each hidden value
    won = np.empty((rows, h), np.int64)
    for r in range(rows):
        won[r] = first[r] + inner[first[r] : first[r + 1]].argmax(axis=0)
    at, g = won.ravel(), back.ravel()
    unit = np.tile(np.arange(h), rows)
    live = g != 0
    at, g, unit = at[live], g[live], unit[live]
    grad[4] += np.bincount(unit, weights=g, minlength=h).astype(np.float32)
    spread = g[:, None] * chunk[at]
    np.add.at(grad[3].T, unit, spread)
    down = g[:, None] * net.hidden.T[unit] * (chunk[at] > 0)
    grad[2] += down.sum(axis=0)
    # the block of the chunk, then the window of the block
    nxt = np.minimum(at + 1, len(block) - 1)
    source = np.where(last[at][:, None] | (block[at] >= block[nxt]), at[:, None], nxt[:, None])
    col = np.broadcast_to(np.arange(f), source.shape)
    some = down != 0
    source, col, down = source[some], col[some], down[some]
    flat = codes[(place[source] + which[source, col].astype(np.int64) * STRIDE)[:, None] + np.arange(WIDTH)]
    x = net.embed[flat].reshape(len(flat), -1)
    order = np.argsort(col, kind="stable")
    cut = np.searchsorted(col[order], np.arange(f + 1))
    for k in range(f):
        some = order[cut[k] : cut[k + 1]]
        grad[1][:, k] = down[some] @ x[some]
    push = (down[:, None] * net.filters.T[col]).reshape(-1, net.embed.shape[1])
    for k in range(net.embed.shape[1]):
        grad[0][:, k] = np.bincount(flat.ravel(), weights=push[:, k], minlength=257)
    return grad


def train(texts: list[bytes], good: np.ndarray, *, epochs: int = 10, rate: float = 0.004, batch_bytes: int = 120_000, seed: int = 11) -> Network:
    """Fit by Adam on balanced classes.  The order of rows and all draws are fixed by the seed."""
    net = new_network(seed)
    rng = np.random.default_rng(seed)
    if not len(texts) or good.min() == good.max():
        net.out[:], net.out_bias[:] = 0, 0 if not len(texts) else (4 if good[0] else -4)
        return net
    weight = np.where(good == 1, 0.5 / max(good.mean(), 1e-6), 0.5 / max(1 - good.mean(), 1e-6))
    m, v, step = [np.zeros_like(p) for p in net.parts()], [np.zeros_like(p) for p in net.parts()], 0
    for epoch in range(epochs):
        order = rng.permutation(len(texts))
        edges = np.concatenate(([0], np.cumsum([len(texts[i]) + 64 for i in order])))
        for a, z in runs(edges, batch_bytes):
            some = order[a:z]
            raw = [texts[i] for i in some]
            data = np.frombuffer(b"".join(raw), np.uint8)
            offsets = np.concatenate(([0], np.cumsum([len(r) for r in raw])))
            odds, kept = forward(net, data, offsets, keep=True)
            slope = ((1 / (1 + np.exp(-odds)) - good[some]) * weight[some] / len(some)).astype(np.float32)
            step += 1
            pace = rate * (1 - epoch / epochs) + rate * 0.05
            for p, g, a1, a2 in zip(net.parts(), _gradient(net, kept, slope), m, v, strict=True):
                a1 += 0.1 * (g - a1)
                a2 += 0.01 * (g * g - a2)
                p -= (pace * (a1 / (1 - 0.9**step)) / (np.sqrt(a2 / (1 - 0.99**step)) + 1e-7)).astype(np.float32)
    return net


def scores(net: Network, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Probability of good quality of each row, to six places: the same for equal rows, wherever they stand.

    The sums run in double precision, so their order, which follows the shape of a
    batch, stays far below the last place.
    """
    net = Network(*(p.astype(np.float64) for p in net.parts()))
    out = np.empty(len(offsets) - 1)
    for i, j in runs(offsets, 1 << 20):
        out[i:j] = 1 / (1 + np.exp(-forward(net, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i])))
    return np.round(out, 6)


# --- Spark ------------------------------------------------------------------------------------


def fit(docs: DataFrame, marks: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", docs_each: int = 800, most_bytes: int = 1 << 16, epochs: int = 10) -> Network:
    """Learn from a bounded sample: at most ``docs_each`` ids of each label, chosen by a hash of the id, never held-out rows.

    Texts beyond ``most_bytes`` are not learned from, so the driver holds at most
    2 x ``docs_each`` x ``most_bytes``.  Of rows that share an id, the least text
    stands for it.  Null labels, ids and texts are not used.  Without any row of a
    label every score is near the other one; without labels it is a half.
    """
    known = marks.select(F.col(id_col).cast("long").alias("id"), F.col(label_col).cast("int").alias("good")).where(F.col("id").isNotNull() & F.col("good").isin(0, 1) & ~held_out("id")).distinct()
    chosen = None
    for good in (0, 1):
        part = known.where(F.col("good") == good).orderBy(F.xxhash64("id"), "id").limit(docs_each)
        chosen = part if chosen is None else chosen.unionByName(part)
    # at most 2 x docs_each rows are broadcast, so only the sample's texts are exchanged
    texts = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).where(F.octet_length("text") <= most_bytes)
    rows = sorted(texts.join(F.broadcast(chosen), "id").groupBy("good", "id").agg(F.min("text")).collect())
    return train([r[2].encode() for r in rows], np.array([r[0] for r in rows], np.float32), epochs=epochs)


def score_quality(docs: DataFrame, net: Network, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, score`` for each row: the probability of good quality of its whole text.

    Null and empty texts are scored as one block of padding.  Other columns are not
    read.  An empty table gives no rows.
    """
    bounded_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(net)  # a fixed number of weights

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.record_batch([batch.column(0), pa.array(scores(shared.value, *utf8(batch.column(1))))], ["id", "score"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, "id long, score double")


def keep_good(docs: DataFrame, net: Network, *, least: float = 0.3, text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns as they are, whose score reaches ``least``."""
    bounded_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(net)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(scores(shared.value, *utf8(batch.column(batch.schema.get_field_index(text_col)))) >= least))

    return docs.mapInArrow(run, docs.schema)
