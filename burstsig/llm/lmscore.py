"""LM scoring by masked pseudo-likelihood (operator 8).

Every word is predicted from the two words on either side.  A word is spelled by a
code: frequent words have one of their own, all other words share the rest by their
hash.  Codes are leaves of a tree of two levels, and the network gives the
probability of the branch and of the leaf on it from the words around (a
hierarchical softmax); words of one leaf divide it by their counts in the corpus.

Words, counts and windows come from all texts.  Texts are hashed once, batch by
batch; the distinct words of each batch are joined with the counts of all words, so
only frequent words are held by a process.  The network is trained in numpy where the
windows are: segments of texts go to shards by a hash of text and id, every shard
trains on its segments in the order of that hash, and weights and optimiser
state are averaged between rounds.  So the result does not depend on how the table is
split.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from math import gcd

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import _GOLD, ascii_lower, bounded_batches, mix, runs, span_hashes, stash, sums, text_or_empty, utf8, words

SIDE = 2
#: Branches of the tree and leaves on each; codes of frequent words, codes that other words share, and the sign beyond a text's ends.
BRANCH, LEAF = 64, 64
FREQUENT, SHARED = 3072, 1024
EDGE = FREQUENT + SHARED
HIDDEN = 16
#: What a word that the corpus does not hold counts as.
UNSEEN = 0.5
#: Words of a segment, and of an average shard; shards at most, beyond which they grow.
SEGMENT, SHARD_WORDS, MOST_SHARDS = 256, 1 << 22, 8192


# --- words of a table ------------------------------------------------------------------------


def _word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    low = ascii_lower(data)
    starts, ends, at = words(low, offsets)
    return span_hashes(low, starts, ends, seed=5), at


PARCEL = "parcel long, id array<long>, text_hash array<long>, n_tokens array<long>, words array<long>, n array<int>, places binary"


def _listed(values: pa.Array) -> pa.Array:
    """One row that holds all values."""
    return pa.ListArray.from_arrays(pa.array([0, len(values)], pa.int32()), values)


def _parcels(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """One row for each run of documents: its distinct words with their counts, and the place of every word among them."""
    number = TaskContext.get().partitionId() << 32
    for batch in batches:
        data, offsets = utf8(batch.column(1))
        for i, j in runs(offsets, 2 << 20):
            number += 1
            part = offsets[i : j + 1] - offsets[i]
            h, at = _word_hashes(data[offsets[i] : offsets[j]], part)
            keys, place, n = np.unique(h, return_inverse=True, return_counts=True)
            # frequent words first, so that most places are small and compress well
            order = np.argsort(-n, kind="stable")
            rank = np.empty(len(order), np.int64)
            rank[order] = np.arange(len(order))
            keys, n, place = keys[order], n[order], rank[place]
            places = pa.compress(place.astype("<u2" if len(keys) <= 1 << 16 else "<u4").tobytes(), codec="zstd", asbytes=True)
            one = [
                pa.array([number]), _listed(batch.column(0).slice(i, j - i)), _listed(batch.column(2).slice(i, j - i)), _listed(pa.array(np.diff(at))), _listed(pa.array(keys.view(np.int64))),
                _listed(pa.array(n.astype(np.int32))), pa.array([places], pa.binary()),
            ]
            yield pa.record_batch(one, ["parcel", "id", "text_hash", "n_tokens", "words", "n", "places"])


def encode_words(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The stored parcels of a table: its words, each text hashed once."""
    bounded_batches(docs.sparkSession)
    text = text_or_empty(text_col)
    return stash(docs.select(F.col(id_col).cast("long").alias("id"), text.alias("text"), F.xxhash64(text).alias("h")).mapInArrow(_parcels, PARCEL), "parcels", "zstd")


@dataclass
class Lexicon:
    keys: np.ndarray  # sorted hashes of the frequent words
    codes: np.ndarray  # code of each
    log_total: np.ndarray  # log of the counts of the words that share a code, an unseen one included


def _shared_code(hashes: np.ndarray) -> np.ndarray:
    return FREQUENT + ((hashes >> np.uint64(40)) % np.uint64(SHARED)).astype(np.int64)


def learn_lexicon(parcels: DataFrame, frequent: int = FREQUENT) -> tuple[Lexicon, DataFrame]:
    """The lexicon, and the stored counts ``word, n`` of every word of the corpus.

    The ``frequent`` most frequent words (at most FREQUENT) have a code of their own;
    codes follow the frequency, so that words of a branch are about as frequent.
    """
    counts = stash(parcels.select(F.explode(F.arrays_zip("words", "n")).alias("x")).groupBy(F.col("x.words").alias("word")).agg(F.sum("x.n").alias("n")), "counts")
    by_code = counts.groupBy((F.shiftrightunsigned("word", 40) % SHARED).cast("int").alias("k")).agg(F.sum("n")).collect()  # one row for each shared code
    top = counts.orderBy(F.desc("n"), "word").limit(frequent).collect()  # the vocabulary's bound
    keys = np.array([r[0] for r in top], np.int64).view(np.uint64)
    n = np.array([r[1] for r in top], np.float64)
    order = np.argsort(keys)
    total = np.zeros(SHARED)
    for k, x in by_code:
        total[k] = x
    total -= np.bincount(_shared_code(keys) - FREQUENT, weights=n, minlength=SHARED)
    return Lexicon(keys[order], np.arange(len(keys))[order], np.log(total + UNSEEN)), counts


CODED = "id long, text_hash long, n_tokens long, share double, codes binary"
#: A long holds a word's place in its parcel (26 bits), its code (12) and the log of its count, plus one, in these steps (26).
LOG_UNIT = float(1 << 20)


def _coder(shared):
    """One row for each document: the codes of its words, and the sum of the log shares of those that share a code."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        log_total = shared.value
        for batch in batches:
            for r in range(batch.num_rows):
                ids, hashes, n_tokens = (batch.column(k)[r].values for k in range(3))
                found = batch.column(4)[r].values.to_numpy().view(np.uint64) if batch.column(4)[r].is_valid else np.zeros(0, np.uint64)
                order = (found >> np.uint64(38)).astype(np.int64)
                codes, share = np.empty(len(found), np.int64), np.empty(len(found))
                codes[order] = ((found >> np.uint64(26)) & np.uint64(0xFFF)).astype(np.int64)
                share[order] = (found & np.uint64(0x3FFFFFF)).astype(np.float64) / LOG_UNIT - 1
                share = np.where(codes < FREQUENT, 0.0, share - log_total[np.maximum(codes - FREQUENT, 0)])
                at = np.concatenate(([0], np.cumsum(n_tokens.to_numpy(), dtype=np.int64)))
                kind = "<u2" if len(found) <= 1 << 16 else "<u4"
                place = np.frombuffer(pa.decompress(batch.column(3)[r].as_buffer(), int(at[-1]) * int(kind[-1]), codec="zstd"), kind) if at[-1] else np.zeros(0, np.int64)
                raw = codes.astype("<u2")[place].tobytes()
                yield pa.record_batch([ids, hashes, n_tokens, pa.array(sums(share[place], at)), pa.array([raw[2 * a : 2 * z] for a, z in zip(at[:-1], at[1:], strict=True)], pa.binary())], ["id", "text_hash", "n_tokens", "share", "codes"])

    return run


def code_words(parcels: DataFrame, lexicon: Lexicon, counts: DataFrame) -> DataFrame:
    """The stored codes of every document of ``parcels``."""
    spark = parcels.sparkSession
    shared = spark.sparkContext.broadcast(lexicon.log_total)  # one value for each shared code
    frequent = F.broadcast(spark.createDataFrame([(int(x), int(c)) for x, c in zip(lexicon.keys.view(np.int64), lexicon.codes)], "word long, code long"))
    each = parcels.select("parcel", F.posexplode("words").alias("place", "word"))
    packed = lambda code, log: F.shiftleft(F.col("place").cast("long"), 38).bitwiseOR(F.shiftleft(code.cast("long"), 26)).bitwiseOR(log).alias("x")
    held = each.join(frequent, "word").select("parcel", packed(F.col("code"), F.lit(0).cast("long")))
    # words beyond the frequent ones meet the counts of all words
    log = F.round((F.log(F.coalesce(F.col("n").cast("double"), F.lit(UNSEEN))) + 1) * LOG_UNIT).cast("long")
    rare = each.join(frequent, "word", "left_anti").join(counts, "word", "left").select("parcel", packed(F.shiftrightunsigned("word", 40) % SHARED + FREQUENT, log))
    found = held.unionByName(rare).groupBy("parcel").agg(F.collect_list("x").alias("found"))
    whole = parcels.select("parcel", "id", "text_hash", "n_tokens", "places").join(found, "parcel", "left")
    return stash(whole.select("id", "text_hash", "n_tokens", "places", "found").mapInArrow(_coder(shared), CODED), "codes", "zstd")


# --- the network ---------------------------------------------------------------------------

#: Words' vectors, places' factors, inner bias, branches, and leaves of each branch; the last row of both of these is a bias.
_SHAPES = ((EDGE + 1, HIDDEN), (2 * SIDE, HIDDEN), (HIDDEN,), (HIDDEN + 1, BRANCH), (BRANCH, HIDDEN + 1, LEAF))
_SIZES = [int(np.prod(s)) for s in _SHAPES]
N_WEIGHTS = sum(_SIZES)


def new_weights(seed: int = 3) -> np.ndarray:
    rng = np.random.default_rng(seed)
    w = np.empty(N_WEIGHTS, np.float32)
    for part, c in zip(split(w), (0.3, 0, 0, 0.1, 0, 0.1, 0), strict=True):
        part[...] = rng.standard_normal(part.shape) * c
    split(w)[1][:] = 1
    return w


def _stored(w: np.ndarray) -> list[np.ndarray]:
    """Views of the weights in the shapes they are stored in."""
    out, at = [], 0
    for s, n in zip(_SHAPES, _SIZES, strict=True):
        out.append(w[at : at + n].reshape(s))
        at += n
    return out


def split(w: np.ndarray) -> list[np.ndarray]:
    """Views of the words' vectors, the places' factors, the inner bias, the branches and the leaves of each branch."""
    vectors, factors, bias, out, leaf = _stored(w)
    return [vectors, factors, bias, out[:-1], out[-1], leaf[:, :-1], leaf[:, -1]]


def contexts(codes: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Codes of the SIDE words before and after each word; EDGE beyond the row's ends."""
    n = len(codes)
    rows = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
    out = np.full((n, 2 * SIDE), EDGE, np.uint16)
    for d in range(1, SIDE + 1):
        if n > d:
            same = rows[d:] == rows[:-d]
            out[d:, SIDE - d][same] = codes[:-d][same]
            out[:-d, SIDE + d - 1][same] = codes[d:][same]
    return out


#: Beyond this no exponential is told from certainty, and none overflows.
TOP_LOGIT = 60.0


def _may_pass(out: np.ndarray, leaf: np.ndarray) -> bool:
    """Whether any inner values, which lie in -1..1, may give a logit beyond TOP_LOGIT."""
    return max(np.abs(out).sum(axis=0).max(), np.abs(leaf).sum(axis=1).max()) > TOP_LOGIT


def _by_branch(target: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, int]]]:
    """An order of the targets by branch, and (branch, from, to) in it."""
    branch = (target // LEAF).astype(np.uint16)
    order = np.argsort(branch, kind="stable")
    edges = np.searchsorted(branch[order], np.arange(BRANCH + 1))
    return order, [(k, int(a), int(z)) for k, (a, z) in enumerate(zip(edges[:-1], edges[1:], strict=True)) if z > a]


def _together(branches: list[tuple[int, int, int]], least: int) -> Iterator[list[tuple[int, int, int]]]:
    """Neighbouring branches that have ``least`` targets between them, which a processor's cache holds at once."""
    some = []
    for x in branches:
        some.append(x)
        if x[2] - some[0][1] >= least:
            yield some
            some = []
    if some:
        yield some


def log_probabilities(w: np.ndarray, context: np.ndarray, target: np.ndarray) -> np.ndarray:
    """Log-probability of each target code from both sides.

    Products are taken in double precision and then rounded, so that a word's value
    does not follow the shape of the batch that it is computed in.
    """
    vectors, factors, bias, out, leaf = _stored(w)
    vectors, beyond = [vectors * f for f in factors], _may_pass(out, leaf)
    tree = np.concatenate((np.broadcast_to(out, (BRANCH, HIDDEN + 1, BRANCH)), leaf), axis=2, dtype=np.float64)
    value, step = np.empty(len(target), np.float32), 1 << 10
    products, logits = np.empty((step, BRANCH + LEAF)), np.empty((step, BRANCH + LEAF), np.float32)
    for a in range(0, len(target), 1 << 16):
        x, t = context[a : a + (1 << 16)], target[a : a + (1 << 16)]
        order, branches = _by_branch(t)
        x, at, got = np.ascontiguousarray(x.take(order, axis=0).T), BRANCH + t[order] % LEAF, np.empty(len(t), np.float32)
        h = vectors[0].take(x[0], axis=0)
        for k in range(1, 2 * SIDE):
            h += vectors[k].take(x[k], axis=0)
        h += bias
        inner = np.ones((len(h), HIDDEN + 1))
        inner[:, :-1] = np.tanh(h, out=h)
        for k, i, j in branches:
            for low in range(i, j, step):
                n = min(step, j - low)
                some = logits[:n]
                some[:] = np.matmul(inner[low : low + n], tree[k], out=products[:n])
                if beyond:
                    np.minimum(some, TOP_LOGIT, out=some)
                top, leaves = some[:, k].copy(), some[np.arange(n), at[low : low + n]]
                total = np.log(np.exp(some, out=some).reshape(-1, LEAF).sum(axis=1))
                got[low : low + n] = top - total[::2] + leaves - total[1::2]
        value[a : a + (1 << 16)][order] = got
    return value


class Trainer:
    """Adagrad over windows in the order they come, in batches of a fixed size whatever the sizes they come in."""

    def __init__(self, w: np.ndarray, seen: np.ndarray, rate: float, batch: int = 4096):
        self.w, self.seen, self.rate, self.batch, self.n = w.copy(), seen.copy(), rate, batch, 0
        self.g = np.zeros_like(w)
        self.logits = np.empty((2, batch * LEAF), np.float32)
        self.held: list[np.ndarray] = []
        self.n_held = 0
        self.segments: list[list] = []

    def segment(self, codes: bytes, often: int) -> None:
        """Segments in the order of their keys; equal neighbours are one."""
        if self.segments and self.segments[-1][0] == codes:
            self.segments[-1][1] += often
            return
        if len(self.segments) == 256:
            self._cut()
        self.segments.append([codes, often])

    def _cut(self) -> None:
        if self.segments:
            self.feed(windows_of(pa.array([c for c, _ in self.segments], pa.binary()), np.array([n for _, n in self.segments])))
            self.segments = []

    def feed(self, windows: np.ndarray) -> None:
        """Windows: a row of 2*SIDE + 1 codes, the target last, and how often the window occurs."""
        self.held.append(windows)
        self.n_held += len(windows)
        if self.n_held >= self.batch:
            some = np.concatenate(self.held)
            whole = len(some) // self.batch * self.batch
            for a in range(0, whole, self.batch):
                self._step(some[a : a + self.batch])
            self.held, self.n_held = [some[whole:]], len(some) - whole

    def finish(self) -> None:
        self._cut()
        if self.n_held:
            self._step(np.concatenate(self.held))
        self.held, self.n_held = [], 0

    def _step(self, windows: np.ndarray) -> None:
        n = len(windows)
        order, branches = _by_branch(windows[:, 2 * SIDE])
        columns = np.ascontiguousarray(windows.take(order, axis=0).T)
        x, t, often = columns[: 2 * SIDE], columns[2 * SIDE], columns[-1].astype(np.float32)
        self.n += int(columns[-1].sum())
        vectors, factors, bias, out, leaf = _stored(self.w)
        g_vectors, g_factors, g_bias, g_out, g_leaf = _stored(self.g)
        k = gcd(n, 32)  # rows that one line of elementwise work spans
        line, spread, ones = (n // k, k * HIDDEN), np.tile(factors, k), np.ones(n, np.float32)
        e = vectors.take(x.ravel(), axis=0).reshape(2 * SIDE, *line)  # places x windows x hidden
        h = e[0] * spread[0]
        for p in range(1, 2 * SIDE):
            h += e[p] * spread[p]
        h += np.tile(bias, k)
        h = np.tanh(h, out=h).reshape(n, HIDDEN)
        inner = np.ones((n, HIDDEN + 1), np.float32)
        inner[:, :-1] = h
        beyond, weight, leaf_ones, out_t = _may_pass(out, leaf), often / often.sum(), np.ones(LEAF, np.float32), out[:-1].T
        back, g_out[:], g_leaf[:] = np.empty((n, HIDDEN), np.float32), 0, 0
        for some in _together(branches, 512):
            i, j = some[0][1], some[-1][2]
            both = self.logits[:, : (j - i) * LEAF].reshape(2, j - i, LEAF)
            top, low = both
            np.dot(inner[i:j], out, out=top)
            for b, a, z in some:
                np.dot(inner[a:z], leaf[b], out=low[a - i : z - i])
            if beyond:
                np.minimum(both, TOP_LOGIT, out=both)
            # probabilities less the target, weighed by how often a window occurs
            np.exp(both, out=both)
            for part, at in zip(both, (t[i:j] // LEAF, t[i:j] % LEAF), strict=True):
                part *= (weight[i:j] / (part @ leaf_ones))[:, None]
                part[np.arange(j - i), at] -= weight[i:j]
            np.dot(top, out_t, out=back[i:j])
            g_out += inner[i:j].T @ top
            for b, a, z in some:
                np.dot(inner[a:z].T, low[a - i : z - i], out=g_leaf[b])
                back[a:z] += low[a - i : z - i] @ leaf[b, :-1].T
        back *= 1 - h * h
        g_bias[:] = ones @ back
        back = back.reshape(line)
        for p in range(2 * SIDE):
            g_factors[p] = ones @ (e[p] * back).reshape(n, HIDDEN)
        # a word's vector collects from all its places
        at = x.ravel().astype(np.uint16)
        by_word = np.argsort(at, kind="stable")
        met = at[by_word]
        first = np.flatnonzero(np.concatenate(([True], met[1:] != met[:-1])))
        for p in range(2 * SIDE):
            np.multiply(back, spread[p], out=e[p])
        push = e.reshape(-1, HIDDEN).take(by_word, axis=0)
        rows = met[first].astype(np.int64)
        # sums of pairs of numbers are sums of complex ones
        self._move(vectors, _stored(self.seen)[0], rows, np.add.reduceat(push.view(np.complex64), first, axis=0).view(np.float32))
        rest = _SIZES[0]
        g, seen = self.g[rest:], self.seen[rest:]
        seen += g * g
        self.w[rest:] -= self.rate * g / (np.sqrt(seen) + 1e-6)

    def _move(self, part: np.ndarray, seen: np.ndarray, rows: np.ndarray, g: np.ndarray) -> None:
        now = seen[rows] + g * g
        seen[rows] = now
        part[rows] -= self.rate * g / (np.sqrt(now) + 1e-6)


# --- training where the windows are ----------------------------------------------------------


SEGMENTS = "key long, often long, codes binary"


def _segments(rounds: int, this: int):
    """Every segment of this round: its key, how often it occurs, and its codes with SIDE more on either side.

    Equal rows of a batch are one with a count, so that a row that fills the table
    fills no shard.
    """
    edge = np.full(SIDE, EDGE, "<u2").tobytes()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for low in range(0, batch.num_rows, 512):
                some = batch.slice(low, 512)
                often: dict = {}
                for row in zip(some.column(0).to_pylist(), some.column(1).to_pylist(), strict=True):
                    often[row] = often.get(row, 0) + 1
                first, at, n, codes = [], [], [], []
                for (key, raw), m in often.items():
                    padded = edge + raw + edge
                    for k in range(0, len(raw), 2 * SEGMENT):
                        first.append(key)
                        at.append(k)
                        n.append(m)
                        codes.append(padded[k : k + 2 * (SEGMENT + 2 * SIDE)])
                keys = mix(np.array(first, np.int64).view(np.uint64) + np.array(at, np.uint64) * _GOLD)
                out = pa.record_batch([pa.array(keys.view(np.int64)), pa.array(n, pa.int64()), pa.array(codes, pa.binary())], ["key", "often", "codes"])
                yield out.filter(pa.array((keys >> np.uint64(40)) % np.uint64(rounds) == this))

    return run


def windows_of(codes: pa.Array, often: np.ndarray) -> np.ndarray:
    """The windows of segments: contexts, target and how often the segment occurs."""
    data, offsets = utf8(codes)
    c = np.frombuffer(data.tobytes(), "<u2")
    n = np.diff(offsets) // 2
    seg = np.repeat(np.arange(len(n)), n)
    place = np.arange(len(c)) - np.repeat(offsets[:-1] // 2, n)
    at = np.flatnonzero((place >= SIDE) & (place < n[seg] - SIDE))
    near = [c[at + d] for d in (*range(-SIDE, 0), *range(1, SIDE + 1), 0)]
    return np.column_stack([*near, often[seg[at]].astype(np.int64)]) if len(at) else np.zeros((0, 2 * SIDE + 2), np.int64)


BLOCK = 1 << 14
TRAINED = "block int, shard int, n long, value binary"


def _trainer(state, rate: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Rows are sorted by shard; each shard starts from the same weights."""
        shard, trainer = None, None

        def done():
            trainer.finish()
            both = np.concatenate((trainer.w, trainer.seen)).astype("<f4")
            cuts = range(0, len(both), BLOCK)
            values = [both[a : a + BLOCK].tobytes() for a in cuts]
            k = len(values)
            return pa.record_batch([pa.array(range(k), pa.int32()), pa.array([shard] * k, pa.int32()), pa.array([trainer.n] * k, pa.int64()), pa.array(values, pa.binary())], ["block", "shard", "n", "value"])

        for batch in batches:
            for low in range(0, batch.num_rows, 512):
                some = batch.slice(low, 512)
                of = some.column(0).to_numpy()
                edges = [0, *(np.flatnonzero(np.diff(of)) + 1).tolist(), len(of)]
                for a, z in zip(edges[:-1], edges[1:], strict=True):
                    if of[a] != shard:
                        if shard is not None:
                            yield done()
                        shard, trainer = int(of[a]), Trainer(*state.value, rate)
                    for codes, often in zip(some.column(1).slice(a, z - a).to_pylist(), some.column(2).to_pylist()[a:z], strict=True):
                        trainer.segment(codes, often)
        if shard is not None:
            yield done()

    return run


def _average(table: pa.Table) -> pa.Table:
    """The mean of one block's values, weighed by windows, summed in the order of shards; at most MOST_SHARDS x BLOCK values."""
    table = table.sort_by("shard")
    n = table.column("n").to_numpy()
    total = np.zeros(len(table.column("value")[0].as_py()) // 4)
    for x, k in zip(table.column("value"), n, strict=True):
        total += np.frombuffer(x.as_buffer(), "<f4") * float(k)
    return pa.table({"block": table.column("block").slice(0, 1), "value": pa.array([(total / n.sum()).astype("<f4").tobytes()], pa.binary())})


@dataclass
class Scorer:
    lexicon: Lexicon
    weights: np.ndarray
    counts: DataFrame  # word, n of all words


def train(coded: DataFrame, *, rounds: int = 3, rate: float = 0.3, shard_words: int = SHARD_WORDS) -> np.ndarray:
    """Weights after one pass over all windows of ``coded``: each round takes the segments whose key falls to it.

    Segments of equal rows (id and text) stand together and are one with a count.
    Shards are as many as the corpus has ``shard_words``; each takes its share of the keys.
    """
    spark = coded.sparkSession
    total = coded.agg(F.coalesce(F.sum("n_tokens"), F.lit(0))).first()[0]
    shards = int(min(max(1, -(-total // shard_words)), MOST_SHARDS))
    w, seen = new_weights(), np.full(N_WEIGHTS, 1e-3, np.float32)
    if not total:
        return w
    keyed = coded.select(F.xxhash64("text_hash", "id").alias("key"), "codes")
    for r in range(rounds):
        state = spark.sparkContext.broadcast((w, seen))
        mine = keyed.mapInArrow(_segments(rounds, r), SEGMENTS).withColumn("shard", F.pmod("key", F.lit(shards)).cast("int"))
        placed = mine.repartitionById(shards, "shard").sortWithinPartitions("shard", "key", "codes").select("shard", "codes", "often")
        blocks = placed.mapInArrow(_trainer(state, rate), TRAINED).groupBy("block").applyInArrow(_average, "block int, value binary").collect()  # the weights, in blocks
        if blocks:
            both = np.concatenate([np.frombuffer(x, "<f4") for _, x in sorted((b, bytes(v)) for b, v in blocks)])
            w, seen = both[:N_WEIGHTS].copy(), both[N_WEIGHTS:].copy()
        state.unpersist()
    return w


def fit(docs: DataFrame, *, text_col: str = "text", id_col: str = "doc_id", frequent: int = FREQUENT, rounds: int = 3, rate: float = 0.3) -> Scorer:
    """Learn from the whole corpus: counts of all words, and one pass over all windows in ``rounds`` parts.

    A null text holds no word.  Equal rows count as often as they occur.  An empty
    corpus gives a scorer with untrained weights.
    """
    return _fit(encode_words(docs, id_col=id_col, text_col=text_col), frequent, rounds, rate)[0]


def _fit(parcels: DataFrame, frequent: int, rounds: int, rate: float) -> tuple[Scorer, DataFrame]:
    lexicon, counts = learn_lexicon(parcels, frequent)
    coded = code_words(parcels, lexicon, counts)
    return Scorer(lexicon, train(coded, rounds=rounds, rate=rate), counts), coded


# --- scoring ------------------------------------------------------------------------------------


def _scored(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w = shared.value
        for batch in batches:
            data, offsets = utf8(batch.column(3))
            codes, offsets = np.frombuffer(data.tobytes(), "<u2"), offsets // 2
            value = np.empty(batch.num_rows)
            for i, j in runs(offsets, 1 << 18):
                c, at = codes[offsets[i] : offsets[j]].astype(np.int64), offsets[i : j + 1] - offsets[i]
                value[i:j] = sums(log_probabilities(w, contexts(c, at), c), at)
            total = np.round(value + batch.column(2).to_numpy(), 4) + 0.0
            yield pa.record_batch([batch.column(0), batch.column(1), pa.array(total)], ["id", "n_tokens", "log_prob"])

    return run


def _score(coded: DataFrame, scorer: Scorer) -> DataFrame:
    shared = coded.sparkSession.sparkContext.broadcast(scorer.weights)
    out = coded.select("id", "n_tokens", "share", "codes").mapInArrow(_scored(shared), "id long, n_tokens long, log_prob double")
    return out.withColumn("per_token", F.round(F.when(F.col("n_tokens") > 0, F.col("log_prob") / F.col("n_tokens")), 6))


def score_documents(docs: DataFrame, scorer: Scorer, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, n_tokens, log_prob, per_token`` for each row: summed conditional log-probabilities of all its words, and their mean.

    Null and empty texts and texts without words have 0 tokens, sum 0 and a null mean.
    Null ids and repeated rows are scored like any row; equal texts score equally.
    Other columns are not read.  An empty table gives no rows.
    """
    return _score(code_words(encode_words(docs, id_col=id_col, text_col=text_col), scorer.lexicon, scorer.counts), scorer)


def score_corpus(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", frequent: int = FREQUENT, rounds: int = 3, rate: float = 0.3) -> DataFrame:
    """``fit`` and ``score_documents`` of one table, whose texts are read once."""
    scorer, coded = _fit(encode_words(docs, id_col=id_col, text_col=text_col), frequent, rounds, rate)
    return _score(coded, scorer)
