"""Language identification with character language models (operator 7).

Each language has an interpolated Kneser-Ney model over lower-cased letters, runs
of anything else read as one space.  The models are resolved into sorted arrays of
n-gram hashes with one log-probability for each language, so a text costs one
search for each character and order.  The language of the least cross-entropy by
character wins; a text that even the winner explains badly, judged by texts kept
out of the counts, is rejected.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, mix, stream, tidy

#: Code points that one scoring step works on.
STEP = 1 << 18


@lru_cache(1)
def _letters() -> np.ndarray:
    return np.array([chr(c).isalpha() for c in range(0x110000)])


def letter_codes(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Code points after normalisation, their row, and each row's letters.

    Every row starts with a space, so the first letter has a context of its own.
    """
    lowered = [" " + (t or "").lower() + " " for t in texts]
    codes = np.frombuffer("".join(lowered).encode("utf-32-le", "surrogatepass"), "<u4")
    rows = np.repeat(np.arange(len(texts)), [len(t) for t in lowered])
    letter = _letters()[codes]
    keep = letter.copy()
    keep[1:] |= letter[:-1]
    begins = np.ones(len(codes), bool)
    begins[1:] = rows[1:] != rows[:-1]
    keep |= begins
    codes = np.where(letter, codes, 32)[keep]
    return codes.astype(np.uint64), rows[keep], np.bincount(rows, weights=letter, minlength=len(texts)).astype(np.int64)


def gram_hashes(codes: np.ndarray, rows: np.ndarray, order: int) -> list[np.ndarray]:
    """For m = 1..order the hash of the m characters up to each place; places whose n-gram would leave the row have hash 0."""
    out, total = [], np.zeros(len(codes), np.uint64)
    weight = stream(313, order) | np.uint64(1)
    for m in range(order):
        total = total.copy()
        total[m:] += codes[: len(codes) - m] * weight[m] if m else codes * weight[0]
        h = mix(total + np.uint64(m + 1))
        if m:
            h[:m] = 0
            h[m:][rows[m:] != rows[:-m]] = 0
        out.append(h)
    return out


@dataclass
class Model:
    """Resolved models: for each order the sorted n-grams with log-probabilities, and sorted contexts with log back-off weights."""

    langs: list[str]
    order: int
    grams: list[np.ndarray] = field(default_factory=list)
    logp: list[np.ndarray] = field(default_factory=list)
    contexts: list[np.ndarray] = field(default_factory=list)
    backoff: list[np.ndarray] = field(default_factory=list)
    floor: np.ndarray | None = None
    #: For each language: mean cross-entropy of the texts kept out of the counts.
    usual: np.ndarray | None = None
    #: log2 of snippet sizes, and the excess over the usual cross-entropy that rejects a text of that size.
    sizes: np.ndarray | None = None
    limits: np.ndarray | None = None
    #: What a character's evidence counts in the posterior, as neighbouring characters are not independent.
    gain: float = 1.0


def _find(table: np.ndarray, keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    if not len(table):
        return np.zeros(len(keys), np.int64), np.zeros(len(keys), bool)
    at = np.minimum(np.searchsorted(table, keys), len(table) - 1)
    return at, table[at] == keys


def _counts(values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    return np.unique(values, return_counts=True)


def train(samples: dict[str, list[str]], order: int = 4) -> Model:
    """Kneser-Ney models of the given texts by language; every fifth text is kept for calibration."""
    langs = sorted(samples)
    model = Model(langs, order)
    per: list[list[dict]] = []
    for lang in langs:
        texts = [t for i, t in enumerate(samples[lang]) if i % 5 or len(samples[lang]) < 5]
        codes, rows, _ = letter_codes(texts)
        weight = stream(313, order) | np.uint64(1)
        full = gram_hashes(codes, rows, order)
        inside = np.ones(len(codes), bool)
        inside[1:] = rows[1:] == rows[:-1]  # the leading space is a context, not a prediction
        inside[:1] = False
        levels = []
        # distinct n-grams of each order with what their suffix and context are
        for m in range(1, order + 1):
            ok = np.flatnonzero(inside & (full[m - 1] != 0))
            grams, first, n = np.unique(full[m - 1][ok], return_index=True, return_counts=True)
            at = ok[first]
            context = np.zeros(len(grams), np.uint64)
            if m > 1:
                context = full[m - 2][at - 1]
            suffix = full[m - 2][at] if m > 1 else np.zeros(len(grams), np.uint64)
            levels.append({"grams": grams, "n": n, "context": context, "suffix": suffix})
        for m in range(order - 1, 0, -1):  # below the top, counts are the number of different characters before
            kinds, n = _counts(levels[m]["suffix"])
            at, hit = _find(kinds, levels[m - 1]["grams"])
            # n-grams that only begin a row have no character before them: they count once
            levels[m - 1]["n"] = np.where(hit, n[at], 1)
        for level in levels:
            ones, twos = (level["n"] == 1).sum(), (level["n"] == 2).sum()
            level["discount"] = ones / (ones + 2 * twos) if ones else 0.5
            level["contexts"], back = np.unique(level["context"], return_inverse=True)
            level["total"] = np.bincount(back, weights=level["n"])
            level["kinds"] = np.bincount(back)
            level["share"] = np.maximum(level["n"] - level["discount"], 0) / level["total"][back]
            level["spare"] = level["discount"] * level["kinds"] / level["total"]
        per.append(levels)
        del codes, rows, full, weight
    letters = np.unique(np.concatenate([p[0]["grams"] for p in per])) if per else np.zeros(0, np.uint64)
    uniform = 1.0 / (len(letters) + 1)
    n = len(langs)
    lower: np.ndarray | None = None
    lower_keys = letters
    for m in range(order):
        keys = np.unique(np.concatenate([p[m]["grams"] for p in per]))
        where, suffix, context = np.full(len(keys), -1), np.zeros(len(keys), np.uint64), np.zeros(len(keys), np.uint64)
        for p in per:
            at, _ = _find(keys, p[m]["grams"])
            where[at], suffix[at], context[at] = 0, p[m]["suffix"], p[m]["context"]
        contexts = np.unique(np.concatenate([p[m]["contexts"] for p in per]))
        back = np.ones((len(contexts), n))
        prob = np.zeros((len(keys), n))
        at_context, _ = _find(contexts, context)
        if m:
            at_lower, _ = _find(lower_keys, suffix)
        for k, p in enumerate(per):
            at, hit = _find(p[m]["contexts"], contexts)
            back[hit, k] = p[m]["spare"][at[hit]]
            below = lower[at_lower, k] if m else np.full(len(keys), uniform)
            prob[:, k] = back[at_context, k] * below
            at, _ = _find(keys, p[m]["grams"])
            prob[at, k] += p[m]["share"]
        model.grams.append(keys)
        model.logp.append(np.log(prob).astype(np.float32))
        model.contexts.append(contexts)
        model.backoff.append(np.log(np.maximum(back, 1e-12)).astype(np.float32))
        lower, lower_keys = prob, keys
    model.floor = model.backoff[0][0] + np.float32(np.log(uniform)) if n else np.zeros(0, np.float32)
    _calibrate(model, {lang: samples[lang][::5] if len(samples[lang]) >= 5 else samples[lang] for lang in langs}, uniform)
    tidy()
    return model


#: The share of texts of a learned language that may be rejected.
REJECT_SHARE = 1e-5
#: The share of foreign texts, under the best of the wrong languages, that need not be rejected.
FOREIGN_SHARE = 0.1
#: Evidence weights that calibration chooses from.
GAINS = tuple(2.0**-k for k in range(8))


def _snippets(text: str) -> Iterator[str]:
    """Pieces of a text at sizes that double, up to the whole text."""
    size = 4
    while size < len(text):
        for at in range(0, min(len(text) - size + 1, (8 if size <= 256 else 2) * size), size):
            yield text[at : at + size]
        size *= 2
    yield text


def _calibrate(model: Model, kept: dict[str, list[str]], uniform: float) -> None:
    """Usual cross-entropies, limits of rejection by size and the posterior's gain, all from texts that the counts did not see.

    A text is rejected if its language explains it worse than nearly all texts of that
    language, and as badly as models explain texts of languages they never saw.  So
    the limit of a size is the larger of two quantiles of the snippets' excess: under
    their own language the one that leaves out ``REJECT_SHARE`` (as so small a share
    is not seen in a bounded sample, it is read off an exponential tail through the
    median and the nine tenths), and under the best wrong one ``FOREIGN_SHARE``.
    """
    usual, excess, foreign, size_of, odds, right = [], [], [], [], [], []
    for k, lang in enumerate(model.langs):
        total, size = log_likelihood(model, kept[lang])
        usual.append(float(-total[:, k].sum() / size.sum()) if size.sum() else float(np.log(1 / uniform)))
        snippets = [x for t in kept[lang] for x in _snippets(t) if any(map(str.isalpha, x))]
        total, size = log_likelihood(model, snippets)
        excess.append(-total[:, k] / np.maximum(size, 1) - usual[-1])
        foreign.append(np.delete(-total / np.maximum(size, 1)[:, None], k, axis=1).min(axis=1, initial=np.inf))
        size_of.append(size)
        odds.append(total)
        right.append(np.full(len(snippets), k))
    model.usual = np.array(usual)
    excess, foreign, size_of = (np.concatenate(x) if x else np.zeros(0) for x in (excess, foreign, size_of))
    level = np.floor(np.log2(np.maximum(size_of, 1))).astype(np.int64)
    sizes, limits = [], []
    for at in np.unique(level):
        some = excess[level == at]
        if len(some) >= 10 or not sizes:
            half, most = np.quantile(some, (0.5, 0.9))
            sizes.append(at + 0.5)
            own = most + max(most - half, 0.05) * np.log(0.1 / REJECT_SHARE) / np.log(5)
            strange = np.quantile(foreign[level == at], FOREIGN_SHARE) - model.usual.mean()
            limits.append(max(own, strange) if np.isfinite(strange) else own)
    model.sizes, model.limits = np.array(sizes), np.array(limits)
    if len(excess):
        odds, right = np.concatenate(odds), np.concatenate(right)
        odds -= odds[np.arange(len(odds)), right][:, None]
        with np.errstate(over="ignore"):
            model.gain = min(GAINS, key=lambda g: np.log(np.exp(np.minimum(odds * g, 700)).sum(axis=1)).sum())


def log_likelihood(model: Model, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """(texts x languages) summed log-probabilities and the characters predicted for each text."""
    total, size = np.zeros((len(texts), len(model.langs))), np.zeros(len(texts), np.int64)
    low = 0
    while low < len(texts):
        high, room = low, STEP
        while high < len(texts) and (room > 0 or high == low):
            room -= len(texts[high] or "")
            high += 1
        codes, rows, _ = letter_codes(texts[low:high])
        hashes = gram_hashes(codes, rows, model.order)
        ask = np.flatnonzero(np.concatenate(([False], rows[1:] == rows[:-1])))
        value = np.zeros((len(ask), len(model.langs)), np.float32)
        for m in range(model.order - 1, -1, -1):
            todo = np.arange(len(ask)) if m == model.order - 1 else miss  # noqa: F821
            h = hashes[m][ask[todo]]
            at, hit = _find(model.grams[m], h)
            value[todo[hit]] += model.logp[m][at[hit]]
            miss = todo[~hit]
            if m and len(miss):
                before = hashes[m - 1][ask[miss] - 1]
                at, hit = _find(model.contexts[m], before)
                value[miss[hit]] += model.backoff[m][at[hit]]
        if len(miss):
            value[miss] += model.floor
        for k in range(len(model.langs)):
            total[low:high, k] = np.bincount(rows[ask], weights=value[:, k], minlength=high - low)
        size[low:high] = np.bincount(rows[ask], minlength=high - low)
        low = high
    tidy()
    return total, size


def predict(model: Model, texts: list[str | None]) -> tuple[list[str], np.ndarray, np.ndarray, np.ndarray]:
    """Language, score (0 to 1), cross-entropy by character and rejection of each text; ``und`` with score 0 if it has no letter."""
    total, size = log_likelihood(model, texts)
    letters = np.array([any(map(str.isalpha, t or "")) for t in texts], bool)
    cross = -total / np.maximum(size, 1)[:, None]
    if not model.langs:
        return ["und"] * len(texts), np.zeros(len(texts)), np.zeros(len(texts)), np.ones(len(texts), bool)
    best = cross.argmin(axis=1)
    least = cross[np.arange(len(texts)), best]
    # posterior of the winner, with the evidence weighed as calibration found it
    score = 1 / np.exp(-(cross - least[:, None]) * (model.gain * size)[:, None]).sum(axis=1)
    limit = np.interp(np.log2(np.maximum(size, 1)), model.sizes, model.limits) if len(model.sizes) else np.zeros(len(texts))
    rejected = ~letters | (least - model.usual[best] > limit)
    return [model.langs[b] if ok else "und" for b, ok in zip(best, letters, strict=True)], np.where(letters, score, 0.0), np.where(letters, least, 0.0), rejected


# --- Spark ------------------------------------------------------------------------------------


def held_out(id_col: str = "doc_id") -> F.Column:
    """Rows that learning leaves out: crc32 of the id as text is divisible by 5; a null id is not held out."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, *, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id", docs_each: int = 400, most_bytes: int = 1 << 16, order: int = 4) -> Model:
    """Learn from a bounded sample of labelled rows: at most ``docs_each`` for each language, chosen by a hash of id and text.

    Texts beyond ``most_bytes`` are not learned from and equal rows count once, so the
    driver holds a bounded number of bytes.  Rows with a null language or text, and
    held-out rows, are not used.  Without any, every text is ``und`` and rejected.
    """
    named = F.xxhash64(F.col(id_col), F.col(text_col)).alias("h")
    known = docs.where(F.col(lang_col).isNotNull() & ~held_out(id_col) & (F.octet_length(text_col) <= most_bytes)).select(named, F.col(text_col).alias("text"), F.col(lang_col).alias("lang"))
    counts = dict(known.groupBy("lang").agg(F.approx_count_distinct("h", 0.02)).collect())
    if not counts:
        return Model([], order)
    share = F.element_at(F.create_map(*[F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, 1.2 * docs_each / max(n, 1)))]), F.col("lang"))
    chosen = known.where(F.pmod(F.col("h"), F.lit(1 << 20)) < share * (1 << 20)).distinct()
    samples: dict[str, list[str]] = {}
    for lang, text, _ in sorted(chosen.select("lang", "text", "h").collect(), key=lambda r: (r[0], r[2], r[1])):
        if len(samples.setdefault(lang, [])) < docs_each:
            samples[lang].append(text)
    return train(samples, order)


SCORES = "id long, lang_pred string, score double, cross_entropy double, rejected boolean"


def identify(docs: DataFrame, model: Model, *, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, lang_pred, score, cross_entropy, rejected`` for each row.

    Null and empty texts, and texts without a letter, are ``und`` with score 0 and
    rejected.  Other columns are not read.  An empty table gives no rows.
    """
    bounded_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # its size follows the training sample's bound

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for low in range(0, whole.num_rows, 500):
                batch = whole.slice(low, 500)
                lang, score, cross, rejected = predict(shared.value, batch.column(1).to_pylist())
                yield pa.record_batch([batch.column(0), pa.array(lang, pa.string()), pa.array(score), pa.array(cross), pa.array(rejected)], ["id", "lang_pred", "score", "cross_entropy", "rejected"])

    return docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).cast("string").alias("text")).mapInArrow(run, SCORES)


def keep_identified(docs: DataFrame, model: Model, *, text_col: str = "text") -> DataFrame:
    """The rows of ``docs``, all columns as they are, that the model does not reject."""
    bounded_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for low in range(0, whole.num_rows, 500):
                batch = whole.slice(low, 500)
                rejected = predict(shared.value, batch.column(batch.schema.get_field_index(text_col)).to_pylist())[3]
                yield batch.filter(pa.array(~rejected))

    return docs.mapInArrow(run, docs.schema)
