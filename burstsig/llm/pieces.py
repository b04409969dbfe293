"""SentencePiece encoding and decoding by a streaming Viterbi search (operator 4).

The search keeps only a window of the longest piece's length: the best score and
the back pointer of each recent place.  Whenever the paths of all places that can
still be extended go through one boundary, the ids before it are final and are
committed.  No piece crosses a space that follows another character, so all paths
meet there: the search commits a stretch between two such places as a whole, and
the ids of stretches met before are looked up.

A file of merges holds ranks and no probabilities.  Their sum would favour two
frequent pieces over the rarer one that both make up, so ranks become probabilities
by the law that ties frequency to rank, with a constant that flattens its head.
Scores are whole millionths, so sums are exact and ties do not depend on where a
text was cut.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, text_or_empty

#: The character that stands for a space in pieces.
BLANK = "▁"
#: What an unknown character costs below the lowest piece score.
UNKNOWN_COST = 10.0
#: Added to ranks before the logarithm.
RANK_SHIFT = 300
UNIT = 1_000_000
#: Stretches that a process remembers in each of two rounds.
REMEMBERED = 500_000


def log_probabilities(scores: list[float], shift: int = RANK_SHIFT) -> list[float]:
    """Scores as they are if they are logarithms; whole numbers are ranks and become log-probabilities that sum to one."""
    if not scores or any(x != int(x) for x in scores):
        return scores
    order = np.argsort(-np.array(scores), kind="stable")
    weight = np.empty(len(scores))
    weight[order] = 1.0 / (np.arange(len(scores)) + shift)
    return np.log(weight / weight.sum()).tolist()


class Vocabulary:
    """Pieces of a SentencePiece file with their log-probabilities in millionths; read with the public library."""

    def __init__(self, path: str):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.pieces: dict[str, tuple[int, int]] = {}
        self.byte_ids = [0] * 256
        self.raw: list[bytes] = []
        for i in range(model.vocab_size()):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_ids[int(piece[3:5], 16)] = i
                self.raw.append(bytes([int(piece[3:5], 16)]))
            elif model.is_control(i) or model.is_unknown(i) or model.is_unused(i):
                self.raw.append(b"")
            else:
                self.pieces[piece] = (i, 0)
                self.raw.append(piece.replace(BLANK, " ").encode())
        known = log_probabilities([float(model.get_score(i)) for i, _ in self.pieces.values()])
        self.pieces = {p: (i, round(x * UNIT)) for (p, (i, _)), x in zip(self.pieces.items(), known, strict=True)}
        self.longest = max(map(len, self.pieces), default=1)
        self.unknown = min((s for _, s in self.pieces.values()), default=0) - round(UNKNOWN_COST * UNIT)
        #: A tree of characters: each node leads on to (node, id, score), with id -1 where no piece ends.
        self.tree: dict = {}
        for text, (i, score) in self.pieces.items():
            node = self.tree
            for c in text[:-1]:
                node = node.setdefault(c, [{}, -1, 0])[0]
            node.setdefault(text[-1], [{}, -1, 0])[1:] = [i, score]
        inner = any(BLANK in p.lstrip(BLANK) for p in self.pieces)
        # line ends and tabs that no piece holds stand between boundaries
        alone = "".join(c for c in "\n\r\t" if not any(c in p for p in self.pieces))
        self.stretch = re.compile("(?s:.+)" if inner else f" *[^ {alone}]+| +|[{alone}]+" if alone else " *[^ ]+| +")


def extend(v: Vocabulary, text: str, best: list[int], came: list[int], piece: list[int], at: int, stop: int) -> None:
    """Try every piece that begins at the places from ``at`` to ``stop``; the characters ahead of them are all there."""
    tree, n, unknown = v.tree, len(text), v.unknown
    for start in range(at, stop):
        score, node, end = best[start], tree, start
        if score + unknown > best[start + 1]:
            best[start + 1], came[start + 1], piece[start + 1] = score + unknown, start, -1
        while end < n:
            found = node.get(text[end])
            if found is None:
                break
            end += 1
            node, known, worth = found
            if known >= 0 and score + worth > best[end]:
                best[end], came[end], piece[end] = score + worth, start, known


#: Below any score that a path in the window can have.
_NEVER = -(1 << 60)


class StreamingEncoder:
    """Viterbi search over characters as they come; ``feed`` returns ids that are final, ``finish`` the rest."""

    def __init__(self, vocabulary: Vocabulary):
        self.v = vocabulary
        self._start()

    def _start(self) -> None:
        self.text = ""  # characters after the last committed boundary
        self.at = 0  # places before this one have been extended
        self.best = [0]  # score of the best path to each place
        self.came = [0]  # the place before it on that path
        self.piece = [-1]  # and the piece between them (-1: an unknown character)

    def feed(self, chunk: str) -> list[int]:
        out: list[int] = []
        longest = self.v.longest
        for k in range(0, len(chunk), 64 * longest):
            self._add(chunk[k : k + 64 * longest])
            while self.at + longest <= len(self.text):
                self._extend(min(self.at + 4 * longest, len(self.text) - longest + 1))
                out += self._commit()
        return out

    def _add(self, chunk: str) -> None:
        self.text += chunk
        self.best += [_NEVER] * len(chunk)
        self.came += [0] * len(chunk)
        self.piece += [-1] * len(chunk)

    def _extend(self, stop: int) -> None:
        extend(self.v, self.text, self.best, self.came, self.piece, self.at, stop)
        self.at = stop

    def _path(self, at: int) -> list[tuple[int, int, int]]:
        steps = []
        while at > 0:
            steps.append((self.came[at], at, self.piece[at]))
            at = self.came[at]
        return steps[::-1]

    def _ids(self, steps: list[tuple[int, int, int]]) -> list[int]:
        out: list[int] = []
        for a, z, piece in steps:
            if piece >= 0:
                out.append(piece)
            else:
                out += [self.v.byte_ids[b] for b in spelled(self.text[a:z])]
        return out

    def _commit(self) -> list[int]:
        """Ids up to the last boundary that the paths of all places that can still be extended share."""
        shared: set[int] | None = None
        for at in range(self.at, min(self.at + self.v.longest, len(self.text) + 1)):
            if self.best[at] > _NEVER // 2:
                on = {z for _, z, _ in self._path(at)}
                shared = on if shared is None else shared & on
        boundary = max(shared or {0}, default=0)
        if boundary == 0:
            return []
        out = self._ids(self._path(boundary))
        base = self.best[boundary]
        self.text = self.text[boundary:]
        self.best = [b - base for b in self.best[boundary:]]
        self.came = [0] + [max(c - boundary, 0) for c in self.came[boundary + 1 :]]
        self.piece = [-1, *self.piece[boundary + 1 :]]
        self.at -= boundary
        return out

    def finish(self) -> list[int]:
        self._extend(len(self.text))
        out = self._ids(self._path(len(self.text)))
        self._start()
        return out


#: A stand-in for a literal blank sign of the text, so that decoding gives it back: it is spelled in bytes.
_LITERAL = "\ue000"


def spelled(c: str) -> bytes:
    return (BLANK if c == _LITERAL else c).encode()


@lru_cache(2)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


class Encoder:
    """Encodes whole texts through a memory of stretches."""

    def __init__(self, path: str):
        self.v = vocabulary(path)
        self.search = StreamingEncoder(self.v)
        self.known: dict[str, bytes] = {}
        self.before: dict[str, bytes] = {}

    def stretch(self, text: str) -> bytes:
        """Ids of a stretch by the streaming search."""
        search, ids = self.search, []
        # a private-use sign of the text itself has no piece either way; it is kept apart by spelling it first
        for k, part in enumerate(text.split(_LITERAL)):
            if k:
                ids += [self.v.byte_ids[b] for b in _LITERAL.encode()]
            ids += search.feed(part.replace(BLANK, _LITERAL).replace(" ", BLANK)) + search.finish()
        return array("i", ids).tobytes()

    def encode(self, text: str) -> bytes:
        """Ids as little-endian 32-bit values.  A text that isn't empty gets a space in front, as the format has it."""
        if not text:
            return b""
        out = []
        for s in self.v.stretch.findall(" " + text):
            ids = self.known.get(s)
            if ids is None:
                ids = self.before.get(s) or self.stretch(s)
                if len(s) <= 64:
                    if len(self.known) >= REMEMBERED:  # what is used again comes over from the last round
                        self.known, self.before = {}, self.known
                    self.known[s] = ids
            out.append(ids)
        return b"".join(out)


def decode(v: Vocabulary, ids: np.ndarray) -> str:
    """Text of ids; the space in front is taken away.  Bytes that are no UTF-8 become replacement characters."""
    raw = b"".join([v.raw[i] for i in ids.tolist()])
    return (raw[1:] if raw[:1] == b" " else raw).decode("utf-8", "replace")


# --- Spark ------------------------------------------------------------------------------------

ENCODED = "id long, text_sha256 string, ids binary"
_encoders: dict[str, Encoder] = {}


def _encoder(path: str) -> Encoder:
    """One memory for each Python process, whatever number of tasks it runs."""
    return _encoders.setdefault(path, Encoder(path))


def encode_documents(docs: DataFrame, *, model: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, text_sha256, ids`` of each row; ids are little-endian 32-bit values.

    Null and empty texts have no ids.  Texts of any length and without any space stay
    within the search's window.  Null ids, repeated rows and extra columns of any name
    are allowed; other columns are not read.  An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from burstsig.llm import pieces

        encoder = pieces._encoder(model)
        for whole in batches:
            for low in range(0, whole.num_rows, 500):
                batch = whole.slice(low, 500)
                texts = batch.column(1).to_pylist()
                yield pa.record_batch(
                    [batch.column(0), pa.array([hashlib.sha256(t.encode()).hexdigest() for t in texts], pa.string()), pa.array([encoder.encode(t) for t in texts], pa.binary())],
                    ["id", "text_sha256", "ids"],
                )

    bounded_batches(docs.sparkSession)
    return docs.select(F.col(id_col).cast("long").alias("id"), text_or_empty(text_col).alias("text")).mapInArrow(run, ENCODED)


def decode_documents(encoded: DataFrame, *, model: str) -> DataFrame:
    """``id, text_sha256, n_ids, ids_crc32, text`` from encoded rows.

    Null ``ids`` are no ids and the empty text.  Repeated rows are decoded each; other
    columns are not read.  An empty table gives no rows.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = vocabulary(model)
        for whole in batches:
            for low in range(0, whole.num_rows, 500):
                batch = whole.slice(low, 500)
                raw = [x or b"" for x in batch.column(2).to_pylist()]
                yield pa.record_batch(
                    [
                        batch.column(0),
                        batch.column(1),
                        pa.array([len(x) // 4 for x in raw], pa.int64()),
                        pa.array([zlib.crc32(x) for x in raw], pa.int64()),
                        pa.array([decode(v, np.frombuffer(x, "<i4")) for x in raw], pa.string()),
                    ],
                    ["id", "text_sha256", "n_ids", "ids_crc32", "text"],
                )

    return encoded.select("id", "text_sha256", "ids").mapInArrow(run, "id long, text_sha256 string, n_ids long, ids_crc32 long, text string")
