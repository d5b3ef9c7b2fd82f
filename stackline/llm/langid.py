"""Language identification by unigrams over a public vocabulary, summed over all segmentations.

Each language has a probability per vocabulary piece. The probability of a word is the sum over
every way to cut it into pieces, found by a forward pass; that of a text is the product over its
words. Learning is expectation maximisation on the word counts of a bounded sample of labelled
documents (``TRAIN_DOCS`` per language, whole texts); scoring covers every word of every text.

Words are runs of letters, lower-cased, behind a word mark. Short ones are summed in blocks; those of more
than ``LONGEST`` letters one by one by a rolling pass, which keeps the last columns only and scales them, so all their
segmentations count as well. Learning goes through long runs in stretches of ``LONGEST``, all of them. A letter
that is no piece has a small fixed probability. The score is the posterior of the predicted language under
equal priors. A model of more than ``MOST_BYTES`` (pieces times languages) is refused.

Defined cases: null text, or text without a letter, is ``und`` with score 0; ties go to the language
first in code-point order; with no labelled document everything is ``und``; repeated rows are scored
one by one; an empty table gives an empty result. Only the named columns are read.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from itertools import islice

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stackline.llm.sampling import least_hash_sample
from stackline.llm.words import MOST, slices
from stackline.runtime import require_columns

MARK = "▁"
LONGEST = 24
TRAIN_DOCS = 600
MOST_BYTES = 1 << 30
ROUNDS = 3
SMOOTHING = 0.5  # expected count added to every piece
UNKNOWN = 1e-9
_BLOCK = 8192  # words per forward pass
_SMALL = 1e-100

_LETTERS = re.compile(r"[^\W\d_]+")


def words_of(text: str | None) -> list[str]:
    return _LETTERS.findall(text.lower()) if text else []


def letter_pieces(path: str | None = None) -> list[str]:
    """Lower-case letter pieces of the public model, with and without the word mark."""
    from stackline.llm.token_counts import vocabulary

    return sorted({p for p, _ in vocabulary(path) if p == p.lower() and (p[1:] if p[0] == MARK else p).isalpha()} | {MARK})


class PieceIndex:
    """Piece numbers of all substrings of a block of words, by rolling hashes and probe tables."""

    BASE = np.uint64(0x9E3779B97F4A7C15)

    def __init__(self, pieces: list[str]) -> None:
        self.pieces = pieces
        self.unknown = len(pieces)
        self.longest = max(map(len, pieces))
        keys = np.zeros(len(pieces), np.uint64)
        chars = self._codes(pieces)
        lengths = np.array([len(p) for p in pieces])
        for k in range(self.longest):
            keys = np.where(k < lengths, keys * self.BASE + chars[:, k], keys)
        if len(np.unique(keys)) < len(keys):
            raise ValueError("two pieces share a hash")
        self.levels = []
        left = np.arange(len(pieces))
        while len(left):
            bits = max(10, int(np.ceil(np.log2(len(left)))) + 4)
            factor = np.uint64(0xD1B54A32D192ED03 + 2 * len(self.levels))
            slot = ((keys[left] * factor) >> np.uint64(64 - bits)).astype(np.int64)
            _, first = np.unique(slot, return_index=True)
            table_key, table_id = np.zeros(1 << bits, np.uint64), np.full(1 << bits, -1, np.int32)
            table_key[slot[first]], table_id[slot[first]] = keys[left[first]], left[first]
            self.levels.append((np.uint64(64 - bits), factor, table_key, table_id))
            left = np.delete(left, first)

    @staticmethod
    def _codes(words: list[str]) -> np.ndarray:
        width = max(map(len, words))
        return np.array(words, f"<U{width}").view(np.uint32).reshape(len(words), width).astype(np.uint64) + np.uint64(1)

    def _find(self, keys: np.ndarray) -> np.ndarray:
        out = np.full(len(keys), -1, np.int32)
        for shift, factor, table_key, table_id in self.levels:
            slot = ((keys * factor) >> shift).astype(np.int64)
            hit = (table_key[slot] == keys) & (table_id[slot] >= 0)
            out[hit] = table_id[slot[hit]]
        return out

    def lattice(self, words: list[str]) -> tuple[np.ndarray, list[tuple[int, int, np.ndarray, np.ndarray]]]:
        """Word lengths, and for (begin, length): the rows that have a piece there and its number."""
        codes = self._codes(words)
        lengths = np.fromiter(map(len, words), np.int64, len(words))
        arcs = []
        for begin in range(codes.shape[1]):
            rows = np.flatnonzero(lengths > begin)
            key = np.zeros(len(rows), np.uint64)
            for n in range(1, min(self.longest, codes.shape[1] - begin) + 1):
                inside = lengths[rows] >= begin + n
                rows, key = rows[inside], key[inside]
                if not len(rows):
                    break
                key = key * self.BASE + codes[rows, begin + n - 1]
                piece = self._find(key)
                if n == 1:
                    piece = np.where(piece < 0, self.unknown, piece)
                hit = piece >= 0
                if hit.any():
                    arcs.append((begin, n, rows[hit], piece[hit]))
        return lengths, arcs


    def arcs_of(self, word: str) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(begin, length, piece) of every substring of one long word that is a piece, by begin."""
        codes = self._codes([word])[0]
        key = np.zeros(len(codes), np.uint64)
        found = []
        for n in range(1, min(self.longest, len(codes)) + 1):
            key = key[: len(codes) - n + 1] * self.BASE + codes[n - 1 :]
            piece = self._find(key)
            if n == 1:
                piece = np.where(piece < 0, self.unknown, piece)
            at = np.flatnonzero(piece >= 0)
            found.append((at, np.full(len(at), n), piece[at]))
        begin, length, piece = (np.concatenate(x) for x in zip(*found, strict=True))
        by = np.argsort(begin, kind="stable")
        return begin[by], length[by], piece[by]


def _forward(lengths: np.ndarray, arcs: list, probs: np.ndarray) -> np.ndarray:
    """(words, ends, languages): probability of each prefix over all its segmentations."""
    alpha = np.zeros((int(lengths.max()) + 1, len(lengths), probs.shape[1]))
    alpha[0] = 1.0
    for begin, n, rows, piece in arcs:  # begins ascend, so alpha[begin] is complete
        alpha[begin + n, rows] += alpha[begin, rows] * probs[piece]
    return alpha


class Model:
    """Languages in code-point order and piece probabilities, the last row for unknown letters."""

    def __init__(self, langs: list[str], pieces: list[str], probs: np.ndarray) -> None:
        self.langs, self.pieces, self.probs = langs, pieces, probs
        self._index: PieceIndex | None = None

    def __getstate__(self) -> dict:
        return {"langs": self.langs, "pieces": self.pieces, "probs": self.probs, "_index": None}

    @property
    def index(self) -> PieceIndex:
        if self._index is None:
            self._index = PieceIndex(self.pieces)
            self.seen: dict[str, int] = {}
            self.logs = np.zeros((1024, len(self.langs)))
        return self._index

    def word_logs(self, words: list[str]) -> np.ndarray:
        """Log probability of each word in each language."""
        out = np.zeros((len(words), len(self.langs)))
        marked = [MARK + w for w in words]
        short = sorted((i for i, w in enumerate(marked) if len(w) <= LONGEST), key=lambda i: len(marked[i]))
        for at in range(0, len(short), _BLOCK):
            rows = short[at : at + _BLOCK]
            lengths, arcs = self.index.lattice([marked[i] for i in rows])
            alpha = _forward(lengths, arcs, self.probs)
            out[rows] = np.log(alpha[lengths, np.arange(len(lengths))])
        for i, w in enumerate(marked):
            if len(w) > LONGEST:
                out[i] = self._long_log(w)
        return out

    def _long_log(self, word: str) -> np.ndarray:
        """The same for one word of any length: a window of columns, scaled up whenever it gets small."""
        begin, length, piece = self.index.arcs_of(word)
        size = self.index.longest + 1
        window = np.zeros((size, len(self.langs)))
        window[0] = 1.0
        logs = np.zeros(len(self.langs))
        now = 0
        for at, n, p in zip(begin.tolist(), length.tolist(), self.probs[piece], strict=True):
            if at != now:
                window[now % size] = 0.0
                now = at
                small = window[now % size] < _SMALL
                if small.any():
                    window[:, small] /= _SMALL
                    logs[small] += np.log(_SMALL)
            window[(at + n) % size] += window[at % size] * p
        return logs + np.log(window[len(word) % size])

    def text_logs(self, texts: list[list[str]]) -> np.ndarray:
        """Sum of word logs per text; words are kept from call to call, up to ``MOST`` of them."""
        self.index  # noqa: B018  sets up the cache
        new = list({w for words in texts for w in words if w not in self.seen})
        if new:
            if len(self.seen) + len(new) > MOST and self.seen:
                # The early half stays, rows and all: frequent words turn up early.
                self.seen = dict(islice(self.seen.items(), MOST // 2))
                new = list({w for words in texts for w in words if w not in self.seen})
            need = len(self.seen) + len(new)
            if need > len(self.logs):
                self.logs = np.concatenate([self.logs, np.zeros((max(need, 2 * len(self.logs)) - len(self.logs), len(self.langs)))])
            self.logs[len(self.seen) : need] = self.word_logs(new)
            for w in new:
                self.seen[w] = len(self.seen)
        seen, logs = self.seen, self.logs
        return np.array([logs[[seen[w] for w in words]].sum(axis=0) if words else np.zeros(len(self.langs)) for words in texts])

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        words = [words_of(t) for t in texts]
        if not self.langs:
            return ["und"] * len(texts), [0.0] * len(texts)
        logs = self.text_logs(words)
        best = logs.argmax(axis=1)
        posterior = 1.0 / np.exp(logs - logs.max(axis=1, keepdims=True)).sum(axis=1)
        return (
            [self.langs[b] if w else "und" for b, w in zip(best, words, strict=True)],
            [float(p) if w else 0.0 for p, w in zip(posterior, words, strict=True)],
        )


def _stretches(counts: dict[str, int]) -> Counter:
    """Counts of marked words, long ones cut into stretches."""
    out: Counter = Counter()
    for w, n in counts.items():
        marked = MARK + w
        for k in range(0, len(marked), LONGEST):
            out[marked[k : k + LONGEST]] += n
    return out


def fit(counts: dict[str, dict[str, int]], pieces: list[str], rounds: int = ROUNDS) -> Model:
    """Expectation maximisation from word counts per language; all languages in one pass per block."""
    langs = sorted(counts)
    if not langs:
        return Model([], pieces, np.zeros((len(pieces) + 1, 0)))
    if 8 * len(langs) * len(pieces) > MOST_BYTES:
        raise ValueError(f"{len(langs)} languages of {len(pieces)} pieces need over {MOST_BYTES} bytes; group the languages")
    parts = {g: _stretches(counts[g]) for g in langs}
    words = sorted({w for c in parts.values() for w in c}, key=lambda w: (len(w), w))
    weight = np.array([[parts[g].get(w, 0) for g in langs] for w in words], float)
    probs = np.full((len(pieces) + 1, len(langs)), 1.0 / len(pieces))
    probs[-1] = UNKNOWN
    index = PieceIndex(pieces)
    for _ in range(rounds):
        expected = np.full(probs.shape, SMOOTHING)
        for at in range(0, len(words), _BLOCK):
            lengths, arcs = index.lattice(words[at : at + _BLOCK])
            alpha = _forward(lengths, arcs, probs)
            beta = np.zeros_like(alpha)
            beta[lengths, np.arange(len(lengths))] = 1.0
            for begin, n, rows, piece in reversed(arcs):
                beta[begin, rows] += beta[begin + n, rows] * probs[piece]
            scale = weight[at : at + _BLOCK] / np.maximum(alpha[lengths, np.arange(len(lengths))], 1e-300)
            for begin, n, rows, piece in arcs:
                np.add.at(expected, piece, alpha[begin, rows] * probs[piece] * beta[begin + n, rows] * scale[rows])
        expected[-1] = 0.0
        probs = expected / expected.sum(axis=0)
        probs[-1] = UNKNOWN
    return Model(langs, pieces, probs)


def fold_of(id_col: str, parts: int) -> Column:
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % parts


def train(docs: DataFrame, id_col: str = "doc_id", lang_col: str = "lang", vocabulary_path: str | None = None) -> Model:
    """Model from a sample of at most ``TRAIN_DOCS`` documents per language, least hash first."""
    labelled = docs.filter(F.col(lang_col).isNotNull() & F.col("text").isNotNull()).select(
        F.col(id_col).alias("id"), F.col(lang_col).alias("learned")
    )
    ids = least_hash_sample(labelled, "learned", TRAIN_DOCS).distinct()
    texts = docs.select(F.col(id_col).alias("id"), "text").join(F.broadcast(ids), "id").select("learned", "text")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        got: dict[str, Counter] = {}
        for batch in slices(batches):
            for lang, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                got.setdefault(lang, Counter()).update(words_of(text.as_py()))
        for lang, c in got.items():
            yield pa.RecordBatch.from_arrays(
                [pa.array([lang] * len(c)), pa.array(list(c)), pa.array(list(c.values()), pa.int64())], names=["lang", "word", "n"]
            )

    totals = texts.mapInArrow(count, "lang string, word string, n bigint").groupBy("lang", "word").agg(F.sum("n").alias("n"))
    counts: dict[str, dict[str, int]] = {}
    for r in totals.collect():  # the words of TRAIN_DOCS documents per language
        counts.setdefault(r["lang"], {})[r["word"]] = r["n"]
    return fit(counts, letter_pieces(vocabulary_path))


def identify(docs: DataFrame, model: Model, id_col: str = "doc_id") -> DataFrame:
    """``(doc_id, lang_pred, score)`` for every row, from its whole text alone."""
    require_columns(docs, [id_col, "text"])
    held = docs.sparkSession.sparkContext.broadcast(model)  # vocabulary times languages, whatever the data

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches, 128):
            lang, score = held.value.predict(batch.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=["doc_id", "lang_pred", "score"]
            )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), "text").mapInArrow(run, f"doc_id {kind}, lang_pred string, score double")


def learn_and_identify(docs: DataFrame, id_col: str = "doc_id", held_out_part: int = 2, parts: int = 4) -> DataFrame:
    """Learn from the other parts of the ids, then predict every row; ``held_out`` marks the part not learned from."""
    require_columns(docs, [id_col, "text", "lang"])
    part = F.coalesce(fold_of(id_col, parts), F.lit(held_out_part))
    model = train(docs.filter(part != held_out_part), id_col)
    return identify(docs, model, id_col).select(
        "doc_id", (F.coalesce(fold_of("doc_id", parts), F.lit(-1)) == held_out_part).alias("held_out"), "lang_pred", "score"
    )
