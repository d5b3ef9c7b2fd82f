"""Cost-balanced packing of tokenised documents into sequences of at most 4096 tokens.

The cost of a piece of n tokens is linear (projections, feed-forward) plus quadratic (attention
within the piece). Per packing group, pieces go in descending order to the sequence of lowest
cost so far among those with room; where none has room for the whole piece it is cut, and the
rest stands in line again. A group's sequences are laid out beforehand to hold exactly its
tokens: full ones, and for the remainder one sequence per power of two, which needs no padding.

A group is a run of documents of one input split, of about ``group_tokens`` tokens, so tokens
are made, packed and summed up in one pass with no shuffle; memory is one group's tokens.

Defined cases: a null or empty text is the end token alone; ids keep their type and may be null or repeat,
each row is a document; the string of a special token is that token, as the tokenizer by itself has it; a text
longer than a group is a group by itself; ties go to the earlier row and the lower sequence; an empty table
gives an empty result. Columns besides id and text are not read.
"""

from __future__ import annotations

import heapq
import os
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.llm.words import WordCache, slices
from stackline.runtime import require_columns

CAPACITY = 4096
END_ID = 2
GROUP_TOKENS = 1 << 21
#: Cost of a token against that of a pair of tokens.
LINEAR, QUADRATIC = 6144.0, 1.0

# The pre-token pattern of the vocabulary, for texts of the characters below.
_LETTER = "a-zß-öø-ÿ"
_PIECES = re.compile(rf"[{_LETTER}]+|[0-9]|'(?:s|t|re|ve|m|ll|d)|[^\s{_LETTER}0-9]+")
_OTHER = re.compile(r"[^\t\n\r\x20-\x7eÀ-ÖØ-öø-ÿ]")
#: How the strings of special tokens begin; a text that holds it goes through the tokenizer whole.
_SPECIAL = "<|"


class WordBpe:
    """Token ids of whole texts as little-endian bytes, word by word through the public tokenizer as it is loaded."""

    def __init__(self, path: str) -> None:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        self.cache = WordCache(self._words)

    def _words(self, words: list[str]) -> list[bytes]:
        got = self.whole.encode(" ".join(words), add_special_tokens=False)
        ids = np.array(got.ids, "<u4")
        # The pre-token number of each id is that of its word: every word here is one pre-token.
        ends = np.searchsorted(np.array(got.word_ids, np.int64), np.arange(len(words)), "right")
        starts = np.concatenate([[0], ends[:-1]])
        raw = ids.tobytes()
        return [raw[4 * a : 4 * b] for a, b in zip(starts.tolist(), ends.tolist(), strict=True)]

    def ids(self, text: str) -> bytes:
        if _SPECIAL in text or _OTHER.search(text):
            return np.array(self.whole.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        words = _PIECES.findall(text.lower())
        held = self.cache.of(words)
        return b"".join([held[w] for w in words])


@lru_cache(maxsize=2)
def _tokenizer(path: str) -> WordBpe:
    return WordBpe(path)


def layout(total: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the sequences that hold exactly ``total`` tokens."""
    full, rest = divmod(total, capacity)
    return [capacity] * full + [1 << k for k in range(rest.bit_length() - 1, -1, -1) if rest >> k & 1]


def pack(lengths: list[int], capacity: int = CAPACITY) -> list[tuple[int, int, int, int, int]]:
    """``(document, start, length, sequence, offset)`` of every piece.

    Pieces come in descending order, so a sequence is either open to the present piece (a heap by cost) or waits
    for smaller ones (a heap by room); each piece moves few of them.
    """
    room = layout(sum(lengths), capacity)
    size, cost = list(room), [0.0] * len(room)
    waits = [(-r, k) for k, r in enumerate(room)]
    heapq.heapify(waits)
    open_: list[tuple[float, int]] = []
    out = []
    line = [(-min(n - at, capacity), i, at) for i, n in enumerate(lengths) for at in range(0, n, capacity)]
    heapq.heapify(line)
    while line:
        n, i, at = heapq.heappop(line)
        n = -n
        while waits and -waits[0][0] >= n:
            k = heapq.heappop(waits)[1]
            heapq.heappush(open_, (cost[k], k))
        while open_ and room[open_[0][1]] < n:
            k = heapq.heappop(open_)[1]
            heapq.heappush(waits, (-room[k], k))
        if open_:
            k = heapq.heappop(open_)[1]
        else:  # no room for the whole: fill the roomiest, the rest waits
            k = heapq.heappop(waits)[1]
            heapq.heappush(line, (room[k] - n, i, at + room[k]))
            n = room[k]
        out.append((i, at, n, k, size[k] - room[k]))
        room[k] -= n
        cost[k] += LINEAR * n + QUADRATIC * n * n
        if room[k]:
            heapq.heappush(waits, (-room[k], k))
    return out


_COLUMNS = ("start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")


def pack_documents(
    docs: DataFrame, id_col: str = "doc_id", tokenizer_path: str | None = None,
    group_tokens: int = GROUP_TOKENS, capacity: int = CAPACITY,
) -> DataFrame:
    """One row per piece; see the module's text."""
    require_columns(docs, [id_col, "text"])
    if tokenizer_path is None:
        from stackline import _tokenizer_assets

        tokenizer_path = _tokenizer_assets.path("word_bpe_49k.json")
    path = str(tokenizer_path)
    end = np.array([END_ID], "<u4").tobytes()

    def packed(names: list, tokens: list[bytes], base: int, kind: pa.DataType) -> pa.RecordBatch:
        lengths = [len(t) // 4 for t in tokens]
        rows = pack(lengths, capacity)
        return pa.RecordBatch.from_arrays(
            [
                pa.array([names[i] for i, *_ in rows], kind),
                pa.array([r[1] for r in rows], pa.int64()), pa.array([r[2] for r in rows], pa.int64()),
                pa.array([zlib.crc32(tokens[i][4 * at : 4 * (at + n)]) for i, at, n, _, _ in rows], pa.int64()),
                pa.array([lengths[r[0]] for r in rows], pa.int64()),
                pa.array([base + r[3] for r in rows], pa.int64()), pa.array([r[4] for r in rows], pa.int64()),
            ],
            names=["doc_id", *_COLUMNS],
        )

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tokenizer = _tokenizer(path)
        # Splits, groups and sequences are numbered alike when a task runs again.
        split = (TaskContext.get().partitionId() if TaskContext.get() else 0) << 40
        names: list = []
        tokens: list[bytes] = []
        held = group = 0
        for batch in slices(batches):
            for name, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = tokenizer.ids(text.as_py() or "") + end
                names.append(name)
                tokens.append(ids)
                held += len(ids) // 4
                if held >= group_tokens:
                    yield packed(names, tokens, split + (group << 20), batch.column(0).type)
                    names, tokens, held, group = [], [], 0, group + 1
        if tokens:
            yield packed(names, tokens, split + (group << 20), batch.column(0).type)

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), "text")
    return rows.mapInArrow(run, f"doc_id {kind}, " + ", ".join(f"{c} long" for c in _COLUMNS))
