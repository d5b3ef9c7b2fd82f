"""Token counts under a unigram vocabulary by a Viterbi pass that carries only score and count.

An Aho-Corasick automaton over the vocabulary lists every piece that ends at each character; the
best score of each prefix, and the number of pieces of the segmentation that reaches it, are all
that is carried, so nothing is traced back. Ties follow the tokenizer: at one end the piece that
starts first (the longest) is tried first and only a strictly better one replaces it. A character
that is no piece itself costs the least score less ten and counts as its UTF-8 bytes.

Words are parted by white space and begin with the word mark; a piece never spans two words.

Defined cases: a null, empty or blank text has 0 tokens; repeated rows are counted one by one; an
empty table gives an empty result. Columns besides id and text are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.llm.words import WordCache, slices
from stackline.runtime import require_columns

MARK = "▁"
UNKNOWN_PENALTY = 10.0
CACHED_LENGTH = 64


def vocabulary(path: str | None = None) -> list[tuple[str, float]]:
    """Ordinary pieces and scores of the public model; no control, byte or spacing pieces."""
    import sentencepiece

    if path is None:
        from stackline import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    model = sentencepiece.SentencePieceProcessor(model_file=str(path))
    skip = lambda i: model.is_control(i) or model.is_byte(i) or model.is_unknown(i) or model.get_score(i) < -1e8
    found = [(model.id_to_piece(i), model.get_score(i)) for i in range(model.vocab_size()) if not skip(i)]
    return [*found, (MARK, min(s for _, s in found))]  # the mark alone is a piece without a score of its own


class CountViterbi:
    def __init__(self, pieces: list[tuple[str, float]]) -> None:
        import ahocorasick

        self.matches = ahocorasick.Automaton()
        for piece, score in pieces:
            self.matches.add_word(piece, (len(piece), score))
        self.matches.make_automaton()
        self.unknown = min(s for _, s in pieces) - UNKNOWN_PENALTY
        self.single = {p for p, _ in pieces if len(p) == 1}
        self.cache = WordCache(lambda words: [self.word(MARK + w) for w in words])

    def word(self, marked: str) -> int:
        """Pieces of the best segmentation of one marked word."""
        score = [0.0] * (len(marked) + 1)
        count = [-1] * (len(marked) + 1)
        count[0] = 0
        if not self.single.issuperset(marked):
            return self._with_unknown(marked, score, count)
        for last, (n, s) in self.matches.iter(marked):
            begin = last + 1 - n
            s += score[begin]
            if count[last + 1] < 0 or s > score[last + 1]:
                score[last + 1], count[last + 1] = s, count[begin] + 1
        return count[-1]

    def _with_unknown(self, marked: str, score: list[float], count: list[int]) -> int:
        ending: list[list[tuple[int, float]]] = [[] for _ in marked]
        for last, found in self.matches.iter(marked):
            ending[last].append(found)
        for last, c in enumerate(marked):
            steps = [(n, s, 1) for n, s in ending[last]]
            if c not in self.single:
                steps.append((1, self.unknown, len(c.encode("utf-8", "surrogatepass"))))
            for n, s, k in steps:
                begin = last + 1 - n
                s += score[begin]
                if count[last + 1] < 0 or s > score[last + 1]:
                    score[last + 1], count[last + 1] = s, count[begin] + k
        return count[-1]

    def text(self, text: str | None) -> tuple[int, int]:
        """(tokens, words) of a whole text."""
        words = [w.decode("utf-8", "surrogatepass") for w in (text or "").encode("utf-8", "surrogatepass").split()]
        short = [w for w in words if len(w) <= CACHED_LENGTH]
        held = self.cache.of(short)
        total = sum([held[w] for w in short])
        if len(short) < len(words):
            total += sum(self.word(MARK + w) for w in words if len(w) > CACHED_LENGTH)
        return total, len(words)


@lru_cache(maxsize=2)
def counter(path: str | None = None) -> CountViterbi:
    return CountViterbi(vocabulary(path))


def count_tokens(docs: DataFrame, id_col: str = "doc_id", vocabulary_path: str | None = None) -> DataFrame:
    """``(doc_id, n_words, n_tokens)`` for every row."""
    require_columns(docs, [id_col, "text"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = counter(vocabulary_path)
        for batch in slices(batches):
            got = [model.text(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([g[1] for g in got], pa.int64()), pa.array([g[0] for g in got], pa.int64())],
                names=["doc_id", "n_words", "n_tokens"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    rows = docs.select(F.col(id_col).alias("doc_id"), "text")
    return rows.mapInArrow(run, f"doc_id {kind}, n_words bigint, n_tokens bigint")
