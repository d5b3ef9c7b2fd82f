"""A quality classifier: a small byte-level convolutional network in numpy.

The whole UTF-8 text is cut into chunks of ``CHUNK`` bytes that overlap by half. In each chunk a bank
of learned filters of ``WIDTH`` bytes runs over every position; the largest response of each filter
is its feature, and a linear layer turns the features into the chunk's logit. The document's logit
is a learned mixture of the mean and the greatest and least chunk logits, and its sigmoid the score.

A filter over one-hot bytes is a table of one weight per offset and byte, so a convolution is
``WIDTH`` table lookups and sums. Training is stochastic gradient descent over chunks of a bounded
sample (``TRAIN_DOCS`` documents per label, all chunks of their whole texts, each document of equal weight), then
logistic regression for the mixture over the same chunks that scoring sees; scoring covers all chunks of every text.

Defined cases: a null or empty text is scored as one chunk of padding; rows whose label is null are
not learned from; with one label only, the score is that label's share; repeated rows are scored one
by one; an empty table gives an empty result. Only the named columns are read.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stackline.llm.langid import fold_of
from stackline.llm.sampling import least_hash_sample
from stackline.llm.words import slices
from stackline.runtime import require_columns

CHUNK, STEP = 512, 256
WIDTH, FILTERS = 6, 12
TRAIN_DOCS = 900
EPOCHS, RATE, BATCH = 8, 0.004, 64
STEPS_OF = 10_000
SEED = 11
PAD = 0


def chunks_of(raw: bytes, first: int = 0, most: int | None = None) -> np.ndarray:
    """(chunks, CHUNK) byte values: every byte is in one chunk at least, short ends are padded."""
    n = max(1, -(-(len(raw) - STEP) // STEP))
    last = n if most is None else min(n, first + most)
    out = np.full((last - first, CHUNK), PAD, np.uint8)
    data = np.frombuffer(raw, np.uint8)
    for k in range(first, last):
        part = data[k * STEP : k * STEP + CHUNK]
        out[k - first, : len(part)] = part
    return out


class Network:
    """``tables``: (WIDTH, 256, FILTERS); ``bias``, ``out``: per filter; ``mix``: over chunk logits."""

    def __init__(self, seed: int = SEED) -> None:
        rng = np.random.default_rng(seed)
        self.tables = rng.normal(0, 0.1, (WIDTH, 256, FILTERS)).astype(np.float32)
        self.bias = np.zeros(FILTERS, np.float32)
        self.out = rng.normal(0, 0.3, FILTERS).astype(np.float32)
        self.shift = np.float32(0)
        self.mix = np.array([1.0, 0.0, 0.0, 0.0])  # mean, greatest, least, constant

    def responses(self, chunks: np.ndarray) -> np.ndarray:
        """(chunks, positions, FILTERS) before the nonlinearity."""
        positions = chunks.shape[1] - WIDTH + 1
        total = np.take(self.tables[0], chunks[:, :positions], axis=0)
        for k in range(1, WIDTH):
            total += np.take(self.tables[k], chunks[:, k : k + positions], axis=0)
        return total

    def features(self, chunks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        got = self.responses(chunks)
        best = got.argmax(axis=1)
        return np.tanh(np.take_along_axis(got, best[:, None], axis=1)[:, 0] + self.bias), best

    def chunk_logits(self, raw: bytes) -> np.ndarray:
        n = max(1, -(-(len(raw) - STEP) // STEP))
        parts = []
        for at in range(0, n, 64):  # bounded memory, whatever the text's length
            top = self.responses(chunks_of(raw, at, 64)).max(axis=1)
            parts.append(np.tanh(top + self.bias) @ self.out + self.shift)
        return np.concatenate(parts)

    @staticmethod
    def summary(logits: np.ndarray) -> np.ndarray:
        return np.array([logits.mean(), logits.max(), logits.min(), 1.0])

    def score(self, text: str | None) -> float:
        z = float(self.summary(self.chunk_logits((text or "").encode("utf-8", "surrogatepass"))) @ self.mix)
        return float(1.0 / (1.0 + np.exp(-np.clip(z, -30, 30))))

    def fit(self, chunks: np.ndarray, label: np.ndarray, share: np.ndarray | None = None, epochs: int = EPOCHS, rate: float = RATE) -> None:
        """Adam on the logistic loss of single chunks; both labels weigh alike, chunks within one by ``share``."""
        rng = np.random.default_rng(SEED + 1)
        share = np.ones(len(label)) if share is None else share
        total = np.where(label > 0, share[label > 0].sum(), share[label == 0].sum())
        weight = 0.5 * share / np.maximum(total, 1e-12) * len(label)
        held = [self.tables, self.bias, self.out]
        first = [np.zeros_like(p) for p in held]
        second = [np.zeros_like(p) for p in held]
        step = 0
        for _ in range(epochs):
            for rows in np.array_split(rng.permutation(len(label)), max(1, len(label) // BATCH)):
                x = chunks[rows]
                top, best = self.features(x)
                z = top @ self.out + self.shift
                error = ((1 / (1 + np.exp(-z)) - label[rows]) * weight[rows] / len(rows)).astype(np.float32)
                down = error[:, None] * self.out * (1 - top**2)
                grad = np.zeros_like(self.tables)
                for k in range(WIDTH):
                    byte = np.take_along_axis(x, best + k, axis=1)
                    np.add.at(grad[k], (byte, np.arange(FILTERS)), down)
                step += 1
                for p, g, m, v in zip(held, (grad, down.sum(axis=0), error @ top), first, second, strict=True):
                    m += 0.1 * (g - m)
                    v += 0.001 * (g * g - v)
                    p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
                self.shift -= np.float32(rate * error.sum())

    def fit_mixture(self, summaries: np.ndarray, label: np.ndarray, rounds: int = 400) -> None:
        """Logistic regression of the label on a document's chunk summary, by Newton steps with a ridge."""
        w = self.mix.copy()
        for _ in range(min(rounds, 30)):
            p = 1 / (1 + np.exp(-np.clip(summaries @ w, -30, 30)))
            hess = (summaries * (p * (1 - p))[:, None]).T @ summaries + np.eye(len(w))
            w -= np.linalg.solve(hess, summaries.T @ (p - label) + 0.1 * w)
        self.mix = w


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", label_col: str = "quality") -> Network:
    """Network from at most ``TRAIN_DOCS`` documents per label, least hash first."""
    labelled = labels.filter(F.col(label_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("label"))
    picked = least_hash_sample(labelled.distinct(), "label", TRAIN_DOCS)
    texts = docs.select(F.col(id_col).alias("id"), "text").join(F.broadcast(picked), "id").select("id", "text", "label")

    rows = texts.collect()  # at most 2 x TRAIN_DOCS texts
    rows.sort(key=lambda r: (str(r["id"]), r["label"], r["text"] or ""))
    raw = [(r["text"] or "").encode("utf-8", "surrogatepass") for r in rows]
    net = Network()
    label = np.array([r["label"] for r in rows], np.float32)
    if len(set(label.tolist())) < 2:
        share = float(label.mean()) if len(label) else 0.5
        net.mix = np.array([0.0, 0.0, 0.0, np.log((share + 0.01) / (1.01 - share))])
        return net
    cut = [chunks_of(x) for x in raw]
    of = np.repeat(np.arange(len(raw)), [len(c) for c in cut])
    chunks, held = np.concatenate(cut), np.bincount(of)
    # Passes over all chunks become fewer as there are more of them: as many steps as EPOCHS passes over STEPS_OF chunks.
    epochs = int(np.clip(round(EPOCHS * STEPS_OF / len(chunks)), 2, 4 * EPOCHS))
    net.fit(chunks, label[of], 1.0 / held[of], epochs)
    net.fit_mixture(np.array([net.summary(net.chunk_logits(x)) for x in raw]), label)
    return net


def score(docs: DataFrame, net: Network, id_col: str = "doc_id", threshold: float = 0.3) -> DataFrame:
    """``(doc_id, score, predicted)`` for every row, from its whole text alone."""
    require_columns(docs, [id_col, "text"])
    held = docs.sparkSession.sparkContext.broadcast(net)  # of fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            got = [held.value.score(t.as_py()) for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array(got, pa.float64()), pa.array([int(g >= threshold) for g in got], pa.int32())],
                names=["doc_id", "score", "predicted"],
            )

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), "text").mapInArrow(run, f"doc_id {kind}, score double, predicted int")


def learn_and_score(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", parts: int = 5) -> DataFrame:
    """Learn from labels whose id is not of part 0, then score every row; ``held_out`` marks part 0."""
    require_columns(labels, [id_col, "quality"])
    net = train(docs, labels.filter(F.coalesce(fold_of(id_col, parts), F.lit(0)) != 0), id_col)
    return score(docs, net, id_col).select(
        "doc_id", (F.coalesce(fold_of("doc_id", parts), F.lit(-1)) == 0).alias("held_out"), "score", "predicted"
    )
