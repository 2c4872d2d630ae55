"""Quality classifier (operator 10): hashed word n-gram logistic regression, follow-the-regularised-leader updates.

Words are runs of letters (case folded in ASCII), of digits or of punctuation. Features are hashed words and word pairs,
and one for a word repeated at once, each with its share of all occurrences times SCALE. Training visits the sample
TRAIN_PASSES times with per-coordinate rates, an L1 part that keeps most weights at zero, and an L2 part; a score is the
logistic function of the sparse dot product.

Training: labelled rows whose crc32(doc_id) mod 3 is not 1, a sample of about TRAIN_ROWS labels taken by a hash, of which
at most about TRAIN_BYTES of distinct features reach the driver. A score of exactly 0.5 predicts 1.
Defined results: null text is empty; a text without words has the score of the offset alone; without labels all scores
are 0.5; null labels are left out; repeated rows each get their own equal row; null doc_id is kept (and not held out);
an empty table gives no rows; labels, lang, source and doc_id are read for training only. Texts are read whole.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from farcell.llm.common import id_and_text, written
from farcell.llm.language import held_out

#: Labelled rows that a model is fitted on, about.
TRAIN_ROWS = 6000
#: Bytes of their features (8 for each distinct one) that come to the driver, about.
TRAIN_BYTES = 64 << 20
TRAIN_PASSES = 4
BITS = 18
SCALE = 16.0
HELD_OUT, FOLDS = 1, 3
REPEATED = 1
_BASE = 0x9E3779B97F4A7C15 | 1
_INVERSE = pow(_BASE, -1, 1 << 64)
# classes of bytes: 0 letters and all beyond ASCII, 1 digits, 2 blanks, 3 the rest
_CLASS = np.array([0 if c >= 128 or chr(c).isalpha() else 1 if chr(c).isdigit() else 2 if c <= 32 or c == 127 else 3 for c in range(256)], np.uint8)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, base, np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


class Hasher:
    """Feature indices of whole texts from prefix sums of a polynomial over their bytes."""

    def __init__(self):
        self._grow(1 << 14)

    def _grow(self, n: int) -> None:
        self.up, self.down = _powers(_BASE, n), _powers(_INVERSE, n)

    def indices(self, text: str) -> np.ndarray:
        raw = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), np.uint8)
        if not len(raw):
            return np.zeros(0, np.int64)
        if len(raw) >= len(self.up):
            self._grow(2 * len(raw))
        kind = _CLASS[raw]
        edge = np.concatenate([[0], np.nonzero(kind[1:] != kind[:-1])[0] + 1, [len(raw)]])
        begin, end = edge[:-1], edge[1:]
        word = kind[begin] != 2
        begin, end = begin[word], end[word]
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * self.up[: len(raw)], dtype=np.uint64)])
        h = (sums[end] - sums[begin]) * self.down[begin]
        h ^= h >> np.uint64(31)
        pair = h[:-1] * np.uint64(0xBF58476D1CE4E5B9) + h[1:] * np.uint64(0x94D049BB133111EB)
        pair ^= pair >> np.uint64(29)
        every = np.concatenate([h, pair]) * np.uint64(0xD6E8FEB86659FD93)
        index = (every >> np.uint64(64 - BITS)).astype(np.int64)
        index[len(h) :][h[:-1] == h[1:]] = REPEATED
        return index


class FollowTheLeader:
    """Proximal follow-the-regularised-leader for logistic loss over 2^BITS weights and an offset."""

    def __init__(self, rate: float = 0.15, slow: float = 1.0, l1: float = 0.3, l2: float = 0.1):
        self.rate, self.slow, self.l1, self.l2 = rate, slow, l1, l2
        self.z, self.n = np.zeros((1 << BITS) + 1), np.zeros((1 << BITS) + 1)

    def _weights(self, at: np.ndarray) -> np.ndarray:
        z, l1 = self.z[at], np.where(at == 1 << BITS, 0.0, self.l1)
        return np.where(np.abs(z) <= l1, 0.0, -(z - np.sign(z) * l1) / ((self.slow + np.sqrt(self.n[at])) / self.rate + self.l2))

    def learn(self, at: np.ndarray, x: np.ndarray, y: int) -> None:
        w = self._weights(at)
        g = (1 / (1 + np.exp(-np.clip(w @ x, -35, 35))) - y) * x
        step = (np.sqrt(self.n[at] + g * g) - np.sqrt(self.n[at])) / self.rate
        self.z[at] += g - step * w
        self.n[at] += g * g

    def weights(self) -> np.ndarray:
        return self._weights(np.arange((1 << BITS) + 1))


def vector(at: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct indices and their values, with the offset last; n: how often each index occurs."""
    return np.append(at, 1 << BITS), np.append(n * (SCALE / max(1, n.sum())), 1.0)


def train(samples: list[tuple[np.ndarray, np.ndarray, int]], passes: int = TRAIN_PASSES) -> np.ndarray:
    """Weights from (distinct indices, their counts, label) samples."""
    leader, ready = FollowTheLeader(), [(*vector(at, n), y) for at, n, y in samples]
    for k in range(passes):
        for i in np.random.default_rng(k).permutation(len(ready)):
            leader.learn(*ready[i])
    return leader.weights()


def fit(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS, most_bytes: int = TRAIN_BYTES) -> np.ndarray:
    """Weights from about `rows` labelled documents that aren't held out, fewer if their features take over about `most_bytes`."""
    own = labels.select(labels["doc_id"].cast("long").alias("labelled_id"), labels["quality"].cast("int").alias("quality")).where("labelled_id is not null and quality in (0, 1)")
    own = own.where(~held_out(F.col("labelled_id"), FOLDS, HELD_OUT))
    n = own.count()
    taken = own.where(F.pmod(F.xxhash64("labelled_id"), F.lit(1_000_000)) < min(1.0, rows / max(1, n)) * 1_000_000)
    met = id_and_text(docs).join(F.broadcast(taken), F.col("doc_id") == F.col("labelled_id"))  # about `rows` rows, whatever the input

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher = Hasher()
        for batch in batches:
            made = []
            for t in batch.column(1):
                at, n = np.unique(hasher.indices(t.as_py()), return_counts=True)
                made.append(np.concatenate([at, n]).astype(np.uint32).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(made, pa.binary())], names=["quality", "features"])

    # repeated ids and very long texts may make the sample larger than its rows tell: bytes are bounded too
    sample = written(met.select("quality", "text").mapInArrow(run, "quality int, features binary").withColumn("dice", F.pmod(F.xxhash64("features", "quality"), F.lit(1_000_000))), "quality-sample")
    size = sample.agg(F.sum(F.length("features"))).first()[0] or 0
    table = sample.where(F.col("dice") < min(1.0, most_bytes / max(1, size)) * 1_000_000).select("quality", "features").toArrow()
    samples = sorted((y, bytes(x)) for y, x in zip(table.column(0).to_pylist(), table.column(1).to_pylist()))
    pairs = [(np.frombuffer(x, np.uint32).astype(np.int64).reshape(2, -1), y) for y, x in samples]
    return train([(at, n, y) for (at, n), y in pairs])


def scored(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """(doc_id, score) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hasher, offset = Hasher(), weights[-1]
        for batch in batches:
            dots = []
            for t in batch.column(1).to_pylist():
                index = hasher.indices(t)
                dots.append(weights[index].sum() * (SCALE / max(1, len(index))) + offset)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(1 / (1 + np.exp(-np.clip(dots, -35, 35))), pa.float64())], names=["doc_id", "score"])

    return id_and_text(docs).mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row."""
    return scored(docs, fit(docs, labels, rows)).select("doc_id", held_out(F.col("doc_id"), FOLDS, HELD_OUT).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
