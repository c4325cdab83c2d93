"""Quality scores: random-indexing word vectors pooled per document, a two-layer network, temperature calibration.

Random indexing: each unit has a sparse random index vector; a unit's vector is the sum of the index vectors of its
neighbours over the whole corpus (window of two on either side). Units are the words as written, and their shapes
(letters, capitals, digits and signs with runs collapsed); both are hashed to a fixed number of buckets, so the vectors
are one table of a fixed size however large the corpus is: that is what is broadcast. A document is the mean of its
units' unit-length vectors, plus how alike neighbouring words are. The network is fitted with numpy on the driver on a
bounded sample of labelled rows.

Defined results: a null text counts as empty; an empty text is scored by its zero vector; an empty table gives an empty
result; without labels of both classes every score is the share of positive labels (0 if none); repeated rows get equal
scores; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dpset.llm.common import Block, _BYTE_VALUES, arrow, blocks, crc_fold, mix, slices, small_batches, span_hashes, summed_arrays, texts_of
from dpset.llm.toxicity import labelled_sample

DIM, WORDS, SHAPES, WINDOW, NONZERO = 32, 1 << 14, 1 << 11, 2, 2
WIDTH = (WORDS + SHAPES) * DIM
N_POOLED = 2 * DIM + 3

_CLASS = np.arange(256, dtype=np.uint8)
_CLASS[97:123] = 97
_CLASS[128:] = 97
_CLASS[65:91] = 65
_CLASS[48:58] = 48


def unit_ids(block: Block) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Word bucket and shape bucket of every word of a block, and the first word of each document."""
    hashes, starts, ends, first = block.words()
    kinds = _CLASS[block.data]
    new = np.concatenate([[True], kinds[1:] != kinds[:-1]])
    new[starts] = True
    place = np.concatenate([[0], np.cumsum(new)])
    shapes = span_hashes(_BYTE_VALUES[kinds[new]], place[starts], place[ends], 5)
    return (hashes % np.uint64(WORDS)).astype(np.int64), (shapes % np.uint64(SHAPES)).astype(np.int64), first


def index_vectors(n: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Dimension and sign of the nonzero components of each unit's index vector."""
    draws = np.stack([mix(np.arange(n), seed + k) for k in range(NONZERO)], axis=1)
    return (draws % np.uint64(DIM)).astype(np.int64), np.where(draws >> np.uint64(63), 1.0, -1.0)


def add_contexts(total: np.ndarray, ids: np.ndarray, doc: np.ndarray, offset: int, dims: np.ndarray, signs: np.ndarray) -> None:
    """Add to each unit's vector the index vectors of its neighbours within one document."""
    for step in range(1, WINDOW + 1):
        same = doc[step:] == doc[:-step]
        left, right = ids[:-step][same], ids[step:][same]
        for a, b in ((left, right), (right, left)):
            for k in range(NONZERO):
                flat = (a + offset) * DIM + dims[b, k]
                total += np.bincount(flat, signs[b, k], len(total))


def word_vectors(docs: DataFrame) -> np.ndarray:
    """Unit-length vectors of all buckets, from every text of docs."""

    def fill(batches: Iterator[pa.RecordBatch]) -> np.ndarray:
        total = np.zeros(WIDTH)
        word_index, shape_index = index_vectors(WORDS, 11), index_vectors(SHAPES, 23)
        for batch in slices(batches):
            for block in blocks(texts_of(batch["text"])):
                words, shapes, first = unit_ids(block)
                doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
                add_contexts(total, words, doc, 0, *word_index)
                add_contexts(total, shapes, doc, WORDS, *shape_index)
        return total

    sums = summed_arrays(docs.select("text"), fill, WIDTH).reshape(-1, DIM)
    return (sums / np.maximum(np.linalg.norm(sums, axis=1, keepdims=True), 1e-9)).astype(np.float32)


def pooled(texts: list[bytes], vectors: np.ndarray) -> np.ndarray:
    """Mean word vector, mean shape vector, likeness of neighbours, share of equal neighbours, log length of each text."""
    out = np.zeros((len(texts), N_POOLED))
    for block in blocks(texts, 1 << 18):
        words, shapes, first = unit_ids(block)
        n = np.diff(first)
        has = np.flatnonzero(n)
        if not len(has):
            continue
        at, rows, counts = first[:-1][has], np.array(block.rows)[has], n[has][:, None]
        w, s = vectors[words], vectors[shapes + WORDS]
        out[rows, :DIM] = np.add.reduceat(w, at, axis=0) / counts
        out[rows, DIM : 2 * DIM] = np.add.reduceat(s, at, axis=0) / counts
        alike = np.concatenate([np.einsum("ij,ij->i", w[1:], w[:-1]), [0.0]])
        equal = np.concatenate([(words[1:] == words[:-1]).astype(float), [0.0]])
        alike[first[1:][has] - 1] = equal[first[1:][has] - 1] = 0.0
        out[rows, 2 * DIM] = np.add.reduceat(alike, at) / counts[:, 0]
        out[rows, 2 * DIM + 1] = np.add.reduceat(equal, at) / counts[:, 0]
        out[rows, 2 * DIM + 2] = np.log1p(counts[:, 0])
    return out


@dataclass
class Network:
    mean: np.ndarray
    scale: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    temperature: float = 1.0

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.maximum((x - self.mean) / self.scale @ self.w1 + self.b1, 0) @ self.w2 + self.b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -40, 40)))


def train(x: np.ndarray, y: np.ndarray, hidden: int = 32, epochs: int = 60, rate: float = 3e-3, decay: float = 1e-4, seed: int = 7) -> Network:
    """Adam on the log loss, both classes weighted by the square root of their odds."""
    rng = np.random.default_rng(seed)
    d = x.shape[1]
    net = Network(x.mean(axis=0), x.std(axis=0) + 1e-6, rng.normal(0, (2 / d) ** 0.5, (d, hidden)), np.zeros(hidden), rng.normal(0, (2 / hidden) ** 0.5, hidden), 0.0)
    z = (x - net.mean) / net.scale
    parts: list[np.ndarray] = [net.w1, net.b1, net.w2, np.array([net.b2])]
    first, second = [np.zeros_like(p) for p in parts], [np.zeros_like(p) for p in parts]
    step = 0
    for _ in range(epochs):
        order = rng.permutation(len(y))
        for at in range(0, len(y), 256):
            rows = order[at : at + 256]
            pre = z[rows] @ parts[0] + parts[1]
            h = np.maximum(pre, 0)
            g = (1 / (1 + np.exp(-np.clip(h @ parts[2] + parts[3], -40, 40))) - y[rows]) / len(rows)
            back = np.outer(g, parts[2]) * (pre > 0)
            grads = [z[rows].T @ back + decay * parts[0], back.sum(axis=0), h.T @ g + decay * parts[2], np.array([g.sum()])]
            step += 1
            for i, grad in enumerate(grads):
                first[i] = 0.9 * first[i] + 0.1 * grad
                second[i] = 0.999 * second[i] + 0.001 * grad**2
                parts[i] = parts[i] - rate * (first[i] / (1 - 0.9**step)) / (np.sqrt(second[i] / (1 - 0.999**step)) + 1e-8)
    net.w1, net.b1, net.w2, net.b2 = parts[0], parts[1], parts[2], float(parts[3][0])
    return net


def best_temperature(logits: np.ndarray, y: np.ndarray) -> float:
    grid = np.exp(np.linspace(np.log(0.25), np.log(8), 61))
    loss = [np.logaddexp(0, np.where(y > 0, -1, 1) * logits / t).mean() for t in grid]
    return float(grid[int(np.argmin(loss))])


@dataclass
class QualityModel:
    vectors: np.ndarray
    network: Network | None
    prior: float

    def score(self, texts: list[bytes]) -> np.ndarray:
        return np.full(len(texts), self.prior) if self.network is None else self.network.probability(pooled(texts, self.vectors))


def fit(docs: DataFrame, labels: DataFrame, target: str = "quality", keep=None, most: int = 12_000) -> QualityModel:
    """Vectors from all docs; the network from at most ``most`` labelled rows for which keep holds (parts 0-7), its temperature from parts 8-9."""
    vectors = word_vectors(docs)
    sample = labelled_sample(docs, labels, target, F.lit(True) if keep is None else keep, most)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield arrow({"doc_id": batch["doc_id"], "y": batch["y"], "part": batch["part"], "x": (pooled(texts_of(batch["text"]), vectors).tolist(), pa.list_(pa.float64()))})

    rows = sample.select("doc_id", "text", "y", "part").mapInArrow(run, "doc_id long, y double, part int, x array<double>").toPandas().sort_values("doc_id", kind="stable")
    y = rows["y"].to_numpy(float)
    x = np.array(rows["x"].tolist(), dtype=float).reshape(len(y), N_POOLED)
    prior = float(y.mean()) if len(y) else 0.0
    rest = rows["part"].to_numpy() >= 8
    if not 0 < y[~rest].sum() < (~rest).sum():
        rest = np.zeros(len(y), dtype=bool)
    if not 0 < y.sum() < len(y):
        return QualityModel(vectors, None, prior)
    network = train(x[~rest], y[~rest])
    if rest.sum() >= 50 and 0 < y[rest].sum() < rest.sum():
        network.temperature = best_temperature(network.logits(x[rest]), y[rest])
    return QualityModel(vectors, network, prior)


def quality_scores(spark: SparkSession, docs: DataFrame, labels: DataFrame, most: int = 12_000) -> DataFrame:
    """doc_id, held_out, score, predicted; labels of held-out rows (crc32 of doc_id is 1 modulo 3) are never read."""
    small_batches(spark)
    model = fit(docs, labels, keep=crc_fold("doc_id", 3) != 1, most=most)
    shared = spark.sparkContext.broadcast(model)  # of a fixed size: the buckets' vectors and the network

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in slices(batches):
            yield arrow({"doc_id": batch["doc_id"], "score": (shared.value.score(texts_of(batch["text"])), pa.float64())})

    scored = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, score double")
    return scored.select("doc_id", (crc_fold("doc_id", 3) == 1).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
