"""Quality classifier: random-indexing word vectors, pooled, then a two-layer network.

Each token has a sparse random index vector derived from its fingerprint; a
token's word vector sums the index vectors of its neighbours over the training
sample.  Tokens are a word's core, its trailing signs, and its shape.  A
document is the mean of its tokens' vectors with a few statistics of its form
(length, distinct words, repeated five-word sequences, shapes); a two-layer
numpy network gives a logit, and a temperature fitted on rows kept apart
calibrates the probability.

Vectors and network are fitted on at most SAMPLE labelled documents; every
document is scored, whole, in one narrow pass.

Edge cases: null, empty or blank text is scored as the empty document; repeated
rows are scored each; without labels every score is 0.5; an empty table gives
an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import table, texts
from topgrove.llm.labelled import fitted, held_out, training_sample
from topgrove.llm.textkit import DIGIT, LOWER, UPPER, Words, gram_hashes, grams_inside, index_in, mix, running, sums_by, trimmed, word_chunks

SAMPLE = 6_000
THRESHOLD = 0.7
SIZE, NONZERO, REACH, MIN_COUNT = 32, 6, 2, 3
HIDDEN, STEPS, BATCH, RATE, DECAY = 24, 1500, 256, 3e-3, 1e-3
SHAPES = 6


def _streams(words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Fingerprints of cores, of trailing signs, and shape numbers, one of each for every word."""
    s, e = trimmed(words)
    raw = words.data
    words.data = LOWER[raw]
    core, signs = words.hash_spans(s, e), words.hash_spans(e, words.ends)
    words.data = raw
    up, digit, high = running(UPPER[raw]), running(DIGIT[raw]), running(raw >= 128)
    n_up, n_digit, size = up[e] - up[s], digit[e] - digit[s], e - s
    shape = np.select([size == 0, n_digit > 0, (n_up > 1) & (n_up + high[e] - high[s] >= size), n_up > 1, n_up == 1], [0, 1, 2, 3, 4], 5)
    return core, signs ^ np.uint64(0x51615), shape


def _index_vectors(keys: np.ndarray) -> np.ndarray:
    """Sparse ternary vectors derived from the keys alone."""
    out = np.zeros((len(keys), SIZE), np.float32)
    for i in range(NONZERO):
        h = mix(keys + np.uint64(i * 0x9E37 + 1))
        np.add.at(out, (np.arange(len(keys)), (h % np.uint64(SIZE)).astype(np.int64)), np.where(h >> np.uint64(63), 1.0, -1.0))
    return out


class WordVectors:
    """Sorted token fingerprints and their vectors; the last vector stands for unknown tokens."""

    def __init__(self, keys: np.ndarray, vectors: np.ndarray):
        self.keys, self.vectors = keys, vectors

    @classmethod
    def learn(cls, column: pa.Array) -> WordVectors:
        parts = []
        for words in word_chunks(column, hashed=False):
            if not len(words.starts):
                continue
            core, signs, shape = _streams(words)
            parts.append((np.stack([core, signs, mix(shape.astype(np.uint64))], 1).ravel(), (words.doc_of().repeat(3) + words.first).astype(np.int32)))
        if not parts:
            return cls(np.zeros(0, np.uint64), np.zeros((1, SIZE), np.float32))
        token, doc = (np.concatenate(x) for x in zip(*parts, strict=True))
        keys, where, times = np.unique(token, return_inverse=True, return_counts=True)
        good = times >= MIN_COUNT
        ids = np.where(good, np.cumsum(good) - 1, good.sum())[where]
        keys = keys[good]
        index = np.concatenate([_index_vectors(keys), _index_vectors(np.array([7], np.uint64))])
        total = np.zeros_like(index)
        ids = ids.astype(np.int32)
        portion = 400_000  # bounds the memory of counting pairs
        for a in range(0, len(ids), portion):
            for d in range(1, 3 * REACH + 1):
                x, y = ids[a : a + portion], ids[a + d : a + d + portion]
                x = x[: len(y)]
                near = doc[a + d : a + d + len(y)] == doc[a : a + len(y)]
                x, y = x[near].astype(np.int64), y[near].astype(np.int64)
                pair, n = np.unique(np.concatenate([x * len(index) + y, y * len(index) + x]), return_counts=True)
                of, by = np.divmod(pair, len(index))
                at = np.flatnonzero(np.r_[True, of[1:] != of[:-1]]) if len(of) else np.zeros(0, np.int64)
                if len(at):
                    total[of[at]] += np.add.reduceat(index[by] * n[:, None].astype(np.float32), at, axis=0)
        norm = np.linalg.norm(total, axis=1, keepdims=True)
        return cls(keys, (total / np.maximum(norm, 1e-6)).astype(np.float32))

    def features(self, words: Words) -> np.ndarray:
        """One row for each text."""
        count = words.counts().astype(np.float64)
        many = np.maximum(count, 1)[:, None]
        if not len(words.starts):
            return np.zeros((words.n_docs, 2 * SIZE + SHAPES + 6))
        core, signs, shape = _streams(words)
        known = index_in(self.keys, core)
        of_core = sums_by(self.vectors[known], words.at) / many
        of_signs = sums_by(self.vectors[index_in(self.keys, signs)], words.at) / many
        shapes = sums_by(np.eye(SHAPES, dtype=np.float32)[shape], words.at) / many
        doc = words.doc_of()
        own = np.unique(mix(core) ^ mix(doc.astype(np.uint64)), return_index=True)[1]
        distinct = np.bincount(doc[own], minlength=words.n_docs)
        inside = np.flatnonzero(grams_inside(words.at, 5))
        grams = gram_hashes(core, 5)[inside] if len(inside) else np.zeros(0, np.uint64)
        gdoc = doc[inside]
        fresh = np.unique(mix(grams) ^ mix(gdoc.astype(np.uint64)), return_index=True)[1]
        n_grams = np.bincount(gdoc, minlength=words.n_docs)
        repeats = (n_grams - np.bincount(gdoc[fresh], minlength=words.n_docs)) / np.maximum(n_grams, 1)
        unknown = sums_by((known == len(self.keys)).astype(np.float64), words.at)
        size = sums_by((words.ends - words.starts).astype(np.float64), words.at)
        more = np.stack([np.log1p(count), distinct / many[:, 0], repeats, unknown / many[:, 0], size / many[:, 0] / 10, (count == 0).astype(float)], 1)
        return np.concatenate([of_core, of_signs, shapes, more], 1)


class QualityModel:
    def __init__(self, vectors: WordVectors, centre: np.ndarray, scale: np.ndarray, layers: list[np.ndarray], temperature: float):
        self.vectors, self.centre, self.scale, self.layers, self.temperature = vectors, centre, scale, layers, temperature

    def logits(self, x: np.ndarray) -> np.ndarray:
        w1, b1, w2, b2 = self.layers
        return np.maximum((np.clip((x - self.centre) / self.scale, -8, 8)) @ w1 + b1, 0) @ w2 + b2

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.logits(x) / self.temperature, -40, 40)))


def all_features(vectors: WordVectors, column: pa.Array) -> np.ndarray:
    return np.concatenate([np.zeros((0, 2 * SIZE + SHAPES + 6)), *[vectors.features(w) for w in word_chunks(column, hashed=False)]])


def fit(column: pa.Array, y: np.ndarray) -> QualityModel:
    """Vectors, then the network by adaptive gradient steps, then the temperature on every seventh row."""
    vectors = WordVectors.learn(column)
    x = all_features(vectors, column)
    if not len(y) or y.min() == y.max():
        flat = float(y.mean()) if len(y) else 0.5
        bias = np.log((flat + 0.01) / (1.01 - flat))
        k = 2 * SIZE + SHAPES + 6
        return QualityModel(vectors, np.zeros(k), np.ones(k), [np.zeros((k, 1)), np.zeros(1), np.zeros(1), np.float64(bias)], 1.0)
    centre, scale = x.mean(0), x.std(0) + 1e-3
    apart = np.arange(len(y)) % 7 == 6
    t, ty = np.clip((x[~apart] - centre) / scale, -8, 8), y[~apart].astype(np.float64)
    rng = np.random.default_rng(11)
    layers = [rng.normal(0, (2 / x.shape[1]) ** 0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, (1 / HIDDEN) ** 0.5, HIDDEN), np.float64(0)]
    m, v = [np.zeros_like(p) for p in layers], [np.zeros_like(p) for p in layers]
    for step in range(1, STEPS + 1):
        rows = rng.integers(0, len(ty), BATCH)
        a, b = t[rows], ty[rows]
        h = np.maximum(a @ layers[0] + layers[1], 0)
        p = 1 / (1 + np.exp(-np.clip(h @ layers[2] + layers[3], -40, 40)))
        out = (p - b) / len(b)
        back = np.outer(out, layers[2]) * (h > 0)
        grads = [a.T @ back + DECAY * layers[0], back.sum(0), h.T @ out + DECAY * layers[2], out.sum()]
        for i, g in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.999 * v[i] + 0.001 * g**2
            layers[i] = layers[i] - RATE * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    model = QualityModel(vectors, centre, scale, layers, 1.0)
    if apart.any():
        z, t_y = model.logits(x[apart]), y[apart]
        grid = np.geomspace(0.25, 8, 50)
        model.temperature = float(min(grid, key=lambda k: np.logaddexp(0, np.where(t_y == 1, -z, z) / k).mean()))
    return model


def train_quality(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> QualityModel:
    return fitted(training_sample(docs, labels, "quality", sample), fit)


def score_quality(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id, score of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = all_features(shared.value.vectors, batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(shared.value.probability(x))], names=["doc_id", "score"])

    return texts(docs).mapInArrow(run, "doc_id long, score double")


def keep_good(docs: DataFrame, model: QualityModel, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of `docs`, all columns, that score `threshold` or more; one narrow pass."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    place = docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = all_features(shared.value.vectors, batch.column(place))
            yield batch.filter(pa.array(shared.value.probability(x) >= threshold))

    return docs.mapInArrow(run, docs.schema)


def op7_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = held_out(score_quality(docs, train_quality(docs, table(spark, sf_dir, "labels"))))
    return found.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))
