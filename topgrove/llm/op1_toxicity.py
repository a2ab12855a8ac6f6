"""Toxicity by multiple-instance learning.

A document is a bag of sentences.  Each sentence gets a probability from a
linear model over its words; the document's probability is the noisy-or of its
sentences, 1 - prod(1 - p).  Only document labels are needed: the gradient of
the noisy-or spreads a document's label over its sentences.  The same sentence
scores then point out the offending sentences.

The model is fitted on at most SAMPLE labelled documents; every document is
scored, whole, in one narrow pass.

Edge cases: null, empty or blank text has no sentences and scores 0; repeated
rows are scored each; an empty documents or labels table gives the scores of an
untrained model (near 0) or an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import table, texts
from topgrove.llm.labelled import fitted, held_out, training_sample
from topgrove.llm.textkit import Words, index_in, running, sums_by, trimmed, word_chunks

SAMPLE = 8_000
THRESHOLD = 0.3
#: A clue is used if this many toxic documents have it, and so many standard deviations more than chance.
MIN_TOXIC, MIN_DEVIATION = 6, 5.0
BEGINNINGS = (4, 5, 6)
SLOTS = 1 << 22
ROUNDS, RATE, DECAY, PRIOR, UNTRAINED = 200, 0.15, 0.05, -7.0, -30.0
_END = np.zeros(256, bool)
_END[[33, 46, 63]] = True


def sentences(words: Words) -> tuple[np.ndarray, np.ndarray]:
    """(first word of each sentence, sentences before each text): a sentence ends after . ! ? or at a line end."""
    n = len(words.starts)
    if not n:
        return np.zeros(0, np.int64), np.zeros(words.n_docs + 1, np.int64)
    lines = running(words.data == 10)
    after = np.zeros(n, bool)
    after[:-1] = _END[words.data[words.ends[:-1] - 1]] | (lines[words.starts[1:]] > lines[words.ends[:-1]])
    head = np.r_[True, after[:-1]]
    head[words.at[:-1][words.at[:-1] < n]] = True
    first = np.flatnonzero(head)
    return first, np.searchsorted(first, words.at)


def _clues(words: Words) -> list[np.ndarray]:
    """Fingerprints of each word's core and of its beginnings, which inflected forms share; a word shorter than a beginning has none."""
    if not len(words.starts):
        return [np.zeros(0, np.uint64)] * (1 + len(BEGINNINGS))
    s, e = trimmed(words)
    found = [words.hash_spans(s, e)]
    for k in BEGINNINGS:
        h = words.hash_spans(s, np.minimum(s + k, e)) ^ np.uint64(k * 0x10001)
        found.append(np.where(e - s > k, h, np.uint64(0)))
    return found


def _once(slot: np.ndarray, doc: np.ndarray, ok: np.ndarray, n_docs: int) -> tuple[np.ndarray, np.ndarray]:
    """Each (slot, text) once."""
    both = np.unique(slot[ok].astype(np.int64) * n_docs + doc[ok])
    return both // n_docs, both % n_docs


class NoisyOr:
    """Sorted word fingerprints, their weights and a bias."""

    def __init__(self, keys: np.ndarray, weights: np.ndarray, bias: float):
        self.keys, self.weights, self.bias = keys, np.append(weights, 0.0), bias

    def sentence_logits(self, words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        first, of_doc = sentences(words)
        w = sum(self.weights[index_in(self.keys, h)] for h in _clues(words))
        z = self.bias + sums_by(w, np.append(first, len(w)))
        return z, first, of_doc


def fit(texts_: pa.Array, y: np.ndarray) -> NoisyOr:
    """Full-batch adaptive gradient descent on the noisy-or likelihood."""
    base = y.mean() if len(y) else 0.0
    # a first look counts documents by hashed clue: a clue can only be frequent if its slot is
    seen, toxic = np.zeros(SLOTS, np.int32), np.zeros(SLOTS, np.int32)
    for words in word_chunks(texts_, lower=True, hashed=False):
        doc = words.doc_of()
        for h in _clues(words):
            slot, of = _once(h % np.uint64(SLOTS), doc, h != 0, words.n_docs)
            np.add.at(seen, slot, 1)
            np.add.at(toxic, slot, y[words.first + of].astype(np.int32))
    hopeful = toxic >= MIN_TOXIC
    tokens, sent, doc_of_sentence = [], [], []
    n_sent = 0
    for words in word_chunks(texts_, lower=True, hashed=False):
        first, of_doc = sentences(words)
        of_word = np.searchsorted(first, np.arange(len(words.starts)), side="right") - 1 + n_sent
        for h in _clues(words):
            ok = (h != 0) & hopeful[(h % np.uint64(SLOTS)).astype(np.int64)]
            tokens.append(h[ok])
            sent.append(of_word[ok].astype(np.int32))
        doc_of_sentence.append(np.repeat(np.arange(words.n_docs), np.diff(of_doc)) + words.first)
        n_sent += len(first)
    if not n_sent or not y.any():
        return NoisyOr(np.zeros(0, np.uint64), np.zeros(0), UNTRAINED)
    token, s, d = np.concatenate(tokens), np.concatenate(sent), np.concatenate(doc_of_sentence)
    del tokens, sent
    keys, where = np.unique(token, return_inverse=True)
    key_of, doc_of = np.divmod(np.unique(where.astype(np.int64) * len(y) + d[s]), len(y))
    toxic = np.bincount(key_of, y[doc_of], len(keys))
    expected = np.bincount(key_of, minlength=len(keys)) * base
    good = (toxic >= MIN_TOXIC) & (toxic - expected >= MIN_DEVIATION * np.sqrt(expected * (1 - base) + 1e-9))
    place = np.cumsum(good) - 1
    use = good[where]
    f, s = place[where[use]], s[use]
    keys = keys[good]
    w, b = np.zeros(len(keys)), PRIOR
    m, v = np.zeros(len(keys) + 1), np.zeros(len(keys) + 1)
    for step in range(1, ROUNDS + 1):
        z = b + np.bincount(s, w[f], n_sent)
        total = np.bincount(d, np.logaddexp(0, z), len(y))
        slope = np.where(y == 1, -1.0 / np.expm1(np.clip(total, 1e-6, 50)), 1.0)
        by_sentence = slope[d] / (1 + np.exp(-np.clip(z, -40, 40)))
        grad = np.append(np.bincount(f, by_sentence[s], len(keys)), by_sentence.sum()) / len(y)
        grad[:-1] += DECAY / len(y) * w
        m = 0.9 * m + 0.1 * grad
        v = 0.99 * v + 0.01 * grad**2
        move = RATE * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6)
        w -= move[:-1]
        b -= move[-1] * 0.3
    return NoisyOr(keys, w, b)


def score_toxicity(docs: DataFrame, model: NoisyOr) -> DataFrame:
    """doc_id, score, n_sentences, worst_score, worst_sentence (the sentence most likely to offend; null without one)."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = batch.num_rows
            score, many, worst = np.zeros(n), np.zeros(n, np.int64), np.zeros(n)
            spans: list[str | None] = [None] * n
            for words in word_chunks(batch.column(1), lower=True, hashed=False):
                z, first, of_doc = shared.value.sentence_logits(words)
                rows = slice(words.first, words.first + words.n_docs)
                score[rows] = -np.expm1(-sums_by(np.logaddexp(0, z), of_doc))
                many[rows] = np.diff(of_doc)
                last = np.append(first[1:], len(words.starts)) - 1
                for i in np.flatnonzero(np.diff(of_doc)).tolist():
                    k = of_doc[i] + int(np.argmax(z[of_doc[i] : of_doc[i + 1]]))
                    worst[words.first + i] = 1 / (1 + np.exp(-z[k]))
                    if score[words.first + i] >= THRESHOLD:
                        spans[words.first + i] = words.raw[words.starts[first[k]] : words.ends[last[k]]].tobytes().decode("utf-8", "replace")
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(np.clip(score, 0, 1)), pa.array(many), pa.array(worst), pa.array(spans, pa.string())], names=["doc_id", "score", "n_sentences", "worst_score", "worst_sentence"])

    return texts(docs).mapInArrow(run, "doc_id long, score double, n_sentences long, worst_score double, worst_sentence string")


def train_toxicity(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> NoisyOr:
    return fitted(training_sample(docs, labels, "toxic", sample), fit)


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    found = held_out(score_toxicity(docs, train_toxicity(docs, table(spark, sf_dir, "labels"))))
    return found.select("doc_id", "held_out", "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "n_sentences", "worst_score", "worst_sentence")
