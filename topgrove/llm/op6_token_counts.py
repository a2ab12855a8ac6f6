"""Token counts by a linear longest-match automaton.

The vocabulary is a trie over bytes.  Each node has a failure link and the
precomputed number of pieces that greedy longest matching pops on the way
along that link, so a word's piece count takes one step per byte (amortised)
and no piece is ever built.  A word is matched with a leading space byte, the
word-start mark of byte-level vocabularies; a byte that the vocabulary lacks
counts as one piece.

Edge cases: null or blank text has 0 words and 0 tokens; repeated rows are
counted each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import base64
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from topgrove import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession

from topgrove.llm.common import WordMemo, table, texts
from topgrove.llm.textkit import word_chunks

VOCABULARY = "byte_bpe_50k.tiktoken"


def read_vocabulary(path: str) -> list[bytes]:
    with open(path, "rb") as f:
        return [base64.b64decode(line.split()[0]) for line in f if line.strip()]


class PieceCounter:
    """Greedy longest-match piece counts in time linear in the bytes of a word."""

    def __init__(self, vocabulary: list[bytes]):
        step: dict[int, int] = {}
        depth, final, edges = [0], [False], [(0, 0)]
        for piece in {*vocabulary, *(bytes([b]) for b in range(256))}:
            at = 0
            for b in piece:
                key = at << 8 | b
                if (nxt := step.get(key)) is None:
                    nxt = step[key] = len(depth)
                    depth.append(depth[at] + 1)
                    final.append(False)
                    edges.append((at, b))
                at = nxt
            if piece:
                final[at] = True
        link, pops = [0] * len(depth), [0] * len(depth)
        for node in np.argsort(depth, kind="stable").tolist()[1:]:
            up, b = edges[node]
            if final[node]:
                link[node], pops[node] = 0, 1
                continue
            z, popped = link[up], pops[up]
            while (to := step.get(z << 8 | b)) is None:
                popped += pops[z]
                z = link[z]
            link[node], pops[node] = to, popped
        self.step, self.link, self.pops = step, link, pops

    def count(self, word: bytes) -> int:
        step, link, pops = self.step, self.link, self.pops
        at = total = 0
        for b in word:
            while (to := step.get(at << 8 | b)) is None:
                total += pops[at]
                at = link[at]
            at = to
        while at:
            total += pops[at]
            at = link[at]
        return total


_counters: dict[str, WordMemo] = {}


def _memo(path: str) -> WordMemo:
    if path not in _counters:
        counter = PieceCounter(read_vocabulary(path))
        _counters[path] = WordMemo(lambda words: [counter.count(b" " + w) for w in words])
    return _counters[path]


def token_counts(docs: DataFrame, vocabulary_path: str | None = None) -> DataFrame:
    """doc_id, n_words, n_tokens of every row; one narrow pass, no shuffle."""
    path = vocabulary_path or _tokenizer_assets.path(VOCABULARY)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n_words = np.zeros(batch.num_rows, np.int64)
            n_tokens = np.zeros(batch.num_rows, np.int64)
            for words in word_chunks(batch.column(1)):
                values, where = _memo(path).of(words)
                total = np.concatenate([[0], np.cumsum(np.array(values, np.int64)[where])])
                rows = slice(words.first, words.first + words.n_docs)
                n_words[rows] = words.counts()
                n_tokens[rows] = np.diff(total[words.at])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n_words), pa.array(n_tokens)], names=["doc_id", "n_words", "n_tokens"])

    return texts(docs).mapInArrow(run, "doc_id long, n_words long, n_tokens long")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))
